"""Experiment workloads: methods against accuracy, clock time, machine time, rounds and items."""

from __future__ import annotations

import json
import subprocess
import sys
import time
from pathlib import Path

from pyspark.sql import SparkSession

from . import measures
from .graph import Graph
from .operators import exact, montecarlo, rounding, scores, stitch
from .plans import cost, ids
from .rng import geometric_lengths, walk_count
from .rounds import Meter
from .sources.tables import build_graph

EPS = 0.2


def _done(df) -> int:
    df.write.format("noop").mode("overwrite").save()
    return 0


def _timed(spark: SparkSession, run) -> dict:
    with Meter(spark) as m:
        run()
    return {"clock_s": round(m.clock_s, 2), "machine_s": round(m.machine_s, 2), "items_in": m.items_in, "items_out": m.items_out, "shuffle_mb": round(m.shuffle_bytes / 1e6, 1), "spill_mb": round(m.spill_bytes / 1e6, 1)}


def _walks(g: Graph, budget: int, seed: int = 42, theta="adaptive"):
    return scores.doubling_ppr(g, scores.WalkConfig(budget, EPS, seed, theta, flavour="fast", runs_per_batch=100))


def w1_step_vs_doubling(spark: SparkSession, sf_dir: str, budget: int = 500) -> list[dict]:
    """Both Monte Carlo methods at one budget, with the same kind of draws: time, rounds, items and bytes."""
    g = build_graph(spark, sf_dir, "purchase")
    _ = g.adjacency, g.size
    lengths = geometric_lengths(walk_count(budget, EPS), EPS, 42)
    plan = cost.plan_for(lengths, *g.size)
    out = [{"method": "doubling", **_timed(spark, lambda: _done(_walks(g, budget))), "rounds": max(r.theta for r in plan) + max(ids.rounds_doubling(r.lam, r.theta) - r.theta for r in plan), "predicted_items": cost.predict_io(plan, *g.size)["items"]}]
    step = montecarlo.step_monte_carlo
    out.append({"method": "stepwise", **_timed(spark, lambda: _done(step(g, len(lengths), EPS, flavour="fast"))), "rounds": max(lengths), "predicted_items": sum(cost.io_items("stepwise", g.size[0], 0, x) for x in lengths) + 3 * g.size[1] * max(lengths)})
    return out


def w2_w3_error_vs_time(spark: SparkSession, sf_dir: str, graph: str = "docword", ks=(10, 100), budgets=(500, 1000, 2000), iterations=(10, 20, 30, 40, 45, 50), seeds=(1,)) -> list[dict]:
    """Mean top-k error of walks and of rounded iterations over bucketed sources, with the time that all
    scores took: k = 10 and k = 100."""
    g = build_graph(spark, sf_dir, graph)
    few = measures.sample_sources(g).checkpoint()
    truth = exact.ground_truth(g, few, EPS).checkpoint()
    _ = g.adjacency, g.size, g.moves("dst")
    out = []
    for name, values in (("walks", budgets), ("rounded", iterations)):
        for v in values:
            for seed in seeds if name == "walks" else (0,):
                held: list = []

                def run(name=name, v=v, seed=seed, held=held) -> None:
                    s = _walks(g, v, seed) if name == "walks" else rounding.rounded_dp(g, EPS, v).select("src", "node", "score")
                    held.append(s.checkpoint())

                t = _timed(spark, run)
                out += [{"method": name, "setting": v, "seed": seed, "k": k, "err": measures.mean_topk_error(truth, held[0], k).first()["err"], **t} for k in ks]
    return out


def w4_error_by_bucket(spark: SparkSession, sf_dir: str, graph: str = "docword", budget: int = 1000, iterations: int = 50, ks=(10, 100), seed: int = 1) -> list[dict]:
    g = build_graph(spark, sf_dir, graph)
    few = measures.sample_sources(g).checkpoint()
    truth = exact.ground_truth(g, few, EPS)
    methods = {"walks": _walks(g, budget, seed).checkpoint(), "rounded": rounding.rounded_dp(g, EPS, iterations).select("src", "node", "score").checkpoint()}
    return [{"method": n, "k": k, **r.asDict()} for k in ks for n, s in methods.items() for r in measures.topk_error_by_bucket(truth, s, k, few).orderBy("bucket").collect()]


def w5_theta(spark: SparkSession, sf_dir: str, graph: str = "purchase", budget: int = 1000) -> list[dict]:
    g = build_graph(spark, sf_dir, graph)
    _ = g.adjacency, g.size
    lengths = geometric_lengths(walk_count(budget, EPS), EPS, 42)
    return [{"theta": t, **_timed(spark, lambda t=t: _done(_walks(g, budget, theta=t))), "items": cost.predict_io(cost.plan_for(lengths, *g.size, t), *g.size)["items"]} for t in ("adaptive", 1, 3)]


def w6_resources(spark: SparkSession, sf_dir: str, graph: str = "docword", budget: int = 1000, iterations: int = 50, cores=(1, 2, 4, 8)) -> list[dict]:
    """Time against cores: each point runs in a local session of its own with so many of them."""
    out = []
    for n in cores:
        run = subprocess.run([sys.executable, "-m", "walkrank.workloads", f"--cores={n}", sf_dir, f"point:{graph}:{budget}:{iterations}"], capture_output=True, text=True, check=True, cwd=Path(__file__).parent.parent)
        out += [{"cores": n, **json.loads(x)} for x in run.stdout.splitlines() if x.startswith("{")]
    return out


def resource_point(spark: SparkSession, sf_dir: str, graph: str, budget: int, iterations: int) -> list[dict]:
    g = build_graph(spark, sf_dir, graph)
    _ = g.adjacency, g.size, g.moves("dst")
    return [{"method": "walks", **_timed(spark, lambda: _done(_walks(g, budget)))}, {"method": "rounded", **_timed(spark, lambda: _done(rounding.rounded_dp(g, EPS, iterations)))}]


def w7_single_walks(spark: SparkSession, sf_dir: str, lengths=(4, 8, 16)) -> list[dict]:
    g = build_graph(spark, sf_dir, "purchase")
    _ = g.adjacency
    out = []
    for lam in lengths:
        root = max(1, round(lam**0.5))
        out.append({"method": "doubling", "lam": lam, "rounds": ids.rounds_doubling(lam), **_timed(spark, lambda: _done(stitch.stitch_doubling(g, lam, flavour="fast")))})
        out.append({"method": "sequential", "lam": lam, "rounds": ids.rounds_sequential(lam, root)["executed"], **_timed(spark, lambda: _done(stitch.stitch_sequential(g, lam, flavour="fast")))})
    return out


def w8_rounding_growth(spark: SparkSession, sf_dir: str, graph: str = "docword", iterations: int = 50) -> list[dict]:
    g, trace, marks = build_graph(spark, sf_dir, graph), [], []

    class Clock(list):
        def append(self, x) -> None:
            super().append(x)
            marks.append(time.perf_counter())

    trace = Clock()
    began = time.perf_counter()
    rounding.rounded_dp(g, EPS, iterations, trace=trace)
    timed = list(zip(trace[-len(marks) :], [b - a for a, b in zip([began, *marks], marks)])) if marks else []
    return [{"iteration": i, "nonzero": n, "clock_s": round(t, 3)} for (i, n), t in timed]


def w9_growth_in_budget(spark: SparkSession, sf_dir: str, graph: str = "clicks", budgets=(250, 500, 1000, 2000)) -> list[dict]:
    g = build_graph(spark, sf_dir, graph)
    _ = g.adjacency
    return [{"budget": b, **_timed(spark, lambda b=b: _done(_walks(g, b)))} for b in budgets]


def w10_density(spark: SparkSession, sf_dir: str, graphs=("clicks", "docword", "supply"), budget: int = 500, iterations: int = 45) -> list[dict]:
    out = []
    for name in graphs:
        g = build_graph(spark, sf_dir, name)
        n, m = g.size
        for method, run in (("walks", lambda g=g: _done(_walks(g, budget))), ("rounded", lambda g=g: _done(rounding.rounded_dp(g, EPS, iterations)))):
            out.append({"graph": name, "density": round(m / n, 2), "favours_walks": cost.density_favours_walks(n, m, EPS), "method": method, **_timed(spark, run)})
    return out


WORKLOADS = {f.__name__: f for f in (w1_step_vs_doubling, w2_w3_error_vs_time, w4_error_by_bucket, w5_theta, w6_resources, w7_single_walks, w8_rounding_growth, w9_growth_in_budget, w10_density)}


def main(argv: list[str]) -> None:
    """python -m walkrank.workloads [--cores=N] SF_DIR NAME..."""
    builder = SparkSession.builder.config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false")
    if argv[0].startswith("--cores="):
        n = argv.pop(0).split("=")[1]
        builder = builder.master(f"local[{n}]").config("spark.sql.shuffle.partitions", n).config("spark.driver.memory", "12g")
    spark = builder.getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    for name in argv[1:]:
        if name.startswith("point:"):
            _, graph, budget, iterations = name.split(":")
            rows = resource_point(spark, argv[0], graph, int(budget), int(iterations))
        else:
            rows = [{"workload": name, **row} for row in WORKLOADS[name](spark, argv[0])]
        for row in rows:
            print(json.dumps(row), flush=True)


if __name__ == "__main__":
    main(sys.argv[1:])
