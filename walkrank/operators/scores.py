"""Personalized scores of every source from doubling walks, and their top entries."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..graph import Graph
from ..plans.cost import choose_theta, predict_io
from ..plans.ids import Run, make_plan, rounds_doubling
from ..rng import geometric_lengths, walk_count
from ..rounds import RoundStore, RunReport, release, store_for
from .segments import generate_segments
from .stitch import double


@dataclass(frozen=True)
class WalkConfig:
    """Expected total walk length per source, teleport probability, and how walks are made."""

    budget: int = 50
    eps: float = 0.2
    seed: int = 42
    theta: int | str = 1
    payload: str = "counts"
    lengths_kind: str = "iid"
    normalizer: str = "total"
    count_mode: str = "steps"
    model: str = "items"
    flavour: str = "portable"
    sampler: str = "search"
    runs_per_batch: int | None = None

    def lengths(self) -> list[int]:
        return geometric_lengths(walk_count(self.budget, self.eps), self.eps, self.seed, self.lengths_kind)


def visit_counts(walks: DataFrame, payload: str, count_mode: str = "steps") -> DataFrame:
    """(src, node, visits): positions 0 to length - 1 of every walk; ``include_last`` adds the landing
    node (for comparison only: it overstates)."""
    if payload == "counts":
        rows = walks.select("src", F.explode("visits").alias("node", "n"))
    elif payload == "path":
        rows = walks.select("src", F.explode(F.slice("path", F.lit(1), F.col("len"))).alias("node"), F.lit(1).alias("n"))
    else:
        raise ValueError("endpoints alone carry no visits")
    if count_mode == "include_last":
        rows = rows.union(walks.select("src", "last", F.lit(1)))
    return rows.groupBy("src", "node").agg(F.sum("n").cast("long").alias("visits"))


def score_table(visits: DataFrame, divisor: float) -> DataFrame:
    return visits.select("src", "node", "visits", (F.col("visits") / F.lit(float(divisor))).alias("score"))


def walks_for(graph: Graph, plan: list[Run], config: WalkConfig, store: RoundStore) -> DataFrame:
    return double(generate_segments(graph, plan, config.seed, config.payload, store, config.flavour, config.sampler), plan, config.payload, store)


def doubling_ppr(graph: Graph, config: WalkConfig = WalkConfig(), lengths: list[int] | None = None, batched: bool = True, sources: DataFrame | None = None, store: RoundStore | None = None) -> DataFrame:
    """(src, node, visits, score) of every source.

    All runs share graph passes and merge rounds (``batched``); with ``runs_per_batch`` they come in
    several groups whose visit counts add up (rounds kept as tables are dropped group by group). ``sources`` (column node) restricts the report only:
    walks of every node are needed along the way.
    """
    store = store or store_for(graph)
    lengths = config.lengths() if lengths is None else lengths
    if isinstance(config.theta, int):
        thetas = [min(config.theta, lam) for lam in lengths]
    else:
        thetas = choose_theta(lengths, *graph.size, config.theta, config.model)
    plan = make_plan(lengths, thetas)
    size = 1 if not batched else config.runs_per_batch or len(plan)
    total = None
    for i in range(0, len(plan), size):
        own = RoundStore("table") if store.mode == "table" and size < len(plan) else store
        walks = walks_for(graph, plan[i : i + size], config, own)
        if sources is not None:
            walks = walks.join(sources.select(F.col("node").alias("src")).distinct(), "src", "left_semi")
        part = visit_counts(walks, config.payload, config.count_mode)
        if own is not store:
            part = store.cut(part)
            own.clear(graph.spark)
            del walks
            release(graph.spark)
        total = part if total is None else total.union(part)
    if size < len(plan):
        total = total.groupBy("src", "node").agg(F.sum("visits").cast("long").alias("visits"))
    divisor = sum(lengths) if config.normalizer == "total" else len(lengths) / config.eps
    return score_table(total, divisor)


def doubling_ppr_with_report(graph: Graph, config: WalkConfig = WalkConfig(), **options) -> tuple[DataFrame, RunReport]:
    """Scores, and the rounds and predicted items of their computation."""
    lengths = options.get("lengths") or config.lengths()
    thetas = choose_theta(lengths, *graph.size, config.theta, config.model) if config.theta == "adaptive" else [min(config.theta, x) for x in lengths]
    plan = make_plan(lengths, thetas)
    rounds = max(thetas) + max(rounds_doubling(r.lam, r.theta) - r.theta for r in plan)
    items = predict_io(plan, *graph.size)["items"]
    return doubling_ppr(graph, config, **options), RunReport("doubling", rounds, items, 0)


def top_k(scores: DataFrame, k: int, exclude_self: bool = False) -> DataFrame:
    """Best ``k`` nodes of every source with their rank; ties by node."""
    s = scores.where("src != node") if exclude_self else scores
    w = Window.partitionBy("src").orderBy(F.col("score").desc(), "node")
    return s.select("src", "node", "score", F.row_number().over(w).alias("rank")).where(F.col("rank") <= k)


def top_k_lists(scores: DataFrame, k: int) -> DataFrame:
    """(src, top): the same as an array per source, for point look-ups."""
    return top_k(scores, k).groupBy("src").agg(F.transform(F.array_sort(F.collect_list(F.struct("rank", "node", "score"))), lambda x: F.struct(x["node"], x["score"])).alias("top"))


def mass_curve(top: DataFrame) -> DataFrame:
    """Running share of the score held by the best entries."""
    w = Window.partitionBy("src").orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)
    return top.select("src", "rank", F.sum("score").over(w).alias("mass"))


def global_from_personal(scores: DataFrame, n: int) -> DataFrame:
    """Global scores as the mean of all personalized vectors."""
    return scores.groupBy("node").agg((F.sum("score") / n).alias("score"))
