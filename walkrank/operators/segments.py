"""Initial walk segments: several short independent walks out of every node, for many runs at once.

Rows: run, src, seg, eta, goal (target length), len, last, and a payload: ``path`` (all nodes),
``counts`` (visits of all nodes but the last) or nothing (``endpoint``).
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..graph import Graph
from ..plans.ids import Run, last_length
from ..rng import draw
from ..rounds import Chain, RoundStore, Sink, store_for
from ..sampling import draws, into_chunks, pick, step

PAYLOADS = {"path": "path", "counts": "visits", "endpoint": None}
KEYS = ("run", "src", "seg", "eta", "goal", "len", "last")


def plan_column(plan: list[Run]) -> Column:
    """The plan as one array literal, exploded beside every node (no join)."""
    return F.from_json(
        F.lit("[" + ",".join(f'{{"run":{r.run},"eta":{r.eta},"theta":{r.theta},"tail":{last_length(r.lam, r.theta)}}}' for r in plan) + "]"),
        "array<struct<run:int,eta:int,theta:int,tail:int>>",
    )


def add_counts(a: Column, b: Column) -> Column:
    return F.map_zip_with(a, b, lambda k, x, y: F.coalesce(x, F.lit(0)) + F.coalesce(y, F.lit(0)))


def first_payload(payload: str, src: Column, last: Column) -> list[Column]:
    if payload == "path":
        return [F.array(src, last).alias("path")]
    if payload == "counts":
        return [F.create_map(src, F.lit(1)).alias("visits")]
    return []


def grown_payload(payload: str, last: Column, new: Column) -> list[Column]:
    """Payload after one more edge from ``last`` to ``new``."""
    if payload == "path":
        return [F.concat("path", F.array(new)).alias("path")]
    if payload == "counts":
        return [add_counts(F.col("visits"), F.create_map(last, F.lit(1))).alias("visits")]
    return []


def first_steps(graph: Graph, plan: list[Run], seed: int, flavour: str, sampler: str) -> DataFrame:
    """(run, src, seg, eta, goal, len = 1, last) of all segments. With ``search`` a node's picks are made
    in its own row, and only they are exploded, not its neighbours."""
    column = plan_column(plan)

    def segments_of(p: Column, one: Callable[[Column], list[Column]]) -> Column:
        goal = lambda s: F.when(s == p["eta"], p["tail"]).otherwise(p["theta"])
        return F.transform(F.sequence(F.lit(1), p["eta"]), lambda s: F.struct(p["run"].alias("run"), s.alias("seg"), p["eta"].alias("eta"), goal(s).alias("goal"), F.lit(1).alias("len"), *one(s)))

    def all_of(one: Callable[[Column, Column], list[Column]]) -> Column:
        return F.explode(F.flatten(F.transform(column, lambda p: segments_of(p, lambda s: one(p, s))))).alias("x")

    if sampler != "search":
        nodes = graph.degrees.select(F.col("node").alias("src"), all_of(lambda p, s: [])).select("src", "x.*")
        return step(nodes, graph, "src", draws(seed, F.col("run"), F.col("src"), F.col("seg"), 1, flavour=flavour), "last", sampler).select(*KEYS)
    own = lambda p, s: F.pmod(draw(seed, p["run"], F.col("src"), s, 1, flavour=flavour), F.col("w_total"))
    rows = graph.adjacency.select("src", "hub", "w_total", all_of(lambda p, s: [pick(F.col("nbrs"), own(p, s)).alias("last")])).select("src", "hub", "w_total", "x.*")
    x = F.pmod(draw(seed, F.col("run"), F.col("src"), F.col("seg"), 1, flavour=flavour), F.col("w_total"))
    return into_chunks(rows.withColumn("_x", x), graph, "src", "last").select(*KEYS)


def generate_segments(graph: Graph, plan: list[Run], seed: int, payload: str = "path", store: RoundStore | None = None, flavour: str = "portable", sampler: str = "search") -> DataFrame:
    """All segments of all runs. The first step needs no join: it is drawn where the segment starts."""
    if payload not in PAYLOADS:
        raise ValueError(f"unknown payload {payload}")
    store = store or store_for(graph)
    rows = first_steps(graph, plan, seed, flavour, sampler)
    rows = rows.select(*KEYS, *first_payload(payload, F.col("src"), F.col("last")))
    chain, done = Chain(store), Sink(store)
    for j in range(2, max((r.theta for r in plan), default=1) + 1):
        rows = chain.next(rows)
        if any(j - 1 in (r.theta, last_length(r.lam, r.theta)) for r in plan):
            done.append(rows.where(F.col("goal") == j - 1))
        rows = extend_round(rows.where(F.col("goal") >= j), graph, j, seed, payload, flavour, sampler)
    return done.with_last(rows)


def extend_round(rows: DataFrame, graph: Graph, number: int, seed: int, payload: str, flavour: str = "portable", sampler: str = "search") -> DataFrame:
    """Every segment grows by one edge; the draw's key is where the segment started."""
    met = step(rows, graph, "last", draws(seed, F.col("run"), F.col("src"), F.col("seg"), number, flavour=flavour), "new", sampler)
    extra = grown_payload(payload, F.col("last"), F.col("new"))
    return met.select("run", "src", "seg", "eta", "goal", (F.col("len") + 1).alias("len"), F.col("new").alias("last"), *extra)


def walk_stepwise(graph: Graph, lam: int, seed: int, payload: str = "path", store: RoundStore | None = None, flavour: str = "portable", sampler: str = "search") -> DataFrame:
    """One walk of ``lam`` edges out of every node, edge by edge: a single segment."""
    return generate_segments(graph, [Run(1, lam, lam)], seed, payload, store, flavour, sampler).select("src", "len", "last", *[x for x in [PAYLOADS[payload]] if x])
