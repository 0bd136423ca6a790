"""Dynamic programming with scores rounded down to shrinking multiples, stored as integers."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import Graph
from ..rounds import Chain, RoundStore, store_for

TINY = 1e-9


def unit(i: int, eps: float, fixed: float | None = None) -> float:
    """Rounding unit of iteration ``i``."""
    return fixed if fixed is not None else (1 - eps) ** (i / 2)


def first_live_iteration(eps: float) -> int:
    """First iteration whose unit does not exceed the teleport mass; all states before are empty."""
    i = 0
    while unit(i, eps) > eps * (1 + TINY):
        i += 1
    return i


def rounded_dp(graph: Graph, eps: float = 0.2, iters: int = 50, sources: DataFrame | None = None, fixed: float | None = None, skip_empty: bool = True, store: RoundStore | None = None, trace: list | None = None) -> DataFrame:
    """(src, node, z, score): after ``iters`` iterations score = z times the last unit.

    ``skip_empty`` starts at the first iteration that can hold an entry. ``trace`` receives (iteration,
    non-zeros) pairs, at one count per iteration. ``sources`` restricts the report.
    """
    store = store or store_for(graph, every=4)
    nodes = graph.edges.select("src").distinct()
    start = first_live_iteration(eps) if skip_empty and fixed is None else 1
    state: DataFrame | None = None
    moves, chain = graph.moves("dst"), Chain(store)
    if trace is not None:
        trace += [(i, 0) for i in range(1, min(start, iters + 1))]
    for i in range(start, iters + 1):
        r_old, r_new = unit(i - 1, eps, fixed), unit(i, eps, fixed)
        seedling = nodes.select("src", F.col("src").alias("node"), F.lit(float(eps)).alias("x"))
        if state is not None:
            below = state.select(F.col("src").alias("below"), "node", "z")
            mixed = moves.join(below, F.col("dst") == F.col("below")).select("src", "node", (F.col("alpha") * F.col("z") * F.lit((1 - eps) * r_old)).alias("x"))
            seedling = mixed.union(seedling)
        summed = seedling.groupBy("src", "node").agg(F.sum("x").alias("x"))
        state = chain.next(summed.select("src", "node", F.floor(F.col("x") / F.lit(r_new) + F.lit(TINY)).cast("long").alias("z")).where("z > 0"))
        if trace is not None:
            trace.append((i, state.count()))
    if state is None:
        state = nodes.select("src", F.col("src").alias("node"), F.lit(0).cast("long").alias("z")).where("z > 0")
    out = state.select("src", "node", "z", (F.col("z") * F.lit(unit(iters, eps, fixed))).alias("score"))
    return out if sources is None else out.join(sources.select(F.col("node").alias("src")).distinct(), "src", "left_semi")


def error_bound(eps: float, i: int) -> float:
    """Largest possible shortfall of an entry after ``i`` iterations."""
    q = math.sqrt(1 - eps)
    return q**i / (1 - q) + q ** (2 * i)
