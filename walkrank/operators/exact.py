"""Exact baselines: power iteration and dynamic programming, personalized and global."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import Graph
from ..rounds import Chain, RoundStore, store_for
from . import columns, streamed

TRUTH_ITERATIONS = 70


def power_iteration(graph: Graph, sources: DataFrame, eps: float = 0.2, iters: int = TRUTH_ITERATIONS, tol: float | None = None, store: RoundStore | None = None) -> DataFrame:
    """(src, node, score) for the given sources (column node); mass moves along edges from each source.

    With ``tol`` it also stops once no entry changes by more. Without it, and unless a store is given,
    it is solved by columns: graphs that fit a worker in memory, larger ones from files in the shared folder.
    """
    if tol is None and store is None:
        fits, folder = graph.size[1] <= columns.MOST_EDGES, streamed.local_folder(graph.spark)
        if fits or folder:
            wanted = [r[0] for r in sources.select(F.col("node").cast("long")).distinct().collect()]
            return columns.columns(graph, wanted, eps, iters) if fits else streamed.streamed(graph, wanted, eps, iters, folder)
    store = store or store_for(graph, every=5)
    base = sources.select(F.col("node").alias("src")).distinct()
    state = base.select("src", F.col("src").alias("node"), F.lit(1.0).alias("score"))
    jump = base.select("src", F.col("src").alias("node"), F.lit(float(eps)).alias("score"))
    moves = graph.moves("src").select(F.col("src").alias("at"), F.col("dst"), "alpha")
    chain = Chain(store, keep=2)
    for _ in range(iters):
        spread = state.join(moves, F.col("node") == F.col("at")).select("src", F.col("dst").alias("node"), (F.col("score") * F.col("alpha") * (1 - eps)).alias("score"))
        new = chain.next(spread.union(jump).groupBy("src", "node").agg(F.sum("score").alias("score")))
        if tol is not None and (max_change(state, new) or 0.0) <= tol:
            return new
        state = new
    return state


def max_change(a: DataFrame, b: DataFrame) -> float | None:
    both = a.select("src", "node", F.col("score").alias("x")).join(b.select("src", "node", F.col("score").alias("y")), ["src", "node"], "full_outer")
    return both.agg(F.max(F.abs(F.coalesce("x", F.lit(0.0)) - F.coalesce("y", F.lit(0.0))))).first()[0]


def ground_truth(graph: Graph, sources: DataFrame, eps: float = 0.2) -> DataFrame:
    return power_iteration(graph, sources, eps, TRUTH_ITERATIONS)


def dynamic_programming(graph: Graph, eps: float = 0.2, iters: int = TRUTH_ITERATIONS, max_nodes: int | None = 100_000, store: RoundStore | None = None) -> DataFrame:
    """(src, node, score) of all sources: each node averages its neighbours' vectors.

    Space grows with the square of the nodes, so more than ``max_nodes`` are refused. Unless a store is
    given, graphs that fit a worker are solved by columns.
    """
    if max_nodes is not None and graph.size[0] > max_nodes:
        raise ValueError(f"{graph.size[0]} nodes exceed max_nodes = {max_nodes}")
    if store is None and graph.size[1] <= columns.MOST_EDGES:
        return columns.columns(graph, None, eps, iters)
    store = store or store_for(graph, every=5)
    nodes = graph.edges.select("src").distinct()
    state = nodes.select("src", F.col("src").alias("node"), F.lit(1.0).alias("score"))
    jump = nodes.select("src", F.col("src").alias("node"), F.lit(float(eps)).alias("score"))
    moves, chain = graph.moves("dst"), Chain(store)
    for _ in range(iters):
        below = state.select(F.col("src").alias("below"), "node", "score")
        mixed = moves.join(below, F.col("dst") == F.col("below")).select("src", "node", (F.col("score") * F.col("alpha") * (1 - eps)).alias("score"))
        state = chain.next(mixed.union(jump).groupBy("src", "node").agg(F.sum("score").alias("score")))
    return state


def global_pagerank(graph: Graph, eps: float = 0.2, iters: int = 20, store: RoundStore | None = None) -> DataFrame:
    """(node, score) under uniform teleport; scores sum to one."""
    store = store or store_for(graph, every=5)
    n = graph.size[0]
    nodes = graph.edges.select(F.col("src").alias("node")).distinct()
    state = nodes.select("node", F.lit(1.0 / n).alias("score"))
    jump = nodes.select("node", F.lit(eps / n).alias("score"))
    moves = graph.moves("src").select(F.col("src").alias("at"), "dst", "alpha")
    chain = Chain(store)
    for _ in range(iters):
        spread = state.join(moves, F.col("node") == F.col("at")).select(F.col("dst").alias("node"), (F.col("score") * F.col("alpha") * (1 - eps)).alias("score"))
        state = chain.next(spread.union(jump).groupBy("node").agg(F.sum("score").alias("score")))
    return state
