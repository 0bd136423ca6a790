"""Step-by-step Monte Carlo scores, with the heuristics for long walks."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import Graph
from ..plans.ids import Run
from ..rng import DRAW_BITS, draw, geometric_lengths
from ..rounds import Chain, RoundStore, Sink, store_for
from ..sampling import draws, step
from .exact import global_pagerank
from .scores import score_table, visit_counts
from .segments import add_counts, generate_segments


def step_monte_carlo(
    graph: Graph, count: int, eps: float = 0.2, seed: int = 42, lengths: str | list[int] = "shared", tail: str | None = None, max_steps: int | None = None, payload: str = "counts", global_scores: DataFrame | None = None, store: RoundStore | None = None, flavour: str = "portable", sampler: str = "search"
) -> DataFrame:
    """(src, node, visits, score) from ``count`` walks per source that grow by one edge per round.

    ``shared``: lengths drawn once for all sources. ``own``: every walk tosses a coin at every step.
    ``tail="truncate"`` does not count positions beyond ``max_steps``; ``tail="global"`` also spreads
    the positions cut off by the global scores. That is told for the nodes that a source has seen; any
    other node's score is the cut-off share times its global score, so the table stays sparse.
    """
    store = store or store_for(graph)
    if tail not in (None, "truncate", "global") or (tail is not None and not max_steps):
        raise ValueError("a tail heuristic needs a kind and max_steps")
    if lengths == "own":
        if tail == "global":
            raise ValueError("the global tail needs shared lengths")
        return _own_lengths(graph, count, eps, seed, max_steps if tail else None, store, flavour, sampler)
    full = geometric_lengths(count, eps, seed) if lengths == "shared" else list(lengths)
    used = [min(x, max_steps) for x in full] if tail else full
    plan = [Run(i, x, x) for i, x in enumerate(used, 1)]
    visits = visit_counts(generate_segments(graph, plan, seed, payload, store, flavour, sampler), payload)
    if tail != "global":
        return score_table(visits, sum(used))
    g = (global_pagerank(graph, eps) if global_scores is None else global_scores).select("node", F.col("score").alias("g"))
    left = float(sum(full) - sum(used))
    return visits.join(g, "node").select("src", "node", "visits", ((F.col("visits") + left * F.col("g")) / F.lit(float(sum(full)))).alias("score"))


def _own_lengths(graph: Graph, count: int, eps: float, seed: int, max_steps: int | None, store: RoundStore, flavour: str, sampler: str) -> DataFrame:
    """Count the node, toss, and extend if the walk goes on; finished walks leave the loop."""
    stop = F.lit(int(eps * (1 << DRAW_BITS[flavour])))
    active = graph.degrees.select(F.col("node").alias("src"), F.col("node").alias("last"), F.explode(F.sequence(F.lit(1), F.lit(count))).alias("run"), F.create_map().cast("map<long,int>").alias("visits"))
    chain, done, number = Chain(store), Sink(store), 1
    while True:
        counted = active.withColumn("visits", add_counts(F.col("visits"), F.create_map(F.col("last"), F.lit(1))))
        over = draw(seed, F.col("run"), F.col("src"), 1, number, F.lit("t"), flavour=flavour) < stop
        counted = chain.next(counted.withColumn("over", F.lit(number == max_steps) | over))
        active = counted.where("not over")
        if active.isEmpty():
            break
        done.append(counted.where("over").select("src", "visits"))
        drawn = draws(seed, F.col("run"), F.col("src"), 1, number, flavour=flavour)
        active = step(active, graph, "last", drawn, "new", sampler).select("src", F.col("new").alias("last"), "run", "visits")
        number += 1
    done = done.with_last(counted.select("src", "visits"))
    visits = done.select("src", F.explode("visits").alias("node", "n")).groupBy("src", "node").agg(F.sum("n").cast("long").alias("visits"))
    total = visits.groupBy("src").agg(F.sum("visits").alias("total"))
    return visits.join(total, "src").select("src", "node", "visits", (F.col("visits") / F.col("total")).alias("score"))
