"""Recommendations from scores, and two-sided (hub and authority) walks."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import Graph
from ..plans.ids import make_plan
from ..rounds import RoundStore, store_for
from ..sampling import draws, step
from .scores import WalkConfig, score_table, top_k, visit_counts
from .segments import KEYS, first_payload, first_steps
from .stitch import double


def recommend(scores: DataFrame, graph: Graph, k: int, same_side: bool | None = None) -> DataFrame:
    """(src, node, score, rank): best nodes a source has no edge to, itself left out.

    In two-sided graphs ids are even on the left and odd on the right: ``same_side`` picks candidates
    like the source or of the other kind.
    """
    s = scores.where("src != node")
    if same_side is not None:
        like = F.pmod("src", F.lit(2)) == F.pmod("node", F.lit(2))
        s = s.where(like if same_side else ~like)
    known = graph.edges.select("src", F.col("dst").alias("node"))
    return top_k(s.join(known, ["src", "node"], "left_anti"), k)


def personalized_two_sided(graph: Graph, config: WalkConfig = WalkConfig(), lengths: list[int] | None = None, store: RoundStore | None = None) -> DataFrame:
    """(src, node, visits, score) of walks whose every step is an edge forward and then an edge back, to
    a node with a common target.

    Only the initial segments differ from one-sided walks (two picks each); merging is the same.
    """
    store = store or store_for(graph)
    lengths = config.lengths() if lengths is None else lengths
    plan = make_plan(lengths, [1] * len(lengths))
    rows = first_steps(graph, plan, config.seed, config.flavour, config.sampler).withColumnRenamed("last", "mid")
    key = draws(config.seed, F.col("run"), F.col("src"), F.col("seg"), 2, flavour=config.flavour)
    rows = step(rows, graph.reversed, "mid", key, "last", config.sampler)
    segments = rows.select(*KEYS, *first_payload(config.payload, F.col("src"), F.col("last")))
    walks = double(segments, plan, config.payload, store)
    return score_table(visit_counts(walks, config.payload, config.count_mode), sum(lengths))
