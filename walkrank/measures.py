"""Accuracy measures: top-k error, overlap, largest error, per source and per degree bucket."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .graph import Graph, degree_bucket
from .operators.scores import top_k
from .rng import draw


def sample_sources(graph: Graph, per_bucket: int = 10, buckets: int = 10, seed: int = 42) -> DataFrame:
    """(node, degree, bucket): up to ``per_bucket`` nodes of each degree bucket, by order of a hash."""
    d = graph.degrees.select("node", "degree", degree_bucket(F.col("degree")).alias("bucket")).where(F.col("bucket") <= buckets)
    w = Window.partitionBy("bucket").orderBy(draw(seed, "sample", F.col("node")), "node")
    return d.withColumn("k", F.row_number().over(w)).where(F.col("k") <= per_bucket).drop("k")


def topk_error(exact: DataFrame, approx: DataFrame, k: int) -> DataFrame:
    """(src, err): absolute differences over the true best k, relative to their true sum; entries that
    the estimate lacks count as 0."""
    best = top_k(exact, k).select("src", "node", F.col("score").alias("truth"))
    both = best.join(approx.select("src", "node", F.col("score").alias("guess")), ["src", "node"], "left")
    off = F.sum(F.abs(F.col("truth") - F.coalesce("guess", F.lit(0.0))))
    return both.groupBy("src").agg((off / F.sum("truth")).alias("err"))


def mean_topk_error(exact: DataFrame, approx: DataFrame, k: int) -> DataFrame:
    return topk_error(exact, approx, k).agg(F.avg("err").alias("err"), F.count("*").alias("sources"))


def topk_error_by_bucket(exact: DataFrame, approx: DataFrame, k: int, sources: DataFrame) -> DataFrame:
    """(bucket, sources, err) for sources with their bucket."""
    e = topk_error(exact, approx, k).join(sources.select(F.col("node").alias("src"), "bucket"), "src")
    return e.groupBy("bucket").agg(F.count("*").alias("sources"), F.avg("err").alias("err"))


def topk_overlap(exact: DataFrame, approx: DataFrame, k: int) -> DataFrame:
    """(src, overlap): share of the true best k that the estimate's best k holds."""
    a = top_k(exact, k).select("src", "node")
    b = top_k(approx, k).select("src", "node", F.lit(1).alias("hit"))
    return a.join(b, ["src", "node"], "left").groupBy("src").agg((F.count("hit") / F.count("*")).alias("overlap"))


def max_abs_error(exact: DataFrame, approx: DataFrame) -> DataFrame:
    """(src, worst): largest absolute difference over all entries of the sources in ``exact``."""
    keep = exact.select("src").distinct()
    a = exact.select("src", "node", F.col("score").alias("x"))
    b = approx.join(keep, "src", "left_semi").select("src", "node", F.col("score").alias("y"))
    both = a.join(b, ["src", "node"], "full_outer")
    return both.groupBy("src").agg(F.max(F.abs(F.coalesce("x", F.lit(0.0)) - F.coalesce("y", F.lit(0.0)))).alias("worst"))


def error_cube(exact: DataFrame, methods: dict[str, DataFrame], ks: tuple[int, ...], sources: DataFrame) -> DataFrame:
    """(method, k, bucket, err) with all totals; null marks a total."""
    rows = None
    for name, approx in methods.items():
        for k in ks:
            e = topk_error(exact, approx, k).join(sources.select(F.col("node").alias("src"), "bucket"), "src")
            e = e.select(F.lit(name).alias("method"), F.lit(k).alias("k"), "bucket", "err")
            rows = e if rows is None else rows.union(e)
    return rows.cube("method", "k", "bucket").agg(F.count("*").alias("sources"), F.avg("err").alias("err"))


def reach(scores: DataFrame) -> DataFrame:
    """(src, nodes): distinct nodes that a source's walks have seen."""
    return scores.groupBy("src").agg(F.count_distinct("node").alias("nodes"))
