"""The given tables, and the graphs built on them (bipartite ids are 2 * key and 2 * key + 1; strings
get 60 bits of their md5, checked for collisions by ``string_id_collisions``)."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..graph import Graph
from ..schemas import require

_NEEDED = {
    "region": {"r_regionkey"},
    "nation": {"n_nationkey", "n_regionkey"},
    "customer": {"c_custkey", "c_nationkey"},
    "supplier": {"s_suppkey", "s_nationkey"},
    "part": {"p_partkey"},
    "orders": {"o_orderkey", "o_custkey", "o_orderdate"},
    "lineitem": {"l_orderkey", "l_partkey", "l_suppkey", "l_quantity"},
    "events": {"event_id", "ts", "user_id", "event_type", "props"},
    "documents": {"doc_id", "text"},
    "embeddings": {"vec_id", "embedding"},
    "pages": {"page_id", "url", "html"},
    "benchmark": {"item_id", "text"},
    "labels": {"doc_id", "quality", "toxic"},
    "conversations": {"conv_id", "turn"},
}


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return require(spark.read.parquet(f"{sf_dir}/{name}.parquet"), _NEEDED[name], name)


def string_id(text: Column) -> Column:
    return F.conv(F.substring(F.md5(text), 1, 15), 16, 10).cast("long")


def string_id_collisions(strings: DataFrame, column: str) -> DataFrame:
    """Ids shared by different strings (expected to be empty)."""
    return strings.select(column).distinct().groupBy(string_id(F.col(column)).alias("id")).agg(F.count("*").alias("n")).where("n > 1")


def tokens(text: Column) -> Column:
    return F.filter(F.split(F.lower(text), "[ \\t\\n\\r]+"), lambda t: t != "")


def purchase_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    o, li = load_table(spark, sf_dir, "orders"), load_table(spark, sf_dir, "lineitem")
    rows = li.join(o, li.l_orderkey == o.o_orderkey).select((2 * F.col("o_custkey")).alias("a"), (2 * F.col("l_partkey") + 1).alias("b"), "l_quantity")
    return rows.groupBy("a", "b").agg(F.sum("l_quantity").alias("freq"))


def docword_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = load_table(spark, sf_dir, "documents").select((2 * F.col("doc_id")).alias("a"), F.explode(tokens(F.col("text"))).alias("token"))
    return d.groupBy("a", "token").agg(F.count("*").alias("freq")).select("a", (2 * string_id(F.col("token")) + 1).alias("b"), "freq")


def supply_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    li = load_table(spark, sf_dir, "lineitem")
    return li.groupBy((2 * F.col("l_partkey")).alias("a"), (2 * F.col("l_suppkey") + 1).alias("b")).agg(F.sum("l_quantity").alias("freq"))


def click_pairs(events: DataFrame) -> DataFrame:
    """User-item pairs of click and view events, not yet counted."""
    item = F.get_json_object("props", "$.k").cast("long")
    return events.where(F.col("event_type").isin("click", "view")).select((2 * F.col("user_id")).alias("a"), (2 * item + 1).alias("b"), "ts", "event_id").where("b is not null")


def clicks_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return click_pairs(load_table(spark, sf_dir, "events")).groupBy("a", "b").agg(F.count("*").alias("freq"))


def hyperlink_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = load_table(spark, sf_dir, "pages").select("url", F.explode(F.expr("regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)")).alias("target"))
    return p.groupBy("url", "target").agg(F.count("*").alias("freq")).select(string_id(F.col("url")).alias("src"), string_id(F.col("target")).alias("dst"), "freq", F.lit(1.0).alias("weight"))


def geo_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    def link(table: str, a: str, a_kind: int, b: str, b_kind: int) -> DataFrame:
        t = load_table(spark, sf_dir, table)
        return t.select((4 * F.col(a).cast("long") + a_kind).alias("a"), (4 * F.col(b).cast("long") + b_kind).alias("b"), F.lit(1).alias("freq"))

    return link("nation", "n_regionkey", 0, "n_nationkey", 1).union(link("supplier", "s_nationkey", 1, "s_suppkey", 2)).union(link("customer", "c_nationkey", 1, "c_custkey", 3))


def thread_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = load_table(spark, sf_dir, "conversations").select("conv_id", "turn").distinct()
    w = Window.partitionBy("conv_id").orderBy("turn")
    nxt = F.coalesce(F.lead("turn").over(w), F.min("turn").over(Window.partitionBy("conv_id")))
    at = lambda turn: F.shiftleft(F.col("conv_id"), 20) + turn
    return t.select(at(F.col("turn")).alias("src"), at(nxt).alias("dst"), F.lit(1.0).alias("weight"))


def benchdoc_pairs(spark: SparkSession, sf_dir: str, size: int = 8) -> DataFrame:
    def shingles(df: DataFrame, key: str, shift: int, name: str) -> DataFrame:
        t = df.select((2 * F.col(key) + shift).alias(name), tokens(F.col("text")).alias("t")).where(F.size("t") >= size)
        at = F.explode(F.sequence(F.lit(1), F.size("t") - size + 1)).alias("i")
        return t.select(name, "t", at).select(name, F.array_join(F.slice("t", F.col("i"), F.lit(size)), " ").alias("s")).distinct()

    d = shingles(load_table(spark, sf_dir, "documents"), "doc_id", 0, "a")
    b = shingles(load_table(spark, sf_dir, "benchmark"), "item_id", 1, "b")
    return d.join(b, "s").groupBy("a", "b").agg(F.count("*").alias("freq"))


def similarity_edges(spark: SparkSession, sf_dir: str, k: int = 10, block: int = 2048, max_vectors: int | None = 1_000_000) -> DataFrame:
    """Directed edges to the ``k`` nearest neighbours by exact cosine, in block pairs; the work is
    quadratic, so tables beyond ``max_vectors`` are refused."""
    import numpy as np
    import pyarrow as pa

    v = load_table(spark, sf_dir, "embeddings").select(F.col("vec_id").cast("long").alias("id"), "embedding")
    n = v.count()
    if max_vectors is not None and n > max_vectors:
        raise ValueError(f"{n} vectors exceed max_vectors = {max_vectors}")
    blocks = max(1, -(-n // block))
    v = v.withColumn("own", F.pmod(F.xxhash64("id"), F.lit(blocks)).cast("int"))
    pairs = v.select("id", "embedding", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("other"), "own")
    left = pairs.select("own", "other", F.lit(0).alias("side"), "id", "embedding")
    right = pairs.select(F.col("other").alias("own"), F.col("own").alias("other"), F.lit(1).alias("side"), "id", "embedding")

    def nearest(t: pa.Table) -> pa.Table:
        side = t.column("side").to_numpy()
        ids = t.column("id").to_numpy()
        x = np.array(t.column("embedding").to_pylist(), dtype=np.float64)
        x /= np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-300)
        a, b = np.flatnonzero(side == 0), np.flatnonzero(side == 1)
        cos = np.round(x[a] @ x[b].T, 6)
        cos[ids[a][:, None] == ids[b][None, :]] = -2
        by = np.lexsort((np.broadcast_to(ids[b], cos.shape), -cos), axis=1)[:, :k]
        best = np.take_along_axis(cos, by, axis=1)
        src = np.repeat(ids[a], by.shape[1])
        return pa.table({"src": src, "dst": ids[b][by].reshape(-1), "weight": best.reshape(-1)})

    near = left.union(right).groupBy("own", "other").applyInArrow(nearest, "src long, dst long, weight double").where("weight > 0")
    w = Window.partitionBy("src").orderBy(F.col("weight").desc(), "dst")
    return near.withColumn("r", F.row_number().over(w)).where(F.col("r") <= k).drop("r")


GRAPHS: dict[str, Callable[[SparkSession, str], Graph]] = {
    "purchase": lambda s, d: Graph.from_pairs(purchase_pairs(s, d), 2, "log2"),
    "docword": lambda s, d: Graph.from_pairs(docword_pairs(s, d), 2, "log2"),
    "docword_all": lambda s, d: Graph.from_pairs(docword_pairs(s, d), 1, "log2p1"),
    "supply": lambda s, d: Graph.from_pairs(supply_pairs(s, d), 2, "log2"),
    "clicks": lambda s, d: Graph.from_pairs(clicks_pairs(s, d), 1, "log2p1"),
    "geo": lambda s, d: Graph.from_pairs(geo_pairs(s, d), 1, "unit"),
    "benchdoc": lambda s, d: Graph.from_pairs(benchdoc_pairs(s, d), 1, "log2p1"),
    "hyperlink": lambda s, d: Graph.from_edges(hyperlink_edges(s, d)),
    "thread": lambda s, d: Graph.from_edges(thread_edges(s, d)),
    "similarity": lambda s, d: Graph.from_edges(similarity_edges(s, d, max_vectors=None)),
}


def build_graph(spark: SparkSession, sf_dir: str, name: str, stored: bool = True) -> Graph:
    """A named graph; ``stored`` cuts it from its sources so that later passes do not rebuild it."""
    g = GRAPHS[name](spark, sf_dir)
    return g.stored() if stored else g
