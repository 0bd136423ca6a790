"""Edge readers, score and walk sinks, synthetic graphs and a Python data source for walks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..graph import Graph
from ..rng import draw



def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", columns: tuple[str, str, str | None] = ("src", "dst", "weight"), sep: str = "\t") -> DataFrame:
    """(src, dst, weight) from Parquet, ORC, CSV, JSON or text pairs; without a weight column it is 1."""
    src, dst, weight = columns
    if fmt == "text":
        parts = F.split(F.trim("value"), sep)
        return spark.read.text(path).where("trim(value) != ''").select(parts[0].cast("long").alias("src"), parts[1].cast("long").alias("dst"), F.coalesce(F.try_element_at(parts, F.lit(3)).cast("double"), F.lit(1.0)).alias("weight"))
    reader = spark.read.format(fmt)
    if fmt in ("csv", "json"):
        reader = reader.schema(f"`{src}` long, `{dst}` long" + (f", `{weight}` double" if weight else ""))
    if fmt == "csv":
        reader = reader.option("header", True)
    rows = reader.load(path)
    return rows.select(F.col(src).cast("long").alias("src"), F.col(dst).cast("long").alias("dst"), (F.col(weight).cast("double") if weight else F.lit(1.0)).alias("weight"))


def write_scores(scores: DataFrame, path: str, fmt: str = "parquet", buckets: int = 64, mode: str = "errorifexists") -> None:
    """Scores in folders by hash of the source, so that a look-up reads one folder."""
    b = F.pmod(F.xxhash64("src"), F.lit(buckets)).cast("int")
    scores.withColumn("bucket", b).repartition("bucket").write.partitionBy("bucket").mode(mode).format(fmt).save(path)


def read_scores(spark: SparkSession, path: str, source: int | None = None, fmt: str = "parquet", buckets: int = 64) -> DataFrame:
    """All scores, or those of one source by partition pruning."""
    rows = spark.read.format(fmt).load(path)
    if source is not None:
        bucket = spark.range(1).select(F.pmod(F.xxhash64(F.lit(source).cast("long")), F.lit(buckets)).cast("int")).first()[0]
        rows = rows.where((F.col("bucket") == bucket) & (F.col("src") == source))
    return rows.drop("bucket")


def write_walks(walks: DataFrame, path: str, fmt: str = "parquet", mode: str = "errorifexists") -> None:
    walks.write.mode(mode).format(fmt).save(path)


def save_bucketed(df: DataFrame, table: str, buckets: int = 64, key: str = "src") -> None:
    """A bucketed table, so that later joins on ``key`` need no shuffle of it."""
    df.write.bucketBy(buckets, key).sortBy(key).mode("overwrite").saveAsTable(table)


def synthetic_graph(spark: SparkSession, kind: str, n: int, seed: int = 42, degree: int = 4) -> Graph:
    """cycle, path (last node loops), star (node 0 in the centre), complete, cliques (two of n), loop, random."""
    i = F.col("id")
    nodes = spark.range(n)
    if kind == "cycle":
        e = nodes.select(i.alias("src"), F.pmod(i + 1, F.lit(n)).alias("dst"))
    elif kind == "path":
        e = nodes.select(i.alias("src"), F.least(i + 1, F.lit(n - 1)).alias("dst"))
    elif kind == "star":
        leaves = spark.range(1, n + 1)
        e = leaves.select(F.lit(0).cast("long").alias("src"), i.alias("dst")).union(leaves.select(i, F.lit(0).cast("long")))
    elif kind in ("complete", "cliques"):
        e = nodes.select(i.alias("src"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long"))).alias("dst")).where("src != dst")
        if kind == "cliques":
            e = e.union(e.select(F.col("src") + n, F.col("dst") + n))
    elif kind == "loop":
        e = nodes.select(i.alias("src"), i.alias("dst"))
    elif kind == "random":
        e = nodes.select(i.alias("src"), F.explode(F.sequence(F.lit(1), F.lit(degree))).alias("k"))
        e = e.select("src", F.pmod(draw(seed, "edge", F.col("src"), F.col("k")), F.lit(n)).alias("dst")).distinct()
    else:
        raise ValueError(f"unknown kind {kind}")
    return Graph.from_edges(e.select("src", "dst", F.lit(1.0).alias("weight")))


class WalkSource(DataSource):
    """``spark.read.format("cycle_walks")``: closed-form walks on a cycle, for demonstrations and tests.

    Options: nodes, length, partitions.
    """

    @classmethod
    def name(cls) -> str:
        return "cycle_walks"

    def schema(self) -> str:
        return "src long, path array<long>"

    def reader(self, schema) -> DataSourceReader:
        return _CycleReader(int(self.options.get("nodes", 4)), int(self.options.get("length", 4)), int(self.options.get("partitions", 1)))


class _CycleReader(DataSourceReader):
    def __init__(self, nodes: int, length: int, parts: int) -> None:
        self.nodes, self.length, self.parts = nodes, length, parts

    def partitions(self):
        return [InputPartition(k) for k in range(self.parts)]

    def read(self, partition):
        for u in range(partition.value, self.nodes, self.parts):
            yield u, [(u + t) % self.nodes for t in range(self.length + 1)]


