"""Weighted directed graphs as edge tables, and their adjacency for sampling."""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .rounds import Chain, RoundStore, new_table, release
from .schemas import checked_edges

W_SHIFT = 20
#: Neighbours in one array; nodes with more get several (see ``Graph.adjacency``).
CHUNK = 4096


def weight_of(freq: Column, kind: str) -> Column:
    rules = {"log2": F.log2(freq), "log2p1": F.log2(1 + freq), "raw": freq, "unit": F.lit(1.0)}
    if kind not in rules:
        raise ValueError(f"unknown weight {kind}")
    return rules[kind].cast("double")


@dataclass
class Graph:
    """Edges (src, dst, freq, weight, w_int); w_int is the fixed-point weight that sampling and exact
    methods share, so that both describe the same chain."""

    edges: DataFrame
    chunk: int = CHUNK
    #: The undirected pairs (a, b, ...) that ``edges`` lists both ways, where it comes from such.
    pairs: DataFrame | None = None

    @classmethod
    def from_edges(cls, edges: DataFrame, dangling: str = "self_loop", shift: int = W_SHIFT) -> Graph:
        """From (src, dst, weight[, freq]); repeated edges are summed.

        Nodes without out-edges: ``self_loop`` gives them one, ``drop`` removes them until none is
        left, ``error`` fails.
        """
        freq = F.sum("freq") if "freq" in edges.columns else F.sum("weight")
        e = checked_edges(edges).groupBy("src", "dst").agg(freq.cast("double").alias("freq"), F.sum("weight").alias("weight"))
        return cls(_dangling(e.withColumn("w_int", F.greatest(F.lit(1), F.round(F.col("weight") * (1 << shift))).cast("long")), dangling))

    @classmethod
    def from_pairs(cls, pairs: DataFrame, min_freq: float = 2, weight: str = "log2", shift: int = W_SHIFT) -> Graph:
        """From undirected pairs (a, b, freq), one row per pair: both directions, weighted by frequency."""
        w = pairs.where(F.col("freq") >= min_freq).select("a", "b", F.col("freq").cast("double").alias("freq"), weight_of(F.col("freq"), weight).alias("weight"))
        w = w.withColumn("w_int", F.greatest(F.lit(1), F.round(F.col("weight") * (1 << shift))).cast("long"))
        return cls._both_ways(w)

    @classmethod
    def _both_ways(cls, pairs: DataFrame, chunk: int = CHUNK) -> Graph:
        columns = ("freq", "weight", "w_int")
        return cls(pairs.select(F.col("a").alias("src"), F.col("b").alias("dst"), *columns).union(pairs.select("b", "a", *columns)), chunk, pairs)

    @property
    def spark(self):
        return self.edges.sparkSession

    def stored(self) -> Graph:
        """The same graph with its edges cut off from their sources; pairs are written once, in columns."""
        if self.pairs is not None:
            g = Graph._both_ways(RoundStore("table").cut(self.pairs), self.chunk)
        else:
            g = Graph(RoundStore().cut(self.edges), self.chunk)
        g.held = g.edges
        release(self.spark)
        return g

    @cached_property
    def held(self) -> DataFrame:
        """The edges, cut off from their sources."""
        return RoundStore().cut(self.edges)

    @cached_property
    def _figures(self) -> tuple[int, int, int]:
        r = self.degrees.agg(F.count("*"), F.coalesce(F.sum("degree"), F.lit(0)), F.coalesce(F.max("degree"), F.lit(0))).first()
        return r[0], r[1], r[2]

    @property
    def size(self) -> tuple[int, int]:
        """(nodes with out-edges, edges)."""
        return self._figures[:2]

    @property
    def has_hubs(self) -> bool:
        """Whether a node has more neighbours than one array holds."""
        return self._figures[2] > self.chunk

    @cached_property
    def _arrays(self) -> DataFrame:
        """(src, chunk, degree, w_total, top, nbrs): neighbours in order of dst with running weight sums,
        at most ``chunk`` of them a row.

        With hubs, edges are sorted by (src, dst) in ranges; sums run inside a range and the ranges of a
        node are offset by the few sums before, so that no task holds all edges of a hub.
        """
        e = self.edges.select("src", "dst", "w_int")
        if self.has_hubs:
            e = RoundStore().cut(e.repartitionByRange("src", "dst").withColumn("piece", F.spark_partition_id()))
        else:
            e = e.withColumn("piece", F.lit(0))
        part, before = Window.partitionBy("piece", "src"), Window.partitionBy("src").orderBy("piece").rowsBetween(Window.unboundedPreceding, -1)
        e = e.select("piece", "src", "dst", F.sum("w_int").over(part.orderBy("dst")).alias("cum"), F.row_number().over(part.orderBy("dst")).alias("place"))
        if self.has_hubs:
            sums = e.groupBy("piece", "src").agg(F.max("cum").alias("w"), F.count("*").alias("n"))
            zero = F.lit(0).cast("long")
            sums = sums.select("piece", "src", F.coalesce(F.sum("w").over(before), zero).alias("w0"), F.coalesce(F.sum("n").over(before), zero).alias("n0"), F.sum("w").over(Window.partitionBy("src")).alias("w_total"), F.sum("n").over(Window.partitionBy("src")).alias("degree"))
            e = e.join(sums, ["piece", "src"]).withColumn("cum", F.col("cum") + F.col("w0")).withColumn("place", F.col("place") + F.col("n0"))
            total, degree = F.first("w_total"), F.first("degree")
        else:
            total, degree = F.max("cum"), F.count("*")
        number = F.floor((F.col("place") - 1) / self.chunk)
        rows = e.withColumn("chunk", number).groupBy("src", "chunk")
        return RoundStore().cut(rows.agg(degree.alias("degree"), total.alias("w_total"), F.max("cum").alias("top"), F.array_sort(F.collect_list(F.struct("cum", "dst"))).alias("nbrs")))

    @cached_property
    def adjacency(self) -> DataFrame:
        """(src, w_total, hub, nbrs) for the choice of a neighbour by its running weight sum. The ``nbrs``
        of a hub name its chunks and their last sums instead; ``chunks`` holds the neighbours."""
        flat = self._arrays.where(F.col("degree") <= self.chunk).select("src", "w_total", F.lit(False).alias("hub"), "nbrs")
        if not self.has_hubs:
            return flat
        tops = F.array_sort(F.collect_list(F.struct(F.col("top").alias("cum"), F.col("chunk").alias("dst"))))
        return flat.union(self.chunks.groupBy("src").agg(F.first("w_total").alias("w_total"), F.lit(True).alias("hub"), tops.alias("nbrs")).select("src", "w_total", "hub", "nbrs"))

    @property
    def chunks(self) -> DataFrame:
        """(src, chunk, top, nbrs, ...) of hubs."""
        return self._arrays.where(F.col("degree") > self.chunk)

    @cached_property
    def alias_slots(self) -> DataFrame:
        """The slots of ``sampling.alias_slots``, built once."""
        from .sampling import alias_slots

        return RoundStore().cut(alias_slots(self))

    @cached_property
    def reversed(self) -> Graph:
        """All edges turned round, with the same weights."""
        columns = [c for c in self.edges.columns if c not in ("src", "dst")]
        return Graph(self.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), *columns), self.chunk)

    @cached_property
    def transitions(self) -> DataFrame:
        """(src, dst, alpha) with alpha summing to one for every src."""
        total = self.edges.groupBy("src").agg(F.sum("w_int").alias("w_total"))
        return self.edges.join(total, "src").select("src", "dst", (F.col("w_int") / F.col("w_total")).alias("alpha"))

    def moves(self, key: str) -> DataFrame:
        """``transitions``, written once in buckets of ``key`` (src or dst), so that the rounds of an
        iteration join it without dealing it out again."""
        if key not in self._moves:
            n = int(self.spark.conf.get("spark.sql.shuffle.partitions"))
            name = new_table(self.spark)
            self.transitions.repartition(n, key).write.bucketBy(n, key).sortBy(key).saveAsTable(name)
            self._moves[key] = name
            release(self.spark)
        return self.spark.table(self._moves[key])

    @cached_property
    def _moves(self) -> dict[str, str]:
        return {}

    @property
    def nodes(self) -> DataFrame:
        return self.edges.select(F.col("src").alias("node")).union(self.edges.select("dst")).distinct()

    @property
    def degrees(self) -> DataFrame:
        """(node, degree, w_total) of nodes with out-edges."""
        return self.edges.groupBy(F.col("src").alias("node")).agg(F.count("*").alias("degree"), F.sum("w_int").alias("w_total"))

    def register_views(self, prefix: str = "") -> None:
        self.edges.createOrReplaceTempView(f"{prefix}edges")
        self.degrees.createOrReplaceTempView(f"{prefix}nodes")


def dangling_nodes(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("dst").alias("node")).distinct().join(edges.select(F.col("src").alias("node")), "node", "left_anti")


def _dangling(edges: DataFrame, policy: str) -> DataFrame:
    if policy == "self_loop":
        loops = dangling_nodes(edges).select(F.col("node").alias("src"), F.col("node").alias("dst"), F.lit(1.0).alias("freq"), F.lit(1.0).alias("weight"), F.lit(1 << W_SHIFT).cast("long").alias("w_int"))
        return edges.union(loops.select(*edges.columns))
    if policy == "drop":
        chain = Chain(RoundStore())
        edges = chain.next(edges)
        while not (gone := dangling_nodes(edges)).isEmpty():
            edges = chain.next(edges.join(gone.withColumnRenamed("node", "dst"), "dst", "left_anti").select(*edges.columns))
        return edges
    if policy == "error":
        if not dangling_nodes(edges).isEmpty():
            raise ValueError("graph has nodes without out-edges")
        return edges
    raise ValueError(f"unknown policy {policy}")


def degree_bucket(degree: Column) -> Column:
    """Half-open powers of two: bucket s holds degrees 2^(s-1) to 2^s - 1."""
    return (1 + F.floor(F.log2(degree))).cast("int")
