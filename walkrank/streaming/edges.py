"""Streaming ingestion of click edges: windows, duplicates, recent neighbours, scoring, recomputation."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout
from pyspark.sql.window import Window

from ..graph import Graph
from ..operators.scores import WalkConfig, doubling_ppr
from ..sources.tables import click_pairs

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def as_click_edges(events: DataFrame) -> DataFrame:
    """(a, b, ts, event_id) with ts as a zoned timestamp, which watermarks need."""
    return click_pairs(events).withColumn("ts", F.col("ts").cast("timestamp"))


def stream_edges(spark: SparkSession, path: str, delay: str = "1 hour", files_per_batch: int = 1) -> DataFrame:
    """Click edges from a folder of Parquet event files, with a watermark."""
    raw = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_batch).parquet(path)
    return as_click_edges(raw).withWatermark("ts", delay)


def _window(kind: str, size: str, slide: str | None) -> Column:
    if kind == "tumbling":
        return F.window("ts", size)
    if kind == "sliding":
        return F.window("ts", size, slide)
    if kind == "session":
        return F.session_window("ts", size)
    raise ValueError(f"unknown window {kind}")


def window_pairs(edges: DataFrame, kind: str = "tumbling", size: str = "1 day", slide: str | None = None, by: tuple[str, ...] = ("a",)) -> DataFrame:
    """(start, end, keys..., n) counts per window; works on a stream and on a table. ``size`` is the gap
    of session windows."""
    w = edges.groupBy(_window(kind, size, slide).alias("w"), *by).agg(F.count("*").alias("n"))
    return w.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), *by, "n")


def dedup(edges: DataFrame) -> DataFrame:
    """One row per event: within the watermark on a stream, overall on a table."""
    return edges.dropDuplicatesWithinWatermark(["event_id"]) if edges.isStreaming else edges.dropDuplicates(["event_id"])


def recent_neighbors(edges: DataFrame, k: int = 5) -> DataFrame:
    """(a, recent): after each batch, the last ``k`` items of every user that the batch touched."""

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        held = list(zip(*state.get)) if state.exists else []
        for b in batches:
            held += [(t.value, int(x), int(e)) for t, x, e in zip(pd.to_datetime(b["ts"]).astype("datetime64[us]"), b["b"], b["event_id"])]
        held = sorted(held)[-k:]
        state.update(tuple([row[i] for row in held] for i in range(3)))
        yield pd.DataFrame({"a": [key[0]], "recent": [[row[1] for row in held]]})

    return edges.select("a", "b", "ts", "event_id").groupBy("a").applyInPandasWithState(update, "a long, recent array<long>", "t array<long>, b array<long>, e array<long>", "update", GroupStateTimeout.NoTimeout)


def score_stream(edges: DataFrame, scores: DataFrame) -> DataFrame:
    """Each streamed edge with the stored score of its item for its user (0 if none)."""
    s = scores.select(F.col("src").alias("a"), F.col("node").alias("b"), "score")
    return edges.join(s, ["a", "b"], "left").withColumn("score", F.coalesce("score", F.lit(0.0)))


def recompute_on_batches(sink: Callable[[DataFrame, int], None], config: WalkConfig, history: str) -> Callable:
    """A ``foreachBatch`` function: add the batch's counts to the pairs kept under ``history`` (a folder that
    all executors share), rebuild the graph, pass its scores on.

    Every batch writes one folder of pair counts, in place of its own if it is repeated; the counts of
    the batches before it are read back, so nothing is held in the driver.
    """

    def each(batch: DataFrame, epoch: int) -> None:
        spark = batch.sparkSession
        counts = batch.groupBy("a", "b").agg(F.count("*").alias("freq"))
        counts.write.mode("overwrite").parquet(f"{history}/epoch={epoch}")
        rows = spark.read.schema("a long, b long, freq long, epoch long").parquet(history).where(F.col("epoch") <= epoch)
        pairs = rows.groupBy("a", "b").agg(F.sum("freq").alias("freq"))
        sink(doubling_ppr(Graph.from_pairs(pairs, 1, "log2p1").stored(), config), epoch)

    return each


def score_asof(events: DataFrame, snapshots: DataFrame) -> DataFrame:
    """Each click edge with the freq of the latest snapshot (a, b, at, freq) not after it (null if none):
    a union of both sides in time order and the last known value."""
    e = events.select("a", "b", "ts", "event_id", F.lit(None).cast("long").alias("freq"), F.lit(1).alias("side"))
    s = snapshots.select("a", "b", F.col("at").alias("ts"), F.lit(None).cast("long").alias("event_id"), F.col("freq").cast("long").alias("freq"), F.lit(0).alias("side"))
    w = Window.partitionBy("a", "b").orderBy("ts", "side", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return e.union(s).withColumn("freq", F.last("freq", ignorenulls=True).over(w)).where("side = 1").select("event_id", "a", "b", "freq")
