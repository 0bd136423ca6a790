"""Lineage cuts between rounds, and reports of what the rounds cost."""

from __future__ import annotations

import gc
import tempfile
import time
import uuid
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

DATABASE = "walkrank_rounds"


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``, or what the context was
    given. Where neither is set, a local session gets a temporary folder and a cluster an error."""
    sc = spark.sparkContext
    folder = sc.getCheckpointDir() or spark.conf.get("spark.checkpoint.dir", None)
    if folder is None:
        if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        folder = tempfile.mkdtemp(prefix="walkrank-")
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(folder)
        folder = sc.getCheckpointDir()
    return folder


def release(spark: SparkSession) -> None:
    """Let Spark's cleaner drop the shuffle files of stages that nothing needs any more: it does so once
    the driver has collected its garbage."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def new_table(spark: SparkSession) -> str:
    """A fresh name for a table in the shared folder."""
    spark.sql(f"CREATE DATABASE IF NOT EXISTS {DATABASE} LOCATION '{shared_folder(spark)}/{DATABASE}'")
    return f"{DATABASE}.t{uuid.uuid4().hex}"


@dataclass
class RoundStore:
    """How a round's table is cut off from its past, and which of the tables are still kept.

    ``reliable``: checkpoints, quicker for small tables. ``table``: Parquet tables in the shared folder, with
    statistics for the next join; rounds that no later one needs are dropped. ``lazy``: no cut (plans double with every
    self-join; for plan tests).
    """

    mode: str = "reliable"
    every: int = 1
    calls: int = 0
    names: list[str] = field(default_factory=list)

    def cut(self, df: DataFrame) -> DataFrame:
        return self._cut(df)[0]

    def _cut(self, df: DataFrame) -> tuple[DataFrame, str | None]:
        self.calls += 1
        if self.mode == "lazy" or self.calls % self.every:
            return df, None
        if self.mode == "reliable":
            shared_folder(df.sparkSession)
            return df.checkpoint(eager=True), None
        if self.mode != "table":
            raise ValueError(f"unknown mode {self.mode}")
        name = new_table(df.sparkSession)
        df.write.saveAsTable(name)
        self.names.append(name)
        return df.sparkSession.table(name), name

    def drop(self, spark: SparkSession, name: str) -> None:
        spark.sql(f"DROP TABLE IF EXISTS {name}")
        self.names.remove(name)

    def clear(self, spark: SparkSession) -> None:
        """Drop all tables; results that were not written elsewhere are gone with them."""
        for name in list(self.names):
            self.drop(spark, name)


#: Edges from which the rounds of a graph are kept as tables.
LARGE_EDGES = 10_000_000


def store_for(graph, every: int = 1) -> RoundStore:
    """Checkpoints for small graphs, tables for large ones; results are the same."""
    return RoundStore("table" if graph.size[1] >= LARGE_EDGES else "reliable", every)


class Chain:
    """The states of a loop, cut round by round; the last ``keep`` of them stay."""

    def __init__(self, store: RoundStore, keep: int = 1) -> None:
        self.store, self.keep, self.names = store, keep, []

    def next(self, df: DataFrame) -> DataFrame:
        out, name = self.store._cut(df)
        if name:
            self.names.append(name)
            while len(self.names) > self.keep:
                self.store.drop(df.sparkSession, self.names.pop(0))
            release(df.sparkSession)
        return out


class Sink:
    """Rows that are finished in some round, appended to one table so that rounds can be dropped."""

    def __init__(self, store: RoundStore) -> None:
        self.store, self.name, self.rest = store, None, None

    def append(self, df: DataFrame) -> None:
        if self.store.mode != "table":
            self.rest = df if self.rest is None else self.rest.union(df)
            return
        if self.name is None:
            self.name = new_table(df.sparkSession)
            self.store.names.append(self.name)
        df.write.mode("append").saveAsTable(self.name)

    def with_last(self, df: DataFrame) -> DataFrame:
        """All rows appended, and those of ``df``."""
        if self.name is not None:
            return df.sparkSession.table(self.name).select(*df.columns).union(df)
        return df if self.rest is None else self.rest.union(df)


@dataclass
class RunReport:
    method: str
    rounds: int
    items_in: int = 0
    items_out: int = 0
    clock_s: float = 0.0
    machine_s: float = 0.0


class Meter:
    """What a block of code cost: clock seconds, machine seconds (run time of all its tasks), records
    read and written by its stages, bytes shuffled and spilled.

    Taken from Spark's status store, the only source that also works with the user interface off; it
    holds the last ``spark.ui.retainedStages`` stages.
    """

    FIELDS = {"machine_s": ("executorRunTime",), "items_in": ("inputRecords", "shuffleReadRecords"), "items_out": ("outputRecords", "shuffleWriteRecords"), "shuffle_bytes": ("shuffleWriteBytes",), "spill_bytes": ("diskBytesSpilled",)}

    def __init__(self, spark: SparkSession) -> None:
        self.spark = spark
        self.clock_s = 0.0
        self.machine_s, self.items_in, self.items_out, self.shuffle_bytes, self.spill_bytes = 0.0, 0, 0, 0, 0

    def _stages(self) -> dict[tuple[int, int], dict[str, int]]:
        sc = self.spark.sparkContext
        none = sc._gateway.new_array(sc._gateway.jvm.double, 0)
        listed = sc._jsc.sc().statusStore().stageList(None, False, False, none, None)
        every = [listed.apply(i) for i in range(listed.size())]
        return {(s.stageId(), s.attemptId()): {k: sum(getattr(s, f)() for f in fields) for k, fields in self.FIELDS.items()} for s in every if s.status().toString() not in ("ACTIVE", "PENDING", "SKIPPED")}

    def _settled(self) -> dict[tuple[int, int], dict[str, int]]:
        """The stages once the store has heard of all that ended."""
        now = self._stages()
        for _ in range(40):
            time.sleep(0.1)
            before, now = now, self._stages()
            if now == before:
                break
        return now

    def __enter__(self) -> Meter:
        self._base = set(self._settled())
        self._began = time.perf_counter()
        return self

    def __exit__(self, *_) -> None:
        self.clock_s = time.perf_counter() - self._began
        own = [v for k, v in self._settled().items() if k not in self._base]
        for name in self.FIELDS:
            setattr(self, name, sum(v[name] for v in own))
        self.machine_s /= 1000.0
