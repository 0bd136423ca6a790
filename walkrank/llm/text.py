"""Shared helpers: whole-text batches in Arrow, ASCII-white-space words, row keys, lineage cuts.

Conventions of every operator in this subpackage
* only the named id and text columns are read, so extra columns with any name are harmless;
* a null text is an empty text; a null id stays null in results that are per row;
* operators that order documents put null ids last (``NO_ID``) and treat rows that agree in id
  *and* text as one document, each of them getting that document's result.
"""

from __future__ import annotations

import ctypes
import gc
import tempfile
from collections.abc import Iterator
from contextlib import suppress

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

NO_ID = (1 << 63) - 1
#: Bytes of text handled at once in a Python worker; small enough for CPU caches.
SLICE_BYTES = 1 << 19


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def keyed(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(k1, k2, text): id with nulls last, and a hash of the text that tells repeated ids apart."""
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    return docs.select(
        F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID)).alias("k1"),
        F.xxhash64(text).alias("k2"),
        text.alias("text"),
    )


def trim() -> None:
    """Give freed memory back to the machine: Spark keeps idle Python workers, and what they hold."""
    pa.default_memory_pool().release_unused()
    with suppress(AttributeError, OSError):  # C libraries other than glibc
        ctypes.CDLL(None).malloc_trim(0)


def slices(batches: Iterator[pa.RecordBatch], column: str = "text", limit: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut batches so that each piece holds about ``limit`` bytes of text, one row at least."""
    trim()
    yield from _slices(batches, column, limit)
    trim()


def _slices(batches: Iterator[pa.RecordBatch], column: str, limit: int) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        n = batch.num_rows
        if not n:
            continue
        size = np.cumsum(pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False))
        start = 0
        while start < n:
            base = size[start - 1] if start else 0
            stop = max(start + 1, int(np.searchsorted(size, base + limit, side="right")))
            yield batch.slice(start, stop - start)
            start = stop


def texts_of(batch: pa.RecordBatch, column: str = "text") -> pa.Array:
    """Texts as a fresh, null-free Arrow array."""
    return pc.fill_null(batch.column(column).cast(pa.large_string()), "")


def words_of(texts: pa.Array) -> tuple[np.ndarray, pa.Array]:
    """Words ``[^\\x20\\x09-\\x0D]+`` of each text: offsets (n + 1) and the flat list of words."""
    split = pc.ascii_split_whitespace(texts)
    offsets = split.offsets.to_numpy().astype(np.int64)
    flat = split.flatten()
    offsets -= offsets[0]
    full = pc.binary_length(flat).to_numpy(zero_copy_only=False) > 0
    if not full.all():
        before = np.concatenate(([0], np.cumsum(full)))
        offsets, flat = before[offsets], flat.filter(pa.array(full))
    return offsets, flat


def coded(flat: pa.Array) -> tuple[np.ndarray, pa.Array]:
    """Dense word numbers and their dictionary."""
    d = flat.dictionary_encode()
    return d.indices.to_numpy(zero_copy_only=False).astype(np.int64), d.dictionary


def spans_union(start: np.ndarray, stop: np.ndarray, owner: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Union of half-open spans as sorted maximal runs; touching spans join, but not where the ``owner``
    of their first places (the document of a word, say) changes."""
    if not len(start):
        return start, stop
    order = np.argsort(start, kind="stable")
    start, stop = start[order], np.maximum.accumulate(stop[order])
    first = np.concatenate(([True], start[1:] > stop[:-1]))
    if owner is not None:
        first[1:] |= owner[start[1:]] != owner[start[:-1]]
    last = np.concatenate((first[1:], [True]))
    return start[first], stop[last]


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


def cut(df: DataFrame) -> DataFrame:
    """Materialise in the shared folder and drop the lineage."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def release(spark: SparkSession) -> None:
    """Let Spark's cleaner remove the shuffle files of finished, cut-off stages before the next ones
    write theirs: it does so once the driver has collected its garbage."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))
