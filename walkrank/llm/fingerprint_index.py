"""Incremental duplicate windows of words with a log-structured fingerprint index.

The index is a list of immutable runs. A run holds, for each shard, the sorted fingerprints (anchor and
segment hashes, see ``windows``) of the windows first seen in one batch of documents, with the document
that showed them first. Each new batch is merge-joined, shard by shard, with all runs; runs are
compacted into one when there are too many.

Fingerprints only bring windows together; nothing is removed on their word. A map task compares the
words of runs with equal fingerprints among the runs that it holds, and passes on the first of them.
Runs of different documents that share an anchor after that are fetched and verified window by window.
Unequal words with equal hashes therefore cost time, never a wrong removal or a missed one.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .suffix_dedup import PIECE
from .text import NO_ID, coded, cut, keyed, partitions, release, slices, spans_union, texts_of, words_of
from .windows import (
    OPEN,
    PER_DOCUMENT,
    PLACED,
    REPEAT,
    RUN,
    Dealer,
    Shape,
    by_anchor,
    by_document,
    contested,
    gram_hashes,
    later_spans,
    pack,
    per_document,
    repeats_in,
    runs_of,
    same_as_previous,
    spans,
    unpack,
    verified,
    window_hashes,
)

WIDTH = 50
GRAM = 8
BATCHES = 3
MAX_RUNS = 2
_RUN = 2


def _symbols(batch: pa.RecordBatch, bits: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, pa.Array]:
    """Word hashes of all texts, offsets, word numbers, and the dictionary of the words."""
    offsets, flat = words_of(texts_of(batch))
    ids, names = coded(flat)
    h = xxhash.xxh64_intdigest
    table = np.fromiter((h(w) for w in names.to_pylist()), dtype=np.uint64, count=len(names)) >> np.uint64(64 - bits)
    return table[ids], offsets, ids, names


def numbered(parts: list[tuple[np.ndarray, pa.Array]]) -> np.ndarray:
    """Several lists of words, each coded by a dictionary of its own, as numbers of one dictionary."""
    if not parts:
        return np.zeros(0, np.int32)
    number = pa.concat_arrays([names for _, names in parts]).dictionary_encode().indices.to_numpy(zero_copy_only=False)
    base = np.cumsum([0, *(len(names) for _, names in parts)]).tolist()
    return np.concatenate([number[b + ids] for b, (ids, _) in zip(base, parts)])


class VerifyingDealer(Dealer):
    """Knows a run as a repeat only after comparing its words with those of the first such run."""

    row = PLACED

    def __init__(self, shards: int, shape: Shape) -> None:
        super().__init__(shards, within_document=False)
        self.width, self.words, self.n_words = shape.width, [], 0

    def take(self, got: dict[str, np.ndarray], offsets: np.ndarray, ids: np.ndarray, names: pa.Array, k1: np.ndarray, k2: np.ndarray) -> Iterator[pa.RecordBatch]:
        self.words.append((ids.astype(np.int32), names))
        got["at"] = self.n_words + offsets[got["doc"]] + got["start"]
        self.n_words += len(ids)
        yield from self.add(got, k1, k2)

    def repeats(self, r: np.ndarray) -> np.ndarray:
        repeat, word = repeats_in(r, within_document=False), numbered(self.words)
        self.words, self.n_words = [], 0
        return verified(r, repeat, word, self.width)


def _extract(shape: Shape, shards: int, bits: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        dealer = VerifyingDealer(shards, shape)
        for b in slices(batches, limit=1 << 20):
            symbols, offsets, ids, names = _symbols(b, bits)
            yield from dealer.take(runs_of(symbols, offsets, shape), offsets, ids, names, *(b.column(k).to_numpy(zero_copy_only=False) for k in ("k1", "k2")))
        last = dealer.deal()
        yield pa.RecordBatch.from_arrays([*last.columns], names=["shard", "data"])

    return run


def merge_join(old: np.ndarray, new: np.ndarray) -> np.ndarray:
    """Old fingerprints (sorted by anchor) whose anchor occurs in ``new`` (sorted by anchor)."""
    if not len(old) or not len(new):
        return old[:0]
    at = np.minimum(np.searchsorted(new["anchor"], old["anchor"]), len(new) - 1)
    return old[new["anchor"][at] == old["anchor"]]


def _merge(shape: Shape, compact: bool):
    """One shard: new runs against the index. Emits repeats that map tasks verified, runs to be verified
    and the shard's next run, which keeps the first run of each fingerprint. A run that it leaves out
    has been emitted here, so the verification, which is over all batches, still sees it."""

    def run(table: pa.Table) -> pa.Table:
        old, new = [np.zeros(0, RUN)], [np.zeros(0, RUN)]
        for kind, data in zip(table.column("kind").to_pylist(), table.column("data").to_pylist()):
            (old if kind == _RUN else new).append(unpack(data))
        shard = table.column("shard")[0].as_py()
        fresh, history = np.concatenate(new), by_anchor(np.concatenate(old))
        known = fresh[fresh["known"] > 0]
        fresh = by_anchor(fresh[fresh["known"] == 0])
        met = merge_join(history, fresh)
        r = by_anchor(np.concatenate((met, fresh)))
        repeat = repeats_in(r, within_document=False)
        gone, left = known, r[contested(r, within_document=False)]
        out = per_document(
            np.concatenate((gone["k1"], left["k1"])),
            np.concatenate((gone["k2"], left["k2"])),
            np.concatenate((np.full(len(gone), REPEAT), np.full(len(left), OPEN))),
            np.concatenate((gone["start"], left["start"])),
            np.concatenate((gone["start"] + gone["count"] - 1 + shape.width, left["count"].astype(np.int64))),
        )
        firsts = r[~repeat]
        if compact:
            keep = np.concatenate((history, firsts))
        else:  # only what no run holds yet
            seen = set(zip(met["anchor"].tolist(), met["segment"].tolist(), met["k1"].tolist(), met["k2"].tolist(), met["start"].tolist()))
            keep = firsts[[x not in seen for x in zip(*(firsts[f].tolist() for f in ("anchor", "segment", "k1", "k2", "start")))]] if seen else firsts
        keep = by_anchor(keep)
        if len(keep):
            keep = keep[~same_as_previous(keep, ("anchor", "segment", "k1", "k2", "start"))]
        run_row = pa.RecordBatch.from_arrays(
            [pa.array([shard], pa.int64()), pa.array([0], pa.int64()), pa.array([_RUN], pa.int32()), pa.array([pack(keep)], pa.binary())], names=["k1", "k2", "kind", "data"]
        )
        return pa.Table.from_batches([out, run_row])

    return run


class FingerprintIndex:
    """Sorted immutable runs of historical fingerprints, kept in the shared checkpoint folder."""

    def __init__(self, spark, width: int = WIDTH, gram: int = GRAM, shards: int | None = None, max_runs: int = MAX_RUNS, bits: int = 64) -> None:
        self.shape, self.max_runs, self.bits = Shape(width, gram), max_runs, bits
        self.shards = shards or 2 * partitions(spark)
        self.runs: list[DataFrame] = []

    def add(self, docs: DataFrame) -> DataFrame:
        """Merge a batch keyed by (k1, k2, text) whose ids are larger than all before; returns its
        (k1, k2, kind, data) findings: repeats, and runs of this and of earlier batches to be verified."""
        new = docs.mapInArrow(_extract(self.shape, self.shards, self.bits), "shard int, data binary").withColumn("kind", F.lit(0))
        compact = len(self.runs) >= self.max_runs
        for r in self.runs:
            new = new.union(r)
        found = cut(new.groupBy("shard").applyInArrow(_merge(self.shape, compact), PER_DOCUMENT))
        del new
        release(docs.sparkSession)
        fresh = found.where(F.col("kind") == _RUN).select(F.col("k1").cast("int").alias("shard"), "data", "kind")
        self.runs = [fresh] if compact else [*self.runs, fresh]
        return found.where(F.col("kind") != _RUN)


def _segments(shape: Shape, shards: int, bits: int):
    """Words of contested runs, dealt by anchor: for each slice of texts and shard the pieces, then their
    words joined by spaces."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, limit=1 << 21):
            symbols, offsets, ids, names = _symbols(b, bits)
            r = runs_of(symbols, offsets, shape)
            places = [offsets[i] + spans(blobs)["a"] for i, blobs in enumerate(b.column("data").to_pylist())]
            at = np.searchsorted(offsets[r["doc"]] + r["start"], np.unique(np.concatenate(places)))
            shard = ((r["anchor"][at] >> np.uint64(9)) % np.uint64(shards)).astype(np.int64)
            by = np.argsort(shard, kind="stable")
            at, shard = at[by], shard[by]
            doc, size = r["doc"][at], r["count"][at] - 1 + shape.width
            pieces = np.empty(len(at), PIECE)
            pieces["k1"], pieces["k2"] = (b.column(k).to_numpy(zero_copy_only=False)[doc] for k in ("k1", "k2"))
            pieces["start"], pieces["count"] = r["start"][at], r["count"][at]
            first = np.flatnonzero(np.concatenate(([True], shard[1:] != shard[:-1])))
            ends, before = np.append(first[1:], len(at)), np.concatenate(([0], np.cumsum(size)))
            data = []
            for x, y in zip(first.tolist(), ends.tolist()):
                n = before[x:y] - before[x]
                place = np.repeat(offsets[doc[x:y]] + pieces["start"][x:y] - n, size[x:y]) + np.arange(before[y] - before[x])
                words = b" ".join(names.take(pa.array(ids[place])).cast(pa.large_binary()).to_pylist())
                data.append(np.array([y - x], "<i8").tobytes() + pieces[x:y].tobytes() + words)
            yield pa.RecordBatch.from_arrays([pa.array(shard[first], pa.int32()), pa.array(data, pa.binary())], names=["shard", "data"])

    return run


def window_classes(ids: np.ndarray, at: np.ndarray, shape: Shape) -> tuple[np.ndarray, np.ndarray]:
    """Order of ``at`` and the class number of each: equal exactly where the windows' words are equal."""
    table = np.random.Generator(np.random.PCG64(9)).integers(0, 1 << 64, int(ids.max(initial=0)) + 1, dtype=np.uint64)
    size = 1 << (shape.width.bit_length() - 1)
    h = window_hashes(gram_hashes(table[ids], (size,))[size], at, shape, size)
    order = np.argsort(h, kind="stable")
    new = np.concatenate(([True], h[order][1:] != h[order][:-1])) if len(at) else np.zeros(0, bool)
    first = np.maximum.accumulate(np.where(new, np.arange(len(at)), 0)) if len(at) else order
    lead, own = at[order[first]], at[order]
    live = np.flatnonzero(~new)
    for k in range(shape.width):  # verification, word by word
        live = live[ids[lead[live] + k] == ids[own[live] + k]]
    if len(live) != int((~new).sum()):  # a collision of hashes: fall back to the words themselves
        rows = np.stack([ids[at + k] for k in range(shape.width)])
        order = np.lexsort(rows[::-1])
        new = np.concatenate(([True], (rows[:, order][:, 1:] != rows[:, order][:, :-1]).any(axis=0)))
    return order, np.cumsum(new)


def _verify(shape: Shape):
    def run(table: pa.Table) -> pa.Table:
        pieces, words = [], []
        for d in table.column("data"):
            d = d.as_py()
            n = int(np.frombuffer(d, "<i8", 1)[0])
            pieces.append(np.frombuffer(d, PIECE, n, 8))
            ids, names = coded(words_of(pa.array([d[8 + n * PIECE.itemsize :]], pa.large_binary()).cast(pa.large_string()))[1])
            words.append((ids.astype(np.int32), names))
        p, ids = np.concatenate(pieces), numbered(words)
        begin = np.cumsum(p["count"] - 1 + shape.width) - (p["count"] - 1 + shape.width)
        seg = np.repeat(np.arange(len(p)), p["count"])
        shift = np.arange(len(seg)) - np.repeat(np.cumsum(p["count"]) - p["count"], p["count"])
        order, kind = window_classes(ids, begin[seg] + shift, shape)
        return pa.Table.from_batches([later_spans(p, seg[order], shift[order], kind, shape.width, within_document=False)])

    return run


def _finish(with_text: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, limit=1 << 21):
            out: list[list] = [[] for _ in range(4)]
            for text, blobs in zip(b.column("text").to_pylist(), b.column("data").to_pylist()):
                words = text.encode("utf-8", "surrogatepass").split()
                gone = spans(blobs) if blobs else spans([])
                start, stop = spans_union(gone["a"], gone["b"])
                kept, at = [], 0
                for a, e in zip(start.tolist(), stop.tolist()):
                    kept += words[at:a]
                    at = e
                rest = b" ".join(kept + words[at:])
                for c, v in zip(out, (len(words), int((stop - start).sum()), hashlib.sha256(rest).hexdigest(), rest.decode("utf-8", "surrogatepass") if with_text else None)):
                    c.append(v)
            cols = [b.column("k1"), pa.array(out[0], pa.int64()), pa.array(out[1], pa.int64()), pa.array(out[2], pa.string())]
            names = ["k1", "n_words", "n_removed", "kept_sha256"]
            if with_text:
                cols, names = [*cols, pa.array(out[3], pa.string())], [*names, "kept_text"]
            yield pa.RecordBatch.from_arrays(cols, names=names)

    return run


def deduplicate(docs: DataFrame, width: int = WIDTH, gram: int = GRAM, batches: int = BATCHES, max_runs: int = MAX_RUNS, with_text: bool = True, id_col: str = "doc_id", text_col: str = "text", bits: int = 64) -> DataFrame:
    """One row per row of ``docs``: doc_id, n_words, n_removed, kept_sha256 [, kept_text].

    Removes each word covered by ``width`` consecutive words that also start in a document with a
    smaller id. The table enters the index in ``batches`` ranges of ids; the result does not depend on
    their number. Null text: no words. Null ids come last, as one more document per text. Rows equal in
    id and text are one document; rows with one id and unequal texts are ordered by a hash of the text. ``bits`` of a
    word's hash enter the fingerprints; the result does not depend on their number.
    """
    rows = keyed(docs, id_col, text_col)
    spark = docs.sparkSession
    index = FingerprintIndex(spark, width, gram, max_runs=max_runs, bits=bits)
    edges = rows.approxQuantile("k1", [i / batches for i in range(1, batches)], 0.05) if batches > 1 else []
    edges = sorted({int(e) for e in edges if e < NO_ID})
    found = None
    for low, high in zip([None, *edges], [*edges, None]):
        part = rows
        if low is not None:
            part = part.where(F.col("k1") > low)
        if high is not None:
            part = part.where(F.col("k1") <= high)
        got = index.add(part)
        found = got if found is None else found.union(got)
    left = rows.join(by_document(found, OPEN), ["k1", "k2"]).select("k1", "k2", "text", "data")
    more = left.mapInArrow(_segments(index.shape, index.shards, index.bits), "shard int, data binary").groupBy("shard").applyInArrow(_verify(index.shape), PER_DOCUMENT)
    gone = by_document(found.where(F.col("kind") == REPEAT).union(more), REPEAT)
    joined = rows.join(gone, ["k1", "k2"], "left").select("k1", "k2", "text", "data")
    done = joined.mapInArrow(_finish(with_text), "k1 long, n_words long, n_removed long, kept_sha256 string" + (", kept_text string" if with_text else ""))
    return done.select(F.when(F.col("k1") != NO_ID, F.col("k1")).alias("doc_id"), *done.columns[1:])
