"""Equal windows across a corpus: exact routing by anchors, for byte and for word sequences.

A window is ``width`` consecutive symbols of one document. Its anchor is the gram of ``gram`` symbols
inside it with the least hash (the leftmost on ties), a choice that depends on the window's content
alone; equal windows therefore share their anchor's hash and meet in one shard. Consecutive windows
with one anchor form a run, whose symbols are its segment. Runs travel as columnar blocks: one row for
each map task and shard.

Where runs have equal segments all their windows are equal, and all but the first are repeats. Hashes of
segments only propose that: a map task compares the symbols of such runs among those that it holds, and
what it passes on is compared symbol by symbol wherever an anchor is shared.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

_POS_BITS = 36
_POS = np.uint64((1 << _POS_BITS) - 1)
#: Fixed odd multipliers of the gram hash, one pair per doubling.
_ODD = np.random.Generator(np.random.PCG64(77)).integers(0, 1 << 63, (2, 16), dtype=np.uint64) * np.uint64(2) + np.uint64(1)
#: Bytes of runs gathered before a map task deals them out.
DEAL_BYTES = 1 << 24
RUN = np.dtype([("anchor", "<u8"), ("segment", "<u8"), ("k1", "<i8"), ("k2", "<i8"), ("start", "<i8"), ("count", "<i4"), ("known", "<i4")])
#: A run with its place among the symbols that a map task holds.
PLACED = np.dtype([*RUN.descr, ("at", "<i8")])
SPAN = np.dtype([("a", "<i8"), ("b", "<i8")])


@dataclass(frozen=True)
class Shape:
    width: int
    gram: int

    def __post_init__(self) -> None:
        if self.gram & (self.gram - 1) or not 1 <= self.gram <= self.width:
            raise ValueError("gram must be a power of two of at most width")


def _join(a: np.ndarray, b: np.ndarray, level: int) -> np.ndarray:
    out = b ^ (b >> np.uint64(29))
    out *= _ODD[1, level]
    out += a * _ODD[0, level]
    out ^= out >> np.uint64(32)
    return out


def gram_hashes(symbols: np.ndarray, sizes: tuple[int, ...]) -> dict[int, np.ndarray]:
    """Hashes of the grams of the given power-of-two sizes at every position where they fit."""
    h, size, level, out = symbols, 1, 0, {}
    while True:
        if size in sizes:
            out[size] = h
        if size >= max(sizes):
            return out
        h = _join(h[:-size], h[size:], level) if len(h) > size else h[:0]
        size, level = 2 * size, level + 1


def window_hashes(grams: np.ndarray, at: np.ndarray, shape: Shape, size: int) -> np.ndarray:
    """Hashes of whole windows at positions ``at`` from two overlapping grams of ``size``."""
    return _join(grams[at], grams[at + shape.width - size], 14)


def _sliding_least(x: np.ndarray, width: int) -> np.ndarray:
    size = 1
    while 2 * size <= width:
        x = np.minimum(x[:-size], x[size:])
        size *= 2
    return np.minimum(x[: len(x) - (width - size)], x[width - size :]) if width > size else x


def runs_of(symbols: np.ndarray, offsets: np.ndarray, shape: Shape) -> dict[str, np.ndarray]:
    """Runs of a slice of documents (``offsets``: n + 1): doc, start (in the document), count (of
    windows), anchor, segment."""
    size = 1 << (shape.width.bit_length() - 1)
    n, sizes = len(symbols), np.diff(offsets)
    long = np.flatnonzero(sizes >= shape.width)
    none = np.zeros(0, np.int64)
    if not len(long):
        return {"doc": none, "start": none, "count": none, "anchor": none.view(np.uint64), "segment": none.view(np.uint64)}
    h = gram_hashes(symbols, (shape.gram, size))
    g = h[shape.gram]
    key = ((g >> np.uint64(_POS_BITS)) << np.uint64(_POS_BITS)) | np.arange(len(g), dtype=np.uint64)
    least = _sliding_least(key, shape.width - shape.gram + 1)
    valid = np.zeros(n + 1, np.int8)
    valid[offsets[long]] += 1
    np.subtract.at(valid, offsets[long + 1] - shape.width + 1, 1)
    at = np.flatnonzero(np.cumsum(valid[:n], dtype=np.int8))
    anchor = (least[at] & _POS).astype(np.int64)
    new = np.concatenate(([True], (anchor[1:] != anchor[:-1]) | (at[1:] != at[:-1] + 1)))
    first = np.flatnonzero(new)
    count = np.diff(np.append(first, len(at)))
    start, place = at[first], anchor[first]
    doc = np.searchsorted(offsets, start, side="right") - 1
    w = h[size]
    head = window_hashes(w, start, shape, size)
    tail = window_hashes(w, start + count - 1, shape, size)
    segment = _join(_join(head, tail, 13), (count.astype(np.uint64) << np.uint64(32)) | (place - start).astype(np.uint64), 12)
    return {"doc": doc, "start": start - offsets[doc], "count": count, "anchor": g[place], "segment": segment}


def order_runs(r: np.ndarray) -> np.ndarray:
    """Sort by anchor, segment, document and start (sorted by a mix of the hashes first: far fewer
    rows then need the full comparison)."""
    quick = r["anchor"] ^ (r["segment"] * _ODD[0, 15])
    r = r[np.argsort(quick, kind="stable")]
    quick = r["anchor"] ^ (r["segment"] * _ODD[0, 15])
    tie = quick[1:] == quick[:-1]
    some = np.flatnonzero(np.concatenate((tie, [False])) | np.concatenate(([False], tie)))
    if len(some):
        part = r[some]
        r[some] = part[np.lexsort((part["start"], part["k2"], part["k1"], part["segment"], part["anchor"], quick[some]))]
    return r


def same_as_previous(r: np.ndarray, fields: tuple[str, ...]) -> np.ndarray:
    out = np.zeros(len(r), bool)
    if len(r) > 1:
        out[1:] = np.logical_and.reduce([r[f][1:] == r[f][:-1] for f in fields])
    return out


def first_equal(r: np.ndarray) -> np.ndarray:
    """For runs in order: the place of the first run with the same anchor and segment."""
    return np.maximum.accumulate(np.where(same_as_previous(r, ("anchor", "segment")), 0, np.arange(len(r))))


def repeats_in(r: np.ndarray, within_document: bool) -> np.ndarray:
    """For runs in order: which are repeats of an earlier equal run (in another document only, unless
    ``within_document``). The same run seen twice, through a repeated row, is no repeat."""
    same = same_as_previous(r, ("anchor", "segment"))
    first = first_equal(r)
    other = (r["k1"] != r["k1"][first]) | (r["k2"] != r["k2"][first])
    return same & (other | (r["start"] != r["start"][first]) if within_document else other)


def verified(r: np.ndarray, repeat: np.ndarray, values: np.ndarray, width: int, step: int = 1) -> np.ndarray:
    """Those ``repeat``s among placed runs whose symbols equal the first run's; ``values`` holds, for
    each place, the ``step`` symbols from there on (``width`` is at least ``step``)."""
    repeat, first, size = repeat.copy(), first_equal(r), r["count"] - 1 + width
    repeat &= size == size[first]
    live = np.flatnonzero(repeat)
    for k in range(0, int(size[live].max(initial=0)), step):
        live = live[k < size[live]]
        at = np.minimum(k, size[live] - step)
        same = values[r["at"][live] + at] == values[r["at"][first[live]] + at]
        repeat[live[~same]] = False
        live = live[same]
    return repeat


class Dealer:
    """Gathers a map task's runs, marks the repeats it can already tell, and deals blocks to shards.

    A known repeat needs no comparison any more, so it goes to a shard picked by its document; each
    shard gets a frequent run once per block, however many documents hold it.
    """

    row = RUN

    def __init__(self, shards: int, within_document: bool) -> None:
        self.shards, self.within = shards, within_document
        self.held: list[np.ndarray] = []
        self.size = 0

    def repeats(self, r: np.ndarray) -> np.ndarray:
        """Which of the held runs (in order) are known to be repeats."""
        return repeats_in(r, self.within)

    def add(self, got: dict[str, np.ndarray], k1: np.ndarray, k2: np.ndarray) -> Iterator[pa.RecordBatch]:
        r = np.zeros(len(got["doc"]), self.row)
        for f in got.keys() - {"doc"}:
            r[f] = got[f]
        r["k1"], r["k2"] = k1[got["doc"]], k2[got["doc"]]
        self.held.append(r)
        self.size += r.nbytes
        if self.size >= DEAL_BYTES:
            yield self.deal()

    def deal(self) -> pa.RecordBatch:
        r = order_runs(np.concatenate(self.held) if self.held else np.zeros(0, self.row))
        self.held, self.size = [], 0
        r["known"] = self.repeats(r)
        mixed = np.where(r["known"] > 0, r["k1"].view(np.uint64) * _ODD[0, 0] ^ r["k2"].view(np.uint64), r["anchor"])
        shard = ((mixed >> np.uint64(7)) % np.uint64(self.shards)).astype(np.int64)
        by = np.argsort(shard, kind="stable")
        r, shard = r[by], shard[by]
        return blocks(shard, r)


def blocks(shard: np.ndarray, rows: np.ndarray) -> pa.RecordBatch:
    """One row per shard of ``rows`` (sorted by shard), packed column by column."""
    first = np.flatnonzero(np.concatenate(([True], shard[1:] != shard[:-1]))) if len(shard) else np.zeros(0, np.int64)
    ends = np.append(first[1:], len(shard))
    data = [pack(rows[a:b]) for a, b in zip(first.tolist(), ends.tolist())]
    return pa.RecordBatch.from_arrays([pa.array(shard[first], pa.int32()), pa.array(data, pa.binary())], names=["shard", "data"])


def pack(r: np.ndarray) -> bytes:
    """Columns side by side; the documents as a list of their own, since runs of one repeat often."""
    docs, number = np.unique(np.stack((r["k1"], r["k2"]), axis=1), axis=0, return_inverse=True) if len(r) else (np.zeros((0, 2), "<i8"), np.zeros(0, np.int64))
    big = r["start"].max(initial=0) >= 1 << 32 or r["count"].max(initial=0) >= 1 << 15
    parts = [np.array([len(r), len(docs), int(big)], "<i8"), docs.astype("<i8"), r["anchor"], r["segment"], number.reshape(-1).astype("<u4")]
    parts += [r["start"], (r["count"] << 1) | r["known"]] if big else [r["start"].astype("<u4"), ((r["count"] << 1) | r["known"]).astype("<u2")]
    return b"".join(np.ascontiguousarray(p).tobytes() for p in parts)


def unpack(data: bytes) -> np.ndarray:
    n, d, big = np.frombuffer(data, "<i8", 3)
    at = 24
    docs = np.frombuffer(data, "<i8", 2 * d, at).reshape(-1, 2)
    at += 16 * d
    out = np.zeros(n, RUN)
    for name, kind in (("anchor", "<u8"), ("segment", "<u8"), ("doc", "<u4"), ("start", "<i8" if big else "<u4"), ("count", "<i4" if big else "<u2")):
        col = np.frombuffer(data, kind, n, at)
        at += col.nbytes
        if name == "doc":
            out["k1"], out["k2"] = docs[col, 0], docs[col, 1]
        elif name == "count":
            out["count"], out["known"] = col >> 1, col & 1
        else:
            out[name] = col
    return out


def contested(r: np.ndarray, within_document: bool) -> np.ndarray:
    """Runs (in order) whose anchor occurs in more than one document, or more than once where repeats
    inside a document count."""
    if not len(r):
        return np.zeros(0, bool)
    group = np.cumsum(~same_as_previous(r, ("anchor",))) - 1
    first = np.searchsorted(group, group)
    other = (r["k1"] != r["k1"][first]) | (r["k2"] != r["k2"][first])
    if within_document:
        other |= r["start"] != r["start"][first]
    return (np.bincount(group, weights=other) > 0)[group]


def by_anchor(r: np.ndarray) -> np.ndarray:
    """Full order with runs of one anchor side by side."""
    return r[np.lexsort((r["start"], r["k2"], r["k1"], r["segment"], r["anchor"]))]


def per_document(k1: np.ndarray, k2: np.ndarray, kind: np.ndarray, a: np.ndarray, b: np.ndarray) -> pa.RecordBatch:
    """Rows (k1, k2, kind, data), data holding the (a, b) pairs of the document and kind."""
    by = np.lexsort((a, kind, k2, k1))
    k1, k2, kind = k1[by], k2[by], kind[by]
    span = np.empty(len(by), SPAN)
    span["a"], span["b"] = a[by], b[by]
    new = np.concatenate(([True], (k1[1:] != k1[:-1]) | (k2[1:] != k2[:-1]) | (kind[1:] != kind[:-1]))) if len(by) else np.zeros(0, bool)
    first = np.flatnonzero(new)
    ends = np.append(first[1:], len(by))
    data = [span[x:y].tobytes() for x, y in zip(first.tolist(), ends.tolist())]
    return pa.RecordBatch.from_arrays([pa.array(k1[first]), pa.array(k2[first]), pa.array(kind[first].astype(np.int32)), pa.array(data, pa.binary())], names=["k1", "k2", "kind", "data"])


def later_spans(p: np.ndarray, piece: np.ndarray, shift: np.ndarray, kind: np.ndarray, width: int, within_document: bool) -> pa.RecordBatch:
    """Spans of all windows but the first of each class (of the first document, unless
    ``within_document``). Windows are given by piece and shift, ``kind`` (in order) is their class."""
    by = np.lexsort((p["start"], p["k2"], p["k1"]))
    q = p[by]
    new = ~same_as_previous(q, ("k1", "k2", "start"))
    doc = (np.cumsum(~same_as_previous(q, ("k1", "k2"))) - 1)[new]
    rank = np.empty(len(p), np.int64)
    rank[by] = np.cumsum(new) - 1
    q = q[new]
    size = np.diff(np.append(np.flatnonzero(np.diff(kind, prepend=-1)), len(kind)))
    several = np.repeat(size > 1, size)
    size = size[size > 1]
    base = int(p["count"].max(initial=0)) + 1
    key = rank[piece[several]] * base + shift[several]  # pieces of a document do not overlap in starts
    least = np.repeat(np.minimum.reduceat(key, np.cumsum(size) - size), size) if len(key) else key
    later = key != least if within_document else doc[key // base] != doc[least // base]
    key = np.unique(key[later])
    r, start = q[key // base], q["start"][key // base] + key % base
    first = np.flatnonzero(~same_as_previous(r, ("k1", "k2")) | (np.diff(start, prepend=0) > width))
    last = np.append(first[1:], len(key)) - 1 if len(key) else first
    return per_document(r["k1"][first], r["k2"][first], np.full(len(first), REPEAT), start[first], start[last] + width)


PER_DOCUMENT = "k1 long, k2 long, kind int, data binary"
REPEAT, OPEN = 0, 1


def by_document(found: DataFrame, kind: int) -> DataFrame:
    return found.where(F.col("kind") == kind).groupBy("k1", "k2").agg(F.collect_list("data").alias("data"))


def spans(data: list[bytes]) -> np.ndarray:
    return np.frombuffer(b"".join(data), SPAN)
