"""Repeated byte strings of at least ``width`` bytes, by suffix sorting.

1. Windows are routed by anchors (see ``windows``). Of runs that a map task holds and that are equal byte
   for byte it passes on the first; that alone is settled without sorting.
2. The segments of all runs that share an anchor after that meet in its shard. There a two-stage suffix sort
   orders all suffixes of the shard's segments: suffixes smaller than their successor are sorted
   directly, the others are induced by one scan over the first-byte buckets. Common prefixes of
   neighbours, compared byte for byte, give the classes of equal windows.
3. All windows of a class but the first are repeats; the union of their spans is removed.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .text import cut, keyed, partitions, release, slices, spans_union
from .windows import (
    OPEN,
    PER_DOCUMENT,
    PLACED,
    REPEAT,
    Dealer,
    Shape,
    by_anchor,
    by_document,
    contested,
    later_spans,
    per_document,
    repeats_in,
    runs_of,
    same_as_previous,
    spans,
    unpack,
    verified,
)

WIDTH = 100
GRAM = 32
_BYTE = np.random.Generator(np.random.PCG64(3)).integers(0, 1 << 64, 256, dtype=np.uint64)
#: The shards are sorted in so many rounds, each of which fetches its segments anew: less disk for more reads.
ROUNDS = 2
PIECE = np.dtype([("k1", "<i8"), ("k2", "<i8"), ("start", "<i8"), ("count", "<i8")])


def _raw(batch: pa.RecordBatch) -> tuple[bytes, np.ndarray]:
    """All texts of a batch as one byte string, and their offsets."""
    parts = [t.encode("utf-8", "surrogatepass") for t in batch.column("text").to_pylist()]
    return b"".join(parts), np.concatenate(([0], np.cumsum(np.fromiter(map(len, parts), np.int64, len(parts)))))


def _keys(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
    return batch.column("k1").to_numpy(zero_copy_only=False), batch.column("k2").to_numpy(zero_copy_only=False)


def byte_steps(raw: bytes, width: int) -> tuple[np.ndarray, int]:
    """The eight bytes from each place as one number, without a copy; single bytes for narrow windows."""
    if width < 8 or len(raw) < 8:
        return np.frombuffer(raw, np.uint8), 1
    return np.ndarray((len(raw) - 7,), "<u8", raw, strides=(1,)), 8


class VerifyingDealer(Dealer):
    """Knows a run as a repeat only after comparing its bytes with those of the first such run."""

    row = PLACED

    def __init__(self, shards: int, shape: Shape) -> None:
        super().__init__(shards, within_document=True)
        self.width, self.raw, self.n_bytes = shape.width, [], 0

    def take(self, got: dict[str, np.ndarray], offsets: np.ndarray, raw: bytes, k1: np.ndarray, k2: np.ndarray) -> Iterator[pa.RecordBatch]:
        self.raw.append(raw)
        got["at"] = self.n_bytes + offsets[got["doc"]] + got["start"]
        self.n_bytes += len(raw)
        yield from self.add(got, k1, k2)

    def repeats(self, r: np.ndarray) -> np.ndarray:
        raw, self.raw, self.n_bytes = b"".join(self.raw), [], 0
        values, step = byte_steps(raw, self.width)
        return verified(r, repeats_in(r, self.within), values, self.width, step)


def _extract(shape: Shape, shards: int, hashes: np.ndarray):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        dealer = VerifyingDealer(shards, shape)
        for b in slices(batches):
            raw, offsets = _raw(b)
            yield from dealer.take(runs_of(hashes[np.frombuffer(raw, np.uint8)], offsets, shape), offsets, raw, *_keys(b))
        yield dealer.deal()

    return run


def _meet(shape: Shape):
    """One shard: the repeats that map tasks verified, and the runs to be sorted."""

    def run(table: pa.Table) -> pa.Table:
        r = np.concatenate([unpack(d.as_py()) for d in table.column("data")])
        gone, r = r[r["known"] > 0], by_anchor(r[r["known"] == 0])
        left = r[contested(r, within_document=True)]
        out = per_document(
            np.concatenate((gone["k1"], left["k1"])),
            np.concatenate((gone["k2"], left["k2"])),
            np.concatenate((np.full(len(gone), REPEAT), np.full(len(left), OPEN))),
            np.concatenate((gone["start"], left["start"])),
            np.concatenate((gone["start"] + gone["count"] - 1 + shape.width, left["count"].astype(np.int64))),
        )
        return pa.Table.from_batches([out])

    return run


def eight(t: np.ndarray) -> np.ndarray:
    """The eight bytes from each position as one big-endian number; zeros beyond the end."""
    x = np.concatenate((t, np.zeros(8, np.uint8))).astype(np.uint64)
    for size in (1, 2, 4):
        x = (x[:-size] << np.uint64(8 * size)) | x[size:]
    return x[: len(t)]


def sort_direct(pos: np.ndarray, word: np.ndarray, depth: int) -> np.ndarray:
    """Positions ordered by their first ``depth`` bytes at least; ties in order of position."""
    first = word[pos]
    order = np.argsort(first, kind="stable")
    pos, first = pos[order], first[order]
    new = np.concatenate(([True], first[1:] != first[:-1])) if len(pos) else np.zeros(0, bool)
    for at in range(8, depth, 8):
        alone = new & np.concatenate((new[1:], [True])) if len(new) else new
        tied = np.flatnonzero(~alone)
        if not len(tied):
            break
        ahead = pos[tied] + at
        key = np.where(ahead < len(word), word[np.minimum(ahead, len(word) - 1)], 0)
        head = new[tied]
        group = np.cumsum(head) - 1
        mixed = np.bincount(group, weights=np.concatenate(([False], key[1:] != key[:-1])) & ~head) > 0
        some = np.flatnonzero(mixed[group])  # groups that agree throughout stay as they are
        tied, key, group = tied[some], key[some], group[some]
        by = np.lexsort((key, group))
        pos[tied], key = pos[tied][by], key[by]
        new[tied] |= np.concatenate(([True], key[1:] != key[:-1]))[: len(key)]
    return pos


def two_stage_suffixes(t: np.ndarray, depth: int, word: np.ndarray | None = None) -> np.ndarray:
    """All suffixes of the byte array ``t`` ordered by their first ``depth`` bytes at least."""
    n = len(t)
    if not n:
        return np.zeros(0, np.int64)
    word = eight(t) if word is None else word
    change = np.where(np.append(t[1:] != t[:-1], True), np.arange(n), n)
    change = np.minimum.accumulate(change[::-1])[::-1]  # end of each position's run of equal bytes
    after = np.minimum(change + 1, n - 1)
    small = (change < n - 1) & (t[change] < t[after])
    direct = sort_direct(np.flatnonzero(small), word, depth)
    edge = np.searchsorted(t[direct], np.arange(257))
    pending: list[list[np.ndarray]] = [[] for _ in range(256)]
    pending[t[n - 1]].append(np.array([n - 1]))
    out: list[np.ndarray] = []

    def induce(scanned: np.ndarray, byte: int) -> np.ndarray:
        """Put larger predecessors at the end of their buckets; return those of this bucket."""
        before = scanned[scanned > 0] - 1
        before = before[~small[before]]
        b = t[before]
        own = before[b == byte]
        before, b = before[b != byte], b[b != byte]
        by = np.argsort(b, kind="stable")
        before, b = before[by], b[by]
        for part in np.split(before, np.flatnonzero(b[1:] != b[:-1]) + 1) if len(before) else ():
            pending[t[part[0]]].append(part)
        return own

    for byte in range(256):
        level = np.concatenate(pending[byte]) if pending[byte] else np.zeros(0, np.int64)
        while len(level):
            out.append(level)
            level = induce(level, byte)
        part = direct[edge[byte] : edge[byte + 1]]
        if len(part):
            out.append(part)
            induce(part, byte)
    return np.concatenate(out)


def adjacent_prefix(order: np.ndarray, t: np.ndarray, word: np.ndarray, limit: int) -> np.ndarray:
    """Common prefix of each suffix with its predecessor in ``order``, in whole eights up to ``limit``
    and then byte by byte, so exact up to ``limit``."""
    n = len(t)
    got = np.zeros(len(order), np.int64)
    live, a, b = np.arange(1, len(order)), order[:-1], order[1:]
    for at in range(0, limit - 7, 8):
        same = (np.maximum(a, b) + 8 <= n) & (word[np.minimum(a, n - 1)] == word[np.minimum(b, n - 1)])
        live, a, b = live[same], a[same] + 8, b[same] + 8
        got[live] = at + 8
    rest = np.arange(1, len(order))
    for _ in range(8):
        a, b = order[rest - 1] + got[rest], order[rest] + got[rest]
        same = (got[rest] < limit) & (np.maximum(a, b) < n) & (t[np.minimum(a, n - 1)] == t[np.minimum(b, n - 1)])
        rest = rest[same]
        got[rest] += 1
    return got


def repeated_windows(t: np.ndarray, width: int, window: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Those suffixes in order at which a ``window`` starts, and the class number of each: equal where
    the first ``width`` bytes are. Suffixes that agree in them are neighbours among the windows too."""
    word = eight(t)
    order = two_stage_suffixes(t, width, word)
    order = order[window[order]]
    return order, np.cumsum(adjacent_prefix(order, t, word, width) < width)


def _segments(shape: Shape, shards: int, hashes: np.ndarray, turn: int):
    """Segments of contested runs, dealt by anchor: for each slice of texts and shard of this round the
    number of pieces and the size of what follows, then, compressed, the pieces and their bytes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = pa.Codec("zstd", compression_level=5)
        for b in slices(batches, limit=1 << 21):
            text, offsets = _raw(b)
            raw = np.frombuffer(text, np.uint8)
            r = runs_of(hashes[raw], offsets, shape)
            places = [offsets[i] + spans(blobs)["a"] for i, blobs in enumerate(b.column("data").to_pylist())]
            at = np.searchsorted(offsets[r["doc"]] + r["start"], np.unique(np.concatenate(places)))
            shard = ((r["anchor"][at] >> np.uint64(9)) % np.uint64(shards)).astype(np.int64)
            by = np.argsort(shard, kind="stable")
            by = by[shard[by] % ROUNDS == turn]
            at, shard = at[by], shard[by]
            doc, size = r["doc"][at], r["count"][at] - 1 + shape.width
            pieces = np.empty(len(at), PIECE)
            pieces["k1"], pieces["k2"] = (k[doc] for k in _keys(b))
            pieces["start"], pieces["count"] = r["start"][at], r["count"][at]
            before = np.concatenate(([0], np.cumsum(size)))
            own = raw[np.repeat(offsets[doc] + pieces["start"] - before[:-1], size) + np.arange(before[-1])]
            first = np.flatnonzero(np.diff(shard, prepend=-1))
            ends = np.append(first[1:], len(at))
            data = []
            for x, y in zip(first.tolist(), ends.tolist()):
                body = pieces[x:y].tobytes() + own[before[x] : before[y]].tobytes()
                data.append(np.array([y - x, len(body)], "<i8").tobytes() + codec.compress(body, asbytes=True))
            yield pa.RecordBatch.from_arrays([pa.array(shard[first], pa.int32()), pa.array(data, pa.binary())], names=["shard", "data"])

    return run


def _resolve(shape: Shape):
    def run(table: pa.Table) -> pa.Table:
        pieces, raws = [], []
        for d in table.column("data"):
            n, size = np.frombuffer(d.as_buffer(), "<i8", 2).tolist()
            body = pa.decompress(d.as_buffer()[16:], size, "zstd", asbytes=True)
            pieces.append(np.frombuffer(body, PIECE, n))
            raws.append(body[n * PIECE.itemsize :])
        p, t = np.concatenate(pieces), np.frombuffer(b"".join(raws), np.uint8)
        begin = np.concatenate(([0], np.cumsum(p["count"] - 1 + shape.width)))
        # pieces in order, each once; of pieces equal byte for byte all but the first are repeats
        by = np.lexsort((p["start"], p["k2"], p["k1"]))
        by = by[~same_as_previous(p[by], ("k1", "k2", "start"))]
        p = p[by]
        raw = pa.Array.from_buffers(pa.large_binary(), len(begin) - 1, [None, pa.py_buffer(begin), pa.py_buffer(t)])
        coded = raw.take(pa.array(by)).dictionary_encode()
        del raw, t
        _, first = np.unique(coded.indices.to_numpy(zero_copy_only=False), return_index=True)
        copy = np.ones(len(p), bool)
        copy[first] = False
        copies, p = p[copy], p[first]
        whole = per_document(copies["k1"], copies["k2"], np.full(len(copies), REPEAT), copies["start"], copies["start"] + copies["count"] - 1 + shape.width)
        begin = np.concatenate(([0], np.cumsum(p["count"] - 1 + shape.width)))
        t = np.frombuffer(coded.dictionary.buffers()[2], np.uint8, begin[-1])
        # only windows: suffixes that leave room for a window inside their segment
        seg = np.repeat(np.arange(len(p)), np.diff(begin))
        order, kind = repeated_windows(t, shape.width, np.arange(len(t)) - begin[seg] < p["count"][seg])
        seg = seg[order]
        return pa.Table.from_batches([whole, later_spans(p, seg, order - begin[seg], kind, shape.width, within_document=True)])

    return run


def kept_bytes(raw: bytes, gone: np.ndarray) -> tuple[bytes, int, int]:
    """What the union of spans leaves of ``raw``, the bytes removed, and the number of removed runs."""
    start, stop = spans_union(gone["a"], gone["b"])
    kept, at = [], 0
    for a, e in zip(start.tolist(), stop.tolist()):
        kept.append(raw[at:a])
        at = e
    return b"".join([*kept, raw[at:]]), int((stop - start).sum()), len(start)


def _finish(with_text: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, limit=1 << 21):
            out: list[list] = [[] for _ in range(5)]
            for text, blobs in zip(b.column("text").to_pylist(), b.column("data").to_pylist()):
                raw = text.encode("utf-8", "surrogatepass")
                rest, removed, n_spans = kept_bytes(raw, spans(blobs or []))
                row = (len(raw), removed, n_spans, hashlib.sha256(rest).hexdigest(), rest.decode("utf-8", "ignore") if with_text else None)
                for c, v in zip(out, row):
                    c.append(v)
            cols = [b.column("k1"), b.column("k2"), *(pa.array(x, pa.int64()) for x in out[:3]), pa.array(out[3], pa.string())]
            names = ["k1", "k2", "n_bytes", "n_removed", "n_spans", "kept_sha256"]
            if with_text:
                cols, names = [*cols, pa.array(out[4], pa.string())], [*names, "kept_text"]
            yield pa.RecordBatch.from_arrays(cols, names=names)

    return run


def repeated_spans(docs: DataFrame, width: int = WIDTH, gram: int = GRAM, hashes: np.ndarray = _BYTE) -> DataFrame:
    """(k1, k2, kind, data) rows: packed spans to remove, for documents keyed by (k1, k2, text).

    ``hashes`` of the 256 bytes enter the anchors; the result does not depend on them.
    """
    shape, n = Shape(width, gram), partitions(docs.sparkSession)
    shards = 4 * n
    runs = docs.mapInArrow(_extract(shape, shards, hashes), "shard int, data binary")
    found = cut(runs.groupBy("shard").applyInArrow(_meet(shape), PER_DOCUMENT))
    del runs
    release(docs.sparkSession)
    gone = found.where(F.col("kind") == REPEAT)
    for turn in range(ROUNDS):
        left = docs.join(by_document(found, OPEN), ["k1", "k2"]).select("k1", "k2", "text", "data")
        more = cut(left.mapInArrow(_segments(shape, shards, hashes, turn), "shard int, data binary").groupBy("shard").applyInArrow(_resolve(shape), PER_DOCUMENT))
        del left
        release(docs.sparkSession)
        gone = gone.union(more)
    return gone


def deduplicate(docs: DataFrame, width: int = WIDTH, gram: int = GRAM, with_text: bool = True, id_col: str = "doc_id", text_col: str = "text", hashes: np.ndarray = _BYTE) -> DataFrame:
    """One row per row of ``docs``: doc_id, n_bytes, n_removed, n_spans, kept_sha256 [, kept_text].

    Removes each byte covered by a ``width``-byte string that also starts earlier (smaller id, or same
    document and earlier start). Null text: empty. Null ids come last. Rows equal in id and text are
    one document; rows with one id and unequal texts are ordered by a hash of the text. Removal is by
    byte: kept_text leaves out broken characters at its seams, kept_sha256 is over all kept bytes.
    """
    rows = keyed(docs, id_col, text_col)
    gone = by_document(repeated_spans(rows, width, gram, hashes), REPEAT)
    joined = rows.join(gone, ["k1", "k2"], "left").select("k1", "k2", "text", "data")
    schema = "k1 long, k2 long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + (", kept_text string" if with_text else "")
    done = joined.mapInArrow(_finish(with_text), schema)
    return done.select(F.when(F.col("k1") != (1 << 63) - 1, F.col("k1")).alias("doc_id"), *done.columns[2:])


def clean(docs: DataFrame, width: int = WIDTH, gram: int = GRAM, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` with all their columns, the texts cut as by ``deduplicate``, and n_removed (bytes) added.

    A null text stays null.
    """
    key = (F.coalesce(F.col(id_col).cast("long"), F.lit((1 << 63) - 1)), F.xxhash64(F.coalesce(F.col(text_col).cast("string"), F.lit(""))))
    own = docs.select(key[0].alias("k1"), key[1].alias("k2"), F.struct(*docs.columns).alias("row"))
    gone = by_document(repeated_spans(keyed(docs, id_col, text_col), width, gram), REPEAT)

    @F.pandas_udf("string")
    def cut_text(texts: pd.Series, data: pd.Series) -> pd.Series:
        return pd.Series([t if t is None or d is None else kept_bytes(t.encode("utf-8", "surrogatepass"), spans(list(d)))[0].decode("utf-8", "ignore") for t, d in zip(texts, data)], dtype=object)

    text = F.col("row").getField(text_col)
    out = own.join(gone, ["k1", "k2"], "left").withColumn("kept", F.when(F.col("data").isNull(), text).otherwise(cut_text(text, F.col("data"))))
    removed = F.coalesce(F.octet_length(text) - F.octet_length("kept"), F.lit(0)).cast("long")
    return out.select(*[F.col("kept").alias(c) if c == text_col else F.col("row").getField(c).alias(c) for c in docs.columns], removed.alias("n_removed"))
