"""Benchmark decontamination by the q-gram lemma.

An alignment of a benchmark item of n characters with at most k edits shares at least
n + 1 - q (k + 1) of its q-grams with the document, all of them within k + 1 neighbouring diagonals.
Shared q-grams are therefore counted in overlapping bands of 2 (k + 1) diagonals, every such range
lying inside one band; bands that reach the bound are regions, which banded alignment verifies. Items
for which q is so long that the bound says nothing get a shorter q of their own, so no match is lost.

The benchmark travels in blocks of bounded size, one broadcast each. ``contaminated`` reads the
documents once for each block; ``decontaminate`` passes every document through all blocks in one read.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .text import cut, slices, texts_of

Q = 10
EDIT_RATE = 0.06
#: Characters of benchmark text in one broadcast block; larger benchmarks take more blocks.
BLOCK_CHARS = 1 << 22
#: Characters normalized and looked up at once.
SLICE_CHARS = 1 << 19
_SPACE, _END = 32, 0x110000  # no character has the number of _END
_LETTERS = np.array([c if 48 <= c <= 57 or 97 <= c <= 122 else c + 32 if 65 <= c <= 90 else _SPACE for c in range(128)], np.uint32)
_ODD = np.random.Generator(np.random.PCG64(19)).integers(0, 1 << 63, (2, 8), dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_EDIT = 1 << 40  # cost of an edit in an alignment cell, above the place where the alignment began


def normalized(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Characters of all texts for matching, each text closed by ``_END``, and where each begins: ASCII
    lower case, runs of other ASCII signs and white space as one space, none at the ends."""
    code = np.frombuffer("\0".join([*texts, ""]).encode("utf-32-le", "surrogatepass"), "<u4").copy()
    plain = code < 128
    code[plain] = _LETTERS[code[plain]]
    code[np.cumsum([len(t) + 1 for t in texts], dtype=np.int64) - 1] = _END
    space = code == _SPACE
    before = np.concatenate(([_END], code[:-1]))
    code = code[~(space & ((before == _SPACE) | (before == _END)))]
    code = code[~((code == _SPACE) & (np.append(code[1:], _END) == _END))]
    ends = np.flatnonzero(code == _END)
    return code, np.concatenate(([0], ends[:-1] + 1)).astype(np.int64)[: len(texts)]


def grams(code: np.ndarray, q: int) -> np.ndarray:
    """A 64-bit hash of the q characters from each position."""
    n = len(code) - q + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    x, size, out, covered = code.astype(np.uint64), 1, None, 0
    for level in range(q.bit_length()):
        if q & size:  # binary digits of q, shortest piece first
            part = x[covered : covered + n]
            out = part.copy() if out is None else (out ^ (out >> np.uint64(29))) * _ODD[0, level] + part
            covered += size
        if 2 * size <= q:
            x = ((x[:-size] ^ (x[:-size] >> np.uint64(31))) * _ODD[1, level]) + x[size:]
        size *= 2
    return (out ^ (out >> np.uint64(32))) * _ODD[0, 7]


def budget(n: int, rate: float = EDIT_RATE) -> int:
    return math.floor(rate * n)


def gram_size(n: int, q: int = Q, rate: float = EDIT_RATE) -> int:
    """The largest gram size up to ``q`` whose bound asks for one shared gram at least."""
    return min(q, n // (budget(n, rate) + 1))


def bound(n: int, q: int = Q, rate: float = EDIT_RATE) -> int:
    """Shared grams of ``gram_size`` that any alignment within the edit budget has."""
    return n + 1 - gram_size(n, q, rate) * (budget(n, rate) + 1)


def banded_alignments(items: list[np.ndarray], regions: list[np.ndarray], most: int) -> list[tuple[int, int, int] | None]:
    """For each item: (edits, start, end) of its best alignment with a piece of its region that stays on
    the first 2 (most + 1) diagonals; None if that takes more than ``most`` edits.

    A region holds those diagonals' characters (the item's size and 2 (most + 1) more), ``_END`` where
    its text does not reach. Only cells of the band are computed, for all items side by side. Ties: the
    smallest start, then end.
    """
    width, size = 2 * (most + 1), np.array([len(x) for x in items])
    longest, found = int(size.max()), [None] * len(items)
    table, text = np.full((len(items), longest), _END + 1, np.uint32), np.full((len(items), longest + width), _END, np.uint32)
    for i, (x, y) in enumerate(zip(items, regions)):
        table[i, : len(x)], text[i, : len(y)] = x, y
    over, steps, ends = (most + 1) * _EDIT, np.arange(width) * _EDIT, set(size.tolist())
    live, cell = np.arange(len(items)), np.tile(np.arange(width), (len(items), 1))
    for i in range(1, longest + 1):
        step = cell + _EDIT * (text[:, i - 1 : i - 1 + width] != table[:, i - 1 : i])
        np.minimum(step[:, :-1], cell[:, 1:] + _EDIT, out=step[:, :-1])
        cell = np.minimum.accumulate(step - steps, axis=1) + steps
        if i in ends:
            for k in np.flatnonzero(size[live] == i).tolist():
                b = int(cell[k].argmin())
                edits, start = divmod(int(cell[k, b]), _EDIT)
                if edits <= most:
                    found[live[k]] = (edits, start, i + b)
        if i in ends or not i % 16:
            keep = (size[live] > i) & (cell.min(axis=1) < over)
            if not keep.all():
                live, cell, table, text = live[keep], cell[keep], table[keep], text[keep]
                if not len(live):
                    break
    return found


def exact_place(item: np.ndarray, region: np.ndarray) -> int:
    """Where the region first holds the item as it is; -1 if nowhere."""
    raw, whole = item.tobytes(), region.tobytes()
    at = whole.find(raw)
    while at % 4 and at >= 0:
        at = whole.find(raw, at + 1)
    return at // 4 if at >= 0 else -1


class _Grams:
    """The items of one gram size and the places of their grams."""

    def __init__(self, q: int, items: list[tuple[int, np.ndarray]], allow: list[int], need: list[int], whole: bool) -> None:
        self.q, self.items, self.whole = q, items, whole
        key = np.concatenate([grams(t, q) for _, t in items])
        count = [len(t) - q + 1 for _, t in items]
        by = np.argsort(key, kind="stable")
        self.item = np.repeat(np.arange(len(items)), count)[by]
        self.pos = np.concatenate([np.arange(c) for c in count])[by]
        self.key, self.first, self.count = np.unique(key[by], return_index=True, return_counts=True)
        self.seen = np.zeros(1 << 22, bool)
        self.seen[self.key >> np.uint64(42)] = True
        self.size = np.array([len(t) for _, t in items], np.int64)
        self.allow, self.need = np.array(allow, np.int64), np.array(need, np.int64)

    def regions(self, text: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(item, first diagonal) of the bands that share enough grams with an item."""
        g = grams(text, self.q)
        hit = np.flatnonzero(self.seen[g >> np.uint64(42)])
        at = np.minimum(np.searchsorted(self.key, g[hit]), len(self.key) - 1)
        true = self.key[at] == g[hit]
        hit, at = hit[true], at[true]
        count = self.count[at]
        entry = np.repeat(self.first[at] - np.cumsum(count) + count, count) + np.arange(int(count.sum()))
        shift = int(self.size.max())
        item, diagonal = self.item[entry], np.repeat(hit, count) - self.pos[entry] + shift
        half = self.allow[item] + 1
        band = np.concatenate((2 * (diagonal // (2 * half)), 2 * ((diagonal + half) // (2 * half)) + 1))
        top = int(band.max(initial=0)) + 1
        code, shared = np.unique(np.concatenate((item, item)) * top + band, return_counts=True)
        item, band = np.divmod(code, top)
        good = shared >= self.need[item]
        item, band = item[good], band[good]
        half = self.allow[item] + 1
        return item, (band >> 1) * 2 * half - half * (band & 1) - shift


class Block:
    """A block of benchmark items with its gram indexes, one for each gram size."""

    def __init__(self, items: list[tuple[int, str]], q: int = Q, rate: float = EDIT_RATE) -> None:
        by: dict[tuple[int, bool], list[tuple[int, np.ndarray, int, int]]] = {}
        code, begin = normalized([t for _, t in items])
        ends = np.append(begin[1:], len(code)) - 1
        for (name, _), a, b in zip(items, begin.tolist(), ends.tolist()):
            n = b - a
            if n:
                by.setdefault((gram_size(n, q, rate), n < q), []).append((name, code[a:b], budget(n, rate), bound(n, q, rate)))
        self.grams = [_Grams(size, [(x[0], x[1]) for x in part], [x[2] for x in part], [x[3] for x in part], whole) for (size, whole), part in sorted(by.items())]

    def _candidates(self, texts: list[str], number: int) -> Iterator[tuple]:
        """(text number, index, item, begin of the region in the text, region, size of the text) of each
        region that may hold an item."""
        text, begin = normalized(texts)
        stop = np.append(begin[1:], len(text)) - 1
        for g in self.grams:
            item, low = g.regions(text)
            if not len(item):
                continue
            length = 2 * (g.allow[item] + 1) + g.size[item]
            if g.whole:  # with the characters around
                low, length = low - 1, length + 2
            a = np.maximum(np.searchsorted(begin, low, side="right") - 1, 0)
            times = np.searchsorted(begin, low + length, side="right") - a  # a band may touch several texts
            item, low, length = (np.repeat(x, times) for x in (item, low, length))
            doc = np.repeat(a, times) + np.arange(len(item)) - np.repeat(np.cumsum(times) - times, times)
            first, last = np.maximum(begin[doc], low), np.minimum(stop[doc], low + length)
            fits = last - first >= g.size[item] - g.allow[item]
            for i, x, n, d, f, e in zip(*(v[fits].tolist() for v in (item, low, length, doc, first, last))):
                region = np.full(n, _END, np.uint32)
                region[f - x : e - x] = text[f:e]
                yield number + d, g, i, x - int(begin[d]), region, e - int(begin[d])

    def match(self, texts: list[str]) -> list[tuple[int, int, int, int, int, int]]:
        """(text number, item id, edits, start, end, item's characters) of the best place per pair."""
        best: dict[tuple[int, int], tuple[int, int, int, int]] = {}
        open_: dict[int, list[tuple]] = {}

        def found(c: tuple, edits: int, start: int, end: int) -> None:
            name, item = c[1].items[c[2]]
            place = (edits, max(0, start + c[3]), min(c[5], end + c[3]), len(item))
            if place < best.get((c[0], name), (1 << 60,)):
                best[c[0], name] = place

        def held() -> Iterator[tuple]:
            first, size = 0, 0
            for i, t in enumerate(texts):
                size += len(t)
                if size >= SLICE_CHARS or i == len(texts) - 1:
                    yield from self._candidates(texts[first : i + 1], first)
                    first, size = i + 1, 0

        for c in held():
            item = c[1].items[c[2]][1]
            if c[1].whole:
                at = exact_place(np.concatenate(([_SPACE], item, [_SPACE])).astype(np.uint32), np.where(c[4] == _END, np.uint32(_SPACE), c[4]))
                at += at >= 0
            else:
                at = exact_place(item, c[4])
            if at >= 0:
                found(c, 0, at, at + len(item))
            elif not c[1].whole and c[1].allow[c[2]]:
                open_.setdefault(int(c[1].allow[c[2]]), []).append(c)
        for most, rows in open_.items():
            rows.sort(key=lambda c: len(c[4]))
            for i in range(0, len(rows), 512):
                part = rows[i : i + 512]
                for c, f in zip(part, banded_alignments([c[1].items[c[2]][1] for c in part], [c[4] for c in part], most)):
                    if f is not None:
                        found(c, *f)
        return sorted((d, i, *v) for (d, i), v in best.items())


def blocks(benchmark: DataFrame, q: int, rate: float, item_col: str, text_col: str, limit: int = BLOCK_CHARS) -> Iterator[Block]:
    """Benchmark blocks of at most ``limit`` characters of text (or one item), fetched one at a time."""
    rows = cut(benchmark.where(F.col(text_col).isNotNull() & F.col(item_col).isNotNull()).select(F.col(item_col).cast("long").alias("item"), F.col(text_col).cast("string").alias("text")))
    held: list[tuple[int, str]] = []
    size = 0
    for r in rows.toLocalIterator():
        if held and size + len(r["text"]) > limit:
            yield Block(held, q, rate)
            held, size = [], 0
        held.append((r["item"], r["text"]))
        size += len(r["text"])
    yield Block(held, q, rate)


def contaminated(docs: DataFrame, benchmark: DataFrame, q: int = Q, rate: float = EDIT_RATE, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", block_chars: int = BLOCK_CHARS) -> DataFrame:
    """One row per (document row, benchmark item) that match: doc_id, item_id, edits, start, end
    (character range in the normalized text), item_chars.

    An item matches where its whole normalized text aligns with at most ``rate`` of its length in
    edits of characters; items shorter than ``q`` must occur as whole words. Of several places the one
    with the fewest edits is told, then the first. Null or empty items and texts match nothing;
    repeated rows are reported once each; repeated items once per block of the benchmark.
    """
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    spark, out = docs.sparkSession, None

    def matcher(held):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in slices(batches, limit=1 << 23):
                ids = b.column("doc_id").to_pylist()
                got = held.value.match(texts_of(b).to_pylist())
                yield pa.RecordBatch.from_arrays([pa.array([ids[m[0]] for m in got], pa.int64()), *(pa.array([m[k] for m in got], pa.int64()) for k in range(1, 6))], names=["doc_id", "item_id", "edits", "start", "end", "item_chars"])

        return run

    for block in blocks(benchmark, q, rate, item_col, item_text_col, block_chars):
        part = rows.mapInArrow(matcher(spark.sparkContext.broadcast(block)), "doc_id long, item_id long, edits long, start long, end long, item_chars long")
        out = part if out is None else out.union(part)
    return out


def decontaminate(docs: DataFrame, benchmark: DataFrame, q: int = Q, rate: float = EDIT_RATE, text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", block_chars: int = BLOCK_CHARS) -> DataFrame:
    """Rows of ``docs`` whose own text matches no benchmark item, with all their columns: each row is
    judged where it is read, whatever its id, without a shuffle. Rows with a null text stay."""
    spark = docs.sparkSession

    def keeper(held):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in slices(batches, text_col, limit=1 << 23):
                clean = np.ones(b.num_rows, bool)
                clean[[m[0] for m in held.value.match(texts_of(b, text_col).to_pylist())]] = False
                yield b.filter(pa.array(clean))

        return run

    for block in blocks(benchmark, q, rate, item_col, item_text_col, block_chars):
        docs = docs.mapInArrow(keeper(spark.sparkContext.broadcast(block)), docs.schema)
    return docs
