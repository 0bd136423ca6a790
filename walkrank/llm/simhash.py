"""SimHash near-duplicates through pivot distance tables.

Fingerprints at Hamming distance d <= 4 agree in whole in at least ``BANDS - 4`` of ``BANDS`` bit
bands; the keys of all choices of that many bands bring every such pair together in some key group,
exactly. Inside a group each fingerprint has a row of Hamming distances to many reference
fingerprints (pivots). By the triangle inequality two fingerprints within 4 of each other differ by at
most 4 in every coordinate, so pairs with a larger maximum coordinate difference are discarded; the
survivors are verified on the fingerprints themselves. Only a spanning forest of each group's links
leaves the task, so large groups never emit all their pairs.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import components
from .text import cut, slices, texts_of

SHINGLE = 4
MAX_DISTANCE = 4
BANDS = 6
PIVOTS = 32
#: Key groups with more distinct fingerprints are dealt out as pairs of blocks of this size.
BLOCK = 4096


def fingerprint(text: str, shingle: int = SHINGLE) -> int:
    """Majority bits of the XXH64 (seed 42) of all word shingles of the ASCII-lower-cased text."""
    words = text.encode("utf-8", "surrogatepass").lower().split()
    n = len(words)
    if not n:
        return 0
    joined = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), dtype=np.int64, count=n)) + np.arange(n)
    starts = np.concatenate(([0], ends[:-1] + 1))
    k = min(shingle, n)
    h = xxhash.xxh64_intdigest
    hashes = np.fromiter((h(joined[a:b], 42) for a, b in zip(starts[: n - k + 1].tolist(), ends[k - 1 :].tolist())), dtype=np.uint64, count=n - k + 1)
    return majority(hashes)


def majority(hashes: np.ndarray) -> int:
    ones = np.zeros(64, np.int64)
    for first in range(0, len(hashes), 1 << 15):
        part = hashes[first : first + (1 << 15)].astype("<u8")
        ones += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(hashes), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, shingle: int = SHINGLE, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, fp) for every row; fp is the fingerprint as a signed long. Null or blank text: 0."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            fp = np.array([fingerprint(t, shingle) for t in texts_of(b).to_pylist()], dtype=np.uint64)
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(fp.view(np.int64))], names=["doc_id", "fp"])

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return rows.mapInArrow(run, "doc_id long, fp long")


def band_masks(bands: int = BANDS, distance: int = MAX_DISTANCE) -> list[int]:
    """One mask per choice of the bands that must agree."""
    edges = [round(i * 64 / bands) for i in range(bands + 1)]
    masks = [((1 << (b - a)) - 1) << a for a, b in zip(edges, edges[1:])]
    return [sum(c) for c in combinations(masks, bands - distance)]


def pivot_table(fp: np.ndarray, pivots: int = PIVOTS, seed: int = 5) -> np.ndarray:
    """Hamming distances of every fingerprint (a number, or a row of several) to the reference fingerprints."""
    refs = np.random.Generator(np.random.PCG64(seed)).integers(0, 1 << 64, (pivots, *fp.shape[1:]), dtype=np.uint64)
    out = np.empty((len(fp), pivots), dtype=np.int8 if fp.ndim == 1 else np.int16)
    for j, r in enumerate(refs):
        out[:, j] = bits_of(fp ^ r)
    return out


def bits_of(fp: np.ndarray) -> np.ndarray:
    """Bits that are set in every fingerprint."""
    count = np.bitwise_count(fp)
    return count if fp.ndim == 1 else count.sum(axis=1, dtype=np.int16)


class _Forest:
    def __init__(self, n: int) -> None:
        self.root = np.arange(n)

    def find(self, i: int) -> int:
        root = self.root
        while root[i] != i:
            root[i] = root[root[i]]
            i = int(root[i])
        return i

    def link(self, a: np.ndarray, b: np.ndarray) -> list[tuple[int, int]]:
        """Add links; returns those that joined two trees."""
        out = []
        for i, j in zip(a.tolist(), b.tolist()):
            x, y = self.find(i), self.find(j)
            if x != y:
                self.root[max(x, y)] = min(x, y)
                out.append((i, j))
        return out

    def flatten(self) -> np.ndarray:
        while not np.array_equal(up := self.root[self.root], self.root):
            self.root = up
        return self.root


def near_pairs(group: np.ndarray, fp: np.ndarray, distance: int = MAX_DISTANCE, pivots: int = PIVOTS, side: np.ndarray | None = None, known: np.ndarray | None = None) -> tuple[list[int], list[int]]:
    """Links that span the near pairs of each run of equal ``group``; ``side`` (0/1), if given, limits
    pairs to those of different sides. Rows of a group with equal ``known``, neighbours if given, are
    joined already."""
    n = len(fp)
    table = pivot_table(fp, pivots)
    forest, left, right = _Forest(n), [], []
    if known is not None and n:
        forest.root = np.maximum.accumulate(np.where(_starts(group) | _starts(known), np.arange(n), 0))
    root = forest.root
    at, lag = np.arange(n - 1), 1
    while len(at):
        at = at[at + lag < n]
        at = at[group[at] == group[at + lag]]
        live = at if side is None else at[side[at] != side[at + lag]]
        for first in range(0, len(live), 1 << 16):
            i = live[first : first + (1 << 16)]
            i = i[root[i] != root[i + lag]]
            for columns in (slice(0, 4), slice(4, None)):
                i = i[np.abs(table[i, columns] - table[i + lag, columns]).max(axis=1) <= distance] if len(i) else i
            i = i[bits_of(fp[i] ^ fp[i + lag]) <= distance]
            if len(i):
                for a, b in forest.link(i, i + lag):
                    left.append(a)
                    right.append(b)
                root = forest.flatten()
        lag += 1
    return left, right


def _starts(x: np.ndarray) -> np.ndarray:
    """True where a run of equal values starts."""
    return np.concatenate(([True], x[1:] != x[:-1]))


def _group_links(distance: int, pivots: int, paired: bool, words: int = 1, labelled: bool = False):
    """Over rows sorted by group (and label): links inside every group; a group may continue in the next
    batch. A fingerprint of several words is named by their exclusive or, one with a label by that."""

    def solve(keys: np.ndarray, fp: np.ndarray, label: np.ndarray | None, side: np.ndarray | None) -> pa.RecordBatch | None:
        if label is not None:
            # groups of one label have nothing to link
            first = _starts(keys)
            of = np.cumsum(first) - 1
            more = (np.bincount(of, _starts(label) & ~first) > 0)[of]
            keys, fp, label, side = keys[more], fp[more], label[more], None if side is None else side[more]
        a, b = near_pairs(keys, fp, distance, pivots, side, label)
        if not a:
            return None
        signed = label if label is not None else (fp if words == 1 else np.bitwise_xor.reduce(fp, axis=1)).view(np.int64)
        return pa.RecordBatch.from_arrays([pa.array(signed[a]), pa.array(signed[b])], names=["a", "b"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []
        size = 0

        def ready(cols: list[np.ndarray]):
            fp = cols[1] if words == 1 else np.stack(cols[1 : 1 + words], axis=1)
            return solve(cols[0], fp.view(np.uint64), cols[1 + words] if labelled else None, cols[-1] if paired else None)

        for b in batches:
            if not b.num_rows:
                continue
            cols = np.stack([b.column(i).to_numpy(zero_copy_only=False) for i in range(1 + words + labelled + paired)])
            held.append(cols)
            size += cols.shape[1]
            if size < 1 << 16 or cols[0, -1] == held[0][0, 0]:
                continue
            rows = np.concatenate(held, axis=1)
            other = np.flatnonzero(rows[0] != rows[0, -1])
            whole = int(other[-1]) + 1 if len(other) else 0
            if whole and (out := ready([np.ascontiguousarray(x[:whole]) for x in rows])) is not None:
                yield out
            held, size = [rows[:, whole:]], rows.shape[1] - whole
        if held and size:
            rows = np.concatenate(held, axis=1)
            if (out := ready([np.ascontiguousarray(x) for x in rows])) is not None:
                yield out

    return run


def fingerprint_links(distinct: DataFrame, distance: int = MAX_DISTANCE, bands: int = BANDS, pivots: int = PIVOTS, block: int = BLOCK) -> DataFrame:
    """Links (a, b) between distinct fingerprints (column fp) whose components are those of all pairs
    within ``distance``."""
    return links_by_masks(distinct, ("fp",), [(m,) for m in band_masks(bands, distance)], distance, pivots, block)


def links_by_masks(distinct: DataFrame, words: tuple[str, ...], masks: list[tuple[int, ...]], distance: int, pivots: int = PIVOTS, block: int = BLOCK, labelled: bool = False) -> DataFrame:
    """Links (a, b) between distinct fingerprints, each of the columns ``words``, that agree under a mask;
    their components are those of all such pairs within ``distance``. If ``labelled``, fingerprints with
    one value in the column ``label`` are joined already, and links are between such values."""
    signed = lambda m: F.lit(m - (1 << 64) if m >> 63 else m)
    every = F.array(*[F.struct(*[signed(x).alias(w) for x, w in zip(m, words)]) for m in masks])
    seen = [F.col(w).bitwiseAND(F.col(f"mask.{w}")) for w in words]
    own = (*words, "label") if labelled else words
    order = ("key", "label") if labelled else ("key",)
    keyed = distinct.select(*own, F.posexplode(every).alias("which", "mask")).select(F.xxhash64("which", *seen).alias("key"), *own)
    several = F.min("label") != F.max("label") if labelled else F.lit(True)
    sizes = cut(keyed.groupBy("key").agg(F.count("*").alias("n"), several.alias("several")).where(F.col("n") > block))
    plain = keyed if not sizes.count() else keyed.join(sizes.select("key"), "key", "left_anti")

    def solved(rows: DataFrame, paired: bool) -> DataFrame:
        return rows.repartition("key").sortWithinPartitions(*order).mapInArrow(_group_links(distance, pivots, paired, len(words), labelled), "a long, b long")

    links = solved(plain, False)
    if not sizes.where("several").isEmpty():
        # blocks of a hot group meet pairwise, each pair of blocks in a task of its own
        parts = F.ceil(F.col("n") / block).cast("int")
        part = F.pmod(F.xxhash64(*words, F.lit(1)), parts).cast("int")
        met = keyed.join(sizes.where("several"), "key").select("key", *own, part.alias("part"), F.explode(F.sequence(F.lit(0), parts - 1)).alias("other"))
        met = met.select(
            F.xxhash64("key", F.least("part", "other"), F.greatest("part", "other")).alias("key"), *own, F.when(F.col("part") == F.col("other"), 2).otherwise((F.col("part") > F.col("other")).cast("int")).cast("long").alias("side")
        )
        links = links.union(solved(met.where("side = 2").select("key", *own), False)).union(solved(met.where("side < 2"), True))
    return links


def near_duplicates(docs: DataFrame, distance: int = MAX_DISTANCE, shingle: int = SHINGLE, bands: int = BANDS, pivots: int = PIVOTS, block: int = BLOCK, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of ``docs``: doc_id, fingerprint (16 hex digits), component_id (smallest id
    reachable over links of at most ``distance`` differing bits, itself included).

    Null, empty and blank texts share fingerprint zero and link like any other. Null ids take part but
    are never a component's smallest id unless all its ids are null. Repeated rows: one result each.
    Empty table: no rows. Copies are folded into one fingerprint before any pairing.
    """
    prints = cut(fingerprints(docs, shingle, id_col, text_col))
    groups = prints.groupBy("fp").agg(F.min("doc_id").alias("first"))
    labels = components(fingerprint_links(groups.select("fp"), distance, bands, pivots, block))
    groups = groups.join(labels.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "first", F.coalesce("label", "fp").alias("label"))
    smallest = groups.groupBy("label").agg(F.min("first").alias("component_id"))
    of = groups.select("fp", "label").join(smallest, "label").select("fp", "component_id")
    return prints.join(of, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
