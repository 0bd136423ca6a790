"""Near copies by the Jaccard similarity of word shingles.

SimHash fingerprints of ``BITS`` bits, taken over the set of shingles, bring pairs together: those that
agree in one of ``KEYS`` choices of ``KEY_BITS`` bits meet, pivot distance tables and then the Hamming
distance discard pairs that differ in more than ``RADIUS`` bits (see ``simhash``). Inside the
components of the surviving links every pair is checked on the whole sets of shingle hashes, so no pair
below the similarity is ever linked. A pair of similarity 0.8 differs in about 19 of 128 bits, with a
deviation of 4, and is missed with a chance of some tenths of a percent; more alike pairs far less.
Pairs already joined by earlier links are skipped; large groups are dealt out as pairs of blocks.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import components
from .simhash import _Forest, links_by_masks, majority
from .text import cut, keyed, release, slices, texts_of

SHINGLE = 5
#: Least similarity, as a fraction of whole numbers.
LEAST = (4, 5)
#: Words of 64 bits in a fingerprint.
WORDS = ("f1", "f2")
BITS = 64 * len(WORDS)
KEYS, KEY_BITS, RADIUS, PIVOTS = 128, 14, 32, 8
#: Keys of the first pass, which joins most of a large group; the others link only what is still apart.
FIRST_KEYS = 8
#: Key groups with more members are dealt out as pairs of blocks of this size.
BLOCK = 512
#: Shingles that a block holds, on average over the blocks of a group.
BLOCK_SIZE = 1 << 20
_TIMES = np.array([1, 0x9E3779B97F4A7C15], dtype=np.uint64)


def key_masks() -> list[tuple[int, ...]]:
    """The bits of each key, word by word."""
    r = np.random.Generator(np.random.PCG64(11))
    return [tuple(sum(1 << int(x % 64) for x in own if x // 64 == w) for w in range(len(WORDS))) for own in (r.choice(BITS, KEY_BITS, replace=False) for _ in range(KEYS))]


def shingles(text: str, width: int = SHINGLE) -> np.ndarray:
    """Sorted distinct XXH64 hashes of all runs of ``width`` words of the ASCII-lower-cased text (of all
    its words, where it has fewer)."""
    words = text.encode("utf-8", "surrogatepass").lower().split()
    n = len(words)
    if not n:
        return np.zeros(0, np.uint64)
    joined = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), dtype=np.int64, count=n)) + np.arange(n)
    starts = np.concatenate(([0], ends[:-1] + 1))
    k = min(width, n)
    h = xxhash.xxh64_intdigest
    return np.unique(np.fromiter((h(joined[a:b]) for a, b in zip(starts[: n - k + 1].tolist(), ends[k - 1 :].tolist())), dtype=np.uint64, count=n - k + 1))


def name_of(own: np.ndarray) -> int:
    """A set's number: equal sets have equal ones."""
    return int(np.frombuffer(xxhash.xxh64_digest(own.tobytes()), "<i8")[0])


def fingerprint(own: np.ndarray) -> tuple[int, ...]:
    """The set's SimHash, as signed words; zero of an empty set."""
    out = []
    for k in _TIMES:
        x = own * k
        out.append(majority(x if k == 1 else x ^ (x >> np.uint64(29))))
    return tuple(x - (1 << 64) if x >> 63 else x for x in out)


def _prints(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in slices(batches):
        sets = [shingles(t) for t in texts_of(b).to_pylist()]
        prints = [fingerprint(x) for x in sets]
        cols = [b.column("k1"), b.column("k2"), *(pa.array(x, pa.int64()) for x in ([name_of(x) for x in sets], [len(x) for x in sets], *([p[w] for p in prints] for w in range(len(WORDS)))))]
        yield pa.RecordBatch.from_arrays(cols, names=["k1", "k2", "node", "size", *WORDS])


def _sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in slices(batches):
        sets = [shingles(t) for t in texts_of(b).to_pylist()]
        yield pa.RecordBatch.from_arrays([pa.array([name_of(x) for x in sets], pa.int64()), pa.array([x.tobytes() for x in sets], pa.binary())], names=["node", "own"])


def similar_links(sets: list[np.ndarray], side: np.ndarray | None = None) -> tuple[list[int], list[int]]:
    """Links that span all pairs of similarity ``LEAST`` or more; ``side`` (0/1), if given, limits pairs
    to those of different sides. No set is empty."""
    size = np.array([len(x) for x in sets])
    begin = np.concatenate(([0], np.cumsum(size)[:-1]))
    _, number = np.unique(np.concatenate(sets), return_inverse=True)
    forest, left, right = _Forest(len(sets)), [], []
    mark = np.zeros(int(number.max()) + 1, np.int64)
    up, down = LEAST
    for i in range(len(sets) - 1):
        root = forest.flatten()
        others = root[i + 1 :] != root[i]
        if side is not None:
            others &= side[i + 1 :] != side[i]
        if not others.any():
            continue
        j = np.flatnonzero(others) + i + 1
        own = number[begin[i] : begin[i] + size[i]]
        mark[own] = 1
        common = np.add.reduceat(mark[number[begin[i + 1] :]], begin[i + 1 :] - begin[i + 1])[j - i - 1]
        mark[own] = 0
        j = j[common * down >= up * (size[i] + size[j] - common)]
        if len(j):
            forest.link(np.full(len(j), i), j)
            left += [i] * len(j)
            right += j.tolist()
    return left, right


def _solve(table: pa.Table) -> pa.Table:
    node = table.column("node").to_numpy()
    side = table.column("side").to_numpy()
    a, b = similar_links([np.frombuffer(x.as_py(), np.uint64) for x in table.column("own")], None if (side == 2).all() else side)
    return pa.table({"a": pa.array(node[a], pa.int64()), "b": pa.array(node[b], pa.int64())})


def near_fingerprints(distinct: DataFrame) -> DataFrame:
    """(fp, key) for fingerprints (columns ``WORDS``): fp is the words' exclusive or, key is the same for all
    that are linked.

    Each key has links that span its groups, so with all keys at once a member of a large group would
    get up to ``KEYS`` of them. A few keys go first; fingerprints that they join count as one for the rest.
    """
    masks = key_masks()
    name = F.col(WORDS[0]).bitwiseXOR(F.col(WORDS[1]))
    own = distinct.select(*WORDS, name.alias("fp"))
    first = cut(links_by_masks(distinct, WORDS, masks[:FIRST_KEYS], RADIUS, PIVOTS))
    release(distinct.sparkSession)
    labels = components(first).withColumnRenamed("node", "fp")
    labelled = cut(own.join(labels, "fp", "left").select(*WORDS, F.coalesce("label", "fp").alias("label")))
    del first, labels
    release(distinct.sparkSession)
    rest = cut(links_by_masks(labelled, WORDS, masks[FIRST_KEYS:], RADIUS, PIVOTS, labelled=True))
    release(distinct.sparkSession)
    joined = labelled.select(name.alias("fp"), "label").join(components(rest).select(F.col("node").alias("label"), F.col("label").alias("last")), "label", "left")
    return cut(joined.select("fp", F.coalesce("last", "label").alias("key")).distinct())


def links(groups: DataFrame, rows: DataFrame, block: int = BLOCK) -> DataFrame:
    """Links (a, b) between sets whose components are those of all similar pairs whose fingerprints meet."""
    groups = groups.where("size > 0").select("node", "size", "first", *WORDS, F.col(WORDS[0]).bitwiseXOR(F.col(WORDS[1])).alias("fp"))
    near = near_fingerprints(groups.select(*WORDS).distinct())
    release(rows.sparkSession)
    keyed_sets = groups.join(near, "fp").select("node", "size", "key")
    shared = keyed_sets.groupBy("key").agg(F.count("*").alias("n"), F.sum("size").alias("total")).where("n > 1")
    shared = shared.select("key", F.greatest(F.ceil(F.col("n") / block), F.ceil(F.col("total") / BLOCK_SIZE)).cast("int").alias("parts"))
    members = cut(keyed_sets.join(shared, "key").select("key", "parts", "node"))
    del near, keyed_sets, shared
    release(rows.sparkSession)
    texts = rows.join(groups.join(members.select("node").distinct(), "node", "left_semi").select("first.k1", "first.k2"), ["k1", "k2"], "left_semi")
    sets = texts.select("text").mapInArrow(_sets, "node long, own binary").dropDuplicates(["node"])
    # blocks of a large group meet pairwise, each pair of blocks in a group of its own
    met = members.withColumn("own_part", F.pmod(F.xxhash64("node", F.lit(1)), F.col("parts")).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    low, high = F.least("own_part", "other"), F.greatest("own_part", "other")
    side = F.when(F.col("own_part") == F.col("other"), 2).otherwise((F.col("own_part") > F.col("other")).cast("int")).cast("long")
    met = met.select(F.xxhash64("key", low, high).alias("key"), "node", side.alias("side"))
    return met.join(sets, "node").select("key", "node", "side", "own").groupBy("key").applyInArrow(_solve, "a long, b long")


def kept_keys(docs: DataFrame, block: int = BLOCK, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(k1, k2) as of ``keyed``: the smallest of each group of near copies. Texts without words are
    copies of one another."""
    rows = keyed(docs, id_col, text_col)
    prints = cut(rows.mapInArrow(_prints, "k1 long, k2 long, node long, size long, f1 long, f2 long"))
    groups = cut(prints.groupBy("node").agg(F.min(F.struct("k1", "k2")).alias("first"), F.first("size").alias("size"), *[F.first(w).alias(w) for w in WORDS]))
    del prints
    release(docs.sparkSession)
    found = cut(links(groups, rows, block))
    release(docs.sparkSession)
    labels = components(found)
    labelled = groups.join(labels, "node", "left").select("first", F.coalesce("label", "node").alias("label"))
    return labelled.groupBy("label").agg(F.min("first").alias("first")).select("first.k1", "first.k2")
