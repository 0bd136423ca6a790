"""Language identification with hyperdimensional letter profiles.

Every letter has a random +1/-1 vector; a trigram is bound by multiplying the twice, once and not
rotated vectors of its letters; a document bundles (adds) its trigram vectors. A language prototype is
the bundle of the unit document vectors of labelled documents; documents are compared with
prototypes by cosine.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .text import slices, texts_of

DIMENSIONS = 1024
#: Bound of the labelled sample per language (in expectation; rows are chosen by a hash of their id).
SAMPLE_PER_LANGUAGE = 1500
UNKNOWN = "und"
_SPACE = 32
#: Cells of the largest table of counts or vectors held at once, and letters whose vectors are remembered.
CELLS = 1 << 22
MOST_LETTERS = 1 << 15


@lru_cache(maxsize=1)
def letter_table() -> np.ndarray:
    """Code point to lower-case letter; everything that is no letter becomes a space."""
    out = np.full(0x110000, _SPACE, dtype=np.int32)
    for c in range(0x110000):
        s = chr(c)
        if s.isalpha():
            out[c] = ord(s.lower()[0])
    return out


def random_signs(codes: np.ndarray, dimensions: int, seed: int) -> np.ndarray:
    """A +1/-1 vector for each number: the bits of a mixed counter (splitmix64)."""
    words = np.arange(-(-dimensions // 64), dtype=np.uint64)
    z = codes[:, None] * np.uint64(0xD1342543DE82EF95) + words * np.uint64(0x9E3779B97F4A7C15) + np.uint64(seed)
    for shift, times in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        z = (z ^ (z >> np.uint64(shift))) * np.uint64(times)
    bits = np.unpackbits((z ^ (z >> np.uint64(31))).astype("<u8").view(np.uint8), axis=1)
    return (2 * bits[:, :dimensions].astype(np.int8) - 1).astype(np.int8)


class Profiles:
    """Document vectors; letter vectors are remembered up to a bounded number."""

    def __init__(self, dimensions: int = DIMENSIONS, seed: int = 11) -> None:
        self.d, self.seed = dimensions, seed
        self.clear()

    def clear(self) -> None:
        self.row: dict[int, int] = {}
        self.table = np.empty((3, 256, self.d), dtype=np.int8)

    def letters(self, codes: np.ndarray) -> np.ndarray:
        """Rows of the (distinct) letters' vectors, which are remembered rotated twice, once and not."""
        if len(self.row) + len(codes) > MOST_LETTERS:
            self.clear()
        fresh = [c for c in codes.tolist() if c not in self.row]
        n = len(self.row)
        while n + len(fresh) > self.table.shape[1]:
            self.table = np.concatenate((self.table, np.empty_like(self.table)), axis=1)
        if fresh:
            v = random_signs(np.array(fresh, dtype=np.uint64), self.d, self.seed)
            for turn in range(3):
                self.table[turn, n : n + len(fresh)] = np.roll(v, 2 - turn, axis=1)
            self.row.update(zip(fresh, range(n, n + len(fresh))))
        return np.fromiter(map(self.row.__getitem__, codes.tolist()), dtype=np.int64, count=len(codes))

    def letter(self, code: int) -> np.ndarray:
        return self.table[2, self.letters(np.array([code]))[0]]

    def bound(self, keys: np.ndarray) -> np.ndarray:
        """Vectors of trigrams: the product of their letters' vectors."""
        parts = [keys >> 42, (keys >> 21) & 0x1FFFFF, keys & 0x1FFFFF]
        codes, number = np.unique(np.concatenate(parts), return_inverse=True)
        a, b, c = self.letters(codes)[number].reshape(3, -1)
        return self.table[0, a] * self.table[1, b] * self.table[2, c]

    def grams(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Distinct trigram keys, and for each trigram occurrence its document and key number."""
        raw = np.frombuffer((" " + " ".join(texts) + " ").encode("utf-32-le", "surrogatepass"), dtype="<u4")
        sizes = np.fromiter(map(len, texts), dtype=np.int64, count=len(texts))
        doc = np.concatenate(([0], np.repeat(np.arange(len(texts)), sizes + 1)))
        code = letter_table()[raw]
        keep = np.concatenate(([True], (code[1:] != _SPACE) | (code[:-1] != _SPACE)))
        code, doc = code[keep], doc[: len(keep)][keep]
        middle = np.flatnonzero(code[1:-1] != _SPACE) + 1 if len(code) > 2 else np.zeros(0, np.int64)
        present = np.flatnonzero(np.bincount(code))
        small = np.zeros(int(present[-1]) + 1, np.int64)
        small[present] = np.arange(len(present))
        k, a = small[code].astype(np.int64), len(present)
        dense = (k[middle - 1] * a + k[middle]) * a + k[middle + 1]
        if a**3 <= 1 << 23:
            used = np.bincount(dense, minlength=a**3) > 0
            number = (np.cumsum(used) - 1)[dense]
            keys = np.flatnonzero(used)
        else:
            keys, number = np.unique(dense, return_inverse=True)
        keys = (present[keys // (a * a)] << 42) | (present[(keys // a) % a] << 21) | present[keys % a]
        return keys, doc[middle], number

    def vectors(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Bundled vectors (float32), and the number of trigrams of each text. Memory is bounded by
        ``CELLS`` whatever the letters: either the trigrams of many texts recur, and counts times vectors
        are summed at once, or the vectors of their occurrences are."""
        keys, doc, number = self.grams(texts)
        out = np.zeros((len(texts), self.d), dtype=np.float32)
        width = max(64, min(8192, CELLS // max(len(texts), 1)))
        if len(texts) * len(keys) <= 16 * len(doc) or len(texts) == 1:
            for first in range(0, len(keys), width):
                part = keys[first : first + width]
                inside = (number >= first) & (number < first + len(part))
                counts = np.bincount(doc[inside] * len(part) + number[inside] - first, minlength=len(texts) * len(part))
                out += counts.reshape(len(texts), -1).astype(np.float32) @ self.bound(part).astype(np.float32)
        else:
            step = max(1, CELLS // self.d)
            for first in range(0, len(doc), step):
                own = doc[first : first + step]
                edge = np.flatnonzero(np.concatenate(([True], own[1:] != own[:-1])))
                out[own[edge]] += np.add.reduceat(self.bound(keys[number[first : first + step]]), edge, axis=0, dtype=np.int32)
        return out, np.bincount(doc, minlength=len(texts))


def _unit(v: np.ndarray) -> np.ndarray:
    return v / np.maximum(np.linalg.norm(v, axis=-1, keepdims=True), 1e-12)


def train(docs: DataFrame, dimensions: int = DIMENSIONS, sample: int = SAMPLE_PER_LANGUAGE, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> tuple[list[str], np.ndarray]:
    """Languages and their prototypes from a bounded sample of the labelled rows of ``docs``.

    About ``sample`` rows per language, chosen by a hash of the id; rows without text or label give
    nothing. No labelled row: no languages.
    """
    rows = docs.select(F.col(id_col).cast("string").alias("id"), F.col(text_col).cast("string").alias("text"), F.col(lang_col).cast("string").alias("lang"))
    sizes = {r["lang"]: r["n"] for r in rows.where("lang is not null").groupBy("lang").agg(F.count("*").alias("n")).collect()}
    if not sizes:
        return [], np.zeros((0, dimensions))
    share = F.coalesce(F.create_map(*[F.lit(x) for k, n in sorted(sizes.items()) for x in (k, min(1.0, sample / n))])[F.col("lang")], F.lit(0.0))
    chosen = rows.where("lang is not null and text is not null").where(F.pmod(F.xxhash64("id"), F.lit(1 << 20)) < share * (1 << 20))

    def bundle(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        profiles, sums = Profiles(dimensions), {}
        for b in slices(batches):
            v, n = profiles.vectors(texts_of(b).to_pylist())
            v = _unit(v)
            for i, lang in enumerate(b.column("lang").to_pylist()):
                if n[i]:
                    sums[lang] = sums.get(lang, 0) + v[i].astype(np.float64)
        for lang, v in sums.items():
            yield pa.RecordBatch.from_arrays([pa.array([lang]), pa.array([np.round(v, 6).tolist()])], names=["lang", "v"])

    parts = chosen.repartition(16, "id").mapInArrow(bundle, "lang string, v array<double>").collect()
    total = {k: np.zeros(dimensions) for k in sorted(sizes)}
    for r in sorted(parts, key=lambda r: (r["lang"], r["v"])):
        total[r["lang"]] += np.array(r["v"])
    langs = [k for k, v in total.items() if v.any()]
    return langs, _unit(np.array([total[k] for k in langs])) if langs else np.zeros((0, dimensions))


def _predict(languages: list[str], prototypes: np.ndarray):
    shape, base = prototypes.shape[1], prototypes.astype(np.float32)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        profiles = Profiles(shape)
        for b in slices(batches):
            v, n = profiles.vectors(texts_of(b).to_pylist())
            pred, score, margin = [UNKNOWN] * len(n), np.zeros(len(n)), np.zeros(len(n))
            if languages:
                cos = _unit(v) @ base.T
                best = cos.argmax(axis=1)
                ranked = np.sort(cos, axis=1)
                some = n > 0
                score[some] = np.clip(ranked[some, -1], 0, 1)
                margin[some] = (ranked[some, -1] - ranked[some, -2]) if len(languages) > 1 else ranked[some, -1]
                pred = [languages[i] if ok else UNKNOWN for i, ok in zip(best, some)]
            own = [b.column(i) for i in range(b.num_columns)]
            yield pa.RecordBatch.from_arrays([*own, pa.array(pred, pa.string()), pa.array(np.round(score, 6)), pa.array(np.round(margin, 6))], names=[*b.schema.names, "lang_pred", "lang_score", "lang_margin"])

    return run


def label(docs: DataFrame, languages: list[str], prototypes: np.ndarray) -> DataFrame:
    """Documents (doc_id, text, lang, source, n_chars) with lang_pred, lang_score and lang_margin added."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang"), F.col("source").cast("string").alias("source"), F.col("n_chars").cast("long").alias("n_chars"))
    return rows.mapInArrow(_predict(languages, prototypes), "doc_id long, text string, lang string, source string, n_chars long, lang_pred string, lang_score double, lang_margin double")


def identify(docs: DataFrame, languages: list[str], prototypes: np.ndarray, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of ``docs``: doc_id, lang_pred, score (best cosine, 0 to 1) and margin over the
    second best. ``und`` with score 0 where the text is null or has no letter, or nothing was learned.
    Ties go to the first language in sorted order. Repeated rows: one result each.
    """
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    found = rows.mapInArrow(_predict(languages, prototypes), "doc_id long, text string, lang_pred string, lang_score double, lang_margin double")
    return found.select("doc_id", "lang_pred", F.col("lang_score").alias("score"), F.col("lang_margin").alias("margin"))


def held_out(id_col: str = "doc_id"):
    """Rows that are never learned from: crc32 of the id as text leaves 2 modulo 4."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % 4 == 2, F.lit(False))
