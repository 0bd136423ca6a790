"""Toxicity severity by cumulative-link ordinal regression on sparse word features.

P(grade > j) = sigmoid(w . x - b_j) for ordered thresholds b_0 < b_1 < ...: one weight vector serves all
thresholds. Weights are not negative: terms are evidence of toxicity, and
their absence is none. Fitted by proximal gradient steps with an L1 penalty on a bounded labelled sample;
the expected severity is the sum of P(grade > j).
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .text import cut, slices, texts_of

#: Bounds of the fit: labelled rows sampled (in expectation) and terms kept.
SAMPLE_ROWS = 8000
MAX_TERMS = 4000
MIN_ROWS_PER_TERM = 5
_WORD = re.compile(r"[^\W\d_]+")


#: A grade counts as reached from this probability on (labels miss some of the toxic rows).
LEAST_PROBABILITY = 0.3
#: Lengths of word beginnings that are features beside the whole words.
STEMS = (4, 5, 6, 7, 8)


def terms(text: str) -> set[str]:
    """Distinct lower-case words, and their longer words' beginnings marked with an asterisk."""
    words = set(_WORD.findall(text.lower()))
    return words.union(*({w[:n] + "*" for w in words if len(w) > n} for n in STEMS))


@dataclass(frozen=True)
class OrdinalModel:
    weights: dict[str, float]
    thresholds: tuple[float, ...]

    def probabilities(self, score: np.ndarray) -> np.ndarray:
        """P(grade > j) for each row and threshold."""
        return 1.0 / (1.0 + np.exp(-np.clip(score[:, None] - np.array(self.thresholds)[None, :], -40, 40)))


#: Distinct telling beginnings from which a toxic row has grade 2 and grade 3.
GRADE_STEPS = (3, 6)


def graded(rows: list[tuple[list[str], int]], min_rows: int = MIN_ROWS_PER_TERM, precision: float = 0.9) -> list[tuple[list[str], int]]:
    """Severity grades for rows labelled 0 or 1: toxic rows rise by how many different telling words
    (in at least ``min_rows`` rows, toxic in ``precision`` of them) they hold, told apart by their first
    four letters."""
    df, high = Counter(), Counter()
    for t, g in rows:
        df.update(t)
        if g:
            high.update(t)
    telling = {t for t, n in high.items() if n >= min_rows and n >= precision * df[t]}
    out = []
    for t, g in rows:
        n = len({w[:4] for w in t if w in telling})
        out.append((t, g + sum(n >= k for k in GRADE_STEPS) if g else 0))
    return out


def fit(rows: list[tuple[list[str], int]], l1: float = 1e-3, l2: float = 1e-5, steps: int = 250, max_terms: int = MAX_TERMS, min_rows: int = MIN_ROWS_PER_TERM) -> OrdinalModel:
    """Fit on (distinct terms, grade) rows. Fewer than two grades: a model that always says grade 0.

    The penalised fit picks the terms; a second fit on those terms alone undoes the shrinkage.
    """
    grades = sorted({g for _, g in rows})
    if len(grades) < 2:
        return OrdinalModel({}, (40.0,))
    y = np.array([grades.index(g) for _, g in rows])
    k = len(grades) - 1
    df, high = Counter(), Counter()
    for t, g in rows:
        df.update(t)
        if g > grades[0]:
            high.update(t)
    rate = float((y > 0).mean())
    gain = {t: (high[t] - rate * n) / (rate * (1 - rate) * n) ** 0.5 for t, n in df.items() if n >= min_rows and high[t] > rate * n}
    vocab = sorted(sorted(gain, key=lambda t: (-gain[t], t))[:max_terms])
    number = {t: i for i, t in enumerate(vocab)}
    lists = [np.array(sorted(number[t] for t in row if t in number), dtype=np.int64) for row, _ in rows]
    r = np.repeat(np.arange(len(rows)), [len(x) for x in lists])
    c = np.concatenate(lists) if lists else np.zeros(0, np.int64)
    above = np.array([(y > j).mean() for j in range(k)])
    b = -np.log(above / (1 - above))
    every = np.arange(len(rows))

    def solve(w: np.ndarray, b: np.ndarray, active: np.ndarray, l1: float, l2: float, steps: int, rate: float) -> tuple[np.ndarray, np.ndarray]:
        """AdaGrad steps on the likelihood of the grade, a difference of adjacent sigmoids."""
        use = active[c]
        rr, cc = r[use], c[use]
        seen_w, seen_b = np.full(len(vocab), 1e-8), np.full(k, 1e-8)
        for _ in range(steps):
            score = np.bincount(rr, weights=w[cc], minlength=len(rows))
            p = 1 / (1 + np.exp(-np.clip(score[:, None] - b, -40, 40)))
            full = np.concatenate((np.ones((len(rows), 1)), p, np.zeros((len(rows), 1))), axis=1)
            mass = np.maximum(full[every, y] - full[every, y + 1], 1e-9)
            d = p * (1 - p)
            up = np.where(y > 0, d[every, np.maximum(y - 1, 0)], 0.0) / mass
            down = np.where(y < k, d[every, np.minimum(y, k - 1)], 0.0) / mass
            g_w = np.bincount(cc, weights=(down - up)[rr] / len(rows), minlength=len(vocab)) + l2 * w
            g_b = np.array([(up * (y - 1 == j) - down * (y == j)).sum() for j in range(k)]) / len(rows)
            seen_w += g_w**2
            seen_b += g_b**2
            step = rate / np.sqrt(seen_w)
            w = (w - step * g_w) * active
            w = np.maximum(w - step * l1, 0)
            b = np.maximum.accumulate(b - rate / np.sqrt(seen_b) * g_b) + np.arange(k) * 1e-6
        return w, b

    w, b = solve(np.zeros(len(vocab)), b, np.ones(len(vocab), bool), l1, 0.0, steps, 0.3)
    w, b = solve(w, b, w != 0, 0.0, l2, 4 * steps, 1.0)
    return OrdinalModel({t: float(x) for t, x in zip(vocab, w) if x}, tuple(float(x) for x in b))


def labelled(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE_ROWS, id_col: str = "doc_id", text_col: str = "text") -> list[tuple[list[str], int]]:
    """(kept terms, grade) of a bounded sample of labelled rows, chosen by a hash of the id.

    Grades: 0 not toxic, 1 toxic; ``graded`` refines them. Rows with a null label are left out.
    Terms are counted on the executors; only the MAX_TERMS most telling ones are kept.
    """
    grade = (F.col("toxic") > 0).cast("int")
    rows = labels.where(f"toxic is not null and {id_col} is not null").select(F.col(id_col).cast("long").alias("id"), grade.alias("grade"))
    total = max(rows.count(), 1)
    chosen = rows.where(F.pmod(F.xxhash64("id"), F.lit(1 << 20)) < int(min(1.0, sample / total) * (1 << 20)))
    texts = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"))

    def extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            yield pa.RecordBatch.from_arrays([b.column("id"), b.column("grade"), pa.array([sorted(terms(t)) for t in texts_of(b).to_pylist()], pa.list_(pa.string()))], names=["id", "grade", "terms"])

    rows = cut(texts.join(F.broadcast(chosen), "id"))
    found = rows.mapInArrow(extract, "id long, grade int, terms array<string>").select(F.explode("terms").alias("term"), (F.col("grade") > 0).cast("int").alias("high"))
    share = rows.agg(F.avg((F.col("grade") > 0).cast("double"))).first()[0]
    if not share or share == 1.0:
        return [([], g) for g in ((0,) if not share else (1,)) if rows.count()]
    n = F.col("n")
    gain = (F.col("high") - share * n) / F.sqrt(share * (1 - share) * n)
    counted = found.groupBy("term").agg(F.count("*").alias("n"), F.sum("high").alias("high")).where(n >= MIN_ROWS_PER_TERM)
    vocabulary = frozenset(r["term"] for r in counted.orderBy(gain.desc(), "term").limit(MAX_TERMS).select("term").collect())

    def known(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            yield pa.RecordBatch.from_arrays([b.column("id"), b.column("grade"), pa.array([sorted(terms(t) & vocabulary) for t in texts_of(b).to_pylist()], pa.list_(pa.string()))], names=["id", "grade", "terms"])

    got = rows.mapInArrow(known, "id long, grade int, terms array<string>").toArrow()
    rows_ = sorted(zip(got.column("id").to_pylist(), got.column("grade").to_pylist(), got.column("terms").to_pylist()))
    return graded([(t, g) for _, g, t in rows_])


def score_toxicity(docs: DataFrame, model: OrdinalModel, least: float = LEAST_PROBABILITY, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of ``docs``: doc_id, severity (expected grade), grade (thresholds passed with
    a probability over ``least``), toxic (grade above 0), p_toxic.

    Null or wordless text scores as an empty feature set. Repeated rows: one result each. Empty table:
    no rows. Whole texts are read.
    """
    weights = model.weights

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        get = weights.get
        for b in slices(batches):
            score = np.array([sum(get(w, 0.0) for w in sorted(terms(t) & weights.keys())) for t in texts_of(b).to_pylist()], dtype=np.float64)
            p = model.probabilities(score)
            grade = (p > least).sum(axis=1)
            yield pa.RecordBatch.from_arrays(
                [b.column("doc_id"), pa.array(np.round(p.sum(axis=1), 6)), pa.array(grade.astype(np.int32)), pa.array(grade > 0), pa.array(np.round(p[:, 0], 6))],
                names=["doc_id", "severity", "grade", "toxic", "p_toxic"],
            )

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return rows.mapInArrow(run, "doc_id long, severity double, grade int, toxic boolean, p_toxic double")
