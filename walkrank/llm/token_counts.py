"""Token counts under a unigram vocabulary by dynamic programming over a trie of pre-tokens.

Distinct pre-tokens of a slice are sorted, which lays them out as a depth-first walk of their trie.
The forward scores of a trie node (best log-probability of any split of that prefix, number of
pieces of that split, and the log-sum over all splits) are computed once and kept on a stack for all
pre-tokens that share the prefix; the terminal's scores are stored with its count. Terminals are
remembered across slices of a worker in a cache of bounded size, so nothing is shuffled for the
per-document counts and memory does not grow with the corpus.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .text import coded, slices, texts_of, words_of

MARK = "▁"
CACHE = 1 << 19


@lru_cache(maxsize=2)
def vocabulary(path: str) -> tuple[dict[str, float], float]:
    """Pieces with log-probabilities, and the score of one fallback byte.

    The public vocabulary lists pieces by rank; they get Zipf probabilities 1 / (rank + 2.7).
    Text that no piece covers is read
    byte by byte, at the score of the rarest piece.
    """
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    plain = [i for i in range(model.get_piece_size()) if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i))]
    total = sum(1.0 / (rank + 2.7) for rank in range(len(plain)))
    score = {model.id_to_piece(i): -math.log((rank + 2.7) * total) for rank, i in enumerate(plain)}
    return score, -math.log((len(plain) + 2.7) * total)


@lru_cache(maxsize=2)
def endings(path: str) -> tuple[dict[str, float | None], float]:
    """Every ending of a piece, with the score of those that are pieces themselves."""
    score, byte_score = vocabulary(path)
    return with_endings(score), byte_score


def with_endings(score: dict[str, float]) -> dict[str, float | None]:
    out: dict[str, float | None] = dict.fromkeys(p[i:] for p in score for i in range(1, len(p)))
    out.update(score)
    return out


def trie_forward(words: list[str], ending: dict[str, float | None], byte_score: float) -> list[tuple[int, float, float]]:
    """(pieces of the best split, its log-probability, log-sum over splits) of each word, in order.

    ``words`` may repeat; work is shared by sorted order. A character that is no piece counts as its
    bytes. Ties between splits go to fewer pieces.
    """
    found: dict[str, tuple[int, float, float]] = {}
    get, exp, log = ending.get, math.exp, math.log
    absent, low = 0.0, float("-inf")  # scores are negative, so 0 marks what ends no piece
    previous = ""
    best, pieces, total = [0.0], [0], [0.0]
    for word in sorted(set(words)):
        shared, most = 0, min(len(word), len(previous))
        while shared < most and word[shared] == previous[shared]:
            shared += 1
        del best[shared + 1 :], pieces[shared + 1 :], total[shared + 1 :]
        for end in range(shared + 1, len(word) + 1):
            top, count, sums = low, 0, []
            for begin in range(end - 1, -1, -1):
                s = get(word[begin:end], absent)
                if s is None:
                    continue
                if s == absent:
                    break
                b = best[begin] + s
                if b > top or b == top and pieces[begin] + 1 < count:
                    top, count = b, pieces[begin] + 1
                sums.append(total[begin] + s)
            if not get(word[end - 1]):  # the character is no piece of its own
                n = len(word[end - 1].encode("utf-8", "surrogatepass"))
                b = best[end - 1] + n * byte_score
                if b > top or b == top and pieces[end - 1] + n < count:
                    top, count = b, pieces[end - 1] + n
                sums.append(total[end - 1] + n * byte_score)
            best.append(top)
            pieces.append(count)
            if len(sums) == 1:
                total.append(sums[0])
            else:
                high = max(sums)
                total.append(high + log(sum([exp(x - high) for x in sums])))
        found[word] = (pieces[-1], best[-1], total[-1])
        previous = word
    return [found[w] for w in words]


def _counter(path: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ending, byte_score = endings(path)
        cache: dict[str, tuple[int, float, float]] = {}
        for batch in slices(batches, limit=1 << 23):
            offsets, flat = words_of(texts_of(batch))
            ids, names = coded(flat)
            names = names.to_pylist()
            fresh = [w for w in names if w not in cache]
            if len(cache) + len(fresh) > CACHE:
                cache.clear()
                fresh = names
            cache.update(zip(fresh, trie_forward([MARK + w for w in fresh], ending, byte_score)))
            table = np.array([cache[w] for w in names], dtype=np.float64).reshape(-1, 3)
            sums = np.zeros((len(ids) + 1, 3))
            np.cumsum(table[ids], axis=0, out=sums[1:])
            per = sums[offsets[1:]] - sums[offsets[:-1]]
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column("doc_id"),
                    pa.array(np.diff(offsets)),
                    pa.array(np.rint(per[:, 0]).astype(np.int64)),
                    pa.array(np.round(per[:, 1], 3)),
                    pa.array(np.round(per[:, 2], 3)),
                ],
                names=["doc_id", "n_pretokens", "n_tokens", "best_logprob", "forward_logprob"],
            )

    return run


def token_counts(docs: DataFrame, vocabulary_path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of ``docs``: doc_id, n_pretokens, n_tokens (pieces of the likeliest split),
    best_logprob, forward_logprob (log-sum over all splits).

    Null or blank text: zeros. Repeated rows and repeated ids: one result each. Null id: kept null.
    Empty table: no rows. Texts of any length are read whole.
    """
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return rows.mapInArrow(_counter(vocabulary_path), "doc_id long, n_pretokens long, n_tokens long, best_logprob double, forward_logprob double")


def terminal_counts(docs: DataFrame, vocabulary_path: str, text_col: str = "text") -> DataFrame:
    """The corpus-wide terminals of the trie: pre-token, count, n_tokens and log-probability.

    Counts are pre-aggregated per map task before one shuffle on the pre-token.
    """
    words = docs.select(F.explode(F.split(F.coalesce(F.col(text_col), F.lit("")), r"[\x20\x09-\x0D]+")).alias("pretoken")).where("pretoken != ''")
    counts = words.groupBy("pretoken").agg(F.count("*").alias("n"))

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ending, byte_score = endings(vocabulary_path)
        for b in batches:
            got = np.array(trie_forward([MARK + w for w in b.column("pretoken").to_pylist()], ending, byte_score), dtype=np.float64).reshape(-1, 3)
            yield pa.RecordBatch.from_arrays([b.column("pretoken"), b.column("n"), pa.array(got[:, 0].astype(np.int64)), pa.array(np.round(got[:, 1], 3))], names=["pretoken", "n", "n_tokens", "best_logprob"])

    return counts.mapInArrow(score, "pretoken string, n long, n_tokens long, best_logprob double")
