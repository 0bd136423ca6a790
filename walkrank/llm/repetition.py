"""Repetition rules from a suffix array over the words of each document.

All documents of a slice are sorted together: symbols are (document, word), so suffixes of different
documents never tie. Ranks are doubled (windows of 1, 2, 4, ... words) only for suffixes that still
tie. The ranks of every level give longest common prefixes of neighbours in suffix order by binary
descent. Longest-common-prefix intervals then name the repeated word sequences that cannot be extended to
the right; those that cannot be extended to the left either are the maximal repeats. The union of their
spans and the longest of them decide.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .text import coded, slices, spans_union, texts_of, words_of

#: Fixed values of the verdict.
SYMBOLS = "#*$%&|<>"
MIN_REPEAT = 5
#: Words of the windows that the base figure n_repeat_words counts.
WINDOW = 5
MAX_COVERED = 0.20
MAX_LONGEST = 100


def repeats(symbols: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Suffix order and LCP with the predecessor (0 for the first), for one array of integers.

    Suffixes end where the array ends; a shorter one sorts first.
    """
    n = len(symbols)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    order = np.argsort(symbols, kind="stable")
    sorted_ = symbols[order]
    new = np.concatenate(([True], sorted_[1:] != sorted_[:-1]))
    rank = np.empty(n, np.int64)
    rank[order] = np.flatnonzero(new)[np.cumsum(new) - 1] + 1  # 0 is the empty suffix
    levels, width = [rank], 1
    while True:
        open_ = ~new
        open_[:-1] |= ~new[1:]
        at = np.flatnonzero(open_)
        if not len(at):
            break
        pos = order[at]
        ahead = pos + width
        second = np.where(ahead < n, rank[np.minimum(ahead, n - 1)], 0)
        first = rank[pos]
        by = np.lexsort((second, first))
        pos, first, second = pos[by], first[by], second[by]
        order[at] = pos
        fresh = np.concatenate(([True], (first[1:] != first[:-1]) | (second[1:] != second[:-1])))
        new[at] = fresh
        rank = rank.copy()
        rank[pos] = at[np.flatnonzero(fresh)[np.cumsum(fresh) - 1]] + 1
        levels.append(rank)
        width *= 2
    lcp = np.zeros(n, np.int64)
    tied = np.flatnonzero(np.concatenate(([False], sorted_[1:] == sorted_[:-1])))
    a, b, got = order[tied - 1].copy(), order[tied].copy(), np.zeros(len(tied), np.int64)
    for level in range(len(levels) - 1, -1, -1):
        r, step = levels[level], 1 << level
        fits = np.maximum(a, b) + step <= n
        same = fits & (r[np.minimum(a, n - 1)] == r[np.minimum(b, n - 1)])
        a[same] += step
        b[same] += step
        got[same] += step
    lcp[tied] = got
    return order, lcp


def intervals(lcp: np.ndarray, least: int) -> list[tuple[int, int, int]]:
    """LCP intervals (length, first, last index in suffix order) with length >= ``least``.

    Each names one right-maximal repeated sequence. Only stretches at or above ``least`` are visited.
    """
    out: list[tuple[int, int, int]] = []
    high = np.flatnonzero(lcp >= least)
    if not len(high):
        return out
    for stretch in np.split(high, np.flatnonzero(np.diff(high) > 1) + 1):
        stack: list[tuple[int, int]] = []
        for i, value in zip(stretch.tolist(), lcp[stretch].tolist()):
            left = i - 1
            while stack and stack[-1][0] > value:
                length, left = stack.pop()
                out.append((length, left, i - 1))
            if not stack or stack[-1][0] < value:
                stack.append((value, left))
        end = int(stretch[-1])
        while stack:
            length, left = stack.pop()
            out.append((length, left, end))
    return out


def maximal_repeats(symbols: np.ndarray, order: np.ndarray, lcp: np.ndarray, least: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Maximal repeated sequences of at least ``least`` symbols: (length, first place of one occurrence)
    of each, and (start, stop) of all their occurrences that no longer such sequence contains.

    An interval names a right-maximal sequence; it is maximal if its occurrences have different symbols
    before them too (or one begins the array). Occurrences of a sequence that is not are inside those of
    the longer one, which covers their spans.
    """
    found = intervals(lcp, least)
    none = np.zeros(0, np.int64)
    if not found:
        return none, none, none, none
    length, left, right = (np.array(x, np.int64) for x in zip(*found))
    before = np.where(order > 0, symbols[np.maximum(order - 1, 0)], -1)
    # places in suffix order where the symbol before differs from that of the suffix ahead
    change = np.concatenate(([0], np.cumsum((before[1:] != before[:-1]) | (before[1:] < 0))))
    maximal = change[right] > change[left]
    length, left, right = length[maximal], left[maximal], right[maximal]
    # the innermost interval that holds a suffix gives its span; intervals nest
    best, at, stack = np.zeros(len(order), np.int64), 0, []
    for a, b, n in sorted(zip(left.tolist(), (-right).tolist(), length.tolist())):
        while stack and stack[-1][0] < a:
            end, own = stack.pop()
            best[at : end + 1] = own
            at = max(at, end + 1)
        if stack:
            best[at:a] = stack[-1][1]
        at = a
        stack.append((-b, n))
    while stack:
        end, own = stack.pop()
        best[at : end + 1] = own
        at = max(at, end + 1)
    held = np.flatnonzero(best)
    return length, order[left], order[held], order[held] + best[held]


def _duplicate_lines(text: str) -> int:
    seen: set[str] = set()
    n = 0
    for line in text.split("\n"):
        if line in seen:
            n += 1
        elif line.strip("\x20\x09\x0a\x0b\x0c\x0d"):
            seen.add(line)
    return n


def _judge(min_repeat: int, max_covered: float, max_longest: int, with_spans: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            texts = texts_of(batch)
            offsets, flat = words_of(texts)
            sizes = pc.utf8_length(flat).to_numpy(zero_copy_only=False).astype(np.int64)
            ids, _ = coded(flat)
            n_words = np.diff(offsets)
            rows, n = len(n_words), len(ids)
            doc = np.repeat(np.arange(rows), n_words)
            symbols = doc * (int(ids.max()) + 1 if n else 1) + ids
            order, lcp = repeats(symbols)
            length, place, start, stop = maximal_repeats(symbols, order, lcp, min_repeat)
            start, stop = spans_union(start, stop, doc)
            five = (start, stop) if min_repeat == WINDOW else spans_union(*maximal_repeats(symbols, order, lcp, WINDOW)[2:], doc)
            per_five = np.bincount(doc[five[0]], weights=five[1] - five[0], minlength=rows).astype(np.int64) if len(five[0]) else np.zeros(rows, np.int64)
            cum = np.concatenate(([0], np.cumsum(sizes)))
            chars = cum[offsets[1:]] - cum[offsets[:-1]]
            covered = np.bincount(doc[start], weights=cum[stop] - cum[start], minlength=rows) if len(start) else np.zeros(rows)
            longest, count = np.zeros(rows, np.int64), np.bincount(doc[place], minlength=rows).astype(np.int64)
            np.maximum.at(longest, doc[place], length)
            share = covered / np.maximum(chars, 1)
            strings = texts.to_pylist()
            signs = np.array([sum(t.count(s) for s in SYMBOLS) for t in strings], np.int64)
            lines = np.array([_duplicate_lines(t) for t in strings], np.int64)
            failed = (n_words < 10) | (100 * per_five > 20 * n_words)
            kept = ~failed & (share <= max_covered) & (longest <= max_longest)
            cols = [batch.column("doc_id"), *(pa.array(x) for x in (n_words, chars, signs, lines, per_five, failed, kept, np.round(share, 6), longest, count))]
            names = ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "covered_fraction", "longest_repeat", "n_maximal_repeats"]
            if with_spans:
                own = [[] for _ in range(rows)]
                for s, e in zip(start.tolist(), stop.tolist()):
                    own[doc[s]].append([s - int(offsets[doc[s]]), e - int(offsets[doc[s]])])
                cols.append(pa.array(own, pa.list_(pa.list_(pa.int64()))))
                names.append("spans")
            yield pa.RecordBatch.from_arrays(cols, names=names)

    return run


def repetition_rules(docs: DataFrame, min_repeat: int = MIN_REPEAT, max_covered: float = MAX_COVERED, max_longest: int = MAX_LONGEST, with_spans: bool = True, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of ``docs`` with the base figures, the verdict and, on request, repeat spans
    ([first, end) word numbers of the union of maximal repeats of at least ``min_repeat`` words).

    Kept: base rules hold, repeats cover at most ``max_covered`` of the word characters and the
    longest has at most ``max_longest`` words. Null or blank text: zero words, base failed. Repeated
    rows: one result each. Empty table: no rows.
    """
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    schema = "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, covered_fraction double, longest_repeat long, n_maximal_repeats long"
    return rows.mapInArrow(_judge(min_repeat, max_covered, max_longest, with_spans), schema + (", spans array<array<long>>" if with_spans else ""))
