"""Packing by power-of-two decomposition.

Each document's token sequence is cut into pieces whose lengths are the binary digits of its length
(full ``max_length`` pieces first, then decreasing powers of two). Every piece is a sequence of its
own in the bucket of its length, so no sequence crosses documents and none needs padding. The work is
row-local: no shuffle.
"""

from __future__ import annotations

import gc
import os
import zlib
from collections.abc import Iterator
from functools import lru_cache
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .text import coded, slices, texts_of, words_of

MAX_LENGTH = 4096
END_ID = 2
CACHE_TOKENS = 1 << 22


@lru_cache(maxsize=1)
def _tokenizer(path: str):
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    return Tokenizer.from_file(path)


def _byte_letters() -> dict[int, int]:
    """The byte-level alphabet: printable Latin-1 bytes stand for themselves, others follow from 256."""
    printable = [*range(33, 127), *range(161, 173), *range(174, 256)]
    others = [b for b in range(256) if b not in set(printable)]
    return {b: 256 + i for i, b in enumerate(others)}


_ALPHABET = _byte_letters()


#: A Latin letter and one full stop or comma at the end of a word: the sign is a token group of its own.
_SIGN = r"[A-Za-z\x{C0}-\x{D6}\x{D8}-\x{F6}\x{F8}-\x{12F}\x{131}-\x{24F}][.,]$"


def plain_letters(word: str) -> bool:
    """Latin letters only: one token group, unchanged by Unicode normalization."""
    return word.isalpha() and (word.isascii() or max(word) < "\u0250" and "\u0130" not in word)


def _letters(word: str) -> str:
    """A word of plain letters as the merge model sees it."""
    return word.lower() if word.isascii() else word.lower().encode("utf-8").decode("latin-1").translate(_ALPHABET)


def cores(words: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """Words without a final sign and in ASCII lower case, and the sign cut off (0: none, 1: ".", 2: ",").

    Words that differ only so have the same ids but for the sign's; marks of special tokens stay."""
    cut = pc.match_substring_regex(words, _SIGN)
    core = pc.if_else(cut, pc.utf8_slice_codeunits(words, 0, -1), words)
    plain = pc.and_(pc.string_is_ascii(core), pc.invert(pc.match_substring(core, "<|")))
    sign = np.where(pc.ends_with(words, ".").to_numpy(zero_copy_only=False), 1, 2)
    return pc.if_else(plain, pc.ascii_lower(core), core), np.where(cut.to_numpy(zero_copy_only=False), sign, 0)


class WordIds:
    """Token ids of distinct words, remembered up to a bounded number of ids.

    Exact for tokenizers that drop white space, whose steps never look across it, and to which ASCII
    case does not matter.
    """

    def __init__(self, path: str) -> None:
        self.tokenizer = _tokenizer(path)
        self.signs = [self.tokenizer.encode(x, add_special_tokens=False).ids for x in (".", ",")]
        self.clear()

    def clear(self) -> None:
        self.number: dict[str, int] = {}
        self.ids = np.empty(1 << 16, dtype=np.uint32)
        self.start = np.zeros(1 << 14, dtype=np.int64)
        self.count = np.zeros(1 << 14, dtype=np.int64)
        self.used = 0

    def encode(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of the words one after another, and the number of ids of each."""
        got: list[list[int]] = [[]] * len(words)
        merge, rest = self.tokenizer.model.tokenize, []
        for i, w in enumerate(words):
            if plain_letters(w):
                got[i] = [t.id for t in merge(_letters(w))]
            else:
                rest.append(i)
        for first in range(0, len(rest), 4096):
            part = rest[first : first + 4096]
            for i, e in zip(part, self.tokenizer.encode_batch_fast([words[i] for i in part], add_special_tokens=False)):
                got[i] = e.ids
        sizes = np.fromiter(map(len, got), dtype=np.int64, count=len(got))
        return np.fromiter(chain.from_iterable(got), dtype=np.uint32, count=int(sizes.sum())), sizes

    def lookup(self, words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Where the ids of each of the (distinct) words begin in ``ids``, and how many they are."""
        texts = words.to_pylist()
        if self.used > CACHE_TOKENS:
            self.clear()
        number = self.number
        at = [number.get(w, -1) for w in texts]
        fresh = [w for w, i in zip(texts, at) if i < 0]
        if fresh:
            flat, sizes = self.encode(fresh)
            n = len(number)
            while n + len(fresh) > len(self.start):
                self.start, self.count = (np.concatenate((a, np.zeros_like(a))) for a in (self.start, self.count))
            while self.used + len(flat) >= len(self.ids):
                self.ids = np.concatenate((self.ids, np.empty_like(self.ids)))
            self.ids[self.used : self.used + len(flat)] = flat
            self.start[n : n + len(fresh)] = self.used + np.cumsum(sizes) - sizes
            self.count[n : n + len(fresh)] = sizes
            self.used += len(flat)
            number.update(zip(fresh, range(n, n + len(fresh))))
        at = np.array(at, dtype=np.int64)
        at[at < 0] = np.arange(len(number) - len(fresh), len(number))
        return self.start[at], self.count[at]

    def of(self, offsets: np.ndarray, flat: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of texts given as words (``words_of``), each text closed by END_ID, and their sizes."""
        local, names = coded(flat)
        core, sign = cores(names)
        number, core = coded(core)
        start, count = self.lookup(core)
        start, count, sign = start[number][local], (count[number] + (sign > 0))[local], sign[local]
        total = np.concatenate(([0], np.cumsum(count)))
        ids = self.ids[np.minimum(np.repeat(start - total[:-1], count) + np.arange(total[-1]), len(self.ids) - 1)]
        for k, (one,) in enumerate(self.signs, 1):
            ids[total[1:][sign == k] - 1] = one
        return np.insert(ids, total[offsets[1:]], END_ID), np.diff(total[offsets]) + 1


def binary_pieces(sizes: np.ndarray, most: int = MAX_LENGTH) -> tuple[np.ndarray, np.ndarray]:
    """Row number and length of the pieces of sequences of the given sizes, in order; the lengths are
    powers of two up to ``most``, longest first."""
    full, rest = np.divmod(sizes, most)
    row, bit = np.nonzero((rest[:, None] >> np.arange(most.bit_length() - 2, -1, -1)) & 1)
    rows = np.concatenate((np.repeat(np.arange(len(sizes)), full), row))
    lengths = np.concatenate((np.full(int(full.sum()), most), (most >> 1) >> bit))
    by = np.argsort(rows, kind="stable")
    return rows[by], lengths[by]


def _packer(path: str, most: int, keep_ids: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        gc.disable()  # the remembered words are many and make no cycles
        try:
            yield from cut_up(batches, WordIds(path))  # of this task: idle workers hold no words
        finally:
            gc.enable()

    def cut_up(batches: Iterator[pa.RecordBatch], words: WordIds) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, limit=1 << 22):
            ids, sizes = words.of(*words_of(texts_of(batch)))
            rows, length = binary_pieces(sizes, most)
            stop = np.cumsum(length)
            begin = stop - length
            raw = memoryview(ids.astype("<u4", copy=False)).cast("B")
            crc = np.fromiter((zlib.crc32(raw[a:b]) for a, b in zip((4 * begin).tolist(), (4 * stop).tolist())), np.int64, len(rows))
            first = np.cumsum(sizes) - sizes
            columns = {"doc_id": batch.column("doc_id").take(pa.array(rows)), "start": pa.array(begin - first[rows]), "length": pa.array(length), "ids_crc32": pa.array(crc), "doc_tokens": pa.array(sizes[rows])}
            if keep_ids:
                columns["ids"] = pa.ListArray.from_arrays(pa.array(np.append(begin, len(ids)), pa.int32()), pa.array(ids.astype(np.int64)))
            yield pa.RecordBatch.from_pydict(columns)

    return run


def pack(docs: DataFrame, tokenizer_path: str, max_length: int = MAX_LENGTH, keep_ids: bool = True, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, [ids,] bucket, sequence_id, offset.

    ``max_length`` is a power of two. A null, empty or blank text is the single end id. Repeated rows
    are packed once each, under different sequence ids; a null id stays null; an empty table gives no
    rows. Sequence ids are unique within one evaluation of the result; write it once, then use it.
    """
    if max_length & (max_length - 1) or max_length < 1:
        raise ValueError("max_length must be a power of two")
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    schema = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long" + (", ids array<long>" if keep_ids else "")
    pieces = rows.mapInArrow(_packer(tokenizer_path, max_length, keep_ids), schema)
    return pieces.select(
        "*",
        F.log2("length").cast("int").alias("bucket"),
        F.monotonically_increasing_id().alias("sequence_id"),
        F.lit(0).cast("long").alias("offset"),
    )
