import hashlib
import re

import numpy as np
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

from tests.llm.fixtures import frame, rows
from walkrank.llm import components, fingerprint_index, simhash, suffix_dedup, windows
from walkrank.llm.text import coded, words_of

WORD = re.compile("[^\\x20\\x09-\\x0D]+")
BIG = 1 << 63


def documents(data):
    """Distinct (id, text) documents in the defined order."""
    return sorted({(BIG if d is None else d, t or "") for d, t, *_ in data})


def brute_bytes(docs, width):
    first, out = {}, {}
    for key in docs:
        raw = key[1].encode()
        gone = [False] * len(raw)
        for p in range(len(raw) - width + 1):
            w = raw[p : p + width]
            if w in first:
                gone[p : p + width] = [True] * width
            else:
                first[w] = key
        kept = bytes(b for b, g in zip(raw, gone) if not g)
        spans = sum(g and (i == 0 or not gone[i - 1]) for i, g in enumerate(gone))
        out[key] = (len(raw), sum(gone), spans, hashlib.sha256(kept).hexdigest())
    return out


def brute_words(docs, width):
    first, out = {}, {}
    for key in docs:
        ws = WORD.findall(key[1])
        for p in range(len(ws) - width + 1):
            first.setdefault(tuple(ws[p : p + width]), key)
    for key in docs:
        ws = WORD.findall(key[1])
        gone = [False] * len(ws)
        for p in range(len(ws) - width + 1):
            if first[tuple(ws[p : p + width])] != key:
                gone[p : p + width] = [True] * width
        kept = " ".join(w for w, g in zip(ws, gone) if not g)
        out[key] = (len(ws), sum(gone), hashlib.sha256(kept.encode()).hexdigest())
    return out


def compare(spark_df, data, brute, n):
    got = sorted(tuple(-1 if x is None else x for x in r[: n + 1]) for r in spark_df.collect())
    docs = {k: v for k, v in brute.items()}
    want = sorted((-1 if d is None else d, *docs[(BIG if d is None else d, t or "")]) for d, t, *_ in data)
    assert got == want


def without_id_clash(data):
    """Rows whose ids have one text each (the order of other texts is by hash, not by text)."""
    return [r for r in data if r[0] is not None] + [r for r in data if r[0] is None][:1]


@pytest.mark.parametrize("width,gram", [(100, 32), (20, 8), (9, 4)])
def test_suffix_dedup_matches_brute_force(spark, width, gram):
    data = without_id_clash(rows())
    compare(suffix_dedup.deduplicate(frame(spark, data), width, gram), data, brute_bytes(documents(data), width), 4)


@pytest.mark.parametrize("batches", [1, 2, 4])
@pytest.mark.parametrize("width,gram", [(50, 8), (6, 2)])
def test_index_dedup_matches_brute_force(spark, width, gram, batches):
    data = without_id_clash(rows())
    got = fingerprint_index.deduplicate(frame(spark, data), width, gram, batches, max_runs=1)
    compare(got, data, brute_words(documents(data), width), 3)


@pytest.mark.parametrize("bits", [1, 3])
def test_index_dedup_with_colliding_hashes_matches_brute_force(spark, bits):
    data = without_id_clash(rows())
    got = fingerprint_index.deduplicate(frame(spark, data), 6, 2, 3, max_runs=1, bits=bits)
    compare(got, data, brute_words(documents(data), 6), 3)


@pytest.mark.parametrize("kinds", [1, 3])
def test_suffix_dedup_with_colliding_hashes_matches_brute_force(spark, kinds):
    data = without_id_clash(rows())
    hashes = np.random.default_rng(0).integers(0, 1 << 64, kinds, dtype=np.uint64)[np.arange(256) % kinds]
    compare(suffix_dedup.deduplicate(frame(spark, data), 20, 8, hashes=hashes), data, brute_bytes(documents(data), 20), 4)


def test_dealer_knows_no_repeat_by_hash_alone():
    words = [*"abcdabce", *"abcdabcd", *"abcdabcd"]
    symbols, offsets = np.zeros(24, np.uint64), np.array([0, 8, 16, 24])
    shape = windows.Shape(8, 2)
    dealer = fingerprint_index.VerifyingDealer(1, shape)
    ids, names = coded(pa.array(words, pa.large_string()))
    assert not list(dealer.take(windows.runs_of(symbols, offsets, shape), offsets, ids, names, np.array([1, 2, 3]), np.zeros(3, np.int64)))
    got = windows.unpack(dealer.deal().column("data")[0].as_py())
    assert len(got) == 3 and len({*zip(got["anchor"].tolist(), got["segment"].tolist())}) == 1
    assert not got["known"].any()  # the first one is unequal; the others are verified later


def test_whole_tables_match_brute_force(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    data = [tuple(r) for r in docs.select("doc_id", "text").collect()]
    compare(suffix_dedup.deduplicate(docs, with_text=False), data, brute_bytes(documents(data), 100), 4)
    compare(fingerprint_index.deduplicate(docs, with_text=False), data, brute_words(documents(data), 50), 3)


def test_clean_keeps_columns_and_agrees_with_deduplicate(spark):
    data = without_id_clash(rows())
    docs = frame(spark, data)
    cleaned = suffix_dedup.clean(docs)
    assert cleaned.columns == [*docs.columns, "n_removed"]
    a = sorted((str(r["doc_id"]), r["text"] or "") for r in cleaned.collect())
    b = sorted((str(r["doc_id"]), r["kept_text"]) for r in suffix_dedup.deduplicate(docs).collect())
    assert a == b


def test_empty_tables(spark):
    empty = frame(spark, []).where("false")
    assert suffix_dedup.deduplicate(empty).count() == 0
    assert fingerprint_index.deduplicate(empty).count() == 0
    assert simhash.near_duplicates(empty).count() == 0


def test_two_stage_order_is_the_suffix_array():
    r = np.random.default_rng(0)
    for alphabet in (1, 2, 4, 250):
        for n in (1, 2, 3, 17, 200, 700):
            t = r.integers(0, alphabet, n).astype(np.uint8)
            got = suffix_dedup.two_stage_suffixes(t, n + 8)
            raw = t.tobytes()
            if alphabet == 1 or 0 in t:  # zero bytes tie with the end of the text
                t = t + 1
                got, raw = suffix_dedup.two_stage_suffixes(t, n + 8), t.tobytes()
            assert got.tolist() == sorted(range(n), key=lambda i: raw[i:])
            lcp = suffix_dedup.adjacent_prefix(got, t, suffix_dedup.eight(t), 20)
            for k in range(1, n):
                a, b = raw[got[k - 1] :], raw[got[k] :]
                same = next((i for i, (x, y) in enumerate(zip(a, b)) if x != y), min(len(a), len(b)))
                assert lcp[k] == min(20, same)


def test_runs_cover_every_window_once():
    r = np.random.default_rng(1)
    symbols = r.integers(0, 3, 500).astype(np.uint64)
    offsets = np.array([0, 3, 120, 120, 500])
    shape = windows.Shape(11, 4)
    got = windows.runs_of(symbols, offsets, shape)
    seen = sorted((d, s + i) for d, s, c in zip(got["doc"].tolist(), got["start"].tolist(), got["count"].tolist()) for i in range(c))
    want = [(d, p) for d in range(4) for p in range(offsets[d + 1] - offsets[d] - 10)]
    assert seen == want
    by = {}
    for d, s, c, a in zip(*(got[k].tolist() for k in ("doc", "start", "count", "anchor"))):
        for i in range(c):
            at = offsets[d] + s + i
            by.setdefault(tuple(symbols[at : at + 11].tolist()), set()).add(a)
    assert all(len(v) == 1 for v in by.values())  # equal windows share their anchor


def test_packed_runs_round_trip():
    r = np.zeros(3, windows.RUN)
    r["k1"], r["start"], r["count"], r["known"] = [5, -2, 5], [1, 1 << 40, 7], [3, 2, 1], [0, 1, 0]
    assert windows.unpack(windows.pack(r)).tolist() == r.tolist()
    r["start"] = [1, 2, 3]
    assert windows.unpack(windows.pack(r)).tolist() == r.tolist()


def brute_fingerprint(text):
    ws = WORD.findall("".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))
    if not ws:
        return 0
    k = min(4, len(ws))
    hs = [xxhash.xxh64_intdigest(" ".join(ws[i : i + k]).encode(), 42) for i in range(len(ws) - k + 1)]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def brute_groups(fps):
    parent = list(range(len(fps)))

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in range(len(fps)):
        for j in range(i):
            if (fps[i][1] ^ fps[j][1]).bit_count() <= 4:
                parent[max(find(i), find(j))] = min(find(i), find(j))
    groups = {}
    for i in range(len(fps)):
        groups.setdefault(find(i), []).append(i)
    out = []
    for members in groups.values():
        ids = [fps[i][0] for i in members if fps[i][0] is not None]
        out += [(str(fps[i][0]), f"{fps[i][1]:016x}", min(ids) if ids else None) for i in members]
    return sorted(out, key=str)


@pytest.mark.parametrize("block", [4096, 2])
def test_near_duplicates_match_brute_force(spark, block):
    data = rows()
    got = simhash.near_duplicates(frame(spark, data), block=block).collect()
    want = brute_groups([(d, brute_fingerprint(t)) for d, t, *_ in data])
    assert sorted(((str(r[0]), r[1], r[2]) for r in got), key=str) == want


def test_near_duplicates_whole_table(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    data = docs.select("doc_id", "text").collect()
    got = simhash.near_duplicates(docs).collect()
    assert sorted(((str(r[0]), r[1], r[2]) for r in got), key=str) == brute_groups([(d, brute_fingerprint(t)) for d, t in data])


@pytest.mark.parametrize("block", [4096, 3])
def test_fingerprint_links_find_every_component(spark, block):
    r = np.random.default_rng(3)
    fps = {0, (1 << 64) - 1}
    for _ in range(40):
        c = int(r.integers(0, 1 << 64, dtype=np.uint64))
        for _ in range(4):
            for b in r.choice(64, int(r.integers(0, 6)), replace=False).tolist():
                c ^= 1 << b
            fps.add(c)
    df = spark.createDataFrame([(f - (1 << 64) if f >> 63 else f,) for f in sorted(fps)], "fp long").repartition(4)
    links = [(a & (2**64 - 1), b & (2**64 - 1)) for a, b in simhash.fingerprint_links(df, block=block).collect()]
    assert all((a ^ b).bit_count() <= 4 for a, b in links)
    got = {n & (2**64 - 1): label for n, label in components.components(simhash.fingerprint_links(df, block=block)).collect()}
    want = brute_groups([(i, f) for i, f in enumerate(sorted(fps))])
    a, b = {}, {}
    for i, h, c in want:
        a.setdefault(c, set()).add(int(h, 16))
    for f in fps:
        b.setdefault(got.get(f, ("alone", f)), set()).add(f)
    assert sorted(map(sorted, a.values())) == sorted(map(sorted, b.values()))


def test_pivot_filter_never_discards_a_near_pair():
    r = np.random.default_rng(5)
    a = r.integers(0, 1 << 64, 2000, dtype=np.uint64)
    b = a.copy()
    for _ in range(4):
        b ^= np.uint64(1) << r.integers(0, 64, 2000).astype(np.uint64)
    assert (np.abs(simhash.pivot_table(a) - simhash.pivot_table(b)).max(axis=1) <= 4).all()


def test_components_on_a_long_path_and_a_star(spark):
    links = spark.createDataFrame([(i, i + 1) for i in range(60)] + [(1000, 1000 + i) for i in range(1, 50)] + [(7, 7)], "a long, b long")
    got = dict(components.components(links).collect())
    assert all(got[i] == 0 for i in range(61)) and all(got[1000 + i] == 1000 for i in range(50))


def test_words_split_on_ascii_space_only():
    t = ["\x1c odd \x0b space\x0c end\x1f", "", " a b  c d ", "日本 語"]
    offsets, flat = words_of(pa.array(t, pa.large_string()))
    flat = flat.to_pylist()
    assert [flat[a:b] for a, b in zip(offsets, offsets[1:])] == [WORD.findall(x) for x in t]


def test_clashing_columns_are_ignored(spark):
    docs = frame(spark).withColumn("shard", F.lit(1))
    assert suffix_dedup.deduplicate(docs, with_text=False).count() == len(rows())
