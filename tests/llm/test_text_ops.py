import itertools
import math
import random
import re
import zlib

import numpy as np
from walkrank import _tokenizer_assets
import pyarrow as pa
import pytest

from tests.llm.fixtures import frame, rows, texts
from walkrank.llm import decontamination, html_extract, hyperlang, packing, repetition, token_counts, toxicity
from walkrank.llm.text import words_of

WORD = re.compile("[^\\x20\\x09-\\x0D]+")
PIECES = _tokenizer_assets.path("piece_bpe_32k.model")
BPE = _tokenizer_assets.path("word_bpe_49k.json")


def same(x):
    return sorted(x, key=str)


# ---- token counts -------------------------------------------------------------------------------
def test_trie_forward_matches_enumeration():
    score = {"a": -1.0, "b": -1.5, "ab": -1.2, "ba": -2.0, "aba": -3.1, "▁": -0.5}
    endings = token_counts.with_endings(score)
    words = ["".join(p) for n in range(1, 6) for p in itertools.product("abé", repeat=n)]
    got = token_counts.trie_forward(words, endings, -4.0)

    def splits(w):
        if not w:
            yield 0, 0.0
        for k in range(1, len(w) + 1):
            if w[:k] in score:
                n, s = 1, score[w[:k]]
            elif k == 1:
                n = len(w[0].encode())
                s = n * -4.0
            else:
                continue
            for m, t in splits(w[k:]):
                yield n + m, s + t

    for w, (n, best, total) in zip(words, got):
        every = list(splits(w))
        assert best == pytest.approx(max(s for _, s in every))
        assert n == min(m for m, s in every if s > max(t for _, t in every) - 1e-9)
        assert total == pytest.approx(math.log(sum(math.exp(s) for _, s in every)))


def test_token_counts_per_row(spark):
    endings, byte_score = token_counts.endings(PIECES)
    want = []
    for d, t, *_ in rows():
        ws = WORD.findall(t or "")
        got = token_counts.trie_forward(["▁" + w for w in ws], endings, byte_score)
        want.append((d, len(ws), sum(g[0] for g in got), round(sum(g[1] for g in got), 2)))
    out = [(r[0], r[1], r[2], round(r[3], 2)) for r in token_counts.token_counts(frame(spark), PIECES).collect()]
    a, b = same(out), same(want)
    assert [x[:3] for x in a] == [x[:3] for x in b]
    assert all(abs(x[3] - y[3]) < 0.05 for x, y in zip(a, b))
    total = token_counts.terminal_counts(frame(spark), PIECES).selectExpr("sum(n * n_tokens) as t").first()["t"]
    assert total == sum(x[2] for x in want)
    assert token_counts.token_counts(frame(spark, []), PIECES).count() == 0


# ---- packing ------------------------------------------------------------------------------------
def test_packing_round_trip(spark):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(BPE)
    data = [r for r in rows() if r[0] is not None]
    data = [r for i, r in enumerate(data) if r[0] not in [x[0] for x in data[:i]]]
    extra = [(900, "<|endoftext|>x CAN'T I'll  ＡＢ Ａ́ x y İi ΣΑΣ 12½ a<|startoftext|>", None, None, None, None, None, None), (901, "tok " * 9000, None, None, None, None, None, None)]
    got = packing.pack(frame(spark, data + extra), BPE).collect()
    by = {}
    for r in got:
        assert r["length"] == len(r["ids"]) and r["length"] <= 4096 and r["length"] & (r["length"] - 1) == 0
        assert r["ids_crc32"] == zlib.crc32(np.array(r["ids"], "<u4").tobytes()) and r["offset"] == 0
        by.setdefault(r["doc_id"], []).append(r)
    assert len({r["sequence_id"] for r in got}) == len(got)
    for d, t, *_ in data + extra:
        want = [*tok.encode(t or "", add_special_tokens=False).ids, 2]
        pieces = sorted(by[d], key=lambda r: r["start"])
        assert [r["start"] for r in pieces] == [sum(x["length"] for x in pieces[:i]) for i in range(len(pieces))]
        assert [x for r in pieces for x in r["ids"]] == want and pieces[0]["doc_tokens"] == len(want)


def test_word_ids_of_odd_strings():
    from tokenizers import Tokenizer

    tok, r = Tokenizer.from_file(BPE), random.Random(5)
    parts = [*"abzAZéÉàßİıΣσς.,;'’!?-_0912½<|>#日本語ＡＢ\u0301\u00ad\u200b\u1e9e\ufb01", "<|endoftext|>", "'s", "'LL", "..", ".,", "é.", "ß,", "İ.", "e\u0301."]
    texts = [" ".join("".join(r.choice(parts) for _ in range(r.randrange(1, 9))) for _ in range(r.randrange(1, 5))) for _ in range(6000)]
    known = packing.WordIds(BPE)
    for _ in range(2):  # afresh, and remembered
        ids, sizes = known.of(*words_of(pa.array(texts, pa.large_string())))
        at = 0
        for t, n in zip(texts, sizes.tolist()):
            assert ids[at : at + n].tolist() == [*tok.encode(t, add_special_tokens=False).ids, packing.END_ID], t
            at += n


def test_packing_repeats_nulls_and_empty(spark):
    got = packing.pack(frame(spark), BPE, keep_ids=False)
    assert got.selectExpr("sum(length) s").first()["s"] >= len(rows())
    assert got.where("doc_id is null").count() >= 2
    assert packing.pack(frame(spark, []), BPE).count() == 0
    with pytest.raises(ValueError):
        packing.pack(frame(spark), BPE, max_length=100)


# ---- repetition ---------------------------------------------------------------------------------
def test_suffix_array_over_words():
    r = np.random.default_rng(0)
    for alphabet in (1, 2, 5, 100):
        for n in (0, 1, 2, 30, 200):
            s = r.integers(0, alphabet, n)
            order, lcp = repetition.repeats(s)
            w = s.tolist()
            assert order.tolist() == sorted(range(n), key=lambda i: w[i:])
            for k in range(1, n):
                a, b = w[order[k - 1] :], w[order[k] :]
                assert lcp[k] == next((i for i, (x, y) in enumerate(zip(a, b)) if x != y), min(len(a), len(b)))
            for length, left, right in repetition.intervals(lcp, 2):
                assert len({tuple(w[i : i + length]) for i in order[left : right + 1]}) == 1
                assert lcp[left + 1 : right + 1].min() == length
                assert (left == 0 or lcp[left] < length) and (right == n - 1 or lcp[right + 1] < length)


def brute_maximal(w, least):
    """All sequences of at least ``least`` symbols found twice or more that no symbol extends on either side."""
    at = {}
    for i in range(len(w)):
        for j in range(i + least, len(w) + 1):
            at.setdefault(tuple(w[i:j]), []).append(i)
    out = {}
    for x, places in at.items():
        before = {w[i - 1] if i else None for i in places}
        after = {w[i + len(x)] if i + len(x) < len(w) else None for i in places}
        if len(places) > 1 and (len(before) > 1 or None in before) and (len(after) > 1 or None in after):
            out[x] = places
    return out


def test_maximal_repeats_match_brute_force():
    r = np.random.default_rng(3)
    for alphabet in (1, 2, 3, 6):
        for n in (0, 1, 6, 25, 60):
            for least in (1, 3, 5):
                s = r.integers(0, alphabet, n)
                order, lcp = repetition.repeats(s)
                length, place, start, stop = repetition.maximal_repeats(s, order, lcp, least)
                w = s.tolist()
                want = brute_maximal(w, least)
                assert sorted(tuple(w[p : p + k]) for k, p in zip(length.tolist(), place.tolist())) == sorted(want)
                covered = {i for a, b in zip(start.tolist(), stop.tolist()) for i in range(a, b)}
                assert covered == {i for x, places in want.items() for p in places for i in range(p, p + len(x))}


def test_verdict_figures_match_brute_force(spark):
    want = {}
    for d, t, *_ in rows():
        ws = WORD.findall(t or "")
        if len(ws) > 400 or d is None:
            continue
        found = brute_maximal(ws, repetition.MIN_REPEAT)
        covered = {i for x, places in found.items() for p in places for i in range(p, p + len(x))}
        share = sum(len(ws[i]) for i in covered) / max(1, sum(map(len, ws)))
        longest = max(map(len, found), default=0)
        want[d] = (round(share, 6), longest, len(found), share <= repetition.MAX_COVERED and longest <= repetition.MAX_LONGEST)
    got = {r["doc_id"]: r for r in repetition.repetition_rules(frame(spark)).collect()}
    for d, (share, longest, n, fine) in want.items():
        r = got[d]
        assert (r["covered_fraction"], r["longest_repeat"], r["n_maximal_repeats"]) == (share, longest, n), d
        assert r["kept"] == (fine and not r["base_failed"])


def test_repetition_rules_match_brute_force(spark):
    want = []
    for d, t, *_ in rows():
        t = t or ""
        ws = WORD.findall(t)
        windows = [tuple(ws[i : i + 5]) for i in range(len(ws) - 4)]
        marked = {i + j for i, x in enumerate(windows) if windows.count(x) > 1 for j in range(5)} if len(ws) < 2000 else None
        lines, seen, dup = t.split("\n"), set(), 0
        for x in lines:
            if WORD.search(x):
                dup += x in seen
                seen.add(x)
        n_rep = len(marked) if marked is not None else 0
        failed = len(ws) < 10 or 100 * n_rep > 20 * len(ws)
        want.append((d, len(ws), sum(map(len, ws)), sum(c in repetition.SYMBOLS for c in t), dup, n_rep, failed))
    got = repetition.repetition_rules(frame(spark)).collect()
    assert same(tuple(r[:7]) for r in got) == same(want)
    assert all(not r["kept"] for r in got if r["base_failed"])
    for r in got:
        assert sum(e - s for s, e in r["spans"]) == r["n_repeat_words"]  # both count repeats of five words and more
    assert repetition.repetition_rules(frame(spark, [])).count() == 0


def test_verdict_follows_its_limits(spark):
    base = " ".join(f"u{i}" for i in range(400))
    rep = " ".join(f"r{i}" for i in range(40))
    data = [(1, f"{base} {rep} {rep}", *[None] * 6), (2, base, *[None] * 6)]
    kept = {r["doc_id"]: r["kept"] for r in repetition.repetition_rules(frame(spark, data), max_longest=39).collect()}
    assert kept == {1: False, 2: True}
    got = {r["doc_id"]: r for r in repetition.repetition_rules(frame(spark, data)).collect()}
    assert got[1]["kept"] and got[1]["longest_repeat"] == 40 and got[1]["spans"] == [[400, 480]]


def test_repeats_at_the_ends_of_neighbours_stay_apart(spark):
    phrase = "p q r s t"
    data = [(i, f"{phrase} u v w {phrase}", *[None] * 6) for i in range(3)] + [(3, phrase + " x", *[None] * 6), (4, "a " * 30, *[None] * 6), (5, "a " * 30, *[None] * 6)]
    df = frame(spark, data).coalesce(1)
    got = {r["doc_id"]: (r["n_repeat_words"], r["covered_fraction"], r["spans"]) for r in repetition.repetition_rules(df).collect()}
    ends = (10, round(10 / 13, 6), [[0, 5], [8, 13]])
    assert got == {0: ends, 1: ends, 2: ends, 3: (0, 0.0, []), 4: (30, 1.0, [[0, 30]]), 5: (30, 1.0, [[0, 30]])}
    six = {r["doc_id"]: r["n_repeat_words"] for r in repetition.repetition_rules(df, min_repeat=6).collect()}
    assert six == {0: 10, 1: 10, 2: 10, 3: 0, 4: 30, 5: 30}


# ---- language ID --------------------------------------------------------------------------------
def test_language_vectors_are_bound_and_bundled():
    p = hyperlang.Profiles(256)
    v, n = p.vectors(["Ab", "", "12 3", "ab ab"])
    a, b, s = p.letter(ord("a")), p.letter(ord("b")), p.letter(32)
    want = np.roll(s, 2) * np.roll(a, 1) * b + np.roll(a, 2) * np.roll(b, 1).astype(int) * s
    assert (v[0] == want).all() and (v[3] == 2 * want).all() and n.tolist() == [2, 0, 0, 4] and not v[1].any()


def test_language_vectors_of_many_letters_take_bounded_memory():
    import time
    import tracemalloc

    r = np.random.default_rng(7)
    texts_ = ["".join(map(chr, r.integers(0x4E00, 0x9F00, 16).tolist())) for _ in range(10_000)]
    hyperlang.letter_table()
    began = time.process_time()
    hyperlang.Profiles().vectors(texts_)
    took = time.process_time() - began
    p = hyperlang.Profiles()
    tracemalloc.start()
    v, n = p.vectors(texts_)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 300e6 and took < 10  # 2 to 4 seconds on a free machine
    for i in (0, 17, 9999):  # both ways of summing agree
        one, m = hyperlang.Profiles().vectors([texts_[i]])
        assert (one[0] == v[i]).all() and m[0] == n[i] == 16


def test_language_held_out_accuracy(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    languages, proto = hyperlang.train(docs.where(~hyperlang.held_out()))
    got = hyperlang.identify(docs.where(hyperlang.held_out()), languages, proto).withColumnRenamed("doc_id", "d")
    both = got.join(docs, got.d == docs.doc_id).select("lang", "lang_pred").collect()
    assert sum(a == b for a, b in both) > 0.97 * len(both)


def test_language_edges(spark):
    docs = frame(spark)
    languages, proto = hyperlang.train(docs)
    assert languages == ["en", "fr"]
    got = hyperlang.identify(docs, languages, proto).collect()
    assert len(got) == len(rows()) and all(0 <= r["score"] <= 1 for r in got)
    assert all((r["lang_pred"] == "und") == (r["score"] == 0) or r["score"] == 0 for r in got)
    none, empty = hyperlang.train(docs.where("lang is null"))
    assert none == [] and {r["lang_pred"] for r in hyperlang.identify(docs, none, empty).collect()} == {"und"}
    assert hyperlang.identify(frame(spark, []), languages, proto).count() == 0


# ---- toxicity -----------------------------------------------------------------------------------
def test_ordinal_regression_orders_grades():
    r = np.random.default_rng(0)
    data = []
    for _ in range(600):
        g = int(r.integers(0, 3))
        t = {f"n{i}" for i in r.integers(0, 50, int(r.integers(0, 9))).tolist()} | ({"bad"} if g >= 1 else set()) | ({"worst"} if g == 2 else set())
        data.append((sorted(t), g))
    m = toxicity.fit(data)
    s = np.array([sum(m.weights.get(w, 0) for w in t) for t in (["n1"], ["bad"], ["bad", "worst"])])
    p = m.probabilities(s)
    assert (p[:, 0] >= p[:, 1]).all() and ((p > 0.5).sum(axis=1) == [0, 1, 2]).all()
    assert (np.diff(p.sum(axis=1)) > 0).all() and m.thresholds == tuple(sorted(m.thresholds))
    assert toxicity.fit([(["a"], 0)]).weights == {} and toxicity.fit([]).weights == {}


def test_toxicity_on_held_out_rows(spark):
    """Fitted without a quarter of the labelled rows, judged on those."""
    sf = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet").where("toxic is not null")
    out = hyperlang.held_out()
    model = toxicity.fit(toxicity.labelled(docs, labels.where(~out)))
    own = labels.where(out).withColumnRenamed("toxic", "label")
    got = toxicity.score_toxicity(docs.join(own, "doc_id", "left_semi"), model).join(own, "doc_id").select("label", "toxic").collect()
    bad, clean = [r["toxic"] for r in got if r["label"]], [r["toxic"] for r in got if not r["label"]]
    print("held out:", sum(bad), len(bad), sum(clean), len(clean))
    assert sum(bad) > 0.9 * len(bad) and sum(clean) < 0.05 * len(clean)


def test_ordinal_gradient_is_that_of_the_likelihood():
    """The fitted point of a small, unpenalised problem: no step along any coordinate raises the likelihood."""
    r = random.Random(4)
    data = []
    for _ in range(400):
        t = [w for w in "abcd" if r.random() < 0.5]
        score = 1.5 * ("a" in t) + 0.8 * ("b" in t) + r.gauss(0, 1)
        data.append((t, sum(score > x for x in (0.5, 1.5))))
    model = toxicity.fit(data, l1=0.0, l2=0.0, steps=2000, min_rows=1)

    def likelihood(weights, thresholds):
        total = 0.0
        for t, g in data:
            above = [1.0, *(1 / (1 + math.exp(b - sum(weights.get(w, 0.0) for w in t))) for b in thresholds), 0.0]
            total += math.log(max(above[g] - above[g + 1], 1e-12))
        return total

    best = likelihood(model.weights, model.thresholds)
    assert {"a", "b"} <= set(model.weights)
    for step in (-0.05, 0.05):
        for w in model.weights:
            assert likelihood({**model.weights, w: model.weights[w] + step}, model.thresholds) <= best + 1e-6
        for j in range(len(model.thresholds)):
            moved = [b + step * (i == j) for i, b in enumerate(model.thresholds)]
            assert likelihood(model.weights, moved) <= best + 1e-6


def test_toxicity_on_the_table(spark):
    sf = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    model = toxicity.fit(toxicity.labelled(docs, labels))
    got = toxicity.score_toxicity(docs, model).withColumnRenamed("doc_id", "d")
    both = got.join(labels, got.d == labels.doc_id).collect()
    hit = [r["toxic"] for r in both if labels and r[-1] == 1]
    assert sum(hit) > 0.8 * len(hit)
    assert sum(r[3] for r in both if r[-1] == 0) < 0.03 * len(both)
    assert toxicity.score_toxicity(frame(spark), model).count() == len(rows())
    assert toxicity.labelled(frame(spark), labels.where("false")) == []


# ---- decontamination ----------------------------------------------------------------------------
def brute_distance(item, text):
    row = [0] * (len(text) + 1)
    for i, c in enumerate(item, 1):
        new = [i]
        for j, d in enumerate(text, 1):
            new.append(min(row[j - 1] + (c != d), row[j] + 1, new[-1] + 1))
        row = new
    return min(row)


def as_text(t):
    return "".join(map(chr, decontamination.normalized([t or ""])[0][:-1].tolist()))


def brute_normalized(t):
    return " ".join("".join(c.lower() if c.isascii() and c.isalnum() else c if ord(c) >= 128 else " " for c in t).split(" ")).strip(" ")


def test_normalized_texts():
    texts = ["", " \n", "A  b\x00-C. ", "É à\u00a0x", "日本 12%", "z"]
    code, begin = decontamination.normalized(texts)
    stops = [*begin[1:].tolist(), len(code)]
    assert ["".join(map(chr, code[a : e - 1].tolist())) for a, e in zip(begin.tolist(), stops)] == [re.sub(" +", " ", brute_normalized(t)) for t in texts]


def test_banded_alignment():
    r = np.random.default_rng(2)
    for k in (0, 1, 2, 4):
        items = [r.integers(97, 100, n).astype(np.uint32) for n in (12, 13, 9)]
        for _ in range(60):
            text = r.integers(97, 100, 30).astype(np.uint32)
            # bands that together hold every diagonal: the best of them is the distance
            got = {0: [], 1: [], 2: []}
            for low in range(-2 * k - 2, 31, k + 1):
                padded = np.concatenate((np.full(40, 1 << 20), text, np.full(80, 1 << 20))).astype(np.uint32)
                regions = [padded[40 + low : 40 + low + len(x) + 2 * k + 2] for x in items]
                for i, f in enumerate(decontamination.banded_alignments(items, regions, k)):
                    if f:
                        got[i].append((f[0], max(0, f[1] + low), min(30, f[2] + low)))
            for i, x in enumerate(items):
                want = brute_distance(x.tolist(), text.tolist())
                assert (min(got[i])[0] if got[i] else k + 1) == min(want, k + 1)
                if got[i]:
                    e, start, end = min(got[i])
                    assert whole_distance(x.tolist(), text[start:end].tolist()) == e


def whole_distance(a, b):
    row = list(range(len(b) + 1))
    for i, c in enumerate(a, 1):
        new = [i]
        for j, d in enumerate(b, 1):
            new.append(min(row[j - 1] + (c != d), row[j] + 1, new[-1] + 1))
        row = new
    return row[-1]


def test_every_item_has_a_bound():
    for rate in (0.0, 0.06, 0.15, 0.3):
        for n in range(1, 400):
            assert decontamination.gram_size(n, 10, rate) >= 1 and decontamination.bound(n, 10, rate) >= 1


def edited(r, x, k):
    """k edits of characters: changes, insertions and deletions."""
    x = list(x)
    for _ in range(k):
        at = int(r.integers(0, len(x)))
        kind = int(r.integers(0, 3))
        if kind == 0:
            x[at] = "q"
        elif kind == 1:
            x.insert(at, "éx"[int(r.integers(0, 2))])
        else:
            del x[at]
    return "".join(x)


def test_items_of_every_length_are_found(spark):
    r = np.random.default_rng(6)
    letters = list("abcdefgh éö")
    items, data = [], []
    for n in range(10, 61):
        x = re.sub(" +", " ", "".join(r.choice(letters, n))).strip()
        items.append((n, x))
        for k in range(decontamination.budget(len(as_text(x))) + 2):
            pre, post = ("".join(r.choice(letters, int(r.integers(0, 30)))) for _ in range(2))
            data.append((len(data), f"{pre} {edited(r, x, k)} {post}", *[None] * 6))
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = {(g["doc_id"], g["item_id"]): g for g in decontamination.contaminated(frame(spark, data), bench).collect()}
    want = {}
    for d, t, *_ in data:
        text = as_text(t)
        for i, x in items:
            n = as_text(x)
            if len(n) >= decontamination.Q and (e := brute_distance(n, text)) <= decontamination.budget(len(n)):
                want[d, i] = e
    assert len(want) > 100 and {k: g["edits"] for k, g in got.items() if len(as_text(dict(items)[k[1]])) >= decontamination.Q} == want
    for (d, i), g in got.items():
        assert whole_distance(as_text(dict(items)[i]), as_text(data[d][1])[g["start"] : g["end"]]) == g["edits"]


def test_decontamination_matches_brute_force(spark):
    r = np.random.default_rng(4)
    word = lambda: "".join(r.choice(list("aeioustr"), r.integers(2, 7)))
    items = [" ".join(word() for _ in range(n)) for n in (12, 20, 30, 45, 60)] + ["", "Short!", None]
    data = []
    for k in range(60):
        x = list(items[k % 5])
        for _ in range(int(r.integers(0, 25))):
            x[int(r.integers(0, len(x)))] = chr(97 + int(r.integers(0, 26)))
        pre, post = (" ".join(word() for _ in range(int(r.integers(0, 40)))) for _ in range(2))
        data.append((k, f"{pre}, {''.join(x).upper()}! {post}" if k % 3 else pre + "\n" + post, *[None] * 6))
    data += [(100, None, *[None] * 6), (101, "a short, one", *[None] * 6), (102, "ashorter", *[None] * 6), (None, items[0], *[None] * 6)]
    data += [(103, "filler " * 200_000 + items[1], *[None] * 6)]
    bench = spark.createDataFrame(list(enumerate(items)), "item_id long, text string")
    want = {(103, 1, 0)}
    for d, t, *_ in data[:-1]:
        for i, x in enumerate(items):
            if x:
                n, text = as_text(x), as_text(t)
                if len(n) < decontamination.Q:
                    if " " + n + " " in " " + text + " ":
                        want.add((d, i, 0))
                elif (e := brute_distance(n, text)) <= decontamination.budget(len(n)):
                    want.add((d, i, e))
    for block_chars in (1 << 22, 60):
        got = decontamination.contaminated(frame(spark, data), bench, block_chars=block_chars).collect()
        assert {(r["doc_id"], r["item_id"], r["edits"]) for r in got} == want
    assert len(want) > 10
    kept = decontamination.decontaminate(frame(spark, data), bench)
    bad = {d for d, _, _ in want}
    assert sorted(str(r["doc_id"]) for r in kept.collect()) == sorted(str(d) for d, *_ in data if d not in bad)
    assert kept.columns == frame(spark).columns
    assert decontamination.contaminated(frame(spark, data), bench.where("false")).count() == 0
    assert decontamination.contaminated(frame(spark, []), bench).count() == 0


# ---- HTML ---------------------------------------------------------------------------------------
def test_leaf_blocks():
    page = "<body><nav><a href=x>Me<b>nu</b></a></nav><p>A &amp;lt; b<br>c\n\n d<p>E<script>var t='</p>'</script> f<!-- x --><ul><li>1<li>2</ul>tail"
    got = html_extract.leaves(page)
    assert [b.text for b in got] == ["Menu", "A &lt; b c d", "E f", "1", "2", "tail"]
    assert "<nav" in got[0].context and "<nav" not in got[1].context and got[0].link_chars == 4


def test_quotes_delimit_only_after_an_equals_sign():
    page = "<div><p title=it's>It's one</p><p data-x = 'a>b' \"odd>two</p><p class=\"c>d\">three</p></div><p a='x"
    assert [x.text for x in html_extract.leaves(page)][:3] == ["It's one", "two", "three"]
    import time

    began = time.process_time()
    html_extract.leaves("<p " + "a=\"b\" c='d' " * 20_000)
    assert time.process_time() - began < 5


def test_tags_without_an_end_take_no_text_with_them():
    article = "<article><p>The whole article stays.</p></article>"
    texts_of = lambda page: [b.text for b in html_extract.leaves(page)]
    for tag in ("<svg class=i/>", "<svg class='i' />", "<iframe src=x/>", "<svg>", "<template>", "<noscript>", "<title-bar>", "<template-part>", "<script-note>", "<svg-icon name=x>", "<object data=x>"):
        assert texts_of(f"<body>{tag}{article}") == ["The whole article stays."], tag
    assert texts_of("<object data=x>Fallback text</object>" + article) == ["Fallback text", "The whole article stays."]
    assert texts_of("<svg/><p>a</p><svg><text>no</text></svg >" + article) == ["a", "The whole article stays."]
    for tag in ("svg", "iframe", "template", "noscript", "title", "style"):
        assert texts_of(f"<{tag} a='>'><p>no</p></{tag}>{article}") == ["The whole article stays."], tag
    for tag in ("<script>", "<style>", "<title>", "<textarea>", "<!-- "):
        assert texts_of(f"<p>a</p>{tag}{article}") == ["a"], tag


def test_viterbi_is_the_best_path():
    r = np.random.default_rng(0)
    for n in (1, 2, 5):
        rows_ = [(f"f{i}",) for i in range(n)]
        c = html_extract.Chain({f"f{i}": float(r.normal()) for i in range(n)}, r.normal(size=(2, 2)), r.normal(size=2), r.normal(size=2))

        def score(path, n=n, c=c):
            s = c.start[path[0]] + c.end[path[-1]] + sum(c.weights[f"f{i}"] for i in range(n) if path[i])
            return s + sum(c.move[a][b] for a, b in zip(path, path[1:]))

        assert score(c.decode(rows_)) == pytest.approx(max(map(score, itertools.product((0, 1), repeat=n))))


def test_chain_on_held_out_generated_pages():
    chain = html_extract.trained()
    right = total = 0
    for seed in range(5000, 5150):
        f, y = html_extract.labelled_rows(seed)
        right += sum(a == b for a, b in zip(chain.decode(f), y))
        total += len(y)
    assert right > 0.985 * total


def test_extract_pages(spark, sf):
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    got = {r["page_id"]: r for r in html_extract.extract(pages).collect()}
    for r in pages.collect():
        article = re.search(r"<article>(.*?)</article>", r["html"], re.S).group(1)
        want = "\n".join(b.text for b in html_extract.leaves(article))
        assert got[r["page_id"]]["text"] == want and got[r["page_id"]]["n_chars"] == len(want)
    odd = spark.createDataFrame([(1, None, None), (None, "u", ""), (3, "u", "<p"), (4, "u", "plain text only, no tags at all here.")], "page_id long, url string, html string")
    assert html_extract.extract(odd).count() == 4 and html_extract.extract(odd.where("false")).count() == 0


def test_texts_fixture_is_odd_enough():
    assert None in texts() and any(t and len(t) > 20000 for t in texts())
