import random

import pytest

import corpus_pipeline
from tests.llm.fixtures import words
from walkrank.llm import components, near_copies, simhash

COLUMNS = "doc_id long, text string, lang string, source string, n_chars long"


def documents(spark, data):
    return spark.createDataFrame([(d, t, "en", "s", len(t or "")) for d, t in data], COLUMNS).repartition(3)


def similar(a, b):
    a, b = (set(near_copies.shingles(x or "").tolist()) for x in (a, b))
    return a == b or 5 * len(a & b) >= 4 * len(a | b)


def brute_kept(data):
    """Of each component of similar pairs, the row with the smallest id."""
    label = list(range(len(data)))
    for i in range(len(data)):
        for j in range(i):
            if label[i] != label[j] and similar(data[i][1], data[j][1]):
                old, new = label[i], label[j]
                label = [new if x == old else x for x in label]
    return {min(data[i][0] for i in range(len(data)) if label[i] == x) for x in set(label)}


def copies(seed=3):
    r = random.Random(seed)
    data = []
    for _ in range(25):
        base = words(r, r.randrange(5, 300), 3000)
        data.append(base)
        for _ in range(r.randrange(4)):
            near = list(base)
            for _ in range(r.randrange(1, 2 + len(near) // 25)):
                near[r.randrange(len(near))] = "edit%d" % r.randrange(99)
            data.append(near)
    r.shuffle(data)
    return [(i, " ".join(x)) for i, x in enumerate(data)] + [(900, None), (901, " "), (902, "one"), (903, "One"), (904, "two")]


def test_near_dedup_matches_brute_force(spark):
    data = copies()
    want = brute_kept(data)
    assert 20 < len(want) < len(data) - 10
    got = [r["doc_id"] for r in corpus_pipeline.near_dedup(spark, documents(spark, data), "").collect()]
    assert sorted(got) == sorted(want)


def test_blocks_of_a_large_group_find_the_same(spark):
    data = copies(5)
    kept = near_copies.kept_keys(documents(spark, data), block=2)
    assert {r["k1"] for r in kept.collect()} == brute_kept(data)


def test_near_dedup_of_no_rows(spark):
    assert corpus_pipeline.near_dedup(spark, documents(spark, []), "").count() == 0


def test_rows_without_id_or_with_one_id_are_told_apart(spark):
    r = random.Random(8)
    a, b, c, d = (" ".join(words(r, 60, 3000)) for _ in range(4))
    data = [(None, a), (None, b), (None, a + " "), (7, c), (7, d), (7, c), (3, d)]
    kept = [(x["doc_id"], x["text"].strip()) for x in corpus_pipeline.near_dedup(spark, documents(spark, data), "").collect()]
    assert sorted(kept, key=str) == sorted([(None, a), (None, b), (7, c), (3, d)], key=str)


def test_decontamination_is_by_row(spark, tmp_path):
    r = random.Random(9)
    item, clean, other = (" ".join(words(r, 40, 3000)) for _ in range(3))
    spark.createDataFrame([(1, item)], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    data = [(None, "So: " + item), (None, clean), (5, item + " end"), (5, other), (6, None)]
    kept = corpus_pipeline.benchmark_decontamination(spark, documents(spark, data), str(tmp_path)).collect()
    assert sorted(((x["doc_id"], x["text"]) for x in kept), key=str) == sorted([(None, clean), (5, other), (6, None)], key=str)


def test_short_documents_keep_their_language(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    short = [(-1, "Avec."), (-2, "A."), (-3, "Edrere."), (-4, "Onhaha sh."), (-5, "Zzz xq."), (-6, "..."), (-7, None)]
    found = corpus_pipeline.language_id(spark, docs.select("doc_id", "text", "lang", "source", "n_chars").union(documents(spark, short).selectExpr("doc_id", "text", "cast(null as string)", "source", "n_chars")), sf)
    assert sorted(r["doc_id"] for r in found.where("doc_id < 0").collect()) == [-5, -4, -3, -2, -1]


def test_pack_writes_the_token_ids(spark):
    from walkrank import _tokenizer_assets
    from tokenizers import Tokenizer

    r = random.Random(10)
    data = [(i, " ".join(words(r, 30 + 5 * i, 3000))) for i in range(6)]
    tokenizer = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    got = {}
    for x in sorted(corpus_pipeline.pack(spark, documents(spark, data), "").collect(), key=lambda x: x["start"]):
        assert len(x["ids"]) == x["length"]
        got.setdefault(x["doc_id"], []).extend(x["ids"])
    assert all(got[i][: len(want)] == want for i, t in data for want in [tokenizer.encode(t, add_special_tokens=False).ids]) and len(got) == 6


def test_near_copies_meet_by_their_fingerprints(spark, monkeypatch):
    """Of similar texts only those join whose SimHash fingerprints are within the radius."""
    r = random.Random(11)
    base = words(r, 200, 3000)
    data = [(1, " ".join(base)), (2, " ".join([*base[:-1], "x"])), (3, " ".join(["x", *base])), (4, " ".join(base) + "\n")]
    prints = {i: near_copies.fingerprint(near_copies.shingles(t)) for i, t in data}
    apart = [sum((a ^ b).bit_count() if a ^ b >= 0 else 64 - (~(a ^ b)).bit_count() for a, b in zip(prints[1], prints[i])) for i in (2, 3)]
    assert 0 < min(apart) and max(apart) <= near_copies.RADIUS

    def kept():
        return sorted(x["k1"] for x in near_copies.kept_keys(documents(spark, data)).collect())

    assert kept() == [1]
    monkeypatch.setattr(near_copies, "RADIUS", min(apart) - 1)
    assert 1 in kept() and len(kept()) > 1


def test_members_of_a_large_group_get_few_links(spark, monkeypatch):
    """Each key has links of its own that span its group; what the first keys join is not linked by the others."""
    r = random.Random(12)
    base = words(r, 300, 3000)
    data = []
    for i in range(150):
        near = list(base)
        for _ in range(r.randrange(1, 7)):
            near[r.randrange(len(near))] = "edit%d" % r.randrange(999)
        data.append((i, " ".join(near)))
    data += [(1000 + i, t) for i, t in copies(13)]
    links, found = [], near_copies.components
    monkeypatch.setattr(near_copies, "components", lambda x: links.append(x.count()) or found(x))
    kept = near_copies.kept_keys(documents(spark, data))
    assert {x["k1"] for x in kept.collect()} == brute_kept(data)
    assert sum(links) < 20 * len(data)


@pytest.mark.parametrize("block", [16, 4096])
def test_labelled_fingerprints_are_linked_as_without_labels(spark, block):
    """With a label for what some keys join, the other keys give the same components as all keys at once."""
    r = random.Random(14)
    prints = set()
    for _ in range(4):
        base = r.getrandbits(128)
        for _ in range(60):
            near = base
            for _ in range(r.randrange(2, 24)):
                near ^= 1 << r.randrange(128)
            prints.add(near)
    signed = lambda x: x - (1 << 64) if x >> 63 else x
    pairs = [(signed(x >> 64), signed(x & ((1 << 64) - 1))) for x in prints]
    names = [a ^ b for a, b in pairs]
    masks = near_copies.key_masks()[:24]

    def joined(rows, columns, masks, labelled=False):
        found = simhash.links_by_masks(spark.createDataFrame(rows, columns), ("f1", "f2"), masks, 20, 8, block, labelled)
        return {x["node"]: x["label"] for x in components.components(found).collect()}

    want = joined(pairs, "f1 long, f2 long", masks)
    first = joined(pairs, "f1 long, f2 long", masks[:2])
    label = [first.get(x, x) for x in names]
    last = joined([(*p, x) for p, x in zip(pairs, label)], "f1 long, f2 long, label long", masks[2:], True)
    assert 0 < len(first) and last
    got = [last.get(x, x) for x in label]
    assert len({*zip(got, (want.get(x, x) for x in names))}) == len({*got}) == len({want.get(x, x) for x in names}) < len(names)
