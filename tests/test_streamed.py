"""Power iteration of graphs that do not fit a worker: the same rows from files, without rounds of joins."""

import numpy as np
import pytest

from walkrank import queries
from walkrank.graph import Graph
from walkrank.operators import columns, exact, streamed
from walkrank.rounds import Meter, RoundStore


def rows(df):
    return {(r["src"], r["node"]): r["score"] for r in df.collect()}


def same(a, b):
    assert set(a) == set(b)
    assert all(abs(a[k] - b[k]) < 1e-12 for k in a)


@pytest.fixture
def large(monkeypatch):
    monkeypatch.setattr(columns, "MOST_EDGES", 1)


def pairs_graph(spark):
    r = np.random.default_rng(8)
    # two parts that do not meet, and nodes that are both a and b
    pairs = {(int(a) + 100 * k, int(b) + 100 * k + 20) for k in (0, 3) for a, b in r.integers(0, 40, (200, 2)) if a != b + 20}
    pairs = {(a, b) for a, b in pairs if (b, a) not in pairs or a < b}
    return Graph.from_pairs(spark.createDataFrame([(a, b, 1 + (a * b) % 5) for a, b in pairs], "a long, b long, freq long"), 1, "log2p1").stored()


def directed_graph(spark):
    r = np.random.default_rng(9)
    edges = [(int(a), int(b), float(w)) for a, b, w in zip(r.integers(0, 60, 400) * 7 - 100, r.integers(0, 60, 400) * 7 - 100, r.integers(1, 9, 400))]
    return Graph.from_edges(spark.createDataFrame(edges, "src long, dst long, weight double")).stored()


@pytest.mark.parametrize("make", [pairs_graph, directed_graph])
@pytest.mark.parametrize("part_edges", [0, 10**6])
def test_files_equal_the_rounds(spark, monkeypatch, large, make, part_edges):
    monkeypatch.setattr(streamed, "PART_EDGES", part_edges)
    monkeypatch.setattr(streamed, "PRODUCT_BYTES", 1)
    g = make(spark)
    few = g.nodes.orderBy("node").limit(5).union(g.nodes.orderBy("node", ascending=False).limit(5)).union(spark.createDataFrame([(10**6,)], "node long"))
    for iters in (0, 1, 6):
        same(rows(exact.power_iteration(g, few, 0.2, iters)), rows(exact.power_iteration(g, few, 0.2, iters, store=RoundStore())))


def test_tiles_cut_runs():
    # ends 4, 5, 9 with 3, 1 and 4 edges; a tile may begin and end inside a run
    file = (np.arange(8, dtype=np.int32), np.ones(8, np.int32), np.array([4, 5, 9], np.int32), np.array([0, 3, 4, 8]))
    for size in range(1, 9):
        got = np.zeros(10)
        for src, w, to, first in streamed.Files.tiles(file, size):
            assert len(to) == len(first) == len(set(to.tolist())) and first[0] == 0
            got[to] += np.add.reduceat(src * w, first)
        assert got[[4, 5, 9]].tolist() == [3, 3, 22] and got.sum() == 28


def test_large_graphs_shuffle_edges_once(spark, large):
    r = np.random.default_rng(10)
    pairs = {(2 * int(a), 2 * int(b) + 1) for a, b in r.integers(0, 300, (4000, 2))}
    g = Graph.from_pairs(spark.createDataFrame([(a, b, 3) for a, b in pairs], "a long, b long, freq long"), 1, "log2p1").stored()
    few = g.degrees.select("node").orderBy("node").limit(3)
    _ = g.size
    with Meter(spark) as meter:
        assert len(exact.power_iteration(g, few, 0.2, 30).collect()) == 3 * g.nodes.count()
    assert meter.shuffle_bytes < 60 * g.size[1]  # 30 rounds of joins shuffle far more


def test_far_nodes_stay_rows(spark, large):
    chain = [(i, i + 1, 1.0, 1.0, 1) for i in range(60)] + [(i, 1000, 1.0, 1.0, 10**10) for i in range(60)] + [(60, 60, 1.0, 1.0, 1), (1000, 1000, 1.0, 1.0, 1)]
    g = Graph(spark.createDataFrame(chain, "src long, dst long, freq double, weight double, w_int long"))
    got = rows(exact.power_iteration(g, spark.createDataFrame([(0,)], "node long"), 0.2, 60))
    assert {n for _, n in got} == {*range(61), 1000}


def test_dangling_sources_keep_their_start(spark, large):
    g = Graph(spark.createDataFrame([(1, 2, 1.0, 1.0, 1), (1, 3, 1.0, 1.0, 1), (2, 1, 1.0, 1.0, 1)], "src long, dst long, freq double, weight double, w_int long"))
    for few in ([(1,), (3,)], [(3,)]):
        few = spark.createDataFrame(few, "node long")
        same(rows(exact.power_iteration(g, few, 0.2, 4)), rows(exact.power_iteration(g, few, 0.2, 4, store=RoundStore())))


def test_power_whole_takes_no_rounds(spark, sf, large, monkeypatch):
    def moves(graph, key):
        raise AssertionError("rounds of joins")

    monkeypatch.setattr(Graph, "moves", moves)
    total = {}
    for r in queries.QUERIES["ppr_power_whole"](spark, sf).collect():
        total[r["src"]] = total.get(r["src"], 0) + r["score"]
    assert total and all(abs(x - 1) < 1e-3 for x in total.values())
