"""Exact iterations by columns against the rounds of joins, and the disk that they leave alone."""

import numpy as np
import pytest

from walkrank.graph import Graph
from walkrank.operators import columns, exact
from walkrank.rounds import Meter, RoundStore


def rows(df):
    return {(r["src"], r["node"]): r["score"] for r in df.collect()}


def same(a, b):
    assert set(a) == set(b)
    assert all(abs(a[k] - b[k]) < 1e-12 for k in a)


@pytest.fixture(scope="module")
def graph(spark):
    r = np.random.default_rng(3)
    pairs = [(int(a), int(b), float(w)) for a, b, w in zip(r.integers(0, 60, 500) * 7 - 100, r.integers(0, 60, 500) * 7 - 100, r.integers(1, 9, 500))]
    # node 9999 is met but leads nowhere
    return Graph.from_edges(spark.createDataFrame([*pairs, (-100, 9999, 2.0)], "src long, dst long, weight double").where("dst != 9999")).stored()


@pytest.mark.parametrize("iters", [0, 1, 7])
def test_columns_equal_the_rounds(spark, graph, iters, monkeypatch):
    few = spark.createDataFrame([(-100,), (-93,), (5,), (-100,)], "node long")  # 5 is no node
    rounds = RoundStore()
    same(rows(exact.power_iteration(graph, few, 0.2, iters)), rows(exact.power_iteration(graph, few, 0.2, iters, store=rounds)))
    want = rows(exact.dynamic_programming(graph, 0.2, iters, store=rounds))
    same(rows(exact.dynamic_programming(graph, 0.2, iters)), want)
    monkeypatch.setattr(columns, "MOST_EDGES", 1)
    same(rows(exact.dynamic_programming(graph, 0.2, iters)), want)


def test_narrow_and_wide_columns_agree():
    r = np.random.default_rng(4)
    start, end, alpha = r.integers(0, 50, 900), r.integers(0, 80, 900), r.random(900)
    dense = np.zeros((80, 80))
    np.add.at(dense, (end, start), alpha)
    moves = columns.Moves(start, end, alpha)
    for width in (1, columns.WIDE - 1, columns.WIDE, 300):
        state = r.random((len(moves.nodes), width))
        want = (dense[np.ix_(moves.nodes, moves.nodes)]) @ state
        assert np.allclose(moves.spread(state), want)


def test_parts_of_a_graph_are_solved_alone():
    r = np.random.default_rng(5)
    start, end = r.integers(0, 20, 300), r.integers(0, 20, 300)
    both = columns.Moves(*(np.concatenate([x + 100 * k for k in range(4)]) for x in (start, end)), np.tile(r.random(300), 4))
    own = np.searchsorted(both.nodes, [105, 117])
    near, few = both.around(own, 9)
    assert len(near.nodes) < len(both.nodes) / 2 and near.nodes[few].tolist() == [105, 117]
    whole, alone = both.iterate(own, 0.2, 9), near.iterate(few, 0.2, 9)
    at = np.searchsorted(both.nodes, near.nodes)
    assert np.allclose(whole[at], alone) and not np.delete(whole, at, 0).any()


def test_dangling_nodes_keep_mass_but_have_no_column(spark):
    g = Graph(spark.createDataFrame([(1, 2, 1.0, 1.0, 1), (1, 3, 1.0, 1.0, 1), (2, 1, 1.0, 1.0, 1)], "src long, dst long, freq double, weight double, w_int long"))
    few = spark.createDataFrame([(1,), (3,)], "node long")
    same(rows(exact.power_iteration(g, few, 0.2, 4)), rows(exact.power_iteration(g, few, 0.2, 4, store=RoundStore())))
    same(rows(exact.dynamic_programming(g, 0.2, 4)), rows(exact.dynamic_programming(g, 0.2, 4, store=RoundStore())))


def test_far_nodes_stay_rows(spark):
    # every step along the chain loses a factor of 1e-9, so products leave the range of doubles
    chain = [(i, i + 1, 1.0, 1.0, 1) for i in range(60)] + [(i, 1000, 1.0, 1.0, 10**9) for i in range(60)] + [(60, 60, 1.0, 1.0, 1), (1000, 1000, 1.0, 1.0, 1)]
    g = Graph(spark.createDataFrame(chain, "src long, dst long, freq double, weight double, w_int long"))
    got = rows(exact.power_iteration(g, spark.createDataFrame([(0,)], "node long"), 0.2, 60))
    assert {n for _, n in got} == {*range(61), 1000}


def test_iterations_shuffle_nothing(spark, graph):
    _ = graph.size
    few = spark.createDataFrame([(-100,), (-93,)], "node long").coalesce(1)
    with Meter(spark) as meter:
        assert exact.power_iteration(graph, few, 0.2, 30).where("score > 0").collect()
    assert meter.shuffle_bytes < 2000  # the sources; 30 rounds of joins shuffle far more


def test_pairs_are_stored_once(spark):
    r = np.random.default_rng(6)
    pairs = [(2 * int(a), 2 * int(b) + 1, int(f)) for a, b, f in {(a, b): (a, b, f) for a, b, f in r.integers(1, 300, (4000, 3))}.values()]
    plain = Graph.from_pairs(spark.createDataFrame(pairs, "a long, b long, freq long"), 1, "log2p1")
    held = plain.stored()
    assert sorted(map(tuple, held.edges.collect())) == sorted(map(tuple, plain.edges.collect()))
    files = {f for f in held.edges.inputFiles()}
    assert files and sum(spark.read.parquet(f).count() for f in files) == len(pairs)  # and not both directions
