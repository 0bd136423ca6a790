"""Queries over the whole sample and the finished truth, on a small graph with a closed form."""

import numpy as np

from walkrank import queries
from walkrank.graph import Graph
from walkrank.rounds import RoundStore
from walkrank.sources import tables


def test_whole_sample_and_truth(spark):
    n, d = 15, 4
    pairs = [(i, (i + s) % n, 1.0) for i in range(n) for s in (1, 2, 5, 7)]
    g = Graph.from_edges(spark.createDataFrame(pairs, "src long, dst long, weight double").coalesce(1)).stored()
    few, truth, _ = queries._both(g)
    assert few.count() == 10  # one bucket of 15 nodes
    move = np.zeros((n, n))
    for a, b, _w in pairs:
        move[a, b] += 1 / d
    want = 0.2 * np.linalg.inv(np.eye(n) - 0.8 * move)
    got = {(r["src"], r["node"]): r["score"] for r in truth.collect()}
    assert len({s for s, _ in got}) == 10
    assert all(abs(v - want[s, v2]) < 1e-6 for (s, v2), v in got.items())


def test_error_queries_have_sql():
    names = ["ppr_truth", "ppr_power", "topk_error_mean", "topk_error_by_k", "topk_error_by_bucket", "topk_overlap", "max_abs_error", "error_cube"]
    assert all(x in queries.ORACLES for x in names) and set(queries.QUERIES) - set(queries.ORACLES) == {"ppr_power_whole"}


def test_registered_queries_refuse_no_size(spark, sf, monkeypatch):
    seen = []
    score = spark.range(1).selectExpr("id AS src", "id AS node", "1.0D AS score")
    monkeypatch.setattr(queries, "build_graph", lambda s, d, graph: None)
    monkeypatch.setattr(queries.exact, "dynamic_programming", lambda g, *a, **b: seen.append(b.get("max_nodes", 0)) or score)
    queries.QUERIES["ppr_dp"](spark, sf)
    monkeypatch.setattr(tables, "similarity_edges", lambda s, d, **b: seen.append(b.get("max_vectors", 0)) or spark.createDataFrame([(1, 2, 1.0), (2, 1, 1.0)], "src long, dst long, weight double"))
    tables.build_graph(spark, sf, "similarity")
    assert seen == [None, None]


def test_large_walks_leave_no_rounds_behind(spark, monkeypatch):
    r = np.random.default_rng(7)
    pairs = {(2 * int(a), 2 * int(b) + 1) for a, b in r.integers(0, 40, (150, 2))}
    g = Graph.from_pairs(spark.createDataFrame([(a, b, 1 + a % 3) for a, b in pairs], "a long, b long, freq long"), 1, "log2p1").stored()
    few = queries._few(g)
    small = sorted(map(tuple, queries._guess(g, few, RoundStore()).collect()))
    assert {x[0] for x in small} == {x["node"] for x in few.collect()}  # not every source
    monkeypatch.setattr(queries, "MOST_SEGMENTS", 5 * g.size[0] * sum(queries.LENGTHS) // len(queries.LENGTHS))
    before = {t.name for t in spark.catalog.listTables("walkrank_rounds")}
    large = queries._guess(g, few, RoundStore("table"))
    assert len({t.name for t in spark.catalog.listTables("walkrank_rounds")} - before) == 1
    assert sorted(map(tuple, large.collect())) == small
