"""Registered exact queries run until their scores are those of the closed form."""

import numpy as np
import pytest

from walkrank import queries
from walkrank.graph import Graph


@pytest.mark.parametrize("name", ["ppr_dp", "ppr_power"])
def test_iterations_are_finished(spark, monkeypatch, name):
    n = 12
    pairs = [(i, (i + s) % n, float(1 + s)) for i in range(n) for s in (1, 2, 5)]
    g = Graph.from_edges(spark.createDataFrame(pairs, "src long, dst long, weight double").coalesce(1)).stored()
    monkeypatch.setattr(queries, "build_graph", lambda s, d, graph: g)
    move = np.zeros((n, n))
    for a, b, w in pairs:
        move[a, b] += w / 11
    want = 0.2 * np.linalg.inv(np.eye(n) - 0.8 * move)
    got = {(r["src"], r["node"]): r["score"] for r in queries.QUERIES[name](spark, "").collect()}
    assert len({s for s, _ in got}) == {"ppr_dp": n, "ppr_power": 10}[name]
    assert all(abs(v - want[key]) < 2e-6 for key, v in got.items())


@pytest.mark.parametrize("name", ["ppr_dp", "ppr_power"])
def test_sql_takes_as_many_iterations(name):
    # scores move by a factor of 0.8 an iteration: fewer than 70 rounds in the text would leave more than 2e-7
    assert queries.ORACLES[name].count("UNION ALL SELECT " + {"ppr_dp": "node, node", "ppr_power": "src, src"}[name]) == 70
