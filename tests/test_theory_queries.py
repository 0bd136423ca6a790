"""Theory queries work on the lengths that a given table holds."""

import duckdb
import pytest

from tests.test_entry import normal
from walkrank.queries import ORACLES, QUERIES

MOVED = ["id_sequence", "id_composition", "geom_tail_table", "lengths_geometric", "min_rounds_table", "plan_tree_levels", "rounds_table", "theta_fewest_rounds"]


@pytest.mark.parametrize("name", MOVED)
def test_theory_query_reads_a_table(spark, tmp_path, name):
    lengths = [0.0, 1.0, 1.0, 2.0, 7.0, 7.5, 33.0, 40.0, None]
    spark.createDataFrame([(1, 1, 1, q) for q in lengths], "l_orderkey long, l_partkey long, l_suppkey long, l_quantity double").coalesce(1).write.parquet(f"{tmp_path}/lineitem.parquet")
    spark.sql("SELECT id AS event_id, TIMESTAMP_NTZ '2024-01-01 00:00:00' AS ts, id % 7 AS user_id, 'view' AS event_type, 1.0D AS value, '{}' AS props FROM range(500, 540)").coalesce(1).write.parquet(f"{tmp_path}/events.parquet")
    con = duckdb.connect()
    for t in ("lineitem", "events"):
        con.execute(f"create view {t} as select * from '{tmp_path}/{t}.parquet/*.parquet'")
    df = QUERIES[name](spark, str(tmp_path))
    got = con.execute(ORACLES[name])
    columns = [c[0] for c in got.description]
    rows = df.collect()
    assert sorted(columns) == sorted(df.columns) and rows
    assert normal([tuple(r) for r in rows], df.columns) == normal(got.fetchall(), columns)
    if name == "lengths_geometric":
        assert {r["run"] for r in rows} == set(range(500, 540))
    else:
        assert {r[0]: r["walks"] for r in rows} == {1: 2, 2: 1, 7: 2, 33: 1, 40: 1}
