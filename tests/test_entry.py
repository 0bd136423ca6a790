"""Registered queries against DuckDB, SQL functions and streams."""

import duckdb
import pytest
from pyspark.sql import functions as F

from walkrank.functions import sql as sqlf
from walkrank.graph import Graph
from walkrank.operators.scores import WalkConfig, doubling_ppr
from walkrank.queries import ORACLES, QUERIES
from walkrank.streaming import edges as stream

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
CHECKED = ["dangling_drop", "walk_alias", "walk_doubling_chunked", "ppr_doubling_adaptive", "ppr_mc_own", "io_item_table", "io_bounds", "theta_choice_asymptotic", "graph_purchase_edges", "graph_similarity_edges", "segments_theta3_uneven", "walk_doubling_17_3", "walk_two_pass", "ppr_doubling", "ppr_rounded", "theta_choice", "topk_error_by_bucket", "recommend_parts", "edge_windows_session", "score_asof_snapshot"]


def normal(rows, columns):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    return sorted(str(tuple(r[i] for i in order)) for r in rows)


@pytest.mark.parametrize("name", CHECKED)
def test_query_equals_its_sql(spark, sf, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    df = QUERIES[name](spark, sf)
    got = con.execute(ORACLES[name])
    columns = [c[0] for c in got.description]
    assert sorted(columns) == sorted(df.columns)
    assert normal([tuple(r) for r in df.collect()], df.columns) == normal(got.fetchall(), columns)


def test_registry():
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries()) and len(e.queries()) > 90


def test_sql_functions(spark):
    sqlf.register(spark)
    r = spark.sql("SELECT degree_bucket(1) a, degree_bucket(7) b, degree_bucket(8) c, psi_round(0.5, 2, 0.2) d").first()
    assert tuple(r)[:3] == (1, 3, 4) and abs(r["d"] - 0.0) < 1e-12
    assert spark.sql("SELECT * FROM walk_positions(array(5L, 6L))").count() == 2
    assert spark.sql("SELECT * FROM id_schedule(6)").where("tail is null").count() == 1
    t = spark.createDataFrame([(1, 1, 0.1), (1, 2, 0.9), (1, 3, 0.5)], "src long, node long, score double")
    top = t.groupBy("src").agg(sqlf.top_k_agg("node", "score", 2).alias("t"), sqlf.weighted_mean("node", "score").alias("m")).first()
    assert [x["node"] for x in top["t"]] == [2, 3] and abs(top["m"] - 3.4 / 1.5) < 1e-9
    assert spark.range(1).select(sqlf.psi_round(F.lit(1.7), 0, 0.2).alias("x")).first()["x"] == 1.0


@pytest.fixture(scope="module")
def event_files(spark, sf, tmp_path_factory):
    d = str(tmp_path_factory.mktemp("events"))
    spark.read.parquet(f"{sf}/events.parquet").repartitionByRange(3, "ts").write.mode("overwrite").parquet(d)
    return d


def run(df, mode, name):
    q = df.writeStream.outputMode(mode).format("memory").queryName(name).start()
    q.processAllAvailable()
    q.stop()
    return df.sparkSession.table(name)


@pytest.mark.parametrize("kind,size,slide", [("tumbling", "6 hours", None), ("sliding", "6 hours", "3 hours"), ("session", "4 hours", None)])
def test_stream_windows_equal_the_batch(spark, sf, event_files, kind, size, slide):
    got = run(stream.window_pairs(stream.stream_edges(spark, event_files, "60 days"), kind, size, slide), "complete" if kind != "session" else "complete", f"w_{kind}")
    batch = stream.window_pairs(stream.as_click_edges(spark.read.schema(stream.EVENTS).parquet(event_files)), kind, size, slide)
    assert sorted(map(str, got.collect())) == sorted(map(str, batch.collect()))


def test_stream_dedup_recent_and_scores(spark, sf, event_files):
    edges = stream.stream_edges(spark, event_files, "60 days")
    static = stream.as_click_edges(spark.read.schema(stream.EVENTS).parquet(event_files))
    assert run(stream.dedup(edges), "append", "d1").count() == stream.dedup(static).count()
    last = {r["a"]: r["recent"] for r in run(stream.recent_neighbors(edges, 3), "update", "r1").collect()}
    assert all(1 <= len(v) <= 3 for v in last.values()) and len(last) == static.select("a").distinct().count()
    g = Graph.from_pairs(static.groupBy("a", "b").agg(F.count("*").alias("freq")), 1, "log2p1")
    s = doubling_ppr(g, WalkConfig(10))
    assert run(stream.score_stream(edges, s), "append", "s1").where("score > 0").count() > 0


def test_late_rows_are_dropped(spark, tmp_path):
    ev = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
    for i, ts in enumerate(("2024-01-01 00:00:00", "2024-01-20 00:00:00", "2024-01-02 00:00:00")):
        spark.sql(f"SELECT {i}L event_id, TIMESTAMP_NTZ '{ts}' ts, 1L user_id, 'click' event_type, 1.0D value, '{{\"k\": 5}}' props").write.mode("append").parquet(f"{tmp_path}/e{i}")
        spark.read.schema(ev).parquet(f"{tmp_path}/e{i}").write.mode("append").parquet(f"{tmp_path}/all")
        df = stream.window_pairs(stream.stream_edges(spark, f"{tmp_path}/all", "1 hour"), "tumbling", "1 day")
        q = df.writeStream.outputMode("append").format("parquet").option("path", f"{tmp_path}/out").option("checkpointLocation", f"{tmp_path}/cp").start()
        q.processAllAvailable()
        q.stop()
    assert [str(r["start"])[:10] for r in spark.read.parquet(f"{tmp_path}/out").collect()] == ["2024-01-01"]


def test_recompute_on_batches(spark, event_files, tmp_path):
    stream_df = stream.stream_edges(spark, event_files)
    out, history = [], str(tmp_path)
    each = stream.recompute_on_batches(lambda s, epoch: out.append(s.count()), WalkConfig(5), history)
    q = stream_df.writeStream.foreachBatch(each).start()
    q.processAllAvailable()
    q.stop()
    assert len(out) >= 2 and out[-1] >= out[0] > 0
