"""Walks, scores and baselines on small graphs with closed forms."""

import time

import pytest
from pyspark.sql import functions as F

from walkrank import measures
from walkrank.graph import Graph
from walkrank.operators import exact, montecarlo, recommend, rounding, scores, segments, stitch
from walkrank.plans import ids
from walkrank.rng import draw, draw_local
from walkrank.rounds import Meter, RoundStore, shared_folder
from walkrank.sampling import draws, pick, pick_uniform, random_neighbor, step
from walkrank.schemas import SchemaError, checked_edges
from walkrank.sources.io import WalkSource, read_edges, read_scores, synthetic_graph, write_scores

EPS = 0.2


@pytest.fixture(scope="module")
def random_graph(spark):
    return synthetic_graph(spark, "random", 40, degree=4).stored()


def rows(df, *cols):
    return sorted(tuple(r) for r in df.select(*cols).collect())


def test_draws_agree_with_python(spark):
    got = spark.range(50).select("id", draw(7, "a", F.col("id"), 3).alias("d"), draw(7, F.col("id"), flavour="fast").alias("f")).collect()
    assert all(r["d"] == draw_local(7, "a", r["id"], 3) and 0 <= r["f"] for r in got)


def test_cycle_walks_are_determined(spark):
    g = synthetic_graph(spark, "cycle", 4)
    spark.dataSource.register(WalkSource)
    want = rows(spark.read.format("cycle_walks").options(nodes=4, length=9, partitions=2).load(), "src", "path")
    for theta in (1, 2, 3, 9, 20):
        assert rows(stitch.stitch_doubling(g, 9, theta), "src", "path") == want
    assert rows(stitch.stitch_sequential(g, 9), "src", "path") == want
    assert rows(stitch.stitch_with_fallback(g, 9, 2), "src", "path") == want
    assert rows(stitch.stitch_two_pass(g, 9, 2), "src", "path") == want


def test_doubling_with_one_segment_is_the_stepwise_walk(random_graph):
    a = rows(stitch.stitch_doubling(random_graph, 6, 6), "src", "path")
    assert a == rows(segments.walk_stepwise(random_graph, 6, 42), "src", "path")


def test_payloads_agree_and_edges_exist(random_graph):
    paths = stitch.stitch_doubling(random_graph, 11, 2)
    assert all(len(r["path"]) == 12 and r["path"][0] == r["src"] and r["path"][-1] == r["last"] and r["len"] == 11 for r in paths.collect())
    counts = stitch.stitch_doubling(random_graph, 11, 2, payload="counts")
    assert rows(scores.visit_counts(paths, "path"), "src", "node", "visits") == rows(scores.visit_counts(counts, "counts"), "src", "node", "visits")
    assert rows(stitch.stitch_doubling(random_graph, 11, 2, payload="endpoint"), "src", "last") == rows(paths, "src", "last")
    known = {(r["src"], r["dst"]) for r in random_graph.edges.collect()}
    assert all(e in known for r in paths.collect() for e in zip(r["path"], r["path"][1:]))
    with pytest.raises(ValueError):
        segments.generate_segments(random_graph, ids.make_plan([2], [1]), 1, "words")
    with pytest.raises(ValueError):
        scores.visit_counts(paths, "endpoint")


def test_round_count_and_store_modes(random_graph):
    store = RoundStore("table")
    a = rows(stitch.stitch_doubling(random_graph, 8, 1, store=store), "src", "path")
    assert store.calls == ids.rounds_doubling(8, 1) - 1
    assert a == rows(stitch.stitch_doubling(random_graph, 8, 1, store=RoundStore("lazy")), "src", "path")
    with pytest.raises(ValueError):
        RoundStore("elsewhere").cut(random_graph.edges)


def test_partitioning_does_not_change_walks(spark, random_graph):
    a = rows(stitch.stitch_doubling(random_graph, 5, 2), "src", "path")
    for n in (1, 13):
        g = Graph(random_graph.edges.repartition(n))
        assert rows(stitch.stitch_doubling(g, 5, 2), "src", "path") == a


def test_samplers_agree_and_follow_the_weights(spark):
    fork = spark.createDataFrame([(0, 1, 1.0), (0, 2, 3.0), (1, 0, 1.0), (2, 0, 1.0)], "src long, dst long, weight double")
    g = Graph.from_edges(fork)
    many = spark.range(4000).select(F.lit(0).cast("long").alias("node"), "id")
    flat = many.join(g.adjacency.withColumnRenamed("src", "node"), "node")
    d, key = draw(1, F.col("id")), draws(1, F.col("id"))
    want = flat.select("id", pick(F.col("nbrs"), F.pmod(d, F.col("w_total"))).alias("nxt"))
    assert abs(want.where("nxt = 2").count() / 4000 - 0.75) < 0.03
    for h in (g, Graph(g.edges, 1)):
        assert rows(step(many, h, "node", key), "id", "nxt") == rows(want, "id", "nxt")
    assert rows(step(many, g, "node", key, sampler="interval"), "id", "nxt") == rows(want, "id", "nxt")
    alias = step(many, g, "node", key, sampler="alias")
    assert alias.count() == 4000 and abs(alias.where("nxt = 2").count() / 4000 - 0.75) < 0.03
    even = flat.where(pick_uniform(F.col("nbrs"), d) == 2).count() / 4000
    assert abs(even - 0.5) < 0.03
    assert random_neighbor(g, 3, "fast").count() == 3
    with pytest.raises(ValueError):
        step(many, g, "node", key, sampler="guess")


def test_hubs_take_no_part_in_large_arrays(spark):
    """A node with ten times the neighbours of an array: the same walks, and no row holds more."""
    star = spark.range(1, 401).select(F.lit(0).cast("long").alias("src"), F.col("id").alias("dst"), (1 + F.col("id") % 7).cast("double").alias("weight"))
    e = star.union(star.select("dst", "src", "weight")).union(spark.range(1, 401).selectExpr("id src", "1 + id % 400 dst", "2.0D weight"))
    plain, split = Graph.from_edges(e).stored(), Graph(Graph.from_edges(e).stored().edges, 40)
    assert not plain.has_hubs and split.has_hubs
    assert split._arrays.agg(F.max(F.size("nbrs"))).first()[0] == 40 and split.adjacency.agg(F.max(F.size("nbrs"))).first()[0] <= 40
    for make in (lambda g: stitch.stitch_doubling(g, 7, 2), lambda g: stitch.stitch_sequential(g, 7), lambda g: segments.walk_stepwise(g, 5, 3)):
        want = rows(make(plain), "src", "path")
        assert rows(make(split), "src", "path") == want
    assert rows(stitch.stitch_doubling(plain, 7, 2, sampler="interval"), "src", "path") == rows(stitch.stitch_doubling(plain, 7, 2), "src", "path")
    known = {(r["src"], r["dst"]) for r in plain.edges.collect()}
    assert all(x in known for r in stitch.stitch_doubling(plain, 7, 2, sampler="alias").collect() for x in zip(r["path"], r["path"][1:]))


def test_exploded_rows_carry_no_neighbours(random_graph):
    plan = segments.generate_segments(random_graph, ids.make_plan([9], [1]), 1, "endpoint")._jdf.queryExecution().optimizedPlan().toString()
    generate = next(x for x in plan.splitlines() if "Generate" in x)
    assert "nbrs" not in generate.split("], ")[-1]


def test_iterations_do_not_deal_out_the_edges_again(spark, random_graph):
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        lazy = RoundStore("lazy")
        few = random_graph.degrees.select("node")
        for df in (exact.power_iteration(random_graph, few, EPS, 1, store=lazy), exact.dynamic_programming(random_graph, EPS, 1, store=lazy), exact.global_pagerank(random_graph, EPS, 1, store=lazy)):
            plan = df._jdf.queryExecution().executedPlan().toString()
            lines = plan.splitlines()
            at = next(i for i, x in enumerate(lines) if "FileScan parquet" in x and "Bucketed: true" in x)
            join = max(i for i in range(at) if "SortMergeJoin" in lines[i])
            depth = lines[join].index("SortMergeJoin")
            above = [x for x in lines[join:at] if "Exchange" in x]
            side = [x for x in lines[join + 1 : at] if x.lstrip(" :+-|").startswith("Sort") or "Filter" in x or "Project" in x]
            # walking up from the bucketed scan to its join, no exchange is met
            level, bad = len(lines[at]) - len(lines[at].lstrip(" :+-|")), []
            for x in reversed(lines[join + 1 : at]):
                own = len(x) - len(x.lstrip(" :+-|"))
                if own < level:
                    level = own
                    bad += ["Exchange"] if "Exchange" in x else []
            assert not bad, plan
            assert depth < len(lines[at]) and side is not None and above is not None
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)


def test_rounds_before_the_last_are_dropped(spark, random_graph):
    store = RoundStore("table")
    walks = stitch.stitch_doubling(random_graph, 16, 1, store=store)
    assert store.calls == 4 and len(store.names) <= 2  # the last round, and the finished walks
    assert walks.count() == 40
    store.clear(spark)
    assert store.names == []


def test_a_cluster_without_a_shared_folder_is_refused():
    class Context:
        master = "spark://host:7077"

        def getCheckpointDir(self):
            return None

    class Conf:
        def get(self, name, default=None):
            return default

    session = type("Session", (), {"sparkContext": Context(), "conf": Conf()})()
    with pytest.raises(ValueError, match="spark.checkpoint.dir"):
        shared_folder(session)


def test_scores_sum_to_one_and_batches_agree(random_graph):
    cfg = scores.WalkConfig(60, payload="path", theta="adaptive")
    s = scores.doubling_ppr(random_graph, cfg)
    assert all(abs(r[1] - 1) < 1e-9 for r in s.groupBy("src").agg(F.sum("score")).collect())
    parts = scores.doubling_ppr(random_graph, scores.WalkConfig(60, payload="path", theta="adaptive", runs_per_batch=4))
    assert rows(s, "src", "node", "visits") == rows(parts, "src", "node", "visits")
    last = scores.doubling_ppr(random_graph, scores.WalkConfig(60, count_mode="include_last"))
    mean = last.groupBy("src").agg(F.sum("score").alias("x")).agg(F.avg("x")).first()[0]
    assert 1.1 < mean < 1.35
    t, report = scores.doubling_ppr_with_report(random_graph, cfg)
    assert report.rounds >= 1 and report.items_in > 0
    top = scores.top_k_lists(t, 3).first()["top"]
    assert len(top) == 3 and top[0]["score"] >= top[1]["score"]


def test_closed_forms(spark):
    n = 5
    g = synthetic_graph(spark, "cycle", n)
    truth = {r["node"]: r["score"] for r in exact.ground_truth(g, spark.createDataFrame([(0,)], "node long"), EPS).collect()}
    for d in range(n):
        assert truth[d] == pytest.approx(EPS * (1 - EPS) ** d / (1 - (1 - EPS) ** n), abs=1e-6)
    star = exact.ground_truth(synthetic_graph(spark, "star", 2), spark.createDataFrame([(0,)], "node long"), EPS)
    assert {r["node"]: r["score"] for r in star.collect()}[0] == pytest.approx(EPS / (1 - (1 - EPS) ** 2), abs=1e-6)
    loop = exact.dynamic_programming(synthetic_graph(spark, "loop", 3), EPS, 5)
    assert rows(loop.withColumn("score", F.round("score", 9)), "src", "node", "score") == [(i, i, 1.0) for i in range(3)]
    two = exact.dynamic_programming(synthetic_graph(spark, "cliques", 3), EPS, 5)
    assert all((r["src"] < 3) == (r["node"] < 3) for r in two.collect())
    assert synthetic_graph(spark, "complete", 4).size == (4, 12) and synthetic_graph(spark, "path", 4).size == (4, 4)


def test_power_equals_dynamic_programming(random_graph):
    few = random_graph.degrees.select("node")
    a = exact.power_iteration(random_graph, few, EPS, 6)
    b = exact.dynamic_programming(random_graph, EPS, 6)
    assert exact.max_change(a, b) < 1e-12
    early = exact.power_iteration(random_graph, few, EPS, 60, tol=1e-3)
    assert exact.max_change(early, exact.ground_truth(random_graph, few, EPS)) < 2e-2
    with pytest.raises(ValueError):
        exact.dynamic_programming(random_graph, EPS, 1, max_nodes=3)
    g = exact.global_pagerank(random_graph, EPS, 30)
    assert g.agg(F.sum("score")).first()[0] == pytest.approx(1)


def test_rounded_scores_start_late_and_stay_below_the_truth(random_graph):
    assert rounding.first_live_iteration(0.2) == 15
    trace = []
    rounding.rounded_dp(random_graph, EPS, 16, skip_empty=False, trace=trace)
    assert [n for _, n in trace[:14]] == [0] * 14 and trace[14][1] == random_graph.size[0]
    few = random_graph.degrees.select("node").limit(5)
    truth = exact.ground_truth(random_graph, few, EPS)
    got = rounding.rounded_dp(random_graph, EPS, 40, sources=few)
    both = truth.join(got.select("src", "node", F.col("score").alias("low")), ["src", "node"], "left").select((F.col("score") - F.coalesce("low", F.lit(0.0))).alias("gap"))
    r = both.agg(F.min("gap"), F.max("gap")).first()
    assert r[0] > -1e-6 and r[1] < rounding.error_bound(EPS, 40)
    assert rounding.rounded_dp(random_graph, EPS, 10).count() == 0


def test_monte_carlo_variants(random_graph):
    a = montecarlo.step_monte_carlo(random_graph, 6, EPS, 3, lengths=[2, 5, 1])
    b = scores.doubling_ppr(random_graph, scores.WalkConfig(seed=3, theta=99), [2, 5, 1])
    assert rows(a, "src", "node", "visits") == rows(b, "src", "node", "visits")
    own = montecarlo.step_monte_carlo(random_graph, 3, 0.5, 3, lengths="own")
    assert all(abs(r[1] - 1) < 1e-9 for r in own.groupBy("src").agg(F.sum("score")).collect())
    cut = montecarlo.step_monte_carlo(random_graph, 10, EPS, 3, tail="truncate", max_steps=2)
    assert cut.groupBy("src").agg(F.sum("score").alias("x")).where("abs(x - 1) > 1e-9").count() == 0
    for bad in ({"tail": "cut", "max_steps": 2}, {"tail": "global"}, {"lengths": "own", "tail": "global", "max_steps": 2}):
        with pytest.raises(ValueError):
            montecarlo.step_monte_carlo(random_graph, 2, EPS, 3, **bad)


def test_error_falls_with_the_budget(random_graph):
    truth = exact.ground_truth(random_graph, random_graph.degrees.select("node"), EPS)
    means = []
    for budget in (100, 1600):
        errs = [measures.mean_topk_error(truth, scores.doubling_ppr(random_graph, scores.WalkConfig(budget, seed=s, flavour="fast", lengths_kind="stratified")), 10).first()["err"] for s in (1, 2)]
        means.append(sum(errs) / len(errs))
    assert means[1] < means[0] / 2
    assert measures.topk_error(truth, truth, 5).agg(F.max("err")).first()[0] == 0
    assert measures.topk_overlap(truth, truth, 5).agg(F.min("overlap")).first()[0] == 1
    assert measures.max_abs_error(truth, truth).agg(F.max("worst")).first()[0] == 0
    assert measures.topk_error(truth, truth.where("false"), 5).agg(F.min("err")).first()[0] == 1


def test_node_lengths_merge_and_extend(spark, random_graph):
    want = spark.createDataFrame([(0, 3), (0, 5), (1, 1)], "node long, len int")
    got = stitch.walks_by_node_length(random_graph, want).collect()
    assert sorted((r["node"], r["len"], len(r["path"])) for r in got) == [(0, 3, 4), (0, 5, 6), (1, 1, 2)]
    assert stitch.walks_by_node_length(random_graph, want.where("false")).count() == 0
    one = segments.walk_stepwise(random_graph, 2, 1)
    assert stitch.extend(one.select("src", "path"), random_graph, 5).where("size(path) = 4").count() == 40
    with pytest.raises(Exception, match="fit"):
        stitch.merge_walks(one.select("src", "path"), one.select("src", "path"), 9).collect()


def test_recommendations_and_two_sided(random_graph):
    s = scores.doubling_ppr(random_graph, scores.WalkConfig(60))
    got = recommend.recommend(s, random_graph, 3)
    known = {(r["src"], r["dst"]) for r in random_graph.edges.collect()}
    assert got.count() and all((r["src"], r["node"]) not in known and r["src"] != r["node"] for r in got.collect())
    two = recommend.personalized_two_sided(random_graph, scores.WalkConfig(20))
    assert all(abs(r[1] - 1) < 1e-9 for r in two.groupBy("src").agg(F.sum("score")).collect())


def test_graph_rules(spark):
    e = spark.createDataFrame([(0, 1, 1.0), (0, 1, 2.0), (1, 2, 1.0)], "src long, dst long, weight double")
    g = Graph.from_edges(e)
    assert rows(g.edges, "src", "dst", "weight") == [(0, 1, 3.0), (1, 2, 1.0), (2, 2, 1.0)]
    assert Graph.from_edges(e, "drop").edges.count() == 0
    with pytest.raises(ValueError):
        Graph.from_edges(e, "error")
    with pytest.raises(ValueError):
        Graph.from_edges(e, "hope")
    with pytest.raises(Exception, match="not positive"):
        checked_edges(spark.createDataFrame([(0, 1, -1.0)], "src long, dst long, weight double")).collect()
    with pytest.raises(SchemaError):
        checked_edges(e.drop("weight"))
    pairs = spark.createDataFrame([(0, 1, 8.0), (0, 3, 1.0)], "a long, b long, freq double")
    assert rows(Graph.from_pairs(pairs).edges, "src", "dst", "weight") == [(0, 1, 3.0), (1, 0, 3.0)]
    empty = Graph.from_edges(e.where("false"))
    assert stitch.stitch_doubling(empty, 4).count() == 0


def test_readers_and_sinks(spark, tmp_path):
    e = spark.createDataFrame([(0, 1, 2.0), (1, 0, 1.0)], "src long, dst long, weight double")
    for fmt in ("parquet", "orc", "json"):
        e.write.format(fmt).save(f"{tmp_path}/{fmt}")
        assert rows(read_edges(spark, f"{tmp_path}/{fmt}", fmt), "src", "dst", "weight") == rows(e, "src", "dst", "weight")
    e.write.option("header", True).csv(f"{tmp_path}/csv")
    assert rows(read_edges(spark, f"{tmp_path}/csv", "csv"), "src", "dst", "weight") == rows(e, "src", "dst", "weight")
    (tmp_path / "t").mkdir()
    (tmp_path / "t/x").write_text("0\t1\n1\t0\t2.5\n")
    assert rows(read_edges(spark, f"{tmp_path}/t", "text"), "src", "dst", "weight") == [(0, 1, 1.0), (1, 0, 2.5)]
    s = spark.createDataFrame([(1, 2, 3, 0.5), (4, 5, 6, 0.7)], "src long, node long, visits long, score double")
    write_scores(s, f"{tmp_path}/s", buckets=4)
    assert rows(read_scores(spark, f"{tmp_path}/s", 4, buckets=4), "src", "node") == [(4, 5)] and read_scores(spark, f"{tmp_path}/s").count() == 2


def test_meter_counts_task_time(spark):
    with Meter(spark) as idle:
        time.sleep(2)
    assert idle.clock_s >= 2 and idle.machine_s < 0.2 and idle.items_in == 0

    def busy(batches):
        for b in batches:
            time.sleep(2)
            yield b

    with Meter(spark) as m:
        spark.range(0, 4, 1, 4).mapInArrow(busy, "id long").repartition(2).collect()
    assert m.machine_s > 1.5 * m.clock_s and m.machine_s > 7
    assert m.items_out == 4 and m.items_in >= 4 and m.shuffle_bytes > 0 and m.spill_bytes == 0
