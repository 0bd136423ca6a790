"""Registered queries and their DuckDB twins: one per method, variant, baseline, measure or operator."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import measures
from .graph import Graph, dangling_nodes, degree_bucket
from .operators import exact, montecarlo, recommend, rounding, scores, segments, stitch
from .operators.primitives import combine_with, reduce_on
from .oracle import EPS, SEED, Sql, draw, edges
from .plans import cost, ids
from .rng import geom_tail, geometric_column, geometric_lengths, walk_count
from .rng import draw as spark_draw
from .rounds import RoundStore
from .sampling import alias_slots, draws, extend_pairs, random_neighbor, step
from .sources.tables import build_graph, click_pairs, hyperlink_edges, load_table
from .streaming.edges import dedup, score_asof, window_pairs

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
BUDGET = 50
CONFIG = scores.WalkConfig(budget=BUDGET, eps=EPS, seed=SEED)
LENGTHS = geometric_lengths(walk_count(BUDGET, EPS), EPS, SEED)


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql is not None:
        ORACLES[name] = sql


def text(path: str = "path"):
    return F.array_join(F.col(path).cast("array<string>"), ",").alias("path")


def six(df: DataFrame, *columns: str) -> DataFrame:
    for c in columns:
        df = df.withColumn(c, F.round(c, 6))
    return df


def on(graph: str, f: Callable[[Graph], DataFrame]) -> Query:
    return lambda s, d: f(build_graph(s, d, graph))


def sql_on(graph: str, f: Callable[[Sql], str]) -> str:
    q = Sql()
    q.graph(graph)
    return q.done(f(q))


# ---- graphs -------------------------------------------------------------------------------------
for _g in ("purchase", "docword", "supply", "clicks", "hyperlink", "geo", "thread", "benchdoc", "similarity"):
    add(
        f"graph_{_g}_edges",
        lambda s, d, g=_g: build_graph(s, d, g, stored=False).edges.select("src", "dst", F.round("freq", 6).alias("freq"), F.round("weight", 6).alias("weight"), "w_int"),
        f"SELECT src, dst, round(freq, 6) AS freq, round(weight, 6) AS weight, w_int FROM ({edges(_g)})",
    )
add("graph_docword_all_size", on("docword_all", lambda g: g.edges.agg(F.count("*").alias("edges"), F.count_distinct("src").alias("nodes"))), f"SELECT count(*) AS edges, count(DISTINCT src) AS nodes FROM ({edges('docword_all')})")
add("graph_transition", on("clicks", lambda g: six(g.transitions, "alpha")), sql_on("clicks", lambda q: "SELECT s AS src, d AS dst, round(alpha, 6) AS alpha FROM moves"))
add(
    "graph_degree_buckets",
    on("docword", lambda g: g.degrees.groupBy(degree_bucket(F.col("degree")).alias("bucket")).agg(F.count("*").alias("nodes"), F.max("degree").alias("top"))),
    sql_on("docword", lambda q: "SELECT 1 + CAST(floor(log2(degree)) AS INTEGER) AS bucket, count(*) AS nodes, max(degree) AS top FROM deg GROUP BY 1"),
)
add("dangling_report", lambda s, d: dangling_nodes(hyperlink_edges(s, d)), f"WITH e AS ({edges('hyperlink', False)}) SELECT DISTINCT dst AS node FROM e WHERE dst NOT IN (SELECT src FROM e)")
add("dangling_self_loop", lambda s, d: Graph.from_edges(hyperlink_edges(s, d)).degrees, f"SELECT src AS node, count(*) AS degree, CAST(sum(w_int) AS BIGINT) AS w_total FROM ({edges('hyperlink')}) GROUP BY src")


def _half_returned(s: SparkSession, d: str) -> DataFrame:
    """Clicks as edges from users to items, and back only where repeated: many items lead nowhere."""
    e = build_graph(s, d, "clicks").edges.select("src", "dst", "freq", "weight")
    return e.where("src % 2 = 0 OR freq >= 2")


def _drop_sql(q: Sql) -> str:
    t = q.add("SELECT src, dst, w_int FROM edges WHERE src % 2 = 0 OR freq >= 2")
    for _ in range(10):
        t = q.add(f"SELECT * FROM {t} WHERE dst IN (SELECT src FROM {t})")
    return f"SELECT src AS node, count(*) AS degree, CAST(sum(w_int) AS BIGINT) AS w_total FROM {t} GROUP BY src"


add("dangling_drop", lambda s, d: Graph.from_edges(_half_returned(s, d), "drop").degrees, sql_on("clicks", _drop_sql))

# ---- primitives and samplers --------------------------------------------------------------------
add(
    "reduce_combine",
    on("clicks", lambda g: combine_with(reduce_on(g.edges, ["src"], [F.count("*").alias("out")]), reduce_on(g.edges, ["dst"], [F.count("*").alias("inn")]), ["src"], ["dst"], [F.col("src").alias("node"), "out", "inn"])),
    sql_on("clicks", lambda q: "SELECT o.src AS node, o.n AS out, i.n AS inn FROM (SELECT src, count(*) AS n FROM edges GROUP BY src) o JOIN (SELECT dst, count(*) AS n FROM edges GROUP BY dst) i ON o.src = i.dst"),
)
add("random_neighbor", on("purchase", lambda g: random_neighbor(g, SEED)), sql_on("purchase", lambda q: f"SELECT src, last AS dst FROM {q.segments([(1, 1, 1)])}"))
add("extend_pairs", on("purchase", lambda g: extend_pairs(random_neighbor(g, SEED).select(F.col("src").alias("u"), F.col("dst").alias("v")), g, SEED)), sql_on("purchase", lambda q: f"SELECT path[1] AS u, path[2] AS v, path[3] AS t FROM {q.segments([(1, 2, 2)])}"))


def _starts(g: Graph) -> DataFrame:
    return g.degrees.select("node")


def _first():
    return draws(SEED, 1, F.col("node"), 1, 1)


def _chunked(g: Graph, chunk: int = 16) -> Graph:
    """The same graph with so small arrays that most nodes are hubs."""
    return Graph(g.edges, chunk)


add("sampler_interval", on("clicks", lambda g: step(_starts(g), g, "node", _first(), sampler="interval")), sql_on("clicks", lambda q: f"SELECT src AS node, last AS nxt FROM {q.segments([(1, 1, 1)])}"))
add("sampler_chunked", on("supply", lambda g: step(_starts(g), _chunked(g), "node", _first())), sql_on("supply", lambda q: f"SELECT src AS node, last AS nxt FROM {q.segments([(1, 1, 1)])}"))
add(
    "sampler_alias_mass",
    on("supply", lambda g: six(alias_slots(g).groupBy("src", "dst").agg((F.sum(F.col("high") - F.col("low")) / F.max(F.col("w_total") * F.col("degree"))).alias("alpha")), "alpha")),
    sql_on("supply", lambda q: "SELECT s AS src, d AS dst, round(alpha, 6) AS alpha FROM moves"),
)
add(
    "walk_alias",
    on("supply", lambda g: step(_starts(g), g, "node", _first(), sampler="alias")),
    sql_on("supply", lambda q: f"SELECT node, a.d AS nxt FROM deg JOIN {q.alias()} a ON a.s = node AND {draw(str(SEED), '1', 'node', '1', '1', repr('slot'))} % a.degree = slot AND {draw(str(SEED), '1', 'node', '1', '1', repr('side'))} % tot >= low AND {draw(str(SEED), '1', 'node', '1', '1', repr('side'))} % tot < high"),
)

# ---- segments and walks -------------------------------------------------------------------------
add("segments_theta1", on("clicks", lambda g: segments.generate_segments(g, ids.make_plan([17], [1]), SEED).select("src", "seg", "len", text())), sql_on("clicks", lambda q: f"SELECT src, seg, goal AS len, array_to_string(path, ',') AS path FROM {q.segments([(1, 17, 1)])}"))
add("segments_theta3_uneven", on("clicks", lambda g: segments.generate_segments(g, ids.make_plan([17], [3]), SEED).select("src", "seg", "len", text())), sql_on("clicks", lambda q: f"SELECT src, seg, goal AS len, array_to_string(path, ',') AS path FROM {q.segments([(1, 17, 3)])}"))
add("walk_stepwise", on("purchase", lambda g: segments.walk_stepwise(g, 8, SEED).select("src", "last", text())), sql_on("purchase", lambda q: f"SELECT src, last, array_to_string(path, ',') AS path FROM {q.segments([(1, 8, 8)])}"))
for _name, _lam, _theta in (("walk_sequential", 17, 3), ("walk_sequential_sqrt", 16, 4)):
    add(
        _name,
        on("purchase", lambda g, lam=_lam, th=_theta: stitch.stitch_sequential(g, lam, "sqrt" if lam == 16 else th, SEED).select("src", "len", "last", text())),
        sql_on("purchase", lambda q, lam=_lam, th=_theta: f"SELECT src, {lam} AS len, last, array_to_string(path, ',') AS path FROM {q.sequential(lam, th)}"),
    )


def _fallback_sql(q: Sql) -> str:
    s = q.segments([(1, 3, 3)])
    own = q.add(f"SELECT src AS s_src, path AS s_path FROM {s} WHERE {draw(str(SEED), repr('own'), 'src')} < {1 << 51}")
    t = q.add("SELECT node AS src, node AS last, [node] AS path, []::BIGINT[] AS used, 0 AS rounds FROM deg")
    key = draw(str(SEED), repr("f"), "src", "len(path)")
    for _ in range(8):
        t = q.add(
            f"""SELECT * FROM {t} WHERE len(path) > 8 UNION ALL SELECT src, p[len(p)], p, used, rounds FROM (
            SELECT src, list_concat(path, s_path[2:])[:9] AS p, list_append(used, last) AS used, rounds + 1 AS rounds FROM {t} JOIN {own} ON last = s_src WHERE len(path) <= 8 AND NOT list_contains(used, last)
            UNION ALL SELECT src, list_append(path, d), used, rounds + 1 FROM {t} LEFT JOIN {own} ON last = s_src AND NOT list_contains(used, last) JOIN adj ON s = last AND {key} % tot >= hi - w_int AND {key} % tot < hi WHERE len(path) <= 8 AND s_src IS NULL)"""
        )
    return f"SELECT src, last, array_to_string(path, ',') AS path, rounds FROM {t}"


add("walk_sequential_fallback", on("clicks", lambda g: stitch.stitch_with_fallback(g, 8, 3, 0.5, SEED).select("src", "last", text(), "rounds")), sql_on("clicks", _fallback_sql))
for _name, _g, _lam, _theta in (("walk_doubling_pow2", "purchase", 8, 1), ("walk_doubling_17_3", "purchase", 17, 3), ("walk_two_pass", "clicks", 17, 3)):
    add(
        _name,
        on(_g, lambda g, lam=_lam, th=_theta, n=_name: (stitch.stitch_two_pass if n == "walk_two_pass" else stitch.stitch_doubling)(g, lam, th, SEED).select("src", "len", "last", text())),
        sql_on(_g, lambda q, lam=_lam, th=_theta: f"SELECT src, {lam} AS len, last, array_to_string(path, ',') AS path FROM {q.doubled([(1, lam, th)])}"),
    )
add(
    "walk_doubling_counts",
    on("clicks", lambda g: stitch.stitch_doubling(g, 17, 3, SEED, "counts").select("src", F.explode("visits").alias("node", "n")).select("src", "node", F.col("n").cast("long").alias("visits"))),
    sql_on("clicks", lambda q: f"SELECT src, node, count(*) AS visits FROM (SELECT src, unnest(path[:17]) AS node FROM {q.doubled([(1, 17, 3)])}) GROUP BY ALL"),
)
for _sampler in ("chunked", "interval"):
    add(
        f"walk_doubling_{_sampler}",
        on("supply", lambda g, k=_sampler: stitch.stitch_doubling(_chunked(g) if k == "chunked" else g, 8, 2, SEED, sampler="search" if k == "chunked" else k).select("src", "last", text())),
        sql_on("supply", lambda q: f"SELECT src, last, array_to_string(path, ',') AS path FROM {q.doubled([(1, 8, 2)])}"),
    )
add("walk_doubling_endpoints", on("purchase", lambda g: stitch.stitch_doubling(g, 8, 1, SEED, "endpoint").select("src", "last")), sql_on("purchase", lambda q: f"SELECT src, last FROM {q.doubled([(1, 8, 1)])}"))
add(
    "walk_doubling_thread",
    on("thread", lambda g: stitch.stitch_doubling(g, 8, 1, SEED, "endpoint").select("src", "last")),
    """WITH t AS (SELECT conv_id, turn, row_number() OVER (PARTITION BY conv_id ORDER BY turn) - 1 AS p, count(*) OVER (PARTITION BY conv_id) AS n FROM (SELECT DISTINCT conv_id, turn FROM conversations))
    SELECT (a.conv_id << 20) + a.turn AS src, (a.conv_id << 20) + b.turn AS last FROM t a JOIN t b ON a.conv_id = b.conv_id AND b.p = (a.p + 8) % a.n""",
)
_MANY = [(i, 4, 1) for i in range(1, 6)]
add("walk_many_per_node", on("clicks", lambda g: stitch.walks_per_node(g, 4, 5, SEED).select("run", "src", text())), sql_on("clicks", lambda q: f"SELECT run, src, array_to_string(path, ',') AS path FROM {q.doubled(_MANY)}"))


def _lengths_by_round(g: Graph) -> DataFrame:
    plan = ids.make_plan([17], [3])
    walks, out = segments.generate_segments(g, plan, SEED, "endpoint"), None
    for r in range(len(ids.id_sequence(plan[0].eta))):
        per = walks.groupBy("src").agg(F.sum("len").alias("total"), F.count("*").alias("segments"))
        per = per.groupBy("total", "segments").agg(F.count("*").alias("nodes")).select(F.lit(r).alias("round"), "total", "segments", "nodes")
        out = per if out is None else out.union(per)
        walks = stitch.merge_round(walks, "endpoint") if r < 3 else walks
    return out


add("walk_lengths_by_round", on("clicks", _lengths_by_round), sql_on("clicks", lambda q: "SELECT r AS round, 17 AS total, n AS segments, (SELECT count(*) FROM deg) AS nodes FROM (VALUES (0, 6), (1, 3), (2, 2), (3, 1)) v(r, n)"))


def _segment_reuse(g: Graph) -> DataFrame:
    """Walks whose composition uses an initial segment twice, or steps off the graph: none."""
    order, bounds = ids.composition(6), [0]
    for i in order:
        bounds.append(bounds[-1] + (2 if i == 6 else 3))
    walks = stitch.stitch_doubling(g, 17, 3, SEED)
    starts = F.array(*[F.struct(F.element_at("path", b + 1).alias("node"), F.lit(i).alias("seg")) for b, i in zip(bounds, order)])
    reused = walks.where(F.size(F.array_distinct(starts)) < len(order)).agg(F.count("*").alias("n")).select(F.lit("reused").alias("what"), "n")
    hops = walks.select(F.explode(F.arrays_zip(F.slice("path", 1, 17).alias("s"), F.slice("path", 2, 17).alias("d"))).alias("h")).select("h.*").toDF("src", "dst")
    off = hops.join(g.edges, ["src", "dst"], "left_anti").agg(F.count("*").alias("n")).select(F.lit("off_graph").alias("what"), "n")
    return reused.union(off)


add("walk_segment_reuse", on("clicks", _segment_reuse), "SELECT * FROM (VALUES ('reused', 0::BIGINT), ('off_graph', 0::BIGINT)) v(what, n)")


def _merge_truncate(g: Graph) -> DataFrame:
    s = segments.generate_segments(g, ids.make_plan([8], [4]), SEED)
    return stitch.merge_walks(s.where("seg = 1").select("src", "path"), s.where("seg = 2").select("src", "path"), 6).select("src", text())


add("merge_truncate", on("clicks", _merge_truncate), sql_on("clicks", lambda q: f"SELECT src, array_to_string(path[:7], ',') AS path FROM {q.sequential(8, 4)}"))
add(
    "walk_extend",
    on("clicks", lambda g: stitch.extend(segments.walk_stepwise(g, 2, SEED), g, SEED).select("src", text())),
    sql_on("clicks", lambda q: f"SELECT src, array_to_string(list_append(path, d), ',') AS path FROM {q.segments([(1, 2, 2)])} JOIN adj ON s = last AND {draw(str(SEED), repr('x'), 'src', '3')} % tot >= hi - w_int AND {draw(str(SEED), repr('x'), 'src', '3')} % tot < hi"),
)


def _node_lengths(g: Graph) -> DataFrame:
    d = g.degrees
    wanted = d.select("node", (1 + F.pmod("degree", F.lit(5))).cast("int").alias("len")).union(d.where("degree > 20").select("node", F.lit(7)))
    return stitch.walks_by_node_length(g, wanted, SEED).select("node", "len", text())


add(
    "walk_node_lengths",
    on("clicks", _node_lengths),
    sql_on(
        "clicks",
        lambda q: f"""SELECT node, l.len, array_to_string(path[:l.len + 1], ',') AS path FROM (SELECT node, len, row_number() OVER (PARTITION BY node ORDER BY len) AS k FROM (
        SELECT node, 1 + degree % 5 AS len FROM deg UNION ALL SELECT node, 7 FROM deg WHERE degree > 20)) l JOIN {q.doubled([(1, 7, 1), (2, 7, 1)])} w ON w.run = k AND w.src = node""",
    ),
)

# ---- theory and cost ----------------------------------------------------------------------------


#: Walk lengths that the order lines ask for: as many edges as units, and how many lines ask for each.
_WANTED = "(SELECT CAST(floor(l_quantity) AS BIGINT) AS lam, count(*) AS walks FROM lineitem WHERE l_quantity >= 1 GROUP BY 1)"


def _per_length(rows: Callable[[int], list[tuple]], schema: str, length: str | None = "lam") -> Query:
    """Rows of every wanted length, which comes first under the name ``length``."""

    def query(s: SparkSession, d: str) -> DataFrame:
        wanted = load_table(s, d, "lineitem").where("l_quantity >= 1").groupBy(F.floor("l_quantity").cast("long").alias("lam")).agg(F.count("*").alias("walks"))
        fields = ", ".join(f"{name}: {kind}" for name, kind in (x.split() for x in schema.split(", ")))
        return wanted.select(F.col("lam").alias(length), "walks", F.inline(F.udf(rows, f"array<struct<{fields}>>")("lam")))

    return query


_ETA = f"WITH RECURSIVE wanted AS {_WANTED}, t(eta, step, top) AS (SELECT lam, 0, lam FROM wanted UNION ALL SELECT eta, step + 1, (top + 1) // 2 FROM t WHERE top > 1)"
add("id_sequence", _per_length(lambda e: list(enumerate(ids.id_sequence(e))), "step long, top long", "eta"), _ETA + " SELECT eta, walks, CAST(step AS BIGINT) AS step, top FROM t JOIN wanted ON lam = eta")
add(
    "id_composition",
    _per_length(lambda e: list(enumerate(ids.composition(e), 1)), "place long, seg long", "eta"),
    _ETA
    + """, depth AS (SELECT eta, max(step) AS d FROM t GROUP BY eta), c(eta, step, place, seg) AS (SELECT eta, d, 0::BIGINT, 1::BIGINT FROM depth UNION ALL
    SELECT c.eta, c.step - 1, 2 * c.place + k.k, CASE WHEN k.k = 0 THEN c.seg ELSE t.top + 1 - c.seg END FROM c JOIN t ON t.eta = c.eta AND t.step = c.step - 1, (VALUES (0), (1)) k(k) WHERE k.k = 0 OR 2 * c.seg < t.top + 1)
    SELECT eta, walks, row_number() OVER (PARTITION BY eta ORDER BY place) AS place, seg FROM c JOIN wanted ON lam = eta WHERE step = 0""",
)
def _rounds(lam: int) -> list[tuple]:
    return [(th, ids.rounds_doubling(lam, th), *ids.rounds_sequential(lam, th).values(), ids.rounds_stepwise(lam)) for th in range(1, min(lam, 8) + 1)]


add(
    "rounds_table",
    _per_length(_rounds, "theta long, doubling long, sequential_printed long, sequential_executed long, stepwise long"),
    f"""SELECT lam, walks, theta, CAST(theta + ceil(log2(ceil(lam / theta))) AS BIGINT) AS doubling, CAST(theta + ceil(lam / theta) AS BIGINT) AS sequential_printed,
    CAST(theta + ceil(lam / theta) - 1 AS BIGINT) AS sequential_executed, lam AS stepwise FROM {_WANTED}, (SELECT range AS theta FROM range(1, 9)) WHERE theta <= lam""",
)
def _least_levels(lam: int) -> list[tuple]:
    for x in range(1, lam):  # so that the search of a long walk finds its parts solved
        ids.tree_levels(x)
    return [(ids.tree_levels(lam), ids.min_rounds(lam))]


add("min_rounds_table", _per_length(_least_levels, "levels long, bound long"), f"SELECT lam, walks, CAST(1 + ceil(log2(lam)) AS BIGINT) AS levels, CAST(1 + ceil(log2(lam)) AS BIGINT) AS bound FROM {_WANTED}")
add("plan_tree_levels", _per_length(lambda x: [(ids.plan_tree(x).levels, ids.plan_tree(x, "stepwise").levels)], "doubling long, stepwise long"), f"SELECT lam, walks, CAST(1 + ceil(log2(lam)) AS BIGINT) AS doubling, lam AS stepwise FROM {_WANTED}")
_U = f"(({draw(str(SEED), repr('len'), 'range')} + 0.5::DOUBLE) / {float(1 << 52)!r}::DOUBLE)"
_LEN = f"1 + CAST(floor(ln({_U}) / ln({1 - EPS}::DOUBLE)) AS INTEGER)"
# a walk for every event, out of its user's node; its run number is that of the event
add("lengths_geometric", lambda s, d: load_table(s, d, "events").select(F.col("event_id").cast("long").alias("run"), (2 * F.col("user_id")).alias("src"), geometric_column(spark_draw(SEED, "len", F.col("event_id").cast("long")), EPS).alias("length")), f"SELECT range AS run, 2 * user_id AS src, {_LEN} AS length FROM (SELECT CAST(event_id AS BIGINT) AS range, user_id FROM events)")
add("geom_tail_table", _per_length(lambda t: [(round(geom_tail(EPS, t), 9),)], "tail double", "t"), f"SELECT lam AS t, walks, round(pow({1 - EPS}::DOUBLE, lam), 9) AS tail FROM {_WANTED}")


def _theta_choice(s: SparkSession, d: str) -> DataFrame:
    n, m = build_graph(s, d, "purchase").size
    lengths = geometric_lengths(walk_count(500, EPS), EPS, SEED)
    rows = [(i, lam, t) for i, (lam, t) in enumerate(zip(lengths, cost.choose_theta(lengths, n, m)), 1)]
    return s.createDataFrame(rows, "run long, lam long, theta long")


add(
    "theta_choice",
    _theta_choice,
    sql_on(
        "purchase",
        lambda q: f"""SELECT l.run, l.lam, arg_min(c.theta, c.cost * 1000 + c.theta) AS theta FROM (SELECT range AS run, CAST({_LEN} AS BIGINT) AS lam FROM range(1, 101)) l JOIN {q.add(f'''
        SELECT lam, theta, ceil(lam / theta) * theta * theta - theta * theta + power(lam - theta * (ceil(lam / theta) - 1), 2) + 2 * lam * ceil(log2(ceil(lam / theta))) AS cost
        FROM (SELECT DISTINCT CAST({_LEN} AS BIGINT) AS lam FROM range(1, 101)), (SELECT range AS theta FROM range(1, 60)) WHERE theta <= lam''', 'costs')} c ON c.lam = l.lam
        WHERE c.theta <= (SELECT arg_min(cap, total * 1000 + cap) FROM (SELECT cap, 3 * (SELECT count(*) FROM edges) * cap + (SELECT count(*) FROM deg) * (SELECT sum(best) FROM (
        SELECT l2.run, min(cost) AS best FROM (SELECT range AS run, CAST({_LEN} AS BIGINT) AS lam FROM range(1, 101)) l2 JOIN costs USING (lam) WHERE theta <= cap GROUP BY l2.run)) AS total FROM (SELECT range AS cap FROM range(1, 60))))
        GROUP BY l.run, l.lam""",
    ),
)


def _io_cost(s: SparkSession, d: str) -> DataFrame:
    n, m = build_graph(s, d, "purchase").size
    rows = [(lam, th, *(round(float(x), 3) for x in (cost.io_segments(n, m, lam, th), cost.io_doubling(n, m, lam, th), cost.io_sequential(n, m, lam, th), cost.io_stepwise(n, m, lam), cost.io_floor(n, lam)))) for lam in (4, 8, 16, 17) for th in (1, 2, 3, 4)]
    return s.createDataFrame(rows, "lam long, theta long, segments double, doubling double, sequential double, stepwise double, floor double")


add(
    "io_cost_table",
    _io_cost,
    sql_on(
        "purchase",
        lambda q: """SELECT lam, theta, (m + n * lam) * theta::DOUBLE AS segments, round((m + n * lam) * theta + n * lam * log2(lam / theta), 3) AS doubling, round((m + n * lam) * theta + n * lam * lam / theta, 3) AS sequential,
        (m + n * lam) * lam::DOUBLE AS stepwise, n * lam::DOUBLE AS floor FROM (SELECT count(*)::DOUBLE AS n, sum(degree)::DOUBLE AS m FROM deg), (SELECT unnest([4, 8, 16, 17]) AS lam), (SELECT range AS theta FROM range(1, 5))""",
    ),
)


def _io_items(s: SparkSession, d: str) -> DataFrame:
    n, m = build_graph(s, d, "clicks").size
    rows = [(k, lam, th, cost.io_items(k, n, m, lam, th)) for k in ("segments", "doubling", "sequential", "stepwise") for lam in (5, 8, 17) for th in (1, 3)]
    return s.createDataFrame(rows, "method string, lam long, theta long, items long")


def _io_items_sql(q: Sql) -> str:
    q.add("SELECT count(*) AS n, sum(degree) AS m FROM deg", "size")
    q.add("SELECT lam, least(theta, lam) AS theta FROM (SELECT unnest([5, 8, 17]) AS lam), (SELECT unnest([1, 3]) AS theta)", "settings")
    q.add("SELECT *, CAST(ceil(lam / theta) AS BIGINT) AS eta, CAST(lam - theta * (ceil(lam / theta) - 1) AS BIGINT) AS tail FROM settings", "plans")
    grow = "sum(n * (CASE WHEN j > tail THEN eta - 1 ELSE eta END) * (2 * j - 1) + 3 * m)"
    q.add(f"SELECT lam, theta, eta, tail, n, {grow} AS items FROM plans, size, LATERAL (SELECT unnest(range(1, theta + 1)) AS j) GROUP BY ALL", "grow")
    # after j joins a sequential walk has min((j + 1) theta, lam) edges; each is read in two parts and written
    join = "(SELECT coalesce(sum(2 * n * least((j + 1) * theta, lam)), 0) FROM (SELECT unnest(range(1, eta)) AS j))"
    return f"""SELECT 'segments' AS method, lam, theta, CAST(items AS BIGINT) AS items FROM grow
    UNION ALL SELECT 'doubling', lam, theta, CAST(items + 2 * n * lam * ceil(log2(eta)) AS BIGINT) FROM grow
    UNION ALL SELECT 'sequential', lam, theta, CAST(items + {join} AS BIGINT) FROM grow
    UNION ALL SELECT 'stepwise', lam, theta, CAST((SELECT sum(n * (2 * j - 1) + 3 * m) FROM (SELECT unnest(range(1, lam + 1)) AS j)) AS BIGINT) FROM settings, size"""


add("io_item_table", _io_items, sql_on("clicks", _io_items_sql))


def _io_bounds(g: Graph) -> DataFrame:
    n, m = g.size
    lengths = [lam for lam in LENGTHS]
    row = (cost.io_rounding(n, m, EPS), cost.io_doubling_ppr_bound(n, m, EPS), cost.walk_budget(n, EPS), cost.density_favours_walks(n, m, EPS), cost.io_doubling_ppr(n, m, lengths, [1] * len(lengths)), cost.length_spread(lengths, BUDGET))
    names = "rounding double, doubling double, budget double, walks_favoured boolean, doubling_of_lengths double, spread double"
    return six(g.spark.createDataFrame([row], names), "rounding", "doubling", "budget", "doubling_of_lengths", "spread")


def _io_bounds_sql(q: Sql) -> str:
    lam = f"(SELECT unnest({LENGTHS}) AS lam)"
    return f"""SELECT round((m + n) / pow({EPS}::DOUBLE, 2), 6) AS rounding, round(m + n / {EPS}::DOUBLE * ln(n) * ln(1 / {EPS}::DOUBLE), 6) AS doubling, round(ln(n) / {EPS}::DOUBLE, 6) AS budget,
    m / n > {EPS}::DOUBLE * ln(1 / {EPS}::DOUBLE) * ln(n) AS walks_favoured, round(m + n * (SELECT sum(lam + lam * log2(lam)) FROM {lam}), 6) AS doubling_of_lengths,
    round((SELECT sum(lam) FROM {lam}) / {float(BUDGET)}::DOUBLE - 1, 6) AS spread FROM (SELECT count(*)::DOUBLE AS n, sum(degree)::DOUBLE AS m FROM deg)"""


add("io_bounds", on("purchase", _io_bounds), sql_on("purchase", _io_bounds_sql))



def _theta_asymptotic(g: Graph) -> DataFrame:
    chosen = cost.choose_theta(_LONG, *g.size, model="asymptotic")
    return g.spark.createDataFrame([(i, lam, t) for i, (lam, t) in enumerate(zip(_LONG, chosen), 1)], "run long, lam long, theta long")


_LONG = geometric_lengths(walk_count(500, EPS), EPS, SEED)
add("theta_choice_asymptotic", on("purchase", _theta_asymptotic), sql_on("purchase", lambda q: f"SELECT CAST(run AS BIGINT) AS run, CAST(lam AS BIGINT) AS lam, theta FROM {q.thetas(_LONG, 'asymptotic')}"))
add("theta_fewest_rounds", _per_length(lambda x: [(ids.best_theta_rounds(x), ids.best_theta_rounds(x, "sequential"))], "doubling long, sequential long"),
    f"""SELECT lam, any_value(walks) AS walks, arg_min(theta, (theta + ceil(log2(ceil(lam / theta)))) * 1000 + theta) AS doubling, arg_min(theta, (theta + ceil(lam / theta) - 1) * 1000 + theta) AS sequential
    FROM (SELECT lam, walks, unnest(range(1, lam + 1)) AS theta FROM {_WANTED}) GROUP BY lam""")

# ---- scores -------------------------------------------------------------------------------------
_RUNS1 = [(i, x, 1) for i, x in enumerate(LENGTHS, 1)]


def _score_rows(df: DataFrame) -> DataFrame:
    return six(df.select("src", "node", "visits", "score"), "score")


def _runs(theta: int) -> list[tuple[int, int, int]]:
    return [(i, x, min(theta, x)) for i, x in enumerate(LENGTHS, 1)]


def _scores_sql(graph: str, runs: list[tuple[int, int, int]]) -> str:
    return sql_on(graph, lambda q: f"SELECT src, node, visits, round(score, 6) AS score FROM {q.scores(q.doubled(runs), str(sum(LENGTHS)))}")


add("ppr_doubling", on("clicks", lambda g: _score_rows(scores.doubling_ppr(g, CONFIG))), _scores_sql("clicks", _RUNS1))
add("ppr_doubling_unbatched", on("clicks", lambda g: _score_rows(scores.doubling_ppr(g, CONFIG, batched=False))), _scores_sql("clicks", _RUNS1))
add("ppr_doubling_topk", on("purchase", lambda g: six(scores.top_k(scores.doubling_ppr(g, CONFIG), 10), "score")), sql_on("purchase", lambda q: f"SELECT src, node, round(score, 6) AS score, CAST(rank AS INTEGER) AS rank FROM {q.best(q.scores(q.doubled(_RUNS1), str(sum(LENGTHS))), 10)}"))
for _th in (1, 3):
    add(f"ppr_doubling_theta{_th}", on("clicks", lambda g, t=_th: _score_rows(scores.doubling_ppr(g, scores.WalkConfig(BUDGET, theta=t, payload="path")))), _scores_sql("clicks", _runs(_th)))
add("ppr_doubling_adaptive", on("clicks", lambda g: scores.doubling_ppr(g, scores.WalkConfig(BUDGET, theta="adaptive")).transform(_score_rows)), sql_on("clicks", lambda q: f"SELECT src, node, visits, round(score, 6) AS score FROM {q.scores(q.adaptive(LENGTHS), str(sum(LENGTHS)))}"))
add("ppr_doubling_alias", on("supply", lambda g: scores.doubling_ppr(g, scores.WalkConfig(BUDGET, sampler="alias")).groupBy("src").agg(F.sum("visits").alias("steps"))), sql_on("supply", lambda q: f"SELECT node AS src, {sum(LENGTHS)} AS steps FROM deg"))
add("ppr_doubling_sources", on("clicks", lambda g: _score_rows(scores.doubling_ppr(g, CONFIG, sources=g.degrees.where("degree > 30").select("node")))), sql_on("clicks", lambda q: f"SELECT src, node, visits, round(score, 6) AS score FROM {q.scores(q.doubled(_RUNS1), str(sum(LENGTHS)))} WHERE src IN (SELECT node FROM deg WHERE degree > 30)"))
add(
    "ppr_doubling_include_last",
    on("clicks", lambda g: _score_rows(scores.doubling_ppr(g, scores.WalkConfig(BUDGET, count_mode="include_last")))),
    sql_on("clicks", lambda q: f"SELECT src, node, count(*) AS visits, round(count(*) / {float(sum(LENGTHS))}::DOUBLE, 6) AS score FROM (SELECT src, unnest(path) AS node FROM {q.doubled(_RUNS1)}) GROUP BY ALL"),
)
_EVEN = [(i, x, 1) for i, x in enumerate(geometric_lengths(walk_count(BUDGET, EPS), EPS, SEED, "stratified"), 1)]
add(
    "ppr_doubling_expected",
    on("clicks", lambda g: _score_rows(scores.doubling_ppr(g, scores.WalkConfig(BUDGET, normalizer="expected", lengths_kind="stratified")))),
    sql_on("clicks", lambda q: f"SELECT src, node, visits, round(score, 6) AS score FROM {q.scores(q.doubled(_EVEN), repr(len(_EVEN) / EPS))}"),
)
add("ppr_step_mc", on("clicks", lambda g: _score_rows(montecarlo.step_monte_carlo(g, len(LENGTHS), EPS, SEED))), sql_on("clicks", lambda q: f"SELECT src, node, visits, round(score, 6) AS score FROM {q.scores(q.segments([(i, x, x) for i, x in enumerate(LENGTHS, 1)]), str(sum(LENGTHS)))}"))
_CUT = [(i, min(x, 5), min(x, 5)) for i, x in enumerate(LENGTHS, 1)]
_CUT_SUM = sum(r[1] for r in _CUT)
add("ppr_mc_truncate", on("clicks", lambda g: _score_rows(montecarlo.step_monte_carlo(g, len(LENGTHS), EPS, SEED, tail="truncate", max_steps=5))), sql_on("clicks", lambda q: f"SELECT src, node, visits, round(score, 6) AS score FROM {q.scores(q.segments(_CUT), str(_CUT_SUM))}"))
add(
    "ppr_mc_global_tail",
    on("clicks", lambda g: _score_rows(montecarlo.step_monte_carlo(g, len(LENGTHS), EPS, SEED, tail="global", max_steps=5))),
    sql_on("clicks", lambda q: f"SELECT v.src, v.node, v.visits, round((v.visits + {float(sum(LENGTHS) - _CUT_SUM)} * g.score) / {float(sum(LENGTHS))}, 6) AS score FROM {q.scores(q.segments(_CUT), str(_CUT_SUM))} v JOIN {q.pagerank(20)} g USING (node)"),
)
add(
    "ppr_mc_own",
    on("clicks", lambda g: _score_rows(montecarlo.step_monte_carlo(g, len(LENGTHS), EPS, SEED, lengths="own"))),
    sql_on("clicks", lambda q: f"SELECT src, node, count(*) AS visits, round(count(*) / CAST(sum(count(*)) OVER (PARTITION BY src) AS DOUBLE), 6) AS score FROM {q.own_lengths(len(LENGTHS))} GROUP BY src, node"),
)
add(
    "ppr_doubling_truncated",
    on("clicks", lambda g: _score_rows(scores.doubling_ppr(g, CONFIG, [min(x, 5) for x in LENGTHS]))),
    sql_on("clicks", lambda q: f"SELECT src, node, visits, round(score, 6) AS score FROM {q.scores(q.doubled([(i, x, 1) for i, x, _ in _CUT]), str(_CUT_SUM))}"),
)


def _few(g: Graph) -> DataFrame:
    """Ten sources of every degree bucket."""
    return RoundStore().cut(measures.sample_sources(g, 10, seed=SEED))


# as many iterations as the truth takes: no score changes by more than (1 - EPS) ** 70, 2e-7, after them
add("ppr_power", on("purchase", lambda g: six(exact.power_iteration(g, _few(g), EPS, exact.TRUTH_ITERATIONS), "score")), sql_on("purchase", lambda q: f"SELECT src, node, round(score, 6) AS score FROM {q.power(q.sources(10), exact.TRUTH_ITERATIONS)}"))
add("ppr_dp", on("clicks", lambda g: six(exact.dynamic_programming(g, EPS, exact.TRUTH_ITERATIONS, max_nodes=None), "score")), sql_on("clicks", lambda q: f"SELECT src, node, round(score, 6) AS score FROM {q.dynamic(exact.TRUTH_ITERATIONS)}"))
add("ppr_truth", on("clicks", lambda g: six(exact.ground_truth(g, _few(g), EPS), "score")), sql_on("clicks", lambda q: f"SELECT src, node, round(score, 6) AS score FROM {q.power(q.sources(10), 70)}"))
add("ppr_rounded", on("clicks", lambda g: six(rounding.rounded_dp(g, EPS, 30), "score")), sql_on("clicks", lambda q: f"SELECT src, node, z, round(z * {(1 - EPS) ** 15!r}::DOUBLE, 6) AS score FROM {q.rounded(30)[-1]}"))


def _growth(g: Graph, iters: int, skip: bool) -> DataFrame:
    trace: list[tuple[int, int]] = []
    rounding.rounded_dp(g, EPS, iters, skip_empty=skip, trace=trace)
    return g.spark.createDataFrame(trace, "iteration long, nonzero long")


def _growth_sql(q: Sql, iters: int) -> str:
    return " UNION ALL ".join(f"SELECT {i} AS iteration, count(*) AS nonzero FROM {t}" for i, t in enumerate(q.rounded(iters), 1))


add("ppr_rounded_growth", on("clicks", lambda g: _growth(g, 30, True)), sql_on("clicks", lambda q: _growth_sql(q, 30)))
add("ppr_rounded_empty14", on("clicks", lambda g: _growth(g, 15, False)), sql_on("clicks", lambda q: _growth_sql(q, 15)))
add("ppr_rounded_fixed", on("clicks", lambda g: rounding.rounded_dp(g, EPS, 5, fixed=0.01).select("src", "node", "z")), sql_on("clicks", lambda q: f"SELECT src, node, z FROM {q.rounded(5, 0.01)[-1]}"))
add("global_pagerank", on("purchase", lambda g: six(exact.global_pagerank(g, EPS, 15), "score")), sql_on("purchase", lambda q: f"SELECT node, round(score, 6) AS score FROM {q.pagerank(15)}"))
add("global_from_walks", on("clicks", lambda g: six(scores.global_from_personal(scores.doubling_ppr(g, CONFIG), g.size[0]), "score")), sql_on("clicks", lambda q: f"SELECT node, round(sum(score) / (SELECT count(*) FROM deg), 6) AS score FROM {q.scores(q.doubled(_RUNS1), str(sum(LENGTHS)))} GROUP BY node"))


def _two_sided_sql(q: Sql) -> str:
    q.add("SELECT dst AS bs, src AS bd, w_int AS bw, sum(w_int) OVER (PARTITION BY dst ORDER BY src) AS bhi, sum(w_int) OVER (PARTITION BY dst) AS btot FROM edges", "back")
    p = q.plan(_RUNS1)
    one, two = draw(str(SEED), "run", "src", "seg", "1"), draw(str(SEED), "run", "src", "seg", "2")
    t = q.add(f"SELECT run, node AS src, eta, seg FROM deg, {p}, LATERAL (SELECT unnest(range(1, eta + 1)) AS seg)")
    t = q.add(f"SELECT run, src, seg, eta, 1 AS goal, bd AS last, [src, bd] AS path FROM (SELECT {t}.*, d AS mid FROM {t} JOIN adj ON s = src AND {one} % tot >= hi - w_int AND {one} % tot < hi) JOIN back ON bs = mid AND {two} % btot >= bhi - bw AND {two} % btot < bhi")
    q.segments = lambda runs, keep="": t  # type: ignore[method-assign]
    return f"SELECT src, node, visits, round(score, 6) AS score FROM {q.scores(q.doubled(_RUNS1), str(sum(LENGTHS)))}"


add("two_sided_scores", on("clicks", lambda g: _score_rows(recommend.personalized_two_sided(g, CONFIG))), sql_on("clicks", _two_sided_sql))

# ---- measures -----------------------------------------------------------------------------------
add("source_sample", on("docword", lambda g: measures.sample_sources(g, 10, seed=SEED)), sql_on("docword", lambda q: f"SELECT node, degree, bucket FROM {q.sources(10)}"))


#: From so many walk segments on, rounds are kept as tables, and so many segments are walked at once.
MOST_SEGMENTS = 1_500_000


def _guess(g: Graph, few: DataFrame, store: RoundStore) -> DataFrame:
    """The scores of the sources ``few`` by doubling; walks of every node are made along the way."""
    if store.mode != "table":
        return store.cut(scores.doubling_ppr(g, CONFIG, sources=few))
    size = max(1, MOST_SEGMENTS * len(LENGTHS) // (g.size[0] * sum(LENGTHS)))
    walks = RoundStore("table")
    out = store.cut(scores.doubling_ppr(g, replace(CONFIG, runs_per_batch=size), sources=few, store=walks))
    walks.clear(g.spark)
    return out


def _both(g: Graph, best: int | None = None) -> tuple[DataFrame, DataFrame, DataFrame]:
    """The sources, their truth (rounded, and only the ``best`` entries of each, where that is given) and
    their scores by doubling."""
    few, store = _few(g), RoundStore("table" if g.size[0] * sum(LENGTHS) > MOST_SEGMENTS else "reliable")
    truth = exact.ground_truth(g, few, EPS)
    return few, store.cut(truth if best is None else scores.top_k(_nine(truth), best).drop("rank")), _guess(g, few, store)


def _both_sql(q: Sql) -> tuple[str, str, str]:
    few = q.sources(10)
    exact_scores = q.add(f"SELECT src, node, round(score, 9) AS score FROM {q.power(few, exact.TRUTH_ITERATIONS)}")
    return few, exact_scores, q.scores(q.doubled(_RUNS1), str(sum(LENGTHS)))


def _nine(df: DataFrame) -> DataFrame:
    return df.withColumn("score", F.round("score", 9))


def _error_by_k(g: Graph) -> DataFrame:
    _, truth, guess = _both(g, 100)
    return six(measures.topk_error(truth, guess, 10).withColumn("k", F.lit(10)).union(measures.topk_error(truth, guess, 100).withColumn("k", F.lit(100))), "err")


def _error_by_k_sql(q: Sql) -> str:
    _, t, a = _both_sql(q)
    return f"SELECT src, round(err, 6) AS err, 10 AS k FROM {q.error(t, a, 10)} UNION ALL SELECT src, round(err, 6), 100 FROM {q.error(t, a, 100)}"


def _error_by_bucket(g: Graph) -> DataFrame:
    few, truth, guess = _both(g, 10)
    return six(measures.topk_error_by_bucket(truth, guess, 10, few), "err")


def _error_by_bucket_sql(q: Sql) -> str:
    few, t, a = _both_sql(q)
    return f"SELECT bucket, count(*) AS sources, round(avg(err), 6) AS err FROM {q.error(t, a, 10)} JOIN {few} ON node = src GROUP BY bucket"


def _overlap(g: Graph) -> DataFrame:
    _, truth, guess = _both(g)
    return six(measures.topk_overlap(_nine(truth), guess, 10), "overlap")


def _overlap_sql(q: Sql) -> str:
    _, t, a = _both_sql(q)
    return f"SELECT t.src, round(count(a.node) / count(*), 6) AS overlap FROM {q.best(t, 10)} t LEFT JOIN {q.best(a, 10)} a ON a.src = t.src AND a.node = t.node GROUP BY t.src"


def _max_abs(g: Graph) -> DataFrame:
    _, truth, guess = _both(g)
    return six(measures.max_abs_error(_nine(truth), guess), "worst")


def _max_abs_sql(q: Sql) -> str:
    _, t, a = _both_sql(q)
    return f"SELECT src, round(max(abs(coalesce(t.score, 0) - coalesce(a.score, 0))), 6) AS worst FROM {t} t FULL JOIN (FROM {a} WHERE src IN (SELECT src FROM {t})) a USING (src, node) GROUP BY src"


def _cube(g: Graph) -> DataFrame:
    few, truth, guess = _both(g)
    rounded = rounding.rounded_dp(g, EPS, 20)
    return six(measures.error_cube(_nine(truth), {"walks": guess, "rounded": rounded.select("src", "node", "score")}, (10, 100), few), "err")


def _cube_sql(q: Sql) -> str:
    few, t, a = _both_sql(q)
    r = q.add(f"SELECT src, node, z * {(1 - EPS) ** 10!r}::DOUBLE AS score FROM {q.rounded(20)[-1]}")
    rows = " UNION ALL ".join(f"SELECT '{n}' AS method, {k} AS k, bucket, err FROM {q.error(t, x, k)} JOIN {few} ON node = src" for n, x in (("walks", a), ("rounded", r)) for k in (10, 100))
    return f"SELECT method, k, bucket, count(*) AS sources, round(avg(err), 6) AS err FROM ({rows}) GROUP BY CUBE (method, k, bucket)"


for _name, _f, _s in (("topk_error_by_k", _error_by_k, _error_by_k_sql), ("topk_error_by_bucket", _error_by_bucket, _error_by_bucket_sql), ("topk_overlap", _overlap, _overlap_sql), ("max_abs_error", _max_abs, _max_abs_sql), ("error_cube", _cube, _cube_sql)):
    add(_name, on("clicks", _f), sql_on("clicks", _s))


def _mean_error(g: Graph) -> DataFrame:
    _, truth, guess = _both(g, 100)
    rows = [six(measures.mean_topk_error(truth, guess, k), "err").select(F.lit(k).alias("k"), "err") for k in (10, 100)]
    return rows[0].union(rows[1])


def _mean_error_sql(q: Sql) -> str:
    _, t, a = _both_sql(q)
    return " UNION ALL ".join(f"SELECT {k} AS k, round(avg(err), 6) AS err FROM {q.error(t, a, k)}" for k in (10, 100))


add("topk_error_mean", on("clicks", _mean_error), sql_on("clicks", _mean_error_sql))
add("ppr_power_whole", on("purchase", lambda g: six(exact.ground_truth(g, _few(g), EPS), "score")))

# ---- uses ---------------------------------------------------------------------------------------


def _recommend_sql(q: Sql, same: bool) -> str:
    s = q.scores(q.doubled(_RUNS1), str(sum(LENGTHS)))
    c = q.add(f"SELECT src, node, score FROM {s} WHERE src <> node AND (src % 2 {'=' if same else '<>'} node % 2) AND (src, node) NOT IN (SELECT (src, dst) FROM edges)")
    return f"SELECT src, node, round(score, 6) AS score, CAST(rank AS INTEGER) AS rank FROM {q.best(c, 5)}"


for _name, _g, _same in (("recommend_parts", "purchase", False), ("similar_customers", "purchase", True), ("similar_documents", "docword", True)):
    add(_name, on(_g, lambda g, same=_same: six(recommend.recommend(scores.doubling_ppr(g, CONFIG), g, 5, same), "score")), sql_on(_g, lambda q, same=_same: _recommend_sql(q, same)))


def _label_mix(s: SparkSession, d: str) -> DataFrame:
    g = build_graph(s, d, "docword")
    near = recommend.recommend(scores.doubling_ppr(g, CONFIG), g, 5, True).where("src % 2 = 0")
    lab = load_table(s, d, "labels").select((2 * F.col("doc_id")).alias("node"), "quality", "toxic")
    own = lab.select(F.col("node").alias("src"), F.col("toxic").alias("own_toxic"))
    return six(near.join(own, "src").join(lab, "node").groupBy("own_toxic").agg(F.count("*").alias("pairs"), F.avg("toxic").alias("toxic"), F.avg("quality").alias("quality")), "toxic", "quality")


def _label_mix_sql(q: Sql) -> str:
    body = _recommend_sql(q, True)
    r = q.add(body)
    return f"SELECT o.toxic AS own_toxic, count(*) AS pairs, round(avg(n.toxic), 6) AS toxic, round(avg(n.quality), 6) AS quality FROM {r} r JOIN labels o ON 2 * o.doc_id = r.src JOIN labels n ON 2 * n.doc_id = r.node GROUP BY 1"


add("label_mix_of_neighbours", _label_mix, sql_on("docword", _label_mix_sql))
add("mass_curve_window", on("clicks", lambda g: six(scores.mass_curve(scores.top_k(scores.doubling_ppr(g, CONFIG), 10)), "mass")), sql_on("clicks", lambda q: f"SELECT src, CAST(rank AS INTEGER) AS rank, round(sum(score) OVER (PARTITION BY src ORDER BY rank), 6) AS mass FROM {q.best(q.scores(q.doubled(_RUNS1), str(sum(LENGTHS))), 10)}"))
add("reach_distinct", on("clicks", lambda g: measures.reach(scores.doubling_ppr(g, CONFIG))), sql_on("clicks", lambda q: f"SELECT src, count(DISTINCT node) AS nodes FROM {q.scores(q.doubled(_RUNS1), str(sum(LENGTHS)))} GROUP BY src"))


def _pivot(g: Graph) -> DataFrame:
    a = scores.doubling_ppr(g, CONFIG).select("src", F.lit("doubling").alias("method"), "node")
    b = montecarlo.step_monte_carlo(g, len(LENGTHS), EPS, SEED).select("src", F.lit("stepwise").alias("method"), "node")
    return a.union(b).groupBy("src").pivot("method", ["doubling", "stepwise"]).agg(F.count("node"))


add(
    "score_pivot",
    on("clicks", _pivot),
    sql_on("clicks", lambda q: f"SELECT src, count(*) FILTER (m = 1) AS doubling, count(*) FILTER (m = 2) AS stepwise FROM (SELECT src, 1 AS m FROM {q.scores(q.doubled(_RUNS1), '1')} UNION ALL SELECT src, 2 FROM {q.scores(q.segments([(i, x, x) for i, x in enumerate(LENGTHS, 1)]), '1')}) GROUP BY src"),
)

# ---- streaming operators on the table -----------------------------------------------------------
_CLICK = "SELECT 2 * user_id AS a, 2 * CAST(json_extract_string(props, '$.k') AS BIGINT) + 1 AS b, ts, event_id FROM events WHERE event_type IN ('click', 'view')"
_FMT = "strftime({}, '%Y-%m-%d %H:%M:%S')"


def _times(df: DataFrame) -> DataFrame:
    return df.withColumns({c: F.date_format(c, "yyyy-MM-dd HH:mm:ss") for c in ("start", "end")})


def _clicks(s: SparkSession, d: str) -> DataFrame:
    return click_pairs(load_table(s, d, "events"))


add("edge_windows_tumbling", lambda s, d: _times(window_pairs(_clicks(s, d), "tumbling", "6 hours")), f"SELECT {_FMT.format('w')} AS start, {_FMT.format('w + INTERVAL 6 HOUR')} AS \"end\", a, count(*) AS n FROM (SELECT a, time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01') AS w FROM ({_CLICK})) GROUP BY ALL")
add("edge_windows_sliding", lambda s, d: _times(window_pairs(_clicks(s, d), "sliding", "6 hours", "3 hours")), f"SELECT {_FMT.format('w')} AS start, {_FMT.format('w + INTERVAL 6 HOUR')} AS \"end\", a, count(*) AS n FROM (SELECT a, time_bucket(INTERVAL 3 HOUR, ts, TIMESTAMP '1970-01-01') - k * INTERVAL 3 HOUR AS w FROM ({_CLICK}), (VALUES (0), (1)) v(k)) GROUP BY ALL")
add(
    "edge_windows_session",
    lambda s, d: _times(window_pairs(_clicks(s, d), "session", "4 hours")),
    f"""SELECT {_FMT.format('min(ts)')} AS start, {_FMT.format('max(ts) + INTERVAL 4 HOUR')} AS "end", a, count(*) AS n FROM (SELECT a, ts, sum(new) OVER (PARTITION BY a ORDER BY ts, event_id) AS g FROM (
    SELECT a, ts, event_id, CASE WHEN ts < lag(ts) OVER (PARTITION BY a ORDER BY ts, event_id) + INTERVAL 4 HOUR THEN 0 ELSE 1 END AS new FROM ({_CLICK}))) GROUP BY a, g""",
)
add("edges_dedup", lambda s, d: dedup(_clicks(s, d).union(_clicks(s, d))).groupBy("a", "b").agg(F.count("*").alias("freq")), f"SELECT a, b, count(*) AS freq FROM (SELECT DISTINCT a, b, event_id FROM ({_CLICK})) GROUP BY ALL")


def _asof(s: SparkSession, d: str) -> DataFrame:
    c = _clicks(s, d)
    snap = c.groupBy("a", "b", F.expr("date_trunc('DAY', ts) + INTERVAL 1 DAY").cast("timestamp_ntz").alias("at")).agg(F.count("*").alias("freq"))
    return score_asof(c, snap)


add("score_asof_snapshot", _asof, f"WITH c AS ({_CLICK}), s AS (SELECT a, b, date_trunc('day', ts) + INTERVAL 1 DAY AS at, count(*) AS freq FROM c GROUP BY ALL) SELECT c.event_id, c.a, c.b, s.freq FROM c ASOF LEFT JOIN s ON c.a = s.a AND c.b = s.b AND c.ts >= s.at")


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Best ten nodes of every source, by doubling walks on the purchase graph."""
    return QUERIES["ppr_doubling_topk"](spark, sf_dir)

