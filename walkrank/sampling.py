"""Weighted neighbour choice inside expressions and joins; no Python per row."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .graph import Graph
from .rng import draw


SAMPLERS = ("search", "interval", "alias")
Draws = Callable[..., Column]


def pick(nbrs: Column, x: Column) -> Column:
    """Neighbour whose running-sum interval holds ``x`` (0 to the total - 1), by binary search."""
    start = F.struct(F.lit(1).alias("lo"), F.size(nbrs).alias("hi"), x.alias("x"))

    def halve(s: Column, _: Column) -> Column:
        mid = F.floor((s["lo"] + s["hi"]) / 2).cast("int")
        right = F.element_at(nbrs, mid)["cum"] <= s["x"]
        open_ = s["lo"] < s["hi"]
        return F.struct(F.when(open_ & right, mid + 1).otherwise(s["lo"]).alias("lo"), F.when(open_ & ~right, mid).otherwise(s["hi"]).alias("hi"), s["x"].alias("x"))

    steps = F.sequence(F.lit(1), F.ceil(F.log2(F.size(nbrs).cast("double"))).cast("int") + 1)
    return F.element_at(nbrs, F.aggregate(steps, start, halve)["lo"])["dst"]


def pick_uniform(nbrs: Column, drawn: Column) -> Column:
    """Neighbour chosen without regard to weights."""
    return F.element_at(nbrs, 1 + F.pmod(drawn, F.size(nbrs)).cast("int"))["dst"]


def draws(seed: int, *key: Column | int | str, flavour: str = "portable") -> Draws:
    """The draws of one key: the draw itself, or others told apart by a tag."""
    return lambda *tag: draw(seed, *key, *tag, flavour=flavour)


def step(rows: DataFrame, graph: Graph, node: str, drawn: Draws, out: str = "nxt", sampler: str = "search") -> DataFrame:
    """``rows`` with a column ``out``: a random out-neighbour of ``node``, by weight.

    ``search``: binary search in the node's array; rows at a hub then look into one of its chunks, so a
    hub's rows are spread over its chunks. ``interval``: a join on running-sum intervals; the choices
    equal those of ``search``. ``alias``: a join on alias slots, spread over a hub's slots.
    """
    if sampler == "interval":
        return pick_by_interval(rows, graph, node, drawn(), out)
    if sampler == "alias":
        return alias_step(rows, graph, node, drawn, out)
    if sampler != "search":
        raise ValueError(f"unknown sampler {sampler}")
    head = graph.adjacency.select(F.col("src").alias("_src"), "hub", "w_total", "nbrs")
    met = rows.withColumn("_draw", drawn()).join(head, F.col(node) == F.col("_src")).withColumn("_x", F.pmod("_draw", "w_total"))
    met = met.select(*rows.columns, "hub", "_x", pick(F.col("nbrs"), F.col("_x")).alias(out))
    return into_chunks(met, graph, node, out).select(*rows.columns, out)


def into_chunks(met: DataFrame, graph: Graph, node: str, out: str) -> DataFrame:
    """Rows (with hub and _x) whose ``out`` is a neighbour, or a hub's chunk, to rows with neighbours."""
    if not graph.has_hubs:
        return met
    fine = graph.chunks.select(F.col("src").alias("_src"), F.col("chunk").alias("_chunk"), "nbrs")
    deep = met.where("hub").join(fine, (F.col(node) == F.col("_src")) & (F.col(out) == F.col("_chunk")))
    return met.where("not hub").union(deep.select(*[c for c in met.columns if c != out], pick(F.col("nbrs"), F.col("_x")).alias(out)).select(*met.columns))


def pick_by_interval(rows: DataFrame, graph: Graph, node: str, drawn: Column, out: str = "nxt") -> DataFrame:
    """Rows with ``out`` by an equi join plus a range condition; the choice equals ``pick``'s."""
    w = Window.partitionBy("src").orderBy("dst")
    e = graph.edges.select("src", "dst", F.sum("w_int").over(w).alias("cum"), F.col("w_int"), F.sum("w_int").over(Window.partitionBy("src")).alias("w_total"))
    e = e.select(F.col("src").alias("_src"), F.col("dst").alias(out), "cum", (F.col("cum") - F.col("w_int")).alias("low"), "w_total")
    x = F.pmod(F.col("_draw"), F.col("w_total"))
    hit = (F.col(node) == F.col("_src")) & (x >= F.col("low")) & (x < F.col("cum"))
    return rows.withColumn("_draw", drawn).join(e, hit).select(*rows.columns, out)


def alias_slots(graph: Graph) -> DataFrame:
    """(src, slot, threshold, dst, alias, degree, w_total): one row per edge, each slot holding w_total
    units of probability split between dst (below threshold) and alias.

    Slots are filled by laying light edges' gaps along the heavy edges' surpluses: two running sums and
    one interval join per src, so hubs need no array. A light slot whose gap crosses a heavy edge's end
    is cut into parts; parts keep the same slot and split its range.
    """
    by = Window.partitionBy("src").orderBy("dst")
    every = Window.partitionBy("src")
    e = graph.edges.select("src", "dst", "w_int", (F.row_number().over(by) - 1).alias("slot"), F.count("*").over(every).alias("degree"), F.sum("w_int").over(every).alias("w_total"))
    e = e.withColumn("mass", F.col("w_int") * F.col("degree"))
    own = e.select("src", "slot", "degree", "w_total", F.lit(0).cast("long").alias("low"), F.least("mass", "w_total").alias("high"), "dst")
    run = Window.partitionBy("src").orderBy("slot").rowsBetween(Window.unboundedPreceding, 0)
    gap = e.where("mass < w_total").withColumn("g", F.col("w_total") - F.col("mass"))
    gap = gap.withColumn("g_end", F.sum("g").over(run)).withColumn("g_start", F.col("g_end") - F.col("g"))
    rich = e.where("mass > w_total").withColumn("s", F.col("mass") - F.col("w_total"))
    rich = rich.select(F.col("src").alias("r_src"), F.col("dst").alias("r_dst"), F.sum("s").over(run).alias("s_end"), "s").withColumn("s_start", F.col("s_end") - F.col("s"))
    met = gap.join(rich, (F.col("src") == F.col("r_src")) & (F.col("g_start") < F.col("s_end")) & (F.col("s_start") < F.col("g_end")))
    filled = met.select(
        "src", "slot", "degree", "w_total",
        (F.col("mass") + F.greatest("g_start", "s_start") - F.col("g_start")).alias("low"),
        (F.col("mass") + F.least("g_end", "s_end") - F.col("g_start")).alias("high"),
        F.col("r_dst").alias("dst"),
    )
    return own.union(filled)


def random_neighbor(graph: Graph, seed: int, flavour: str = "portable", sampler: str = "search") -> DataFrame:
    """(src, dst): one weighted random out-neighbour of every node."""
    nodes = graph.degrees.select(F.col("node").alias("src"))
    return step(nodes, graph, "src", draws(seed, 1, F.col("src"), 1, 1, flavour=flavour), "dst", sampler)


def extend_pairs(pairs: DataFrame, graph: Graph, seed: int, flavour: str = "portable", sampler: str = "search") -> DataFrame:
    """(u, v) to (u, v, t) with t a random out-neighbour of v."""
    return step(pairs.select("u", "v"), graph, "v", draws(seed, 1, F.col("u"), 1, 2, flavour=flavour), "t", sampler)


def alias_step(rows: DataFrame, graph: Graph, node: str, drawn: Draws, out: str = "nxt", slots: DataFrame | None = None) -> DataFrame:
    """Rows with ``out`` drawn through alias slots: join keys are spread over a hub's slots."""
    slots = graph.alias_slots if slots is None else slots
    deg = graph.degrees.select(F.col("node").alias("_node"), "degree", "w_total")
    r = rows.withColumns({"_slot": drawn("slot"), "_x": drawn("side")}).join(deg, F.col(node) == F.col("_node"))
    r = r.select(*rows.columns, F.pmod("_slot", "degree").alias("_slot"), F.pmod("_x", "w_total").alias("_x"))
    s = slots.select(F.col("src").alias("_src"), F.col("slot").alias("_s"), "low", "high", F.col("dst").alias(out))
    hit = (F.col(node) == F.col("_src")) & (F.col("_slot") == F.col("_s")) & (F.col("_x") >= F.col("low")) & (F.col("_x") < F.col("high"))
    return r.join(s, hit).select(*rows.columns, out)
