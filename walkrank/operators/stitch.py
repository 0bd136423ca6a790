"""Joining segments into walks: doubling, sequential stitching, and the natural operations."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..graph import Graph
from ..plans.ids import Run, id_sequence, make_plan, segment_count
from ..rng import DRAW_BITS, draw
from ..rounds import Chain, RoundStore, Sink, store_for
from ..sampling import draws, step
from .segments import KEYS, PAYLOADS, add_counts, generate_segments


def _payload(payload: str) -> list[str]:
    return [PAYLOADS[payload]] if PAYLOADS[payload] else []


def joined_payload(payload: str, left: Column | str, right: Column | str) -> list[Column]:
    if payload == "path":
        r = F.col(right) if isinstance(right, str) else right
        return [F.concat(left, F.slice(r, 2, F.size(r))).alias("path")]
    if payload == "counts":
        return [add_counts(F.col(left), F.col(right)).alias("visits")]
    return []


def merge_round(walks: DataFrame, payload: str) -> DataFrame:
    """One doubling round over all runs: the lower half of each node's identifiers takes up the
    complementary identifiers of the nodes where they end; a middle identifier passes."""
    extra = _payload(payload)
    twice, top = 2 * F.col("seg"), F.col("eta") + 1
    pair = F.least(F.col("seg"), top - F.col("seg"))
    lead = walks.where(twice < top).withColumn("pair", pair)
    tail = walks.where(twice > top).select(
        F.col("run").alias("t_run"), F.col("src").alias("t_src"), pair.alias("t_pair"), F.col("len").alias("t_len"), F.col("last").alias("t_last"), *[F.col(c).alias(f"t_{c}") for c in extra]
    )
    middle = walks.where(twice == top)
    met = lead.join(tail, (F.col("run") == F.col("t_run")) & (F.col("last") == F.col("t_src")) & (F.col("pair") == F.col("t_pair")))
    half = F.floor(top / 2).cast("int").alias("eta")
    grown = met.select("run", "src", "seg", half, "goal", (F.col("len") + F.col("t_len")).alias("len"), F.col("t_last").alias("last"), *(joined_payload(payload, extra[0], f"t_{extra[0]}") if extra else []))
    return grown.union(middle.select("run", "src", "seg", half, "goal", "len", "last", *extra))


def double(segments: DataFrame, plan: list[Run], payload: str = "path", store: RoundStore | None = None) -> DataFrame:
    """Walks of all runs from their segments; the number of rounds is known in advance."""
    store = store or RoundStore()
    left = [len(id_sequence(r.eta)) - 1 for r in plan]
    walks, chain, done = segments, Chain(store), Sink(store)
    for i in range(max(left, default=0)):
        walks = chain.next(walks)
        if i in left:
            done.append(walks.where("eta = 1"))
            walks = walks.where("eta > 1")
        walks = merge_round(walks, payload)
    return done.with_last(walks)


def stitch_doubling(graph: Graph, lam: int, theta: int = 1, seed: int = 42, payload: str = "path", store: RoundStore | None = None, flavour: str = "portable", sampler: str = "search") -> DataFrame:
    """(src, len, last[, payload]): one true random walk of ``lam`` edges out of every node in
    theta + ceil(log2(ceil(lam / theta))) rounds."""
    plan = make_plan([lam], [theta])
    return double(generate_segments(graph, plan, seed, payload, store, flavour, sampler), plan, payload, store).select("src", "len", "last", *_payload(payload))


def walks_per_node(graph: Graph, lam: int, count: int, seed: int = 42, theta: int = 1, payload: str = "path", store: RoundStore | None = None, flavour: str = "portable", sampler: str = "search") -> DataFrame:
    """(run, src, len, last[, payload]): ``count`` independent walks per node in the same rounds."""
    plan = make_plan([lam] * count, [theta] * count)
    return double(generate_segments(graph, plan, seed, payload, store, flavour, sampler), plan, payload, store).select("run", "src", "len", "last", *_payload(payload))


def stitch_sequential(graph: Graph, lam: int, theta: int | str = "sqrt", seed: int = 42, payload: str = "path", store: RoundStore | None = None, flavour: str = "portable", sampler: str = "search") -> DataFrame:
    """Append segment 2, 3, ... of the node where the walk stands, one round each."""
    store = store or store_for(graph)
    theta = max(1, round(math.sqrt(lam))) if theta == "sqrt" else min(theta, lam)
    extra = _payload(payload)
    segments, chain = store.cut(generate_segments(graph, make_plan([lam], [theta]), seed, payload, store, flavour, sampler)), Chain(store)
    walks = segments.where("seg = 1").select("src", "len", "last", *extra)
    for i in range(2, segment_count(lam, theta) + 1):
        nxt = segments.where(F.col("seg") == i).select(F.col("src").alias("t_src"), F.col("len").alias("t_len"), F.col("last").alias("t_last"), *[F.col(c).alias(f"t_{c}") for c in extra])
        met = walks.join(nxt, F.col("last") == F.col("t_src"))
        walks = chain.next(met.select("src", (F.col("len") + F.col("t_len")).alias("len"), F.col("t_last").alias("last"), *(joined_payload(payload, extra[0], f"t_{extra[0]}") if extra else [])))
    return walks


def stitch_with_fallback(graph: Graph, lam: int, theta: int, sample_frac: float = 0.5, seed: int = 42, store: RoundStore | None = None, flavour: str = "portable", sampler: str = "search") -> DataFrame:
    """(src, len, last, path, rounds): one segment for a sampled share of the nodes; a walk that stands
    on a node without an unused segment extends by one edge. Rounds depend on the data, up to ``lam``."""
    store = store or store_for(graph)
    share = int(sample_frac * (1 << DRAW_BITS[flavour]))
    segs = generate_segments(graph, [Run(1, theta, theta)], seed, "path", store, flavour, sampler).where(draw(seed, "own", F.col("src"), flavour=flavour) < F.lit(share))
    segs = store.cut(segs.select(F.col("src").alias("s_src"), F.col("path").alias("s_path")))
    chain, done = Chain(store), Sink(store)
    walks = chain.next(graph.degrees.select(F.col("node").alias("src"), F.col("node").alias("last"), F.array("node").alias("path"), F.array().cast("array<long>").alias("used"), F.lit(0).alias("rounds")))
    columns = ("src", (F.size("path") - 1).alias("len"), "last", "path", "rounds")
    for _ in range(lam):
        done.append(walks.where(F.size("path") > lam).select(*columns))
        walks = walks.where(F.size("path") <= lam)
        free = (F.col("last") == F.col("s_src")) & ~F.array_contains("used", F.col("s_src"))
        met = walks.join(segs, free, "left")
        joined = met.where(F.col("s_src").isNotNull()).select("src", F.concat("path", F.slice("s_path", 2, theta)).alias("path"), F.array_append("used", F.col("s_src")).alias("used"), "rounds")
        alone = step(met.where(F.col("s_src").isNull()).select(*walks.columns), graph, "last", draws(seed, "f", F.col("src"), F.size("path"), flavour=flavour), "new", sampler)
        longer = joined.union(alone.select("src", F.concat("path", F.array("new")).alias("path"), "used", "rounds"))
        cut_path = F.slice("path", 1, lam + 1)
        walks = chain.next(longer.select("src", F.element_at(cut_path, -1).alias("last"), cut_path.alias("path"), "used", (F.col("rounds") + 1).alias("rounds")))
        if walks.where(F.size("path") <= lam).isEmpty():
            break
    return done.with_last(walks.select(*columns))


def extend(walks: DataFrame, graph: Graph, seed: int, flavour: str = "portable", sampler: str = "search") -> DataFrame:
    """(src, path) walks, each longer by one random edge."""
    rows = walks.select("src", "path", F.element_at("path", -1).alias("last"))
    met = step(rows, graph, "last", draws(seed, "x", F.col("src"), F.size("path"), flavour=flavour), "new", sampler)
    return met.select("src", F.concat("path", F.array("new")).alias("path"))


def merge_walks(left: DataFrame, right: DataFrame, lam: int) -> DataFrame:
    """(src, path): left walks continued by the right walk of their last node, cut at ``lam`` edges.
    Needs len(left) < lam <= len(left) + len(right); other pairs fail."""
    r = right.select(F.col("src").alias("r_src"), F.col("path").alias("r_path"))
    met = left.join(r, F.element_at("path", -1) == F.col("r_src"))
    whole = F.concat("path", F.slice("r_path", 2, F.size("r_path")))
    fits = (F.size("path") - 1 < lam) & (F.size(whole) - 1 >= lam) & (F.size("path") > 1) & (F.size("r_path") > 1)
    return met.select("src", F.when(fits, F.slice(whole, 1, lam + 1)).otherwise(F.raise_error(F.lit("walks do not fit the length")).cast("array<long>")).alias("path"))


def walks_by_node_length(graph: Graph, lengths: DataFrame, seed: int = 42, store: RoundStore | None = None) -> DataFrame:
    """(node, len) rows to (node, len, path); several lengths of one node get independent walks."""
    store = store or store_for(graph)
    ranked = store.cut(lengths.select("node", "len", F.row_number().over(Window.partitionBy("node").orderBy("len")).alias("k")))
    most = ranked.agg(F.max("len"), F.max("k")).first()
    if most[0] is None:
        return ranked.select("node", "len", F.array().cast("array<long>").alias("path"))
    walks = walks_per_node(graph, most[0], most[1], seed, store=store).select(F.col("run").alias("k"), F.col("src").alias("node"), "path")
    return ranked.join(walks, ["node", "k"]).select("node", "len", F.slice("path", F.lit(1), F.col("len") + 1).alias("path"))


def stitch_two_pass(graph: Graph, lam: int, theta: int = 1, seed: int = 42, store: RoundStore | None = None, flavour: str = "portable", sampler: str = "search") -> DataFrame:
    """(src, len, last, path), equal to doubling: merges carry endpoints only, then every final walk is
    opened from the top down to its initial segments, whose paths are attached last."""
    store = store or store_for(graph)
    plan = make_plan([lam], [theta])
    segments = store.cut(generate_segments(graph, plan, seed, "path", store, flavour, sampler))
    levels = [segments.select(*KEYS)]
    for _ in range(len(id_sequence(plan[0].eta)) - 1):
        levels.append(store.cut(merge_round(levels[-1], "endpoint")))
    parts = levels[-1].select(F.col("src").alias("walk"), F.lit(0).cast("long").alias("place"), "src", "seg", "last")
    for below, top in zip(reversed(levels[:-1]), reversed(id_sequence(plan[0].eta)[:-1])):
        b = below.select(F.col("src").alias("b_src"), F.col("seg").alias("b_seg"), F.col("last").alias("b_last"))
        first = parts.join(b, (F.col("src") == F.col("b_src")) & (F.col("seg") == F.col("b_seg")))
        first = store.cut(first.select("walk", (2 * F.col("place")).alias("place"), "src", "seg", F.col("b_last").alias("last"), F.col("last").alias("goal")))
        second = first.where(2 * F.col("seg") < top + 1).join(b, (F.col("last") == F.col("b_src")) & (F.lit(top + 1) - F.col("seg") == F.col("b_seg")))
        second = second.select("walk", (F.col("place") + 1).alias("place"), F.col("b_src").alias("src"), F.col("b_seg").alias("seg"), F.col("b_last").alias("last"))
        parts = store.cut(first.select("walk", "place", "src", "seg", "last").union(second))
    s = segments.select(F.col("src").alias("b_src"), F.col("seg").alias("b_seg"), "path")
    opened = parts.join(s, (F.col("src") == F.col("b_src")) & (F.col("seg") == F.col("b_seg"))).groupBy("walk").agg(F.array_sort(F.collect_list(F.struct("place", "path"))).alias("x"))
    whole = F.aggregate("x", F.array(F.col("walk")), lambda acc, y: F.concat(acc, F.slice(y["path"], 2, F.size(y["path"]))))
    out = opened.select(F.col("walk").alias("src"), whole.alias("path"))
    return out.select("src", (F.size("path") - 1).alias("len"), F.element_at("path", -1).alias("last"), "path")
