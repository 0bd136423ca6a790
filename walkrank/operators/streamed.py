"""Power iteration by columns for graphs whose transitions do not fit a worker.

The transitions are written once into files of the shared folder, as node numbers and weights in runs of the node
that a score goes to. A task maps these files, takes a few columns of the score matrix through all iterations and
reads the files once an iteration, so nothing is shuffled and no state is stored between iterations. Sources that
reach only a small part of the graph are solved in memory on that part.
"""

from __future__ import annotations

import os
import uuid
from collections.abc import Iterator
from urllib.parse import urlparse

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..graph import Graph
from ..rounds import release, shared_folder
from .columns import BATCH, FLOOR, PRODUCT_BYTES, Moves

#: Bytes of the three arrays of columns that a task works on at once.
STATE_BYTES = 256 << 20
#: Most edges of a part that is solved in memory, and most sources whose common part is looked for.
PART_EDGES, TOGETHER = 3_000_000, 2
#: Edges that a writer holds, and that are looked at at once where a number an edge is enough.
HELD = 1 << 20


def local_folder(spark: SparkSession) -> str | None:
    """The shared folder as a plain path; None where only Hadoop's file systems reach it."""
    at = urlparse(shared_folder(spark))
    return at.path if at.scheme in ("", "file") else None


def _written(folder: str, wide: bool):
    """Writes a partition of (dst, src, w), in order of dst, and tells (path, edges, runs)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        nodes = np.load(f"{folder}/nodes.npy", mmap_mode="r")
        path = f"{folder}/{uuid.uuid4().hex}"
        held, count, edges, runs = [], 0, 0, 0
        with open(f"{path}.src", "wb") as src, open(f"{path}.w", "wb") as weight, open(f"{path}.runs", "wb") as ends:

            def flush() -> None:
                nonlocal held, count, edges, runs
                to, at, w = (np.concatenate(x) for x in zip(*held))
                first = np.flatnonzero(np.concatenate(([True], to[1:] != to[:-1])))
                np.searchsorted(nodes, at).astype(np.int32).tofile(src)
                w.astype(np.int64 if wide else np.int32).tofile(weight)
                np.stack((np.searchsorted(nodes, to[first]), first + edges), axis=1).astype(np.int64).tofile(ends)
                held, count, edges, runs = [], 0, edges + len(to), runs + len(first)

            for b in batches:
                held.append([c.to_numpy(zero_copy_only=False).copy() for c in b.columns])
                count += b.num_rows
                if count >= HELD:
                    flush()
            if count:
                flush()
        if edges:
            yield pa.RecordBatch.from_pydict({"path": [path], "edges": [edges], "runs": [runs]})
        else:
            for end in ("src", "w", "runs"):
                os.remove(f"{path}.{end}")

    return run


def write(graph: Graph, folder: str) -> tuple[list[list[str]], bool]:
    """Paths of the files, for pairs those of one direction and then those of the other, and whether
    weights are wide."""
    os.makedirs(folder)
    edges = graph.held
    np.save(f"{folder}/nodes.npy", np.sort(Graph(edges).nodes.toArrow().column(0).to_numpy()))
    wide = (edges.agg(F.max("w_int")).first()[0] or 0) >= 1 << 31
    if graph.pairs is not None:
        sides = [graph.pairs.select("a", "b", "w_int"), graph.pairs.select("b", "a", "w_int")]
    else:
        sides = [edges.select("dst", "src", "w_int")]
    out = []
    for side in sides:
        to = side.columns[0]
        rows = side.repartition(to).sortWithinPartitions(to).mapInArrow(_written(folder, wide), "path string, edges long, runs long")
        out.append([r["path"] for r in rows.collect()])
        release(graph.spark)
    return out, wide


class Files:
    """Transitions in mapped files."""

    def __init__(self, folder: str, sides: list[list[str]], wide: bool) -> None:
        self.nodes = np.load(f"{folder}/nodes.npy", mmap_mode="r")
        n = len(self.nodes)
        self.sides, self.feeds, total = [], [], np.zeros(n)
        for paths in sides:
            files, feeds = [], np.zeros(n, bool)
            for path in paths:
                src, w = np.memmap(f"{path}.src", np.int32, "r"), np.memmap(f"{path}.w", np.int64 if wide else np.int32, "r")
                runs = np.fromfile(f"{path}.runs", np.int64).reshape(-1, 2)
                runs = runs[np.concatenate(([True], runs[1:, 0] != runs[:-1, 0]))]  # a run may come in two pieces
                files.append((src, w, runs[:, 0].astype(np.int32), np.append(runs[:, 1], len(src))))
                for i in range(0, len(src), 8 * HELD):
                    total += np.bincount(src[i : i + 8 * HELD], weights=w[i : i + 8 * HELD], minlength=n)
                    feeds[src[i : i + 8 * HELD]] = True
            self.sides.append(files)
            self.feeds.append(feeds)
        self.share = np.divide(1.0, total, out=np.zeros(n), where=total > 0)

    @staticmethod
    def tiles(file, size: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
        """(sources, weights, ends, where the edges of every end begin) of ``size`` edges at a time."""
        src, w, to, bound = file
        for low in range(0, len(src), size):
            high = min(low + size, len(src))
            i, j = np.searchsorted(bound, low, side="right") - 1, np.searchsorted(bound, high)
            yield src[low:high], w[low:high], to[i:j], np.maximum(bound[i:j] - low, 0)

    def around(self, own: np.ndarray, iters: int) -> tuple[Moves, np.ndarray] | None:
        """The transitions that mass at ``own`` can take within ``iters`` steps, and the numbers of
        ``own`` among their nodes; None where they are too many to be held."""
        seen, before = np.zeros(len(self.nodes), bool), 0
        seen[own] = True
        for _ in range(iters):
            if (reached := int(seen.sum())) == before or 2 * reached > len(seen):
                break
            before = reached
            for files in self.sides:
                for file in files:
                    for src, _w, to, first in self.tiles(file, HELD):
                        seen[to] |= np.logical_or.reduceat(seen[src], first)
        if 2 * seen.sum() > len(seen):
            return None
        held, count = [], 0
        for files in self.sides:
            for file in files:
                for src, w, to, first in self.tiles(file, HELD):
                    into = np.repeat(to, np.diff(np.append(first, len(src))))
                    some = seen[src] & seen[into]
                    held.append((src[some], into[some], w[some] * self.share[src[some]]))
                    if (count := count + len(held[-1][0])) > PART_EDGES:
                        return None
        start, end, alpha = (np.concatenate(x) for x in zip(*held))
        nodes = np.flatnonzero(seen)
        return Moves(start, end, alpha, nodes), np.searchsorted(nodes, own)

    def spread(self, state: np.ndarray) -> np.ndarray:
        """The mass of every column of ``state``, moved along the transitions; ``state`` is changed."""
        some, new = state.any(axis=1), np.zeros_like(state)
        state *= self.share[:, None]
        size = max(1024, PRODUCT_BYTES // (8 * state.shape[1]))
        for files, feeds in zip(self.sides, self.feeds):
            if not (some & feeds).any():  # all mass is on the other side
                continue
            for file in files:
                for src, w, to, first in self.tiles(file, size):
                    product = np.take(state, src, axis=0)
                    product *= w.astype(float)[:, None]
                    new[to] += np.add.reduceat(product, first, axis=0)
        return new

    def iterate(self, own: np.ndarray, eps: float, iters: int) -> np.ndarray:
        """Columns of the nodes numbered ``own`` after ``iters`` iterations, as the sum of what every step leaves:
        where nodes of two sides alternate, a step reads one direction only."""
        step = np.zeros((len(self.nodes), len(own)))
        step[own, np.arange(len(own))] = 1.0
        kept = np.zeros_like(step)
        for _ in range(iters):
            for low in range(0, len(step), HELD):
                kept[low : low + HELD] += eps * step[low : low + HELD]
            step = self.spread(step)
            step *= 1 - eps
            np.maximum(step, FLOOR, out=step, where=step > 0)
        kept += step
        return kept


def _solve(wanted: np.ndarray, parts: int, eps: float, iters: int, folder: str, sides: list[list[str]], wide: bool):
    def rows(nodes: np.ndarray, own: np.ndarray, state: np.ndarray) -> Iterator[pa.RecordBatch]:
        for c, node in enumerate(nodes[own].tolist()):
            at = np.flatnonzero(state[:, c])
            for k in range(0, len(at), BATCH):
                some = at[k : k + BATCH]
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(some), node, np.int64)), pa.array(nodes[some]), pa.array(state[some, c])], names=["src", "node", "score"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in [i for b in batches for i in b.column(0).to_pylist()]:
            files = Files(folder, sides, wide)
            nodes = files.nodes
            known = np.isin(wanted, nodes)
            if part == 0 and not known.all():  # a source outside the graph keeps what it gets
                lone = pa.array(wanted[~known])
                yield pa.RecordBatch.from_arrays([lone, lone, pa.array(np.full(len(lone), eps if iters else 1.0))], names=["src", "node", "score"])
            own = np.array_split(np.searchsorted(nodes, wanted[known]), parts)[part]
            far, todo = [], [own[i : i + TOGETHER] for i in range(0, len(own), TOGETHER)]
            while todo:
                some = todo.pop()
                if near := files.around(some, iters):
                    near[0].alpha *= 1 - eps
                    yield from rows(nodes[near[0].nodes], near[1], near[0].iterate(near[1], eps, iters))
                elif len(some) > 1 and not far:
                    todo += np.array_split(some, 2)
                else:
                    far += some.tolist()  # what reaches most of the graph is likely to be no exception
            width = max(1, STATE_BYTES // (24 * max(1, len(nodes))))
            for some in np.array_split(np.array(far, np.int64), -(-len(far) // width)) if far else []:
                yield from rows(nodes, some, files.iterate(some, eps, iters))

    return run


def streamed(graph: Graph, wanted: list[int], eps: float, iters: int, folder: str) -> DataFrame:
    """(src, node, score) of the sources ``wanted`` after ``iters`` iterations; files go to ``folder``."""
    spark, folder = graph.spark, f"{folder}/transitions-{uuid.uuid4().hex}"
    sides, wide = write(graph, folder)
    parts = max(1, min(len(wanted), spark.sparkContext.defaultParallelism))
    return spark.range(0, parts, 1, parts).mapInArrow(_solve(np.array(sorted(wanted), np.int64), parts, eps, iters, folder, sides, wide), "src long, node long, score double")
