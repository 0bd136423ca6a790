"""Exact iterations without rounds of joins: each task holds the whole transition list and some columns
of the score matrix, and takes these through all iterations.

A task reads the edges straight from where ``Graph.stored`` cut them, so nothing is shuffled and no
state is stored between iterations.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import Graph

#: Graphs of more edges do not fit a worker (about 30 bytes an edge while they are put in order).
MOST_EDGES = 12_000_000
#: Bytes of the score columns that a task works on at once, and of the products added up at once.
STATE_BYTES, PRODUCT_BYTES = 48 << 20, 1 << 20
#: From so many columns on, rows of the matrix are added up as wholes.
WIDE = 32
#: Rows of a result batch.
BATCH = 1 << 17
#: What a reached entry keeps at least, so that it stays a row however many small factors it has seen.
FLOOR = 1e-200


def shares(owner: np.ndarray, weight: np.ndarray) -> np.ndarray:
    """Each edge's part of the weight of all edges that leave its ``owner``."""
    _, number = np.unique(owner, return_inverse=True)
    return weight / np.bincount(number, weights=weight)[number] if len(owner) else weight.astype(float)


class Moves:
    """Transitions in order of the node that a score goes to."""

    def __init__(self, start: np.ndarray, end: np.ndarray, alpha: np.ndarray, nodes: np.ndarray | None = None) -> None:
        self.nodes = np.unique(np.concatenate((np.unique(start), np.unique(end)))) if nodes is None else nodes
        into = np.searchsorted(self.nodes, end).astype(np.int32)
        order = np.argsort(into, kind="stable")
        self._set(into[order], np.searchsorted(self.nodes, start).astype(np.int32)[order], alpha[order])

    def _set(self, into: np.ndarray, out: np.ndarray, alpha: np.ndarray) -> None:
        self.first = np.flatnonzero(np.concatenate(([True], into[1:] != into[:-1]))) if len(into) else np.zeros(0, np.int64)
        self.into = into[self.first]
        self.out, self.alpha = out, alpha

    def around(self, own: np.ndarray, iters: int) -> tuple[Moves, np.ndarray]:
        """The transitions that mass at ``own`` can take within ``iters`` steps, and the numbers of ``own``
        among their nodes; all transitions where most are needed."""
        seen, reached = np.zeros(len(self.nodes), bool), 0
        seen[own] = True
        for _ in range(iters if len(self.out) else 0):
            if seen.sum() == reached or 2 * seen.sum() > len(seen):
                break
            reached, last = seen.sum(), seen.copy()
            seen[self.into] |= np.logical_or.reduceat(last[self.out], self.first)
        if 2 * seen.sum() > len(seen):
            return self, own
        into = np.repeat(self.into, np.diff(np.append(self.first, len(self.out))))
        held, number = seen[self.out] & seen[into], (np.cumsum(seen) - 1).astype(np.int32)
        few = object.__new__(Moves)
        few.nodes = self.nodes[seen]
        few._set(number[into[held]], number[self.out[held]], self.alpha[held])
        return few, number[own]

    def spread(self, state: np.ndarray) -> np.ndarray:
        """The mass of every column of ``state``, moved along the transitions."""
        n, width = state.shape
        new = np.zeros_like(state)
        if width < WIDE:
            for c in range(width):
                new[self.into, c] = np.add.reduceat(self.alpha * state[:, c][self.out], self.first)
            return new
        bound, size = np.append(self.first, len(self.out)), max(1, PRODUCT_BYTES // (8 * width))
        at = 0
        while at < len(self.first):
            to = max(at + 1, int(np.searchsorted(bound, bound[at] + size, side="right")) - 1)
            low, high = bound[at], bound[to]
            new[self.into[at:to]] = np.add.reduceat(state[self.out[low:high]] * self.alpha[low:high, None], self.first[at:to] - low, axis=0)
            at = to
        return new

    def iterate(self, own: np.ndarray, eps: float, iters: int) -> np.ndarray:
        """Columns of the nodes numbered ``own`` after ``iters`` iterations; ``self.alpha`` holds 1 - eps."""
        width = len(own)
        state = np.zeros((len(self.nodes), width), order="F" if width < WIDE else "C")
        state[own, np.arange(width)] = 1.0
        for _ in range(iters):
            state = self.spread(state)
            state[own, np.arange(width)] += eps
            np.maximum(state, FLOOR, out=state, where=state > 0)
        return state


def _solve(wanted: np.ndarray | None, parts: int, eps: float, iters: int, by_node: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        start, end, weight, part = [], [], [], 0
        for b in batches:
            if b.num_rows and b.column(0)[0].as_py() >= 0:
                part = b.column(0)[0].as_py()
                for held, column in zip((start, end, weight), b.columns[1:]):
                    held.append(column.to_numpy(zero_copy_only=False).copy())
        if not start:
            return
        start, end, weight = (np.concatenate(x) for x in (start, end, weight))
        moves = Moves(start, end, shares(end if wanted is None else start, weight))
        del start, end, weight
        moves.alpha *= 1 - eps
        nodes = moves.nodes
        if wanted is None:
            own = moves.into  # columns of nodes that edges leave
        else:
            known = np.isin(wanted, nodes)
            own = np.searchsorted(nodes, wanted[known])
            if part == 0 and not known.all():  # a source outside the graph keeps what it gets
                lone = pa.array(wanted[~known])
                yield pa.RecordBatch.from_arrays([lone, lone, pa.array(np.full(len(lone), eps if iters else 1.0))], names=["src", "node", "score"])
        own = np.array_split(own, parts)[part]
        width = max(1, min(STATE_BYTES // (24 * len(nodes)), -(-len(own) // max(1, -(-len(own) // 512)))))
        for i in range(0, len(own), width):
            near, few = moves.around(own[i : i + width], iters)
            nodes, state = near.nodes, near.iterate(few, eps, iters)
            for c, node in enumerate(nodes[few].tolist()):
                at = np.flatnonzero(state[:, c])
                for k in range(0, len(at), BATCH):
                    some = at[k : k + BATCH]
                    column = pa.array(np.full(len(some), node, np.int64))
                    row = pa.array(nodes[some])
                    yield pa.RecordBatch.from_arrays([row, column, pa.array(state[some, c])] if by_node else [column, row, pa.array(state[some, c])], names=["src", "node", "score"])

    return run


def columns(graph: Graph, wanted: list[int] | None, eps: float, iters: int) -> DataFrame:
    """(src, node, score) after ``iters`` iterations: of the sources ``wanted``, mass moving along edges;
    with None of all sources, each node averaging its neighbours' scores."""
    by_node = wanted is None
    spark, count = graph.spark, graph.size[0] if by_node else len(wanted)
    parts = max(1, min(count, spark.sparkContext.defaultParallelism))
    table = graph.held.select(*(("dst", "src") if by_node else ("src", "dst")), "w_int").coalesce(1)
    read = [table.select(F.lit(i).alias("part"), "*") for i in range(parts)]
    # single partitions alone would be united into one task; the rows of this one are skipped
    read.append(spark.range(0, 2, 1, 2).select(F.lit(-1), "id", "id", "id"))
    own = None if by_node else np.array(sorted(wanted), np.int64)
    return reduce(DataFrame.union, read).mapInArrow(_solve(own, parts, eps, iters, by_node), "src long, node long, score double")
