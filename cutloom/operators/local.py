"""The intra phase with a whole partition in one task: level-wise search over sorted arrays.

A partition that fits a task needs no join: its adjacency is one sorted array of (vertex, neighbour) pairs with
offsets. Frontiers are columns of vertex numbers; a level takes the neighbours of the placed vertex with the
fewest of them in all and looks the other pairs up by bisection. A frontier that would grow beyond GROW_ROWS is
halved first, so memory is bounded by the partition, GROW_ROWS and the largest degree. The last level is never
made: its candidates are counted, from offsets alone where it hangs on a single vertex.

Seeds of a partition are dealt to slices, each of which is a task with the partition's adjacency.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cutloom.functions.shipping import ship
from cutloom.plans.pattern import Pattern
from cutloom.plans.planner import ExtendStep, full_constraints, steps
from cutloom.sources.graph import DataGraph

#: Directed edges of a partition that a task may hold: about 80 bytes each while they are read and sorted, 160 MB in all.
PART_ROWS = 2_000_000
#: Candidates of a level that are looked at together.
GROW_ROWS = 2_000_000


class Adjacency:
    """Sorted pairs of one partition, its vertices numbered in the order of their ids.

    limit: candidates that are looked at together. With `part`, the partition of each vertex, the first two vertices
    are an anchor, and no cut edge below it may be closed.
    """

    def __init__(self, u: np.ndarray, v: np.ndarray, names: np.ndarray | None = None, part: np.ndarray | None = None, limit: int | None = None):
        names = np.unique(u) if names is None else names
        self.n, self.part, self.limit = len(names), part, limit or GROW_ROWS
        self.pairs = np.searchsorted(names, u) * self.n + np.searchsorted(names, v)
        self.pairs.sort()
        self.near = (self.pairs % max(1, self.n)).astype(np.int32)
        self.start = np.searchsorted(self.pairs, np.arange(self.n + 1) * self.n)
        self.degree = np.diff(self.start)

    def at(self, x: np.ndarray, y: np.ndarray, side: str = "left") -> np.ndarray:
        return np.searchsorted(self.pairs, x.astype(np.int64) * self.n + y, side)

    def joined(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        i = self.at(x, y)
        return (self.pairs[np.minimum(i, len(self.pairs) - 1)] == x.astype(np.int64) * self.n + y) & (i < len(self.pairs))

    def count(self, rows: list[np.ndarray], path: list[ExtendStep]) -> int:
        """Completions of partial occurrences, a column for each level."""
        if not len(rows[0]) or not path:
            return len(rows[0])
        s = path[0]
        if len(path) == 1 and len(s.backs) == 1 and self.part is None:
            return self._ends(rows, s)
        by = min(s.backs, key=lambda b: self.degree[rows[b - 1]].sum())
        size = self.degree[rows[by - 1]]
        total = int(size.sum())
        if total > self.limit and len(size) > 1:
            half = len(size) // 2
            return self.count([x[:half] for x in rows], path) + self.count([x[half:] for x in rows], path)
        owner = np.repeat(np.arange(len(size), dtype=np.int32), size)
        new = self.near[np.repeat(self.start[rows[by - 1]] - (np.cumsum(size) - size), size) + np.arange(total)]
        good = np.ones(total, bool)
        for a, b in s.smaller:
            good &= new < rows[b - 1][owner] if a == s.level else rows[a - 1][owner] < new
        for j in range(1, s.level):
            if j not in s.backs:
                good &= new != rows[j - 1][owner]
        if self.part is not None:
            anchor = self._cell(rows[0], rows[1])[owner]
            for b in s.backs:
                x = rows[b - 1][owner]
                good &= (self.part[x] == self.part[new]) | (self._cell(x, new) >= anchor)
        new, owner = new[good], owner[good]
        for b in s.backs:
            if b != by:
                good = self.joined(rows[b - 1][owner], new)
                new, owner = new[good], owner[good]
        return len(new) if len(path) == 1 else self.count([*(x[owner] for x in rows), new], path[1:])

    def _cell(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        """Edges in the order of (smaller end, larger end)."""
        return np.minimum(x, y).astype(np.int64) * self.n + np.maximum(x, y)

    def _ends(self, rows: list[np.ndarray], s: ExtendStep) -> int:
        """Last vertices that hang on one vertex: a range of its list, less the placed vertices in it."""
        hub, n = rows[s.backs[0] - 1], len(rows[0])
        low, high = np.full(n, -1), np.full(n, self.n)  # a last vertex lies strictly between
        for a, b in s.smaller:
            if a == s.level:
                high = np.minimum(high, rows[b - 1])
            else:
                low = np.maximum(low, rows[a - 1])
        found = np.maximum(0, self.at(hub, high) - self.at(hub, low + 1))
        taken = np.zeros(n, np.int64)
        for j in range(1, s.level):
            if j not in s.backs:
                x = rows[j - 1]
                taken += (low < x) & (x < high) & self.joined(hub, x)
        return int((found - taken).sum())


def fits(g: DataGraph) -> bool:
    """Whether every partition's own adjacency may be held by a task; counted once a graph."""
    if g.largest_part is None:
        g.largest_part = g.adj_rows.filter("ru = rv").groupBy("ru").count().agg(F.coalesce(F.max("count"), F.lit(0))).first()[0]
    return g.largest_part <= PART_ROWS


def local_counts(g: DataGraph, p: Pattern, order: tuple[int, ...], mode: str = "subgraphs", slices: int | None = None) -> DataFrame:
    """One row (rows): occurrences inside partitions, by array search."""
    spark = g.edges.sparkSession
    ship(spark)
    path = steps(p, order, full_constraints(p) if mode == "subgraphs" else None)
    slices = slices or max(1, spark.sparkContext.defaultParallelism // max(1, g.n_parts))
    first, rest = path[0], path[1:]

    def search(key: tuple, table: pa.Table) -> pa.Table:
        adj = Adjacency(table.column("u").to_numpy(), table.column("v").to_numpy())
        mine = np.arange(key[1].as_py(), len(adj.pairs), slices)
        x, y = (adj.pairs[mine] // adj.n).astype(np.int32), adj.near[mine]
        for a, _ in first.smaller:
            keep = x < y if a == 1 else y < x
            x, y = x[keep], y[keep]
        return pa.table({"rows": pa.array([adj.count([x, y], rest)], pa.int64())})

    inside = g.adj_rows.filter("ru = rv").select("ru", "u", "v")
    inside = inside.withColumn("slice", F.explode(F.sequence(F.lit(0), F.lit(slices - 1)))) if slices > 1 else inside.withColumn("slice", F.lit(0))
    return inside.groupBy("ru", "slice").applyInArrow(search, "rows long").agg(F.coalesce(F.sum("rows"), F.lit(0)).alias("rows"))
