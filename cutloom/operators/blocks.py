"""Common neighbours on graphs whose wedges are too many to shuffle.

Vertices are dealt to classes by a hash. A block is a pair of classes; its task gets the whole packed lists of both
and finds the common neighbours of all pairs (x_a, x_b) between them, so that no open wedge is ever a row that is
moved. Of each pair the shorter list is walked through and looked up in the longer one: first in a table of marks,
which may pass too many, then by bisection, which is exact. Lists go to as many blocks as there are classes, packed
to two or three bytes a neighbour.
"""

from __future__ import annotations

from collections.abc import Iterator
from math import ceil, sqrt

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cutloom.functions.durable import shuffles_freed, stored
from cutloom.functions.shipping import ship
from cutloom.sources.graph import DataGraph

from .local import PART_ROWS

#: Open wedges (squares of degrees, summed) up to which plain joins move them.
WEDGE_ROWS = 40_000_000
#: Neighbours that a task may hold, nine bytes each.
BLOCK_ENTRIES = 16_000_000
#: Neighbours that are packed together, candidates that are looked at together, bits of the table of marks.
PACK_ROWS, WALK_ROWS, MARK_BITS = 250_000, 500_000, 20
#: Hash that Spark and numpy compute alike: multiplication modulo a prime, without overflow.
PRIME, FACTOR = 2_147_483_647, 48_271


def blocked(g: DataGraph) -> bool:
    """Whether a graph is searched by blocks: many wedges by its measured degrees, and no list that a task cannot hold."""
    return 2 * g.stats.edges * g.stats.biased_degree > WEDGE_ROWS and 0 < g.stats.largest_degree <= PART_ROWS


def class_count(g: DataGraph) -> int:
    """Classes so that two fit a task, and that there are several blocks for each slot."""
    slots = g.edges.sparkSession.sparkContext.defaultParallelism
    return max(ceil(4 * g.stats.edges / BLOCK_ENTRIES), ceil(sqrt(16 * slots)))


def _class(v: Column, classes: int) -> Column:
    return F.pmod(F.pmod(F.pmod(v, F.lit(PRIME)) * FACTOR, F.lit(PRIME)), F.lit(classes)).cast("int")


def _class_of(v: np.ndarray, classes: int) -> np.ndarray:
    return v % PRIME * FACTOR % PRIME % classes


def _planes(x: np.ndarray) -> bytes:
    """Bytes of equal weight side by side, which pack better."""
    return x.view(np.uint8).reshape(-1, x.itemsize).T.tobytes()


def _unplaned(raw: np.ndarray, kind: type) -> np.ndarray:
    size = np.dtype(kind).itemsize
    return np.ascontiguousarray(raw.reshape(size, -1).T).reshape(-1).view(kind)


def _ranges(start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """The numbers start, start + 1 ... of every range, one after another."""
    return np.repeat(start - (np.cumsum(size) - size), size) + np.arange(int(size.sum()))


def packed(u: np.ndarray, v: np.ndarray, ru: np.ndarray, rv: np.ndarray) -> tuple[int, int, bytes]:
    """(vertices, neighbours, bytes) of whole lists: sizes, partitions and differences of ids."""
    by = np.lexsort((v, u))
    u, v, ru, rv = u[by], v[by], ru[by], rv[by]
    first = np.flatnonzero(np.diff(u, prepend=u[0] - 1))
    size = np.diff(first, append=len(u)).astype(np.int32)
    step = np.diff(v, prepend=0)
    raw = _planes(u[first]) + _planes(ru[first].astype(np.int32)) + _planes(size) + _planes((step << 1) ^ (step >> 63)) + _planes(rv.astype(np.int32))
    return len(first), len(v), pa.Codec("zstd", compression_level=1).compress(raw, asbytes=True)


def unpacked(n: int, m: int, data: bytes) -> tuple[np.ndarray, ...]:
    """(vertices, their partitions, sizes, neighbours, their partitions)."""
    raw = np.frombuffer(pa.Codec("zstd").decompress(data, decompressed_size=16 * n + 12 * m), np.uint8)
    out, at = [], 0
    for kind, k in ((np.int64, n), (np.int32, n), (np.int32, n), (np.int64, m), (np.int32, m)):
        width = np.dtype(kind).itemsize * k
        out.append(_unplaned(raw[at : at + width], kind))
        at += width
    step = out[3]
    out[3] = np.cumsum((step >> 1) ^ -(step & 1))
    return tuple(out)


class Lists:
    """Whole lists of one or two classes, the lists of `first` before the others."""

    def __init__(self, table: pa.Table, first: int, local: bool):
        rows = sorted(zip(*(table.column(c).to_pylist() for c in ("class", "n", "m", "data")), strict=True), key=lambda r: r[0] != first)
        total = sum(r[2] for r in rows)
        near, near_part = np.empty(total, np.int64), None
        names, parts, sizes, at, self.first = [], [], [], 0, 0
        for c, n, m, data in rows:
            name, part, size, v, rv = unpacked(n, m, data)
            if local:
                inside = np.repeat(part, size) == rv
                size = np.add.reduceat(inside, np.cumsum(size) - size, dtype=np.int32)
                v, rv = v[inside], rv[inside]
            kind = np.int32 if rv.size and rv.max() > 255 else np.uint8
            if near_part is None or (kind is np.int32 and near_part.dtype != kind):
                near_part = np.empty(total, kind) if near_part is None else near_part.astype(kind)
            near[at : at + len(v)], near_part[at : at + len(v)] = v, rv
            at += len(v)
            names.append(name), parts.append(part), sizes.append(size)
            if c == first:
                self.first = at
        self.near, self.near_part = near[:at], near_part[:at]
        self.names, self.part, self.degree = np.concatenate(names), np.concatenate(parts), np.concatenate(sizes).astype(np.int64)
        self.start = np.concatenate([[0], np.cumsum(self.degree)])
        self.by = np.argsort(self.names)
        self.sorted = self.names[self.by]

    def at(self, v: np.ndarray) -> np.ndarray:
        """Numbers of the vertices' lists."""
        return self.by[np.searchsorted(self.sorted, v)]

    def holds(self, lists: np.ndarray, w: np.ndarray) -> np.ndarray:
        low, end = self.start[lists], self.start[lists + 1]
        high = end.copy()
        while (open_ := low < high).any():
            mid = (low + high) >> 1
            less = open_ & (self.near[np.minimum(mid, len(self.near) - 1)] < w)
            low, high = np.where(less, mid + 1, low), np.where(open_ & ~less, mid, high)
        return (low < end) & (self.near[np.minimum(low, len(self.near) - 1)] == w)

    def common(self, a: np.ndarray, b: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """(number of the pair, place of the common neighbour), in pieces, of pairs of lists."""
        swap = self.degree[a] < self.degree[b]
        far, near = np.where(swap, b, a), np.where(swap, a, b)  # the longer list and the shorter
        walked = np.bincount(far, self.degree[near], len(self.degree))
        marked = walked >= self.degree  # a list that is looked up in less often than it is long is not marked
        order = np.lexsort((far, ~marked[far]))
        ends = np.cumsum(self.degree[near[order]])
        marks = np.zeros(1 << MARK_BITS, bool)
        at = 0
        while at < len(order):
            done = ends[at - 1] if at else 0
            to = max(at + 1, int(np.searchsorted(ends, done + WALK_ROWS, "right")))
            rows = order[at:to]
            at = to
            size = self.degree[near[rows]]
            owner, place = np.repeat(np.arange(len(rows)), size), _ranges(self.start[near[rows]], size)
            lists = np.unique(far[rows])
            lists = lists[marked[lists]]
            if len(lists):
                own = self.degree[lists]
                set_ = _mix(self.near[_ranges(self.start[lists], own)], np.repeat(lists, own))
                marks[set_] = True
                hit = marks[_mix(self.near[place], far[rows][owner])] | ~marked[far[rows]][owner]
                marks[set_] = False
                owner, place = owner[hit], place[hit]
            good = self.holds(far[rows][owner], self.near[place])
            if good.any():
                yield rows[owner[good]], place[good]


def _mix(w: np.ndarray, lists: np.ndarray) -> np.ndarray:
    """A place in the table of marks for each (list, neighbour)."""
    shift = np.uint64(64 - MARK_BITS)
    return ((w.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> shift) ^ ((lists.view(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F)) >> shift)


def packed_lists(g: DataGraph) -> DataFrame:
    """(class, n, m, data): all lists, packed and stored once a graph."""
    if g.packed is None:
        spark = g.edges.sparkSession
        ship(spark)
        g.classes = class_count(g)
        slices = max(1, ceil(2 * g.stats.edges / g.classes / PACK_ROWS))

        def pack(key: tuple, t: pa.Table) -> pa.Table:
            n, m, data = packed(*(t.column(c).to_numpy() for c in ("u", "v", "ru", "rv")))
            return pa.table({"class": pa.array([key[0].as_py()], pa.int32()), "n": pa.array([n], pa.int32()), "m": pa.array([m], pa.int32()), "data": pa.array([data], pa.binary())})

        rows = g.adj_rows.select(_class(F.col("u"), g.classes).alias("class"), F.pmod(F.xxhash64("u"), F.lit(slices)).cast("int").alias("slice"), "u", "v", "ru", "rv")
        with shuffles_freed(spark):
            g.packed = stored(rows.groupBy("class", "slice").applyInArrow(pack, "class int, n int, m int, data binary"), "packed")
    return g.packed


def _lists_by_block(g: DataGraph) -> DataFrame:
    """Each packed row once for every block that has its class: block = smaller class * classes + larger."""
    lists = packed_lists(g)
    other = F.explode(F.sequence(F.lit(0), F.lit(g.classes - 1))).alias("other")
    return lists.select("*", other).select((F.least("class", "other") * g.classes + F.greatest("class", "other")).alias("block"), "class", "n", "m", "data")


def closed_edges(g: DataGraph, inter: bool, local: bool) -> DataFrame:
    """(x1, x2, q1, q2, x3, q3): every edge in both directions with each common neighbour of its ends.

    inter: cut edges only; local: edges and neighbours inside a partition only.
    """
    blocks = _lists_by_block(g)
    classes = g.classes

    def search(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        i, j = divmod(key[0].as_py(), classes)
        lists = Lists(pa.Table.from_batches(list(batches)), i, local)
        v = lists.near[: lists.first]
        mine = np.flatnonzero(_class_of(v, classes) == j)
        u = np.searchsorted(lists.start, mine, "right") - 1  # every edge from its end in the first class
        y = v[mine]
        good = lists.names[u] < y if i == j else np.ones(len(mine), bool)
        if inter:
            good &= lists.part[u] != lists.near_part[mine]
        u, y = u[good], lists.at(y[good])
        for pair, place in lists.common(u, y):
            x3, q3 = pa.array(lists.near[place]), pa.array(lists.near_part[place].astype(np.int32))
            for a, b in ((u[pair], y[pair]), (y[pair], u[pair])):
                ends = [pa.array(x) for x in (lists.names[a], lists.names[b], lists.part[a], lists.part[b])]
                yield pa.RecordBatch.from_arrays([*ends, x3, q3], ["x1", "x2", "q1", "q2", "x3", "q3"])

    return blocks.groupBy("block").applyInArrow(search, "x1 long, x2 long, q1 int, q2 int, x3 long, q3 int")


def closed_pairs(frontier: DataFrame, g: DataGraph, ends: tuple[str, str], found: tuple[str, str], local: bool = False) -> DataFrame:
    """The frontier's rows with each common neighbour of two of its columns, and the neighbour's partition."""
    blocks = _lists_by_block(g)
    classes, keep = g.classes, frontier.columns
    a, b = (_class(F.col(c), classes) for c in ends)
    rows = frontier.withColumn("_block", F.least(a, b) * classes + F.greatest(a, b))

    def search(rows: pa.Table, table: pa.Table) -> pa.Table:
        rows = rows.select(keep)
        take, near, part = [np.empty(0, np.int64)], [np.empty(0, np.int64)], [np.empty(0, np.int32)]
        if rows.num_rows and table.num_rows:
            lists = Lists(table, -1, local)
            for pair, place in lists.common(*(lists.at(rows.column(c).to_numpy()) for c in ends)):
                take.append(pair), near.append(lists.near[place]), part.append(lists.near_part[place])
        out = rows.take(pa.array(np.concatenate(take)))
        return out.append_column(found[0], pa.array(np.concatenate(near))).append_column(found[1], pa.array(np.concatenate(part).astype(np.int32)))

    schema = ", ".join([*(f"{f.name} {f.dataType.simpleString()}" for f in frontier.schema), f"{found[0]} long", f"{found[1]} int"])
    return rows.groupBy("_block").cogroup(blocks.groupBy("block")).applyInArrow(search, schema)
