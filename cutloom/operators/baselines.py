"""The methods the engine is compared with. Each gives the same instances in its own way."""

from __future__ import annotations

from array import array
from collections.abc import Iterable, Iterator
from functools import reduce
from itertools import chain
from math import ceil

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cutloom.functions.shipping import ship
from cutloom.plans.pattern import Pattern, pattern
from cutloom.plans.planner import plan_inter, plan_intra, steps
from cutloom.plans.symmetry import automorphisms, order_constraints
from cutloom.sources.graph import DataGraph

from .blocks import blocked, closed_edges, closed_pairs
from .expand import extend, inner_seeds, relabel
from .partition import border_distance
from .search import canonical, inter_counts, inter_instances, intra_frontier

#: Edges that may be broadcast to depth-first matchers; a task's sets of neighbours take about 200 bytes an edge.
BACKTRACK_EDGES = 300_000
#: Adjacency rows around the seeds of a block, where the graph is too large to be in every task.
BLOCK_ROWS = 300_000


def postfilter(g: DataGraph, p: Pattern | str, kernel: str = "join") -> DataFrame:
    """Ordinary search over everything; crossing instances are told apart only when complete. (u0.., phase)"""
    p = pattern(p)
    order = plan_intra(p, g.stats, kernel)
    rows = relabel(intra_frontier(g, p, order, kernel=kernel, local=False), [order], with_parts=True)
    phase = F.when(F.size(F.array_distinct("parts")) > 1, "inter").otherwise("intra")
    return canonical(rows.withColumn("phase", phase).drop("parts"), p)


def per_order(g: DataGraph, p: Pattern | str, kernel: str = "join") -> DataFrame:
    """Crossing mappings by one search per pattern edge, nothing shared."""
    return inter_instances(g, plan_inter(pattern(p), g.stats, "none", kernel=kernel), "mappings", kernel)


def per_order_rows(g: DataGraph, p: Pattern | str, compress: str = "none") -> DataFrame:
    """(group_id, orders, rows) of the same, counted."""
    return inter_counts(g, plan_inter(pattern(p), g.stats, "none"), "mappings", compress=compress)


def on_demand(g: DataGraph, p: Pattern | str, kernel: str = "join") -> DataFrame:
    """No partitions: each level fetches the lists it needs. (u0..)"""
    p = pattern(p)
    order = plan_intra(p, g.stats, kernel)
    return canonical(relabel(intra_frontier(g, p, order, kernel=kernel, local=False), [order]), p)


def local_first(g: DataGraph, p: Pattern | str) -> DataFrame:
    """(u0.., pass): a local pass from start vertices far from the border, the rest on demand."""
    p = pattern(p)
    order = plan_intra(p, g.stats)
    span = p.span(order[0])
    near = border_distance(g, span + 1).select(F.col("v").alias("_v"), (F.col("dist") > span).alias("_far"))
    path = steps(p, order, order_constraints(automorphisms(p)))
    out = None
    for far, name in ((True, "local"), (False, "remote")):
        seeds = inner_seeds(g, path[0], local=far).join(near.filter(F.col("_far") == far).select("_v"), F.col("x1") == F.col("_v"), "left_semi")
        for s in path[1:]:
            seeds = extend(seeds, g, s, inter=False, local=far)
        rows = canonical(relabel(seeds, [order]), p).withColumn("pass", F.lit(name))
        out = rows if out is None else out.unionByName(rows)
    return out


def fetching_rows(g: DataGraph, p: Pattern, method: str, upto: int) -> DataFrame:
    """Partial occurrences of a level for which on_demand, or local_first's remote pass, fetches lists."""
    order = plan_intra(p, g.stats)
    path = steps(p, order, order_constraints(automorphisms(p)))[: upto - 1]
    rows = inner_seeds(g, path[0], local=False)
    if method == "local_first":
        span = p.span(order[0])
        near = border_distance(g, span + 1).filter(F.col("dist") <= span).select(F.col("v").alias("x1"))
        rows = rows.join(near, "x1", "left_semi")
    for s in path[1:]:
        rows = extend(rows, g, s, inter=False)
    return rows


def fetched_lists(g: DataGraph, p: Pattern | str, method: str) -> DataFrame:
    """(lists): distinct adjacency lists that on_demand or local_first's remote pass fetches, summed over levels."""
    p = pattern(p)
    path = steps(p, plan_intra(p, g.stats), order_constraints(automorphisms(p)))
    rows, out = fetching_rows(g, p, method, 2), None
    for s in path[1:]:
        need = rows.select(F.explode(F.array(*[F.col(f"x{b}") for b in s.backs])).alias("u")).distinct().agg(F.count("*").alias("lists"))
        out = need if out is None else out.unionByName(need)
        rows = extend(rows, g, s, inter=False)
    return out.agg(F.coalesce(F.sum("lists"), F.lit(0)).alias("lists"))


def linear_scan(g: DataGraph, p: Pattern | str) -> DataFrame:
    """Set intersection by looking through whole lists. (u0..)"""
    return on_demand(g, p, kernel="scan")


def edge_join(g: DataGraph, p: Pattern | str) -> DataFrame:
    """Pattern edges joined one after another over the edge table, then distinctness and order. (u0..)

    An edge that closes a cycle comes as soon as both its ends are there, so that no open star grows first. On large
    graphs an open edge is joined together with the first edge that closes a cycle with it.
    """
    p = pattern(p)
    known: list[int] = []
    out: DataFrame | None = None
    left, ruled = list(p.edges), False
    while left:
        a, b = max(left, key=lambda e: (e[0] in known) + (e[1] in known))  # the first of the best
        left.remove((a, b))
        edge = g.adj_rows.select(F.col("u").alias("_a"), F.col("v").alias("_b"))
        if out is None:
            out = edge.select(F.col("_a").alias(f"u{a}"), F.col("_b").alias(f"u{b}"))
        elif a in known and b in known:
            out = out.join(edge, (F.col(f"u{a}") == F.col("_a")) & (F.col(f"u{b}") == F.col("_b"))).drop("_a", "_b")
        else:
            old, new = (a, b) if a in known else (b, a)
            closing = next((e for e in left if new in e and {*e} <= {*known, new}), None)
            if closing and blocked(g):
                left.remove(closing)
                other = closing[0] if closing[1] == new else closing[1]
                if len(known) == 2 and not ruled:
                    out = closed_edges(g, inter=False, local=False).select(F.col("x1").alias(f"u{old}"), F.col("x2").alias(f"u{other}"), F.col("x3").alias(f"u{new}"))
                else:
                    out = closed_pairs(out, g, (f"u{old}", f"u{other}"), (f"u{new}", "_q")).drop("_q")
            else:
                out = out.join(edge, F.col(f"u{old}") == F.col("_a")).drop("_a").withColumnRenamed("_b", f"u{new}")
            for v in known:
                out = out.filter(F.col(f"u{v}") != F.col(f"u{new}"))
        known = sorted({*known, a, b})
        rules = [F.col(f"u{x}") < F.col(f"u{y}") for x, y in order_constraints(automorphisms(p)) if {a, b} & {x, y} and x in known and y in known]
        ruled = ruled or bool(rules)
        out = out.filter(reduce(lambda m, n: m & n, rules, F.lit(True)))
    return out.select(*[f"u{v}" for v in range(p.n)])


def candidate_index(g: DataGraph, p: Pattern) -> dict[int, DataFrame]:
    """For each pattern vertex, the data vertices that its degree and its neighbours' degrees allow, pruned along the pattern."""
    degree = g.adj_rows.groupBy("u").agg(F.count("*").alias("d"))
    near = g.adj_rows.join(degree.select(F.col("u").alias("v"), F.col("d").alias("dv")), "v").groupBy("u").agg(F.count("*").alias("d"), F.max("dv").alias("md"))
    out: dict[int, DataFrame] = {}
    for v in range(p.n):
        most = max(len(p.neighbours[w]) for w in p.neighbours[v])
        out[v] = near.filter((F.col("d") >= len(p.neighbours[v])) & (F.col("md") >= most)).select(F.col("u").alias("c"))
    tree = sorted(p.reach(0).items(), key=lambda x: x[1])
    for down in (False, True):  # leaves to root, then back
        for v, d in tree if down else reversed(tree):
            for w in sorted(p.neighbours[v]):
                if (p.reach(0)[w] < d) == down and p.reach(0)[w] != d:
                    linked = g.adj_rows.join(out[w].withColumnRenamed("c", "v"), "v", "left_semi").select(F.col("u").alias("c")).distinct()
                    out[v] = out[v].join(linked, "c", "left_semi")
    return out


def core_order(p: Pattern) -> tuple[int, ...]:
    """Vertices of the 2-core first, then the trees that hang on it; each has an earlier neighbour."""
    core = set(range(p.n))
    while drop := {v for v in core if len(p.neighbours[v] & core) < 2}:
        core -= drop
    order: list[int] = []
    while len(order) < p.n:
        free = [v for v in range(p.n) if v not in order and (not order or p.neighbours[v] & set(order))]
        order.append(max(free, key=lambda v: (v in core, len(p.neighbours[v] & set(order)), len(p.neighbours[v]), -v)))
    return tuple(order)


def indexed_backtrack(g: DataGraph, p: Pattern | str) -> DataFrame:
    """Search in core-first order over pruned candidates only. (u0..)"""
    p = pattern(p)
    index, order = candidate_index(g, p), core_order(p)
    path = steps(p, order, order_constraints(automorphisms(p)))
    keep = lambda df, l: df.join(index[order[l - 1]].withColumnRenamed("c", f"x{l}"), f"x{l}", "left_semi")
    rows = keep(keep(inner_seeds(g, path[0], local=False), 1), 2)
    for s in path[1:]:
        rows = keep(extend(rows, g, s, inter=False), s.level)
    return canonical(relabel(rows, [order]), p)


def blocks_of_seeds(g: DataGraph, p: Pattern, order: tuple[int, ...], path: list) -> tuple[DataFrame, DataFrame]:
    """(block, x1, x2) seeds and (home, u, v) whole lists of all vertices from which a search of the block's seeds may go on.

    Those vertices lie within the largest distance of a back vertex from the first one. Only the surroundings of one
    first vertex are never divided.
    """
    reach = p.reach(order[0])
    radius = max(reach[order[b - 1]] for s in path for b in s.backs)
    adj = g.adj_rows.select("u", "v")
    sums = adj.groupBy("u").agg(F.count("*").alias("d")).agg(F.sum("d"), F.sum(F.col("d") * F.col("d"))).first()
    ends, wedges = (float(x or 1) for x in sums)
    blocks = ceil((wedges * (wedges / ends) ** (radius - 1) if radius else ends) / BLOCK_ROWS)
    block = F.pmod(F.xxhash64("x1"), F.lit(blocks)).cast("int").alias("block")
    seeds = inner_seeds(g, path[0], local=False).select(block, "x1", "x2")
    ball = seeds.select(F.col("block").alias("home"), F.col("x1").alias("u")).distinct()
    for _ in range(radius):
        ball = ball.unionByName(ball.join(adj, "u").select("home", F.col("v").alias("u"))).distinct()
    return seeds, ball.join(adj, "u").select("home", "u", "v")


def plain_backtrack(g: DataGraph, p: Pattern | str) -> DataFrame:
    """Depth-first search without an index, from each seed edge on its own, over a copy of the graph in the task.

    A graph of at most BACKTRACK_EDGES is broadcast; of a larger one a task gets the lists around its block of seeds.
    """
    p = pattern(p)
    spark = g.edges.sparkSession
    ship(spark)
    order = plan_intra(p, g.stats)
    path = steps(p, order, order_constraints(automorphisms(p)))
    names = [f"u{v}" for v in range(p.n)]
    schema = ", ".join(f"{n} long" for n in names)

    def neighbours(pairs: Iterable[tuple[int, int]]) -> dict[int, set[int]]:
        near: dict[int, set[int]] = {}
        for a, b in pairs:
            near.setdefault(a, set()).add(b)
        return near

    def grow(graph: dict[int, set[int]], x: list[int]) -> Iterator[list[int]]:
        if len(x) == p.n:
            yield x
            return
        s = path[len(x) - 1]
        found = set.intersection(*(graph[x[b - 1]] for b in s.backs))
        for v in found:
            y = [*x, v]
            if v not in x and all(y[a - 1] < y[b - 1] for a, b in s.smaller):
                yield from grow(graph, y)

    def search(graph: dict[int, set[int]], seeds: Iterable[tuple[int, int]]) -> list[np.ndarray]:
        """A column for each pattern vertex."""
        flat = array("q")
        for x in seeds:
            for y in grow(graph, list(x)):
                flat.extend(y)
        found = np.frombuffer(flat, np.int64).reshape(-1, p.n)
        return [found[:, order.index(v)] for v in range(p.n)]

    if g.edges.limit(BACKTRACK_EDGES + 1).count() > BACKTRACK_EDGES:

        def meet(seeds: pa.Table, around: pa.Table) -> pa.Table:
            graph = neighbours(zip(around.column("u").to_pylist(), around.column("v").to_pylist(), strict=True))
            return pa.table(search(graph, zip(seeds.column("x1").to_pylist(), seeds.column("x2").to_pylist(), strict=True)), names)

        seeds, around = blocks_of_seeds(g, p, order, path)
        return canonical(seeds.groupBy("block").cogroup(around.groupBy("home")).applyInArrow(meet, schema), p)

    edges = list(g.edges.toPandas().itertuples(index=False, name=None))
    shared = spark.sparkContext.broadcast(neighbours(chain(edges, ((b, a) for a, b in edges))))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in search(shared.value, zip(*(c.to_pylist() for c in batch.columns), strict=True))], names)

    return canonical(inner_seeds(g, path[0], local=False).select("x1", "x2").mapInArrow(run, schema), p)


METHODS = {"postfilter": postfilter, "ondemand": on_demand, "local_first": local_first, "scan": linear_scan, "edge_join": edge_join, "indexed": indexed_backtrack, "backtrack": plain_backtrack}
