"""Level-wise growth of partial occurrences.

A frontier of level l is a table (x1..xl, q1..ql) of data vertices and their partitions, in the inter phase with
the anchor (a_lo, a_hi). Columns are named by level, not by pattern vertex, so orders that share a prefix share
the very same plan, and giving an instance to another order is a renaming.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cutloom.functions.shipping import ship
from cutloom.plans.planner import ExtendStep
from cutloom.sources.graph import DataGraph

from .blocks import blocked, closed_edges, closed_pairs

KERNELS = ("join", "lists", "bsearch", "scan")


def _all(conditions: list[Column]) -> Column:
    return reduce(lambda a, b: a & b, conditions, F.lit(True))


def anchor_rule(level: int, backs: tuple[int, ...]) -> Column:
    """The new vertex closes no cut edge that sorts below the anchor: a predicate on one row, in place of distinct."""
    x, q = F.col(f"x{level}"), F.col(f"q{level}")
    anchor = F.struct(F.col("a_lo").alias("lo"), F.col("a_hi").alias("hi"))
    return _all([(F.col(f"q{b}") == q) | (F.struct(F.least(x, F.col(f"x{b}")).alias("lo"), F.greatest(x, F.col(f"x{b}")).alias("hi")) >= anchor) for b in backs])


def row_rules(step: ExtendStep, inter: bool) -> Column:
    """What a row must satisfy beside adjacency: injective, ordered, anchored."""
    l = step.level
    rules = [F.col(f"x{l}") != F.col(f"x{j}") for j in range(1, l) if j not in step.backs]
    rules += [F.col(f"x{a}") < F.col(f"x{b}") for a, b in step.smaller]
    if inter:
        rules.append(anchor_rule(l, step.backs))
    return _all(rules)


def inter_seeds(g: DataGraph, step: ExtendStep) -> DataFrame:
    """Both directions of every cut edge, with the anchor kept."""
    seeds = g.adj_rows.filter("ru <> rv").select(F.col("u").alias("x1"), F.col("v").alias("x2"), F.col("ru").alias("q1"), F.col("rv").alias("q2"), F.least("u", "v").alias("a_lo"), F.greatest("u", "v").alias("a_hi"))
    return seeds.filter(_all([F.col(f"x{a}") < F.col(f"x{b}") for a, b in step.smaller]))


def inner_seeds(g: DataGraph, step: ExtendStep, local: bool = True) -> DataFrame:
    """Edges as (x1, x2): those inside a partition, or all of them."""
    rows = g.adj_rows.filter("ru = rv") if local else g.adj_rows
    seeds = rows.select(F.col("u").alias("x1"), F.col("v").alias("x2"), F.col("ru").alias("q1"), F.col("rv").alias("q2"))
    return seeds.filter(_all([F.col(f"x{a}") < F.col(f"x{b}") for a, b in step.smaller]))


def closed_seeds(g: DataGraph, first: ExtendStep, second: ExtendStep, inter: bool, local: bool) -> DataFrame:
    """The frontier of level 3, whose last vertex closes a triangle over each seed, by blocks."""
    rows = closed_edges(g, inter, local)
    if inter:
        rows = rows.withColumns({"a_lo": F.least("x1", "x2"), "a_hi": F.greatest("x1", "x2")})
    return rows.filter(_all([F.col(f"x{a}") < F.col(f"x{b}") for a, b in first.smaller])).filter(row_rules(second, inter))


def stage_adjacency(frontier: DataFrame, g: DataGraph, positions: tuple[int, ...]) -> DataFrame:
    """Only the adjacency rows of vertices that stand at the positions, each once: what a level has to fetch."""
    needed = frontier.select(F.explode(F.array(*[F.col(f"x{b}") for b in positions])).alias("u")).distinct()
    return g.adj_rows.join(needed, "u", "left_semi")


def extend(frontier: DataFrame, g: DataGraph, step: ExtendStep, kernel: str = "join", inter: bool = True, local: bool = False, staged: bool = False, explode: bool = True) -> DataFrame:
    """The next frontier. local: candidates inside the partition only, joined by (partition, vertex).

    explode=False (kernel lists) keeps the candidates as an array column c{level} in place of the last vertex.
    """
    if kernel == "join" and explode:
        return _extend_join(frontier, g, step, inter, local, staged)
    if kernel == "bsearch" and explode:
        return _extend_bsearch(frontier, g, step, inter, local)
    return _extend_lists(frontier, g, step, inter, local, scan=kernel == "scan", explode=explode)


def _extend_join(frontier: DataFrame, g: DataGraph, step: ExtendStep, inter: bool, local: bool, staged: bool) -> DataFrame:
    l, first = step.level, step.backs[0]
    adj = stage_adjacency(frontier, g, step.backs) if staged else g.adj_rows
    adj = adj.filter("ru = rv") if local else adj
    if len(step.backs) > 1 and not staged and blocked(g):
        out = closed_pairs(frontier, g, (f"x{first}", f"x{step.backs[1]}"), (f"x{l}", f"q{l}"), local).filter(row_rules(step, inter))
        return _closing(out, adj, step, step.backs[2:], local)
    near = adj.select(F.col("u").alias("_u"), F.col("v").alias(f"x{l}"), F.col("ru").alias("_r"), F.col("rv").alias(f"q{l}"))
    on = F.col(f"x{first}") == F.col("_u")
    if local:
        on = on & (F.col("q1") == F.col("_r"))  # one partition throughout: joins stay on the seed's partitioning
    out = frontier.join(near, on).drop("_u", "_r").filter(row_rules(step, inter))
    return _closing(out, adj, step, step.backs[1:], local)


def _closing(out: DataFrame, adj: DataFrame, step: ExtendStep, backs: tuple[int, ...], local: bool) -> DataFrame:
    """Only rows whose new vertex is a neighbour of all the others."""
    for b in backs:
        edge = adj.select(F.col("u").alias("_u"), F.col("v").alias("_v"), F.col("ru").alias("_r"))
        on = (F.col(f"x{b}") == F.col("_u")) & (F.col(f"x{step.level}") == F.col("_v"))
        if local:
            on = on & (F.col("q1") == F.col("_r"))
        out = out.join(edge, on, "left_semi")
    return out


def _with_lists(frontier: DataFrame, g: DataGraph, step: ExtendStep, local: bool) -> DataFrame:
    lists = g.adj_lists
    out = frontier
    for b in step.backs:
        nbrs = F.filter("nbrs", lambda c: c["r"] == F.col("r")) if local else F.col("nbrs")
        out = out.join(lists.select(F.col("u").alias(f"_u{b}"), nbrs.alias(f"_n{b}")), F.col(f"x{b}") == F.col(f"_u{b}")).drop(f"_u{b}")
    return out


def _candidate_rules(step: ExtendStep, inter: bool, c: Column) -> Column:
    l, x = step.level, c["v"]
    rules = [x != F.col(f"x{j}") for j in range(1, l) if j not in step.backs]
    rules += [(x if a == l else F.col(f"x{a}")) < (x if b == l else F.col(f"x{b}")) for a, b in step.smaller]
    if inter:
        anchor = F.struct(F.col("a_lo").alias("lo"), F.col("a_hi").alias("hi"))
        rules += [(F.col(f"q{b}") == c["r"]) | (F.struct(F.least(x, F.col(f"x{b}")).alias("lo"), F.greatest(x, F.col(f"x{b}")).alias("hi")) >= anchor) for b in step.backs]
    return _all(rules)


def _extend_lists(frontier: DataFrame, g: DataGraph, step: ExtendStep, inter: bool, local: bool, scan: bool, explode: bool) -> DataFrame:
    """Candidates as arrays: hashed intersection, or (scan) a look through the whole other list for each member."""
    l = step.level
    names = [f"_n{b}" for b in step.backs]
    out = _with_lists(frontier, g, step, local)
    if scan:
        inner = lambda a, b: F.filter(a, lambda x: F.exists(b, lambda y: y == x))
    else:
        inner = F.array_intersect
    found = reduce(inner, [F.col(n) for n in names])
    out = out.withColumn(f"c{l}", F.filter(found, lambda c: _candidate_rules(step, inter, c))).drop(*names)
    if not explode:
        return out
    return out.withColumn("_c", F.explode(f"c{l}")).withColumn(f"x{l}", F.col("_c.v")).withColumn(f"q{l}", F.col("_c.r")).drop("_c", f"c{l}")


def _extend_bsearch(frontier: DataFrame, g: DataGraph, step: ExtendStep, inter: bool, local: bool) -> DataFrame:
    """Sorted lists, the smallest searched in the others by bisection, in Arrow batches."""
    ship(frontier.sparkSession)
    l, names = step.level, [f"_n{b}" for b in step.backs]
    rows = _with_lists(frontier, g, step, local)
    keep = frontier.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = []
            for n in names:
                col = batch.column(n)
                items = col.values
                lists.append((col.offsets.to_numpy(), items.field(0).to_numpy(zero_copy_only=False), items.field(1).to_numpy(zero_copy_only=False)))
            take, xs, qs = [], [], []
            for i in range(batch.num_rows):
                own = sorted(((v[o[i] : o[i + 1]], r[o[i] : o[i + 1]]) for o, v, r in lists), key=lambda t: len(t[0]))
                v, r = own[0]
                for other, _ in own[1:]:
                    if not len(v):
                        break
                    at = np.minimum(np.searchsorted(other, v), max(0, len(other) - 1))
                    hit = other[at] == v if len(other) else np.zeros(len(v), bool)
                    v, r = v[hit], r[hit]
                take.append(np.full(len(v), i))
                xs.append(v)
                qs.append(r)
            index = np.concatenate(take) if take else np.empty(0, np.int64)
            base = batch.select(keep).take(pa.array(index, pa.int64()))
            cols = [*base.columns, pa.array(np.concatenate(xs) if xs else [], pa.int64()), pa.array(np.concatenate(qs) if qs else [], pa.int32())]
            yield pa.RecordBatch.from_arrays(cols, [*keep, f"x{l}", f"q{l}"])

    schema = ", ".join([*(f"{f.name} {f.dataType.simpleString()}" for f in frontier.schema), f"x{l} long", f"q{l} int"])
    return rows.select(*keep, *names).mapInArrow(run, schema).filter(row_rules(step, inter))


def relabel(frontier: DataFrame, orders: list[tuple[int, ...]], with_parts: bool = False) -> DataFrame:
    """Instances (u0..u{n-1}) for every order of a group, from one scan of the frontier."""
    n = len(orders[0])
    image = lambda o: F.struct(*[F.col(f"x{o.index(v) + 1}").alias(f"u{v}") for v in range(n)])
    extra = [F.array(*[F.col(f"q{i}") for i in range(1, n + 1)]).alias("parts")] if with_parts else []
    if len(orders) == 1:
        return frontier.select(*[F.col(f"x{orders[0].index(v) + 1}").alias(f"u{v}") for v in range(n)], *extra)
    out = frontier.select(F.explode(F.array(*[image(o) for o in orders])).alias("_i"), *extra)
    return out.select("_i.*", *(["parts"] if with_parts else []))
