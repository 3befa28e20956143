"""The two phases: search inside partitions, and search from cut edges with shared execution."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cutloom.functions.durable import shuffles_freed, stored
from cutloom.plans.pattern import Pattern
from cutloom.plans.planner import ExtendStep, InterPlan, OrderGroup, anchor_constraints, full_constraints, prefix_groups, steps
from cutloom.plans.symmetry import automorphisms
from cutloom.sources.graph import DataGraph

from .blocks import blocked
from .compress import compressed, instances_per_row, tail_length, unfold
from .expand import closed_seeds, extend, inner_seeds, inter_seeds, relabel


def grow(seeds: DataFrame, g: DataGraph, path: list[ExtendStep], kernel: str, inter: bool, local: bool = False, staged: bool = False) -> DataFrame:
    for s in path:
        seeds = extend(seeds, g, s, kernel, inter, local, staged)
    return seeds


def grown(g: DataGraph, path: list[ExtendStep], kernel: str, inter: bool, local: bool = False, staged: bool = False, batch: tuple[int, int] | None = None) -> DataFrame:
    """The seeds of a path, grown to its end; on large graphs a triangle over each seed is found without moving seeds."""
    if kernel == "join" and not staged and not batch and len(path) > 1 and len(path[1].backs) > 1 and blocked(g):
        return grow(closed_seeds(g, path[0], path[1], inter, local), g, path[2:], kernel, inter, local)
    seeds = batch_filter(inter_seeds(g, path[0]), batch) if inter else inner_seeds(g, path[0], local)
    return grow(seeds, g, path[1:], kernel, inter, local, staged)


def batch_filter(frontier: DataFrame, batch: tuple[int, int] | None, cols: tuple[str, str] = ("a_lo", "a_hi")) -> DataFrame:
    """Seeds of one anchor bucket (i of b)."""
    if not batch:
        return frontier
    return frontier.filter(F.pmod(F.xxhash64(*cols), F.lit(batch[1])) == batch[0])


def intra_frontier(g: DataGraph, p: Pattern, order: tuple[int, ...], mode: str = "subgraphs", kernel: str = "join", local: bool = True, upto: int | None = None, compress: str = "none") -> DataFrame:
    """Occurrences inside partitions (local), or everywhere in one search (not local)."""
    path = steps(p, order, full_constraints(p) if mode == "subgraphs" else None)[: (upto or p.n) - 1]
    if compress != "none" and p.n > 2 and not upto:
        seeds = inner_seeds(g, path[0], local)
        return _unpacked(seeds, g, p, order, path, kernel, compress, inter=False, local=local)
    return grown(g, path, kernel, inter=False, local=local)


def inter_frontier(g: DataGraph, p: Pattern, order: tuple[int, ...], mode: str, kernel: str = "join", staged: bool = False, batch: tuple[int, int] | None = None, upto: int | None = None, compress: str = "none") -> DataFrame:
    """Crossing partial occurrences of one order, its first two vertices on an anchor."""
    path = steps(p, order, anchor_constraints(p, order) if mode == "subgraphs" else None)[: (upto or p.n) - 1]
    if compress != "none" and p.n > 2 and not upto:
        seeds = batch_filter(inter_seeds(g, path[0]), batch)
        return _unpacked(seeds, g, p, order, path, kernel, compress, inter=True, staged=staged)
    return grown(g, path, kernel, inter=True, staged=staged, batch=batch)


def _unpacked(seeds: DataFrame, g: DataGraph, p: Pattern, order: tuple[int, ...], path: list[ExtendStep], kernel: str, compress: str, inter: bool, local: bool = False, staged: bool = False) -> DataFrame:
    """Complete occurrences whose last vertices stay candidate arrays until the end."""
    tail = path[-(1 if compress == "last" else tail_length(p, order)) :]
    body = grow(seeds, g, path[1 : len(path) - len(tail)], kernel, inter, local, staged)
    return unfold(compressed(body, g, tail, inter, local), tail)


def searched_groups(plan: InterPlan, mode: str) -> list[OrderGroup]:
    """Groups that are searched: in subgraph mode one order of each edge orbit gives each subgraph once."""
    groups = list(plan.groups)
    if mode == "subgraphs" and plan.sharing == "none":
        raise ValueError("sharing none enumerates mappings; divide by the automorphisms or use mode mappings")
    if mode == "subgraphs":
        groups = [OrderGroup((x.representative,)) for x in groups]
    return groups


def inter_instances(g: DataGraph, plan: InterPlan, mode: str = "subgraphs", kernel: str = "join", staged: bool = False, batch: tuple[int, int] | None = None, with_parts: bool = False, compress: str = "none") -> DataFrame:
    """Crossing instances (u0..): each group searched once, its rows given to all its orders."""
    if plan.sharing == "prefix":
        return prefix_instances(g, plan, kernel, batch)
    out = None
    for group in searched_groups(plan, mode):
        rows = relabel(inter_frontier(g, plan.pattern, group.representative, mode, kernel, staged, batch, compress=compress), list(group.orders), with_parts)
        out = rows if out is None else out.unionByName(rows)
    return out


def inter_counts(g: DataGraph, plan: InterPlan, mode: str = "subgraphs", kernel: str = "join", compress: str = "none", staged: bool = False, batch: tuple[int, int] | None = None) -> DataFrame:
    """(group_id, orders, rows): rows enumerated by each group's representative, and the orders they stand for."""
    p, out = plan.pattern, None
    for k, group in enumerate(searched_groups(plan, mode)):
        rows = _counted(g, p, group.representative, mode, kernel, compress, True, staged, batch)
        rows = rows.select(F.lit(k).alias("group_id"), F.lit(len(group.orders)).alias("orders"), "rows")
        out = rows if out is None else out.unionByName(rows)
    return out


def _counted(g: DataGraph, p: Pattern, order, mode: str, kernel: str, compress: str, inter: bool, staged: bool = False, batch=None, local: bool = True) -> DataFrame:
    """One row (rows): occurrences of an order; compress none, last or tail."""
    constraints = (anchor_constraints(p, order) if inter else full_constraints(p)) if mode == "subgraphs" else None
    path = steps(p, order, constraints)
    k = 0 if compress == "none" or p.n < 3 else 1 if compress == "last" else tail_length(p, order)
    if k > 1:
        # order constraints between two tail vertices cannot be counted from sizes: shorten the tail until none is left
        while k > 1 and any(min(a, b) > p.n - k for s in path for a, b in s.smaller):
            k -= 1
    body = grown(g, path[: len(path) - k], kernel, inter, local and not inter, staged, batch)
    if not k:
        rows = body.agg(F.count("*").alias("rows"))
        return counted_now(rows) if kernel == "join" and blocked(g) else rows
    tail = path[-k:]
    packed = compressed(body, g, tail, inter, local and not inter)
    return packed.agg(F.coalesce(F.sum(instances_per_row([s.level for s in tail])), F.lit(0)).cast("long").alias("rows"))


def counted_now(rows: DataFrame) -> DataFrame:
    """A count, stored: the shuffles of a large search are gone before the next one begins."""
    with shuffles_freed(rows.sparkSession):
        return stored(rows, "count")


def intra_counts(g: DataGraph, p: Pattern, order, mode: str = "subgraphs", kernel: str = "join", compress: str = "none", local: bool = True) -> DataFrame:
    return _counted(g, p, order, mode, kernel, compress, False, local=local)


def prefix_instances(g: DataGraph, plan: InterPlan, kernel: str = "join", batch: tuple[int, int] | None = None) -> DataFrame:
    """Mappings by prefix sharing: orders stay together as long as their prefixes are equivalent, then fork.

    A prefix below which orders fork is stored once and read by each child.
    """
    p = plan.pattern

    def below(frontier: DataFrame, orders: tuple, level: int) -> DataFrame:
        if level == p.n:
            return relabel(frontier, list(orders))
        out, groups = None, prefix_groups(p, orders, level + 1)
        if len(groups) > 1 and level > 2:
            frontier = stored(frontier, "fork")
        for group in groups:
            s = steps(p, group.representative)[level - 1]
            rows = below(extend(frontier, g, s, kernel, inter=True), group.orders, level + 1)
            out = rows if out is None else out.unionByName(rows)
        return out

    first = steps(p, plan.orders[0])[0]
    return below(batch_filter(inter_seeds(g, first), batch), plan.orders, 2)


def level_rows(g: DataGraph, plan: InterPlan, mode: str = "mappings") -> DataFrame:
    """(group_id, level, rows): partial occurrences of every group and level, the deterministic cost measure."""
    out = None
    for k, group in enumerate(searched_groups(plan, mode)):
        for l in range(2, plan.pattern.n + 1):
            rows = inter_frontier(g, plan.pattern, group.representative, mode, upto=l).agg(F.count("*").alias("rows")).select(F.lit(k).alias("group_id"), F.lit(l).alias("level"), "rows")
            out = rows if out is None else out.unionByName(rows)
    return out


def staged_lists(g: DataGraph, plan: InterPlan, mode: str = "mappings") -> DataFrame:
    """(group_id, level, lists, entries): distinct adjacency lists each level has to fetch, and their entries."""
    degree = g.adj_rows.groupBy("u").agg(F.count("*").alias("deg"))
    out = None
    for k, group in enumerate(searched_groups(plan, mode)):
        for s in steps(plan.pattern, group.representative)[1:]:
            front = inter_frontier(g, plan.pattern, group.representative, mode, upto=s.level - 1)
            need = front.select(F.explode(F.array(*[F.col(f"x{b}") for b in s.backs])).alias("u")).distinct()
            rows = need.join(degree, "u").agg(F.count("*").alias("lists"), F.coalesce(F.sum("deg"), F.lit(0)).alias("entries"))
            rows = rows.select(F.lit(k).alias("group_id"), F.lit(s.level).alias("level"), "lists", "entries")
            out = rows if out is None else out.unionByName(rows)
    return out


def _images(p: Pattern) -> Column:
    return F.array(*[F.struct(*[F.col(f"u{a[v]}").alias(f"u{v}") for v in range(p.n)]) for a in automorphisms(p)])


def least_images(mappings: DataFrame, p: Pattern) -> DataFrame:
    """Of all mappings of an instance, the one that is its least automorphic image: a filter, in place of distinct."""
    own = F.struct(*[F.col(f"u{v}").alias(f"u{v}") for v in range(p.n)])
    return mappings.filter(own == F.array_min(_images(p)))


def canonical(instances: DataFrame, p: Pattern) -> DataFrame:
    """Each instance as the least of its automorphic images, so that methods can be compared row by row."""
    rest = [c for c in instances.columns if c not in {f"u{v}" for v in range(p.n)}]
    return instances.select(F.array_min(_images(p)).alias("_i"), *rest).select("_i.*", *rest)
