"""Factorised frontiers: the last vertices stay candidate arrays, and instances are counted from their sizes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cutloom.plans.pattern import Pattern
from cutloom.plans.planner import ExtendStep
from cutloom.sources.graph import DataGraph

from .expand import extend


def tail_length(p: Pattern, order: tuple[int, ...], limit: int = 3) -> int:
    """How many last vertices of the order are pairwise non-adjacent, up to the limit; at least 1, and level 2 stays."""
    k = 1
    while k < min(limit, p.n - 2) and all(not p.adjacent(order[-k - 1], v) for v in order[-k:]):
        k += 1
    return k


def compressed(frontier: DataFrame, g: DataGraph, tail: list[ExtendStep], inter: bool, local: bool = False) -> DataFrame:
    """A frontier with an array column for each tail level; each is filtered on its own neighbours only.

    The anchor rule holds for each array alone, because no edge joins two tail vertices.
    """
    first = tail[0].level
    for s in tail:
        # order constraints and distinctness between two tail vertices are counted, not filtered
        own = ExtendStep(s.level, s.backs, tuple((a, b) for a, b in s.smaller if max(a, b) == s.level and min(a, b) < first))
        frontier = extend(_blind(frontier, s, first), g, own, "lists", inter, local, explode=False).drop(*[f"x{k}" for k in range(first, s.level)])
    return frontier


def _blind(frontier: DataFrame, s: ExtendStep, first: int) -> DataFrame:
    """Dummy columns for earlier tail levels, so that the distinctness rule has something to compare with."""
    return frontier.withColumns({f"x{k}": F.lit(-(2**62)) for k in range(first, s.level)})


def instances_per_row(tail: list[int]) -> Column:
    """Injective choices of one candidate from each array: sizes, corrected for common members."""
    a = [F.col(f"c{l}") for l in tail]
    n = [F.size(x).cast("long") for x in a]
    both = lambda x, y: F.size(F.array_intersect(x, y)).cast("long")
    if len(a) == 1:
        return n[0]
    if len(a) == 2:
        return n[0] * n[1] - both(a[0], a[1])
    if len(a) == 3:
        triple = F.size(F.array_intersect(F.array_intersect(a[0], a[1]), a[2])).cast("long")
        return n[0] * n[1] * n[2] - both(a[0], a[1]) * n[2] - both(a[0], a[2]) * n[1] - both(a[1], a[2]) * n[0] + 2 * triple
    raise ValueError("tails of at most three vertices")


def unfold(frontier: DataFrame, tail: list[ExtendStep]) -> DataFrame:
    """The plain frontier again: late explode, then distinctness and order between tail vertices."""
    levels = [s.level for s in tail]
    for i, s in enumerate(tail):
        l = s.level
        frontier = frontier.withColumn("_c", F.explode(f"c{l}")).withColumn(f"x{l}", F.col("_c.v")).withColumn(f"q{l}", F.col("_c.r")).drop("_c", f"c{l}")
        for k in levels[:i]:
            frontier = frontier.filter(F.col(f"x{k}") != F.col(f"x{l}"))
        for a, b in s.smaller:
            if min(a, b) >= levels[0]:
                frontier = frontier.filter(F.col(f"x{a}") < F.col(f"x{b}"))
    return frontier
