"""Measures of a search: counts by phase, rows and lists by level, seconds and their split, speedups."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

METRICS_SCHEMA = "query string, method string, phase string, level int, metric string, value double"


def intra_ratio(counts: DataFrame) -> DataFrame:
    """One row (intra_share) of (phase, instances)."""
    total = F.sum("instances")
    return counts.agg(F.when(total > 0, F.sum(F.when(F.col("phase") == "intra", F.col("instances")).otherwise(0)) / total).alias("intra_share"))


def redundancy(shared: DataFrame, alone: DataFrame) -> DataFrame:
    """One row: rows enumerated with sharing, without, what sharing saved, and the ratio (of inter_counts tables)."""
    a, b = shared.agg(F.sum("rows").alias("shared_rows")), alone.agg(F.sum("rows").alias("per_order_rows"))
    return a.crossJoin(b).select("shared_rows", "per_order_rows", (F.col("per_order_rows") - F.col("shared_rows")).alias("saved_rows"), F.when(F.col("shared_rows") > 0, F.col("per_order_rows") / F.col("shared_rows")).alias("row_ratio"))  # one row each


def seconds(run: Callable[[], object], repeats: int = 3) -> float:
    """Mean wall seconds of a few runs."""
    began = time.perf_counter()
    for _ in range(repeats):
        run()
    return (time.perf_counter() - began) / repeats


def speedup(base: float, ours: float) -> float | None:
    """How many times less ours is than the base, in seconds, rows or lists."""
    return round(base / ours, 3) if ours else None


def noop(df: DataFrame) -> None:
    """Run a plan to its last row without keeping anything."""
    df.write.mode("overwrite").format("noop").save()


def breakdown(g, p, options=None, repeats: int = 1) -> dict[str, float]:
    """Seconds of a count, split in communication (fetching and joining adjacency across partitions, level by level)
    and computation (all else), with the distinct lists fetched."""
    from cutloom.operators.engine import EngineOptions, count_subgraphs, inter_plan
    from cutloom.operators.search import inter_frontier, searched_groups, staged_lists
    from cutloom.plans.pattern import pattern

    o, p = options or EngineOptions(), pattern(p)
    total = seconds(lambda: count_subgraphs(g, p, o).collect(), repeats)
    plan = inter_plan(g, p, o)
    moved = 0.0
    for group in searched_groups(plan, "subgraphs"):
        ends = [seconds(lambda l=l, r=group.representative: inter_frontier(g, p, r, "subgraphs", upto=l).count(), repeats) for l in range(2, p.n + 1)]
        moved += max(0.0, ends[-1] - ends[0])
    lists = staged_lists(g, plan, "subgraphs").agg(F.sum("lists"), F.sum("entries")).first()
    return {"total_s": total, "communication_s": min(moved, total), "computation_s": max(0.0, total - moved), "lists": float(lists[0] or 0), "list_entries": float(lists[1] or 0)}


def baseline_breakdown(g, p, method: str, repeats: int = 1) -> dict[str, float]:
    """The same split for on-demand and local-first search: communication is what the levels that fetch lists across
    partitions add to their seeds (of all vertices, or of the remote pass), computation all else."""
    from cutloom.operators import baselines
    from cutloom.plans.pattern import pattern

    p = pattern(p)
    total = seconds(lambda: baselines.METHODS[method](g, p).count(), repeats)
    ends = [seconds(lambda l=l: baselines.fetching_rows(g, p, method, upto=l).count(), repeats) for l in (2, p.n)]
    moved = min(total, max(0.0, ends[1] - ends[0]))
    lists = baselines.fetched_lists(g, p, method).first()[0]
    return {"total_s": total, "communication_s": moved, "computation_s": total - moved, "lists": float(lists)}
