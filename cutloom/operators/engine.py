"""The whole query: plan, both phases, union or sum."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cutloom.functions.durable import stored
from cutloom.plans.pattern import Pattern, pattern
from cutloom.plans.planner import InterPlan, plan_inter, plan_intra
from cutloom.sources.graph import DataGraph

from . import stats as statistics
from .batching import batches, block_counts
from .expand import relabel
from .local import fits, local_counts
from .partition import partition_graph
from .search import canonical, inter_counts, inter_instances, intra_counts, intra_frontier, least_images

#: Edge rows below which a graph is searched whole.
SINGLE_EDGES = 2_000_000


@dataclass(frozen=True)
class EngineOptions:
    mode: str = "subgraphs"  # or mappings
    sharing: str = "orbit"  # prefix, none
    search: str = "heuristic"  # greedy, exhaustive
    kernel: str = "join"  # lists, bsearch, scan
    intra: str = "auto"  # counting inside partitions: arrays (one task holds a partition), rows (joins), auto by size
    compress: str = "none"  # last, tail
    strategy: str = "partitioned"  # single, auto
    stats: str = "given"  # moment, sampled, exact
    staged: bool = False
    theta_rows: int | None = None
    phases: tuple[str, ...] = ("intra", "inter")
    induced: bool = False
    vertex_filter: str | None = None
    timeout_s: float | None = None


def build_graph(edges: DataFrame, k: int = 4, partitioner: str = "hash", parts: DataFrame | None = None, **options) -> DataGraph:
    return DataGraph(edges, partition_graph(edges, k, partitioner, **options) if parts is None else parts)


def _prepare(g: DataGraph, p: Pattern, o: EngineOptions) -> tuple[DataGraph, EngineOptions]:
    if o.vertex_filter:
        kept = g.parts.filter(o.vertex_filter).select("v")
        edges = g.edges.join(kept.withColumnRenamed("v", "src"), "src", "left_semi").join(kept.withColumnRenamed("v", "dst"), "dst", "left_semi")
        g = DataGraph(edges.select("src", "dst"), g.parts, g.stats)
    if o.stats != "given":
        g = DataGraph(g.edges, g.parts, {"moment": statistics.moment, "sampled": lambda x: statistics.sampled(x, p), "exact": lambda x: statistics.exact(x, p)}[o.stats](g), g.rows)
    if o.strategy == "auto":
        o = replace(o, strategy="single" if g.edges.limit(SINGLE_EDGES + 1).count() <= SINGLE_EDGES else "partitioned")
    if o.mode == "subgraphs" and o.sharing == "none":
        raise ValueError("sharing none gives mappings")
    return g, o


def inter_plan(g: DataGraph, p: Pattern, o: EngineOptions) -> InterPlan:
    return plan_inter(p, g.stats, o.sharing, o.search, o.kernel)


def enumerate_subgraphs(g: DataGraph, p: Pattern | str, options: EngineOptions = EngineOptions()) -> DataFrame:
    """(u0.., phase): every occurrence. In mode subgraphs each is given once, as its least automorphic image."""
    p = pattern(p)
    g, o = _prepare(g, p, options)
    out = None
    order = plan_intra(p, g.stats, o.kernel)
    single = o.strategy == "single"
    if "intra" in o.phases or single:
        rows = relabel(intra_frontier(g, p, order, o.mode, o.kernel, local=not single, compress=o.compress), [order], with_parts=single)
        if single:
            crossing = F.size(F.array_distinct("parts")) > 1
            rows = rows.withColumn("phase", F.when(crossing, "inter").otherwise("intra")).drop("parts")
            rows = rows.filter(F.col("phase").isin(*o.phases))
        else:
            rows = rows.withColumn("phase", F.lit("intra"))
        out = canonical(rows, p) if o.mode == "subgraphs" else rows
    if "inter" in o.phases and not single:
        plan = inter_plan(g, p, o)
        todo = batches(g, plan, o.mode, o.theta_rows) if o.theta_rows else [None]
        for b in todo:
            rows = inter_instances(g, plan, o.mode, o.kernel, o.staged, b, compress=o.compress)
            if o.mode == "subgraphs":
                rows = least_images(rows, p) if plan.sharing == "prefix" else canonical(rows, p)
            rows = rows.withColumn("phase", F.lit("inter"))
            if o.theta_rows:
                rows = stored(rows, "instances")  # a bucket is done before the next begins
            out = rows if out is None else out.unionByName(rows)
    return induced_only(out, g, p) if o.induced else out


def induced_only(instances: DataFrame, g: DataGraph, p: Pattern) -> DataFrame:
    """Only instances without a data edge between vertices that the pattern does not join."""
    for a in range(p.n):
        for b in range(a + 1, p.n):
            if not p.adjacent(a, b):
                gap = g.edges.select(F.col("src").alias("_s"), F.col("dst").alias("_d"))
                instances = instances.join(gap, (F.least(f"u{a}", f"u{b}") == F.col("_s")) & (F.greatest(f"u{a}", f"u{b}") == F.col("_d")), "left_anti")
    return instances


def phase_counts(g: DataGraph, p: Pattern | str, options: EngineOptions = EngineOptions()) -> DataFrame:
    """(phase, instances), lazily; with theta_rows, by bounded blocks in tasks, or else by anchor buckets one after another, each before the next."""
    p = pattern(p)
    g, o = _prepare(g, p, options)
    if o.induced or (o.mode == "subgraphs" and o.sharing == "prefix"):
        found = enumerate_subgraphs(g, p, replace(o, vertex_filter=None, stats="given")).groupBy("phase").agg(F.count("*").alias("instances"))
        rows = found
    elif o.strategy == "single":
        rows = enumerate_subgraphs(g, p, replace(o, vertex_filter=None, stats="given")).groupBy("phase").agg(F.count("*").alias("instances"))
    else:
        rows = None
        if "intra" in o.phases:
            order = plan_intra(p, g.stats, o.kernel)
            arrays = o.intra == "arrays" or (o.intra == "auto" and o.kernel == "join" and o.compress == "none" and fits(g))
            counted = local_counts(g, p, order, o.mode) if arrays else intra_counts(g, p, order, o.mode, o.kernel, o.compress)
            rows = counted.select(F.lit("intra").alias("phase"), F.col("rows").alias("instances"))
        if "inter" in o.phases:
            plan = inter_plan(g, p, o)
            in_tasks = o.theta_rows and o.kernel == "join" and o.compress == "none" and not o.staged and plan.sharing != "prefix"
            blocks = block_counts(g, plan, o.mode, o.theta_rows) if in_tasks else None
            todo = [None] if blocks is not None or not o.theta_rows else batches(g, plan, o.mode, o.theta_rows)
            for b in todo:
                if plan.sharing == "prefix":
                    part = inter_instances(g, plan, "mappings", o.kernel, batch=b).agg(F.count("*").alias("instances"))
                else:
                    counted = inter_counts(g, plan, o.mode, o.kernel, o.compress, o.staged, b) if blocks is None else blocks
                    part = counted.agg(F.sum(F.col("rows") * (F.col("orders") if o.mode == "mappings" else 1)).alias("instances"))
                part = part.select(F.lit("inter").alias("phase"), "instances")
                if o.theta_rows:
                    part = stored(part, "bucket-count")  # the bucket's rows are gone before the next begins
                rows = part if rows is None else rows.unionByName(part)
    names = g.edges.sparkSession.createDataFrame([(x,) for x in o.phases], "phase string")
    return names.join(rows.groupBy("phase").agg(F.sum("instances").alias("n")), "phase", "left").select("phase", F.coalesce("n", F.lit(0)).cast("long").alias("instances"))


def count_subgraphs(g: DataGraph, p: Pattern | str, options: EngineOptions = EngineOptions()) -> DataFrame:
    """One row (instances)."""
    return phase_counts(g, p, options).agg(F.sum("instances").alias("instances"))


def exists_subgraph(g: DataGraph, p: Pattern | str, options: EngineOptions = EngineOptions()) -> bool:
    """Whether there is any occurrence; ends with the first."""
    return bool(enumerate_subgraphs(g, p, options).limit(1).count())


def within(spark: SparkSession, run: Callable[[], int], limit_s: float | None) -> tuple[int | None, float, bool]:
    """(result, seconds, timed out) of a run whose jobs are interrupted when limit_s has passed."""
    from threading import Timer

    tag, began = f"limit-{time.monotonic_ns()}", time.monotonic()
    spark.addTag(tag)
    timer = Timer(limit_s, lambda: spark.interruptTag(tag)) if limit_s else None
    try:
        if timer:
            timer.start()
        return run(), time.monotonic() - began, False
    except Exception:
        if limit_s and time.monotonic() - began >= limit_s:
            return None, time.monotonic() - began, True
        raise
    finally:
        if timer:
            timer.cancel()
        spark.removeTag(tag)


def timed_count(g: DataGraph, p: Pattern | str, options: EngineOptions = EngineOptions()) -> tuple[int | None, float, bool]:
    """(instances, seconds, timed out): the count is interrupted when timeout_s has passed."""
    return within(g.edges.sparkSession, lambda: count_subgraphs(g, p, options).first()[0], options.timeout_s)
