"""The experiments, on graphs derived from the given tables."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace
from functools import reduce
from math import log10

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cutloom.functions.durable import shuffles_freed, stored
from cutloom.functions.metrics import METRICS_SCHEMA, baseline_breakdown, breakdown, intra_ratio, redundancy
from cutloom.operators import baselines
from cutloom.operators.engine import EngineOptions, count_subgraphs, enumerate_subgraphs, phase_counts, within
from cutloom.operators.partition import partition_graph, partition_quality
from cutloom.operators.search import inter_counts, staged_lists
from cutloom.operators.stats import exact, graph_stats, moment
from cutloom.plans.cost import GraphStats, last_level_share, order_cost, plan_space, sharing_score
from cutloom.plans.pattern import CATALOGUE, connected_patterns, pattern
from cutloom.plans.planner import ORBIT_SCHEMA, PLAN_SCHEMA, orbit_rows, plan_inter, plan_rows
from cutloom.sources.graph import DataGraph
from cutloom.sources.graphs import BUILDERS
from cutloom.sources.tables import read_table

K = 4
_prepared: dict[tuple, DataGraph] = {}


def parts_for(spark: SparkSession, sf_dir: str, name: str, edges: DataFrame, k: int) -> DataFrame:
    """Time ranges for event graphs, residues of ids for all others."""
    if name.startswith("event") and name != "event_rank":
        return partition_graph(edges, k, "range", top=read_table(spark, sf_dir, "events").count())
    return partition_graph(edges, k, "modulo")


def prepared(spark: SparkSession, sf_dir: str, name: str, k: int = K, method: str | None = None) -> DataGraph:
    """A graph with its partition and adjacency stored once per session: preprocessing, outside query time."""
    key = (spark.sparkContext.applicationId, sf_dir, name, k, method)
    if key not in _prepared:
        with shuffles_freed(spark):
            edges = stored(BUILDERS[name](spark, sf_dir), f"edges-{name}")
            if method == "brand":
                brands = read_table(spark, sf_dir, "part").select(F.col("p_partkey").alias("v"), F.col("p_brand").alias("value"))
                parts = partition_graph(edges, k, "attribute", attribute=brands)
            else:
                parts = partition_graph(edges, k, method) if method else parts_for(spark, sf_dir, name, edges, k)
            g = DataGraph(edges, stored(parts, f"parts-{name}"))
            g.rows = stored(g.adj_rows, f"adjacency-{name}")
            g.stats = moment(g)
        _prepared[key] = g
    return _prepared[key]


def lists_of(g: DataGraph) -> DataGraph:
    if g.lists is None:
        g.lists = stored(g.adj_lists, "lists")
    return g


def _union(rows: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, rows)


def _labelled(df: DataFrame, **values) -> DataFrame:
    return df.select(*[F.lit(v).alias(k) for k, v in values.items()], *df.columns)


def framework(spark: SparkSession, sf_dir: str, graph: str = "event", names=("double_square", "diamond", "house", "k4"), timed: bool = False) -> DataFrame:
    """Engine, on-demand and local-first search: lists fetched across partitions by each (and seconds, with their split in
    communication and computation, if timed).

    (pattern, method, instances, lists): the engine fetches lists for its inter phase only; the others for every
    level of every instance that no local pass has found.
    """
    g = prepared(spark, sf_dir, graph)
    out = []
    for name in names:
        p = pattern(name)
        plan = plan_inter(p, g.stats)
        fetched = staged_lists(g, plan, "subgraphs").agg(F.coalesce(F.sum("lists"), F.lit(0)).alias("lists"))
        total = count_subgraphs(g, p)
        whole, rest = (baselines.fetched_lists(g, p, m) for m in ("ondemand", "local_first"))
        for method, lists in (("engine", fetched), ("ondemand", whole), ("local_first", rest)):
            out.append(_labelled(total.crossJoin(lists), pattern=name, method=method))  # one row each
    rows = _union(out)
    if not timed:
        return rows
    times = []
    for n in names:
        for m in ("engine", "ondemand", "local_first"):
            split = breakdown(g, n) if m == "engine" else baseline_breakdown(g, n, m)
            times.append((n, m, split["total_s"], split["communication_s"], split["computation_s"]))
    return rows.join(spark.createDataFrame(times, "pattern string, method string, total_s double, communication_s double, computation_s double"), ["pattern", "method"])


def intra_shares(spark: SparkSession, sf_dir: str, names=("triangle", "diamond"), ks=(2, 4, 8), methods=("engine", "local_first")) -> DataFrame:
    """(pattern, k, method, intra_share): the engine finds every intra instance, the local pass only some."""
    out = []
    for k in ks:
        g = prepared(spark, sf_dir, "event", k)
        for name in names:
            if "engine" in methods:
                out.append(_labelled(intra_ratio(phase_counts(g, name)), pattern=name, k=k, method="engine"))
            if "local_first" in methods:
                local = baselines.local_first(g, name).groupBy("pass").agg(F.count("*").alias("instances")).select(F.when(F.col("pass") == "local", "intra").otherwise("inter").alias("phase"), "instances")
                out.append(_labelled(intra_ratio(local), pattern=name, k=k, method="local_first"))
    return _union(out)


def sharing(spark: SparkSession, sf_dir: str, graph: str = "brand", names=("triangle", "square", "diamond", "k4", "tailed_triangle")) -> DataFrame:
    """(pattern, groups, shared_rows, per_order_rows, saved_rows, row_ratio): what shared execution saves."""
    g = prepared(spark, sf_dir, graph)
    out = []
    for name in names:
        p = pattern(name)
        plan = plan_inter(p, g.stats)
        rows = redundancy(inter_counts(g, plan, "mappings"), baselines.per_order_rows(g, p))
        out.append(_labelled(rows, pattern=name, groups=len(plan.groups)))
    return _union(out)


def compare_methods(spark: SparkSession, sf_dir: str, graph: str = "brand", name: str = "diamond") -> DataFrame:
    """(pattern, graph, method, instances) for the engine and every baseline; all equal."""
    g = prepared(spark, sf_dir, graph)
    out = [_labelled(count_subgraphs(g, name), pattern=name, graph=graph, method="engine")]
    for method, f in baselines.METHODS.items():
        out.append(_labelled(f(lists_of(g) if method == "scan" else g, name).agg(F.count("*").alias("instances")), pattern=name, graph=graph, method=method))
    return _union(out)


def compare_datasets(spark: SparkSession, sf_dir: str, graphs=("brand", "event", "returned", "custpart"), name: str = "diamond", methods=("ondemand", "edge_join")) -> DataFrame:
    """(graph, method, instances) of one pattern on every graph, by the engine and some baselines; equal per graph."""
    out = []
    for graph in graphs:
        g = prepared(spark, sf_dir, graph)
        for method in ("engine", *methods):
            # a method's shuffles are gone before the next begins
            with shuffles_freed(spark):
                found = count_subgraphs(g, name) if method == "engine" else baselines.METHODS[method](g, name).agg(F.count("*").alias("instances"))
                out.append(stored(_labelled(found, graph=graph, method=method), "count"))
    return _union(out)


def compression(spark: SparkSession, sf_dir: str, graph: str = "brand", names=("star3", "square", "diamond")) -> DataFrame:
    """(pattern, compress, instances): the three forms of the last levels; equal counts."""
    g = lists_of(prepared(spark, sf_dir, graph))
    return _union([_labelled(count_subgraphs(g, n, EngineOptions(compress=c)), pattern=n, compress=c) for n in names for c in ("none", "last", "tail")])


def induced_sample(g: DataGraph, percent: int) -> DataGraph:
    """The subgraph on a fixed pseudo-random share of vertices: integer arithmetic that SQL repeats."""
    keep = lambda c: F.pmod(F.col(c) * F.lit(2654435761), F.lit(100)) < percent
    return DataGraph(g.edges.filter(keep("src") & keep("dst")), g.parts.filter(keep("v")), g.stats, g.adj_rows.filter(keep("u") & keep("v")))


def graph_size(spark: SparkSession, sf_dir: str, graph: str = "event2", name: str = "diamond", percents=(20, 40, 60, 80, 100)) -> DataFrame:
    """(percent, vertices, edges, instances) on induced samples."""
    g = prepared(spark, sf_dir, graph)
    out = []
    for pct in percents:
        s = induced_sample(g, pct)
        size = s.edges.agg(F.count("*").alias("edges")).crossJoin(s.edges.select(F.explode(F.array("src", "dst")).alias("v")).agg(F.count_distinct("v").alias("vertices")))
        out.append(_labelled(size.crossJoin(count_subgraphs(s, name)), percent=pct))  # one row each
    return _union(out).select("percent", "vertices", "edges", "instances")


def dataset_table(spark: SparkSession, sf_dir: str, names=("brand", "returned", "event", "custpart", "partsupp")) -> DataFrame:
    """(graph, vertices, edges, largest_degree, bytes)."""
    return _union([_labelled(graph_stats(BUILDERS[n](spark, sf_dir)), graph=n) for n in names])


def measured(spark: SparkSession, sf_dir: str, graph: str = "brand") -> GraphStats:
    """Statistics of a data graph, made from its tables anew."""
    edges = stored(BUILDERS[graph](spark, sf_dir), f"edges-{graph}")
    return moment(DataGraph(edges, parts_for(spark, sf_dir, graph, edges, K)))


def plan_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Plans of a pattern and their costs by the statistics of the brand graph."""
    return spark.createDataFrame(plan_rows(pattern(name), measured(spark, sf_dir)), PLAN_SCHEMA)


def orbit_table(spark: SparkSession, names=tuple(CATALOGUE)) -> DataFrame:
    return spark.createDataFrame([r for n in names for r in orbit_rows(pattern(n))], ORBIT_SCHEMA)


def symmetry_table(spark: SparkSession, sf_dir: str, graph: str = "brand", names=tuple(CATALOGUE)) -> DataFrame:
    """(pattern, vertices, edges, automorphisms, sizes, diameter, hosts): sizes of the edge orbits in ascending order,
    and how many vertices of the data graph have the degree that the pattern's busiest vertex needs."""
    by = orbit_table(spark, names).groupBy("pattern", "vertices", "edges", "automorphisms", "diameter").agg(F.sort_array(F.collect_list("size")).alias("s"))
    degrees = BUILDERS[graph](spark, sf_dir).select(F.explode(F.array("src", "dst")).alias("v")).groupBy("v").agg(F.count("*").alias("d")).groupBy("d").agg(F.count("*").alias("n"))
    needed = spark.createDataFrame([(n, max(map(len, pattern(n).neighbours))) for n in names], "pattern string, need int")
    hosts = needed.join(degrees, F.col("d") >= F.col("need"), "left").groupBy("pattern").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("hosts"))
    return by.join(hosts, "pattern").select("pattern", "vertices", "edges", "automorphisms", F.concat_ws(",", F.col("s").cast("array<string>")).alias("sizes"), "diameter", "hosts")


def plan_space_table(spark: SparkSession, sf_dir: str, names=tuple(CATALOGUE)) -> DataFrame:
    """(pattern, log10_plans, groups, score): size of the exhaustive space, whole-order groups and Σ groups of the heuristic plan for the brand graph."""
    rows, stats = [], measured(spark, sf_dir)
    for n in names:
        plan = plan_inter(pattern(n), stats)
        rows.append((n, round(log10(plan_space(pattern(n))), 6), len(plan.groups), sharing_score(pattern(n), plan.orders)))
    return spark.createDataFrame(rows, "pattern string, log10_plans double, groups int, score int")


def heuristic_bound(spark: SparkSession, sf_dir: str, graph: str = "brand", names=("triangle", "square", "diamond", "tailed_triangle")) -> DataFrame:
    """(pattern, optimal_cost, heuristic_cost, ratio, c, holds) with exact counts of partial occurrences."""
    g, rows = prepared(spark, sf_dir, graph), []
    for n in names:
        p = pattern(n)
        stats = exact(g, p, replace(g.stats, rows={}))
        best, ours = plan_inter(p, stats, "prefix", "exhaustive"), plan_inter(p, stats)
        c = last_level_share(p, ours.orders, stats)
        ratio = best.cost / ours.cost if ours.cost else 1.0
        rows.append((n, best.cost, ours.cost, ratio, c, bool(ratio >= c - 1e-9), sum(order_cost(p, x.representative, stats) for x in ours.groups)))
    return spark.createDataFrame(rows, "pattern string, optimal_cost double, heuristic_cost double, ratio double, c double, holds boolean, group_cost double")


def partition_sweep(spark: SparkSession, sf_dir: str, graph: str = "event", name: str = "triangle", ks=(1, 2, 4, 8), methods=("hash", "modulo")) -> DataFrame:
    """(partitioner, k, edges, cut_edges, cut_fraction, balance, instances): the total never changes."""
    out = []
    for k in ks:
        for m in methods:
            g = prepared(spark, sf_dir, graph, k, m)
            out.append(_labelled(partition_quality(g, k).crossJoin(count_subgraphs(g, name)), partitioner=m, k=k))  # one row each
    return _union(out)


def motif_census(spark: SparkSession, sf_dir: str, graph: str = "brand", sizes=(3, 4)) -> DataFrame:
    """(pattern, instances) of all connected patterns of the sizes."""
    g = prepared(spark, sf_dir, graph)
    return _union([_labelled(count_subgraphs(g, p), pattern=p.name) for n in sizes for p in connected_patterns(n)])


def instances_per_vertex(spark: SparkSession, sf_dir: str, graph: str = "brand", name: str = "triangle") -> DataFrame:
    """(v, instances) of every vertex in at least one instance."""
    p = pattern(name)
    rows = enumerate_subgraphs(prepared(spark, sf_dir, graph), p)
    return rows.select(F.explode(F.array(*[F.col(f"u{v}") for v in range(p.n)])).alias("v")).groupBy("v").agg(F.count("*").alias("instances"))


def instances_by_brand(spark: SparkSession, sf_dir: str, name: str = "triangle") -> DataFrame:
    """(phase, p_brand, instances) with all subtotals; nulls stand for all."""
    rows = enumerate_subgraphs(prepared(spark, sf_dir, "brand"), name)
    brands = read_table(spark, sf_dir, "part").select(F.col("p_partkey").alias("u0"), "p_brand")
    return rows.join(brands, "u0").cube("phase", "p_brand").agg(F.count("*").alias("instances"))


def timing_report(spark: SparkSession, sf_dir: str, graph: str = "event", names=("triangle", "diamond"), methods: dict[str, Callable] | None = None, limit_s: float = 60.0) -> DataFrame:
    """metrics rows: seconds of the engine, its communication and computation, and of every baseline; a run is stopped at the limit."""
    g = lists_of(prepared(spark, sf_dir, graph))
    rows = []
    for n in names:
        for metric, value in breakdown(g, n).items():
            rows.append((n, "engine", "all", None, metric, float(value)))
        for m, f in (methods or baselines.METHODS).items():
            _, took, late = within(spark, lambda f=f, n=n: f(g, n).count(), limit_s)
            rows += [(n, m, "all", None, "total_s", took), (n, m, "all", None, "timed_out", float(late))]
            if m in ("ondemand", "local_first") and not late:
                rows += [(n, m, "all", None, metric, value) for metric, value in baseline_breakdown(g, n, m).items() if metric != "total_s"]
    return spark.createDataFrame(rows, METRICS_SCHEMA)
