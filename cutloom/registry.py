"""Registered queries of the subgraph engine and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cutloom import oracle, workloads
from cutloom.operators import baselines
from cutloom.operators.engine import EngineOptions, count_subgraphs, enumerate_subgraphs, phase_counts
from cutloom.operators.partition import border_distance, partition_quality
from cutloom.operators.search import inter_counts, staged_lists
from cutloom.plans.pattern import pattern
from cutloom.plans.planner import plan_inter
from cutloom.sources.graphs import BUILDERS, SQL
from cutloom.workloads import K, lists_of, prepared

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


# Vertices, edges, automorphisms, sizes of the edge orbits and diameter of each pattern of the catalogue.
SYMMETRIES = (
    ("triangle", 3, 3, 6, "3", 1),
    ("path4", 4, 3, 2, "1,2", 3),
    ("star3", 4, 3, 6, "3", 2),
    ("square", 4, 4, 8, "4", 2),
    ("tailed_triangle", 4, 4, 2, "1,1,2", 2),
    ("diamond", 4, 5, 4, "1,4", 2),
    ("k4", 4, 6, 24, "6", 1),
    ("pentagon", 5, 5, 10, "5", 2),
    ("house", 5, 6, 2, "1,1,2,2", 2),
    ("bowtie", 5, 6, 8, "2,4", 2),
    ("k23", 5, 6, 12, "6", 2),
    ("gem", 5, 7, 2, "1,2,2,2", 2),
    ("wheel4", 5, 8, 8, "4,4", 2),
    ("k5_minus_edge", 5, 9, 12, "3,6", 2),
    ("k5", 5, 10, 120, "10", 1),
    ("double_square", 6, 7, 4, "1,2,4", 3),
    ("prism", 6, 9, 12, "3,6", 2),
)

# The largest degree in each pattern.
BUSIEST = (
    ("triangle", 2), ("path4", 2), ("star3", 3), ("square", 2), ("tailed_triangle", 3), ("diamond", 3), ("k4", 3), ("pentagon", 2), ("house", 3),
    ("bowtie", 4), ("k23", 3), ("gem", 4), ("wheel4", 4), ("k5_minus_edge", 4), ("k5", 4), ("double_square", 3), ("prism", 3),
)


def _add(key: str, query: Query, sql: str | None = None) -> None:
    QUERIES[key] = query
    if sql:
        ORACLES[key] = sql


def _counted(rows: DataFrame) -> DataFrame:
    return rows.agg(F.count("*").alias("instances"))


def _rows(rows: DataFrame, p) -> DataFrame:
    return rows.select(*[f"u{v}" for v in range(p.n)], "phase")


def representative_rows(spark: SparkSession, sf_dir: str, name: str, graph: str) -> DataFrame:
    """(anchor, orders, rows) of each group's representative, before relabelling."""
    g, p = prepared(spark, sf_dir, graph), pattern(name)
    plan = plan_inter(p, g.stats)
    anchors = spark.createDataFrame([(k, "-".join(map(str, min(tuple(sorted(o[:2])) for o in x.orders)))) for k, x in enumerate(plan.groups)], "group_id int, anchor string")
    return inter_counts(g, plan, "mappings").join(anchors, "group_id").select("anchor", "orders", "rows")


def _register() -> None:
    for graph, names in (("brand", ("triangle", "square", "tailed_triangle", "diamond", "k4", "house")), ("event", ("triangle", "diamond", "k4")), ("returned", ("triangle", "diamond", "k4"))):
        for n in names:
            _add(f"count_{n}_{graph}", lambda s, d, n=n, g=graph: count_subgraphs(prepared(s, d, g), n), oracle.count_sql(n, graph))
    for n, graph in (("triangle", "brand"), ("diamond", "brand"), ("k4", "event")):
        _add(f"list_{n}_{graph}", lambda s, d, n=n, g=graph: enumerate_subgraphs(prepared(s, d, g), n), oracle.list_sql(n, graph))
    _add("mappings_diamond_brand", lambda s, d: enumerate_subgraphs(prepared(s, d, "brand"), "diamond", EngineOptions(mode="mappings")), oracle.list_sql("diamond", "brand", "mappings"))
    for n, graph in (("triangle", "brand"), ("diamond", "brand"), ("diamond", "event"), ("k4", "event"), ("house", "brand")):
        _add(f"phase_counts_{n}_{graph}", lambda s, d, n=n, g=graph: phase_counts(prepared(s, d, g), n), oracle.phase_sql(n, graph))
    for n in ("triangle", "diamond"):
        for phase in ("intra", "inter"):
            _add(f"{phase}_{n}", lambda s, d, n=n, f=phase: enumerate_subgraphs(prepared(s, d, "event"), n, EngineOptions(phases=(f,))), oracle.list_sql(n, "event", phase=phase))
    for n in ("diamond", "k4", "tailed_triangle"):
        _add(f"representative_rows_{n}", lambda s, d, n=n: representative_rows(s, d, n, "brand"), oracle.representative_rows_sql(n, "brand"))
    n, count = "diamond", oracle.count_sql("diamond", "brand")
    inter_mappings = oracle.count_sql("diamond", "brand", "mappings", "inter")
    _add("per_order_diamond", lambda s, d: _counted(baselines.per_order(prepared(s, d, "brand"), "diamond")), inter_mappings)
    _add("prefix_diamond", lambda s, d: count_subgraphs(prepared(s, d, "brand"), "diamond", EngineOptions(mode="mappings", sharing="prefix", phases=("inter",))), inter_mappings)
    _add("prefix_greedy_diamond", lambda s, d: count_subgraphs(prepared(s, d, "brand"), "diamond", EngineOptions(mode="mappings", sharing="prefix", search="greedy", phases=("inter",))), inter_mappings)
    _add("prefix_exhaustive_diamond", lambda s, d: count_subgraphs(prepared(s, d, "brand"), "diamond", EngineOptions(mode="mappings", sharing="prefix", search="exhaustive", phases=("inter",))), inter_mappings)
    for method, f in baselines.METHODS.items():
        _add(f"{method}_{n}", lambda s, d, f=f, m=method: _counted(f(lists_of(prepared(s, d, "brand")) if m == "scan" else prepared(s, d, "brand"), "diamond")), count)
    for c in ("last", "tail"):
        for n in ("square", "diamond", "star3"):
            _add(f"compress_{c}_{n}", lambda s, d, c=c, n=n: count_subgraphs(lists_of(prepared(s, d, "brand")), n, EngineOptions(compress=c)), oracle.count_sql(n, "brand"))
    for kernel in ("lists", "bsearch", "scan"):
        _add(f"kernel_{kernel}_diamond", lambda s, d, k=kernel: count_subgraphs(lists_of(prepared(s, d, "brand")), "diamond", EngineOptions(kernel=k)), count)
    for c, n in (("last", "diamond"), ("tail", "star3"), ("tail", "square")):
        _add(f"list_compress_{c}_{n}", lambda s, d, c=c, n=n: enumerate_subgraphs(lists_of(prepared(s, d, "event")), n, EngineOptions(compress=c)), oracle.list_sql(n, "event"))
    _add("list_prefix_diamond", lambda s, d: enumerate_subgraphs(prepared(s, d, "brand"), "diamond", EngineOptions(sharing="prefix")), oracle.list_sql("diamond", "brand"))
    _add("staged_diamond", lambda s, d: count_subgraphs(prepared(s, d, "brand"), "diamond", EngineOptions(staged=True)), count)
    _add("batched_diamond", lambda s, d: count_subgraphs(prepared(s, d, "brand"), "diamond", EngineOptions(theta_rows=100_000)), count)
    _add("batched_list_diamond", lambda s, d: enumerate_subgraphs(prepared(s, d, "brand"), "diamond", EngineOptions(theta_rows=400_000)), oracle.list_sql("diamond", "brand"))
    _add("single_diamond", lambda s, d: count_subgraphs(prepared(s, d, "brand"), "diamond", EngineOptions(strategy="single")), count)
    gap = oracle.instances_sql(pattern("square"), "brand")
    _add("induced_square", lambda s, d: count_subgraphs(prepared(s, d, "brand"), "square", EngineOptions(induced=True)), gap + "SELECT count(*) AS instances FROM inst WHERE NOT EXISTS (SELECT 1 FROM adj WHERE adj.u = u0 AND adj.v = u2) AND NOT EXISTS (SELECT 1 FROM adj WHERE adj.u = u1 AND adj.v = u3)")
    for name in ("brand", "event", "event2", "event4", "copurchase", "returned", "custpart", "partsupp", "custcommon", "usernext", "event_rank", "nation", "turns"):
        _add(f"edges_{name}", lambda s, d, g=name: BUILDERS[g](s, d), SQL[name])
    for name in ("brand", "event"):
        a, b = oracle.part(name, "src"), oracle.part(name, "dst")
        _add(f"cut_edges_{name}", lambda s, d, g=name: prepared(s, d, g).cut.select("src", "dst"), f"WITH {oracle.edge_cte(name)} SELECT src, dst FROM e WHERE {a} <> {b}")
        _add(f"partition_quality_{name}", lambda s, d, g=name: partition_quality(prepared(s, d, g), K).select("edges", "cut_edges"), f"WITH {oracle.edge_cte(name)} SELECT count(*) AS edges, count(*) FILTER ({a} <> {b}) AS cut_edges FROM e")
        _add(f"graph_stats_{name}", lambda s, d, g=name: workloads.dataset_table(s, d, (g,)), f"WITH {oracle.edge_cte(name)}, d AS (SELECT u, count(*) d FROM adj GROUP BY u) SELECT '{name}' AS graph, count(*) AS vertices, CAST(sum(d) / 2 AS BIGINT) AS edges, max(d) AS largest_degree, CAST(sum(d) * 8 AS BIGINT) AS bytes FROM d")
    far = oracle.part("event", "adj.u"), oracle.part("event", "adj.v"), oracle.part("event", "b.v")
    _add(
        "border_distance_event",
        lambda s, d: border_distance(prepared(s, d, "event"), 4),
        f"WITH RECURSIVE {oracle.edge_cte('event')}, b(v, d) AS (SELECT DISTINCT u, 1 FROM adj WHERE {far[0]} <> {far[1]} UNION SELECT adj.u, b.d + 1 FROM b JOIN adj ON adj.v = b.v WHERE {far[0]} = {far[2]} AND b.d < 3) "
        "SELECT a.v, CAST(coalesce(m.d, 4) AS INTEGER) AS dist FROM (SELECT DISTINCT u AS v FROM adj) a LEFT JOIN (SELECT v, min(d) d FROM b GROUP BY v) m USING (v)",
    )
    for pct in (20, 60):
        keep = lambda c, q=pct: f"({c} * 2654435761) % 100 < {q}"
        _add(f"induced_sample_{pct}", lambda s, d, q=pct: workloads.induced_sample(prepared(s, d, "event2"), q).edges, f"WITH {oracle.edge_cte('event2')} SELECT src, dst FROM e WHERE {keep('src')} AND {keep('dst')}")
    tri = oracle.instances_sql(pattern("triangle"), "brand")
    members = "(SELECT unnest([u0, u1, u2]) v FROM inst)"
    _add("instances_per_vertex", lambda s, d: workloads.instances_per_vertex(s, d), tri + f"SELECT v, count(*) AS instances FROM {members} GROUP BY v")
    _add("degree_topk", lambda s, d: prepared(s, d, "returned").adj_rows.groupBy(F.col("u").alias("v")).agg(F.count("*").alias("degree")).orderBy(F.desc("degree"), "v").limit(20), f"WITH {oracle.edge_cte('returned')} SELECT u AS v, count(*) AS degree FROM adj GROUP BY u ORDER BY degree DESC, v LIMIT 20")
    _add("instances_by_brand_cube", lambda s, d: workloads.instances_by_brand(s, d), tri + "SELECT phase, p_brand, count(*) AS instances FROM inst JOIN part ON u0 = p_partkey GROUP BY CUBE (phase, p_brand)")
    _add("staged_lists_diamond", lambda s, d: staged_lists(prepared(s, d, "brand"), plan_inter(pattern("diamond"), prepared(s, d, "brand").stats)))
    census = " UNION ALL ".join(f"SELECT * FROM ({oracle.instances_sql(q, 'brand')}SELECT '{q.name}' AS pattern, count(*) AS instances FROM inst)" for m in (3, 4) for q in workloads.connected_patterns(m))
    _add("motif_census", lambda s, d: workloads.motif_census(s, d), census)
    facts = ", ".join(f"('{n}', {v}, {e}, {a}, '{z}', {d})" for n, v, e, a, z, d in SYMMETRIES)
    table = f"(VALUES {facts}) t(pattern, vertices, edges, automorphisms, sizes, diameter)"
    needs = ", ".join(f"('{n}', {k})" for n, k in BUSIEST)
    hosts = f"WITH {oracle.edge_cte('brand')}, d AS (SELECT u, count(*) AS d FROM adj GROUP BY u) SELECT t.*, (SELECT count(*) FROM d WHERE d.d >= b.need) AS hosts FROM {table} JOIN (VALUES {needs}) b(pattern, need) ON t.pattern = b.pattern"
    _add("orbits_catalogue", lambda s, d: workloads.symmetry_table(s, d), hosts)
    # (2 (n-2)!)^m plans; an orbit of pattern edges is a group
    space = f"SELECT pattern, round(edges * log10(2 * factorial(vertices - 2)), 6) AS log10_plans, CAST(len(string_split(sizes, ',')) AS INTEGER) AS groups FROM {table}"
    _add("plan_space_catalogue", lambda s, d: workloads.plan_space_table(s, d).select("pattern", "log10_plans", "groups"), space)
    _add("sharing_score_catalogue", lambda s, d: workloads.plan_space_table(s, d).select("pattern", "score"))
    for n in ("triangle", "diamond", "house"):
        _add(f"plan_table_{n}", lambda s, d, n=n: workloads.plan_table(s, d, n))
    _add("workload_framework", lambda s, d: workloads.framework(s, d))
    ratio = "count(*) FILTER (phase = 'intra') / count(*)"
    shares = " UNION ALL ".join(f"SELECT * FROM ({oracle.instances_sql(pattern(n), 'event', k=k)}SELECT '{n}' AS pattern, {k} AS k, 'engine' AS method, {ratio} AS intra_share FROM inst)" for n in ("triangle", "diamond") for k in (2, 4, 8))
    _add("workload_intra_share", lambda s, d: workloads.intra_shares(s, d, methods=("engine",)), shares)
    _add("workload_intra_share_local", lambda s, d: workloads.intra_shares(s, d, methods=("local_first",)))
    groups = {n: z.count(",") + 1 for n, _, _, _, z, _ in SYMMETRIES}
    for key, graph, names in (("workload_sharing", "brand", ("triangle", "square", "diamond", "k4", "tailed_triangle")), ("workload_sharing_returned", "returned", ("triangle", "diamond", "k4"))):
        saved = " UNION ALL ".join(
            f"SELECT '{n}' AS pattern, {groups[n]} AS groups, s.n AS shared_rows, a.instances AS per_order_rows, a.instances - s.n AS saved_rows, a.instances / s.n AS row_ratio "
            f"FROM (SELECT CAST(sum(rows) AS BIGINT) AS n FROM ({oracle.representative_rows_sql(n, graph)})) s, ({oracle.count_sql(n, graph, 'mappings', 'inter')}) a"
            for n in names
        )
        _add(key, lambda s, d, g=graph, names=names: workloads.sharing(s, d, g, names), saved)
    same = "SELECT 'diamond' AS pattern, 'brand' AS graph, method, instances FROM (" + count + ") CROSS JOIN (VALUES ('engine'), " + ", ".join(f"('{m}')" for m in baselines.METHODS) + ") m(method)"
    _add("workload_methods", lambda s, d: workloads.compare_methods(s, d), same)
    each = " UNION ALL ".join(f"SELECT * FROM (SELECT '{g}' AS graph, method, instances FROM ({oracle.count_sql('diamond', g)}) CROSS JOIN (VALUES ('engine'), ('ondemand'), ('edge_join')) m(method))" for g in ("brand", "event", "returned", "custpart"))
    _add("workload_datasets", lambda s, d: workloads.compare_datasets(s, d), each)
    packed = " UNION ALL ".join(f"SELECT * FROM (SELECT '{n}' AS pattern, compress, instances FROM ({oracle.count_sql(n, 'brand')}) CROSS JOIN (VALUES ('none'), ('last'), ('tail')) m(compress))" for n in ("star3", "square", "diamond"))
    _add("workload_compression", lambda s, d: workloads.compression(s, d), packed)
    sizes = []
    for pct in (20, 40, 60, 80, 100):
        keep = lambda c, q=pct: f"({c} * 2654435761) % 100 < {q}"
        sizes.append(
            f"SELECT * FROM ({oracle.instances_sql(pattern('diamond'), 'event2')}, kept AS (SELECT * FROM e WHERE {keep('src')} AND {keep('dst')}) SELECT {pct} AS percent, (SELECT count(DISTINCT v) FROM (SELECT unnest([src, dst]) v FROM kept)) AS vertices, "
            f"(SELECT count(*) FROM kept) AS edges, (SELECT count(*) FROM inst WHERE {' AND '.join(keep(f'u{v}') for v in range(4))}) AS instances)"
        )
    _add("workload_graph_size", lambda s, d: workloads.graph_size(s, d), " UNION ALL ".join(sizes))
    _add("workload_plan_bound", lambda s, d: workloads.heuristic_bound(s, d))
    triangles = f"({oracle.count_sql('triangle', 'event')})"
    swept = " UNION ALL ".join(
        f"SELECT * FROM (WITH {oracle.edge_cte('event')} SELECT 'modulo' AS partitioner, {k} AS k, count(*) AS edges, count(*) FILTER (src % {k} <> dst % {k}) AS cut_edges, (SELECT instances FROM {triangles}) AS instances FROM e)" for k in (1, 2, 4, 8, 16)
    )
    columns = ["partitioner", "k", "edges", "cut_edges", "instances"]
    _add("workload_partition_sweep", lambda s, d: workloads.partition_sweep(s, d, ks=(1, 2, 4, 8, 16), methods=("modulo",)).select(columns), swept)
    whole = " UNION ALL ".join(f"SELECT * FROM (WITH {oracle.edge_cte('event')} SELECT '{m}' AS partitioner, 4 AS k, count(*) AS edges, (SELECT instances FROM {triangles}) AS instances FROM e)" for m in ("hash", "range", "lpa", "multilevel"))
    _add("workload_partitioners", lambda s, d: workloads.partition_sweep(s, d, ks=(4,), methods=("hash", "range", "lpa", "multilevel")).select("partitioner", "k", "edges", "instances"), whole)
    for m in ("lpa", "multilevel"):
        _add(f"partition_{m}_brand", lambda s, d, m=m: count_subgraphs(prepared(s, d, "brand", K, m), "triangle"), oracle.count_sql("triangle", "brand"))
    _add("partition_attribute_brand", lambda s, d: partition_quality(prepared(s, d, "brand", K, "brand"), K).select("cut_edges"), "SELECT CAST(0 AS BIGINT) AS cut_edges")


_register()


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Flagship: diamonds of the brand graph by both phases, partitioned by four."""
    return enumerate_subgraphs(prepared(spark, sf_dir, "brand"), "diamond")
