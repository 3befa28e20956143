"""The engine on the worked example and small graphs with known answers."""

from math import comb

import pytest
from pyspark.sql import functions as F

from cutloom.operators import baselines
from cutloom.operators.engine import EngineOptions, build_graph, count_subgraphs, enumerate_subgraphs, exists_subgraph, phase_counts
from cutloom.operators.expand import extend, inter_seeds
from cutloom.operators.search import inter_counts, staged_lists
from cutloom.operators.stats import exact, moment, sampled
from cutloom.plans.cost import GraphStats
from cutloom.plans.pattern import CATALOGUE
from cutloom.plans.planner import ExtendStep, full_constraints, plan_inter, plan_intra, steps
from cutloom.plans.symmetry import automorphisms
from cutloom.sources.graph import DataGraph
from cutloom.sources.tables import edges_from

# mappings all / inter, subgraphs all / inter
TINY = {"triangle": (24, 12, 4, 2), "square": (32, 24, 4, 3), "diamond": (16, 12, 4, 3), "tailed_triangle": (40, 32, 20, 16)}


def counts(g, p, **options):
    got = {r.phase: r.instances for r in phase_counts(g, p, EngineOptions(**options)).collect()}
    return got["intra"] + got["inter"], got["inter"]


@pytest.mark.parametrize("name", TINY)
def test_tiny(tiny, name):
    assert counts(tiny, name, mode="mappings") == TINY[name][:2]
    assert counts(tiny, name) == TINY[name][2:]


def test_tiny_has_no_k4(tiny):
    assert not exists_subgraph(tiny, "k4") and exists_subgraph(tiny, "diamond")


@pytest.mark.parametrize("options", [{"kernel": "lists"}, {"kernel": "bsearch"}, {"kernel": "scan"}, {"compress": "last"}, {"compress": "tail"}, {"staged": True}, {"theta_rows": 60}, {"strategy": "single"}, {"stats": "moment"}], ids=str)
def test_options_do_not_change_counts(tiny, options):
    assert counts(tiny, "diamond", **options) == (4, 3)


@pytest.mark.parametrize("options", [{"sharing": "none"}, {"sharing": "prefix"}, {"sharing": "prefix", "search": "exhaustive"}, {"compress": "tail"}], ids=str)
def test_sharing_modes(tiny, options):
    assert counts(tiny, "diamond", mode="mappings", **options) == (16, 12)


def test_seed_without_duplicate_rule(tiny):
    """Seed (2, 3) of the worked example: sequences of the rim group and of the chord group."""
    seed = inter_seeds(tiny, ExtendStep(2, (1,))).filter("x1 = 2 and x2 = 3")
    three = extend(seed, tiny, ExtendStep(3, (1, 2)), inter=False)
    rim = extend(three.filter("x3 = 0"), tiny, ExtendStep(4, (1, 3)), inter=False)
    chord = extend(three, tiny, ExtendStep(4, (1, 2)), inter=False)
    seqs = lambda df: sorted((r.x1, r.x2, r.x3, r.x4) for r in df.collect())
    assert seqs(rim) == [(2, 3, 0, 1), (2, 3, 0, 5)]
    assert seqs(chord) == [(2, 3, 0, 4), (2, 3, 4, 0)]


def test_duplicates_without_the_rule(tiny):
    from cutloom.operators.search import grow
    from cutloom.plans.planner import steps

    p = CATALOGUE["diamond"]
    rows = []
    for order in plan_inter(p, GraphStats()).orders:
        path = steps(p, order)
        got = grow(inter_seeds(tiny, path[0]), tiny, path[1:], "join", inter=False)
        rows += [tuple(r[f"x{order.index(v) + 1}"] for v in range(4)) for r in got.collect()]
    assert len(rows) > len(set(rows)) == 12


def test_representative_rows(tiny):
    plan = plan_inter(CATALOGUE["diamond"], GraphStats())
    got = {r.orders: r.rows for r in inter_counts(tiny, plan, "mappings").collect()}
    assert got == {4: 3, 1: 0}
    assert sum(k * v for k, v in got.items()) == 12
    assert staged_lists(tiny, plan).count() == 4


@pytest.mark.parametrize("method", baselines.METHODS)
def test_baselines_give_the_same_rows(tiny, method):
    for name in ("square", "diamond"):
        n = CATALOGUE[name].n
        want = sorted(tuple(r)[:n] for r in enumerate_subgraphs(tiny, name).collect())
        assert sorted(tuple(r)[:n] for r in baselines.METHODS[method](tiny, name).collect()) == want


def test_rows_are_real_and_unique(tiny):
    edges = {tuple(r) for r in tiny.edges.collect()}
    rows = [tuple(r)[:4] for r in enumerate_subgraphs(tiny, "diamond", EngineOptions(mode="mappings")).collect()]
    assert len(rows) == len(set(rows)) == 16
    assert all(tuple(sorted((m[a], m[b]))) in edges for m in rows for a, b in CATALOGUE["diamond"].edges)


def test_local_pass_finds_intra_only(tiny):
    rows = baselines.local_first(tiny, "triangle").collect()
    assert sum(r["pass"] == "local" for r in rows) <= 2 and len(rows) == 4


def graph(spark, pairs, k=2, method="hash"):
    return build_graph(edges_from(spark.createDataFrame(pairs or [], "src long, dst long")), k, method)


def test_closed_forms(spark):
    k8 = graph(spark, [(a, b) for a in range(8) for b in range(a)])
    assert count_subgraphs(k8, "triangle").first()[0] == comb(8, 3)
    assert count_subgraphs(k8, "k4").first()[0] == comb(8, 4)
    bipartite = graph(spark, [(a, 10 + b) for a in range(4) for b in range(5)])
    assert count_subgraphs(bipartite, "square").first()[0] == 60
    assert count_subgraphs(bipartite, "triangle").first()[0] == 0
    star = graph(spark, [(0, v) for v in range(1, 101)])
    assert count_subgraphs(star, "star3", EngineOptions(compress="last")).first()[0] == comb(100, 3)


def test_two_cliques_and_a_bridge(spark):
    one = [(a, b) for a in range(4) for b in range(a)]
    two = [(a + 2**33, b + 2**33) for a, b in one]
    g = graph(spark, [*one, *two, (0, 2**33)])
    parts = g.parts.select("v", (F.col("v") > 2**32).cast("int").alias("r"))
    g = DataGraph(g.edges, parts)
    for name in ("triangle", "square", "diamond", "k4"):
        assert counts(g, name)[1] == 0
    assert counts(g, "tailed_triangle")[1] > 0
    assert counts(DataGraph(g.edges, parts.withColumn("r", F.lit(0))), "tailed_triangle")[1] == 0
    alone = DataGraph(g.edges, parts.select("v", F.pmod(F.col("v"), F.lit(997)).cast("int").alias("r")))
    assert counts(alone, "triangle") == (8, 8)


def test_cleaning_and_edges_of_input(spark):
    assert [tuple(r) for r in edges_from(spark.createDataFrame([(2, 1), (1, 2), (3, 3), (None, 4), (-5, 1)], "src long, dst long")).orderBy("src").collect()] == [(-5, 1), (1, 2)]
    assert count_subgraphs(graph(spark, []), "triangle").first()[0] == 0
    assert count_subgraphs(graph(spark, [(1, 2)]), "path4").first()[0] == 0


def test_vertex_without_partition(spark):
    g = graph(spark, [(1, 2), (2, 3), (1, 3)])
    with pytest.raises(Exception, match="no partition"):
        count_subgraphs(DataGraph(g.edges, g.parts.filter("v <> 3")), "triangle").collect()


def test_induced_and_filter(tiny):
    induced = {tuple(r)[:4] for r in enumerate_subgraphs(tiny, "square", EngineOptions(induced=True)).collect()}
    assert induced == set()
    assert count_subgraphs(tiny, "triangle", EngineOptions(vertex_filter="v <> 4")).first()[0] == 3


def test_estimators(tiny):
    p = CATALOGUE["diamond"]
    stats = moment(tiny)
    assert (stats.vertices, stats.edges, stats.cut_edges) == (6, 9, 3)
    true = exact(tiny, p, moment(tiny))
    assert true.rows[((), (0,))] == 6
    assert sampled(tiny, p, 2).rows.keys() == true.rows.keys()


@pytest.mark.parametrize("mode", ["subgraphs", "mappings"])
def test_array_search_counts_like_joins(spark, mode, monkeypatch):
    """Every catalogue pattern on a random graph in three parts, with frontiers that have to be halved."""
    import numpy as np

    from cutloom.functions.durable import stored
    from cutloom.operators import local

    rng = np.random.default_rng(7)
    pairs = {(int(a), int(b)) for a, b in rng.integers(0, 45, (700, 2)) if a < b and a % 3 == b % 3 or a + 1 == b}
    e = stored(edges_from(spark.createDataFrame(sorted(pairs), "src long, dst long")), "e")
    g = DataGraph(e, stored(spark.createDataFrame([(v, v % 3) for v in range(46)], "v long, r int"), "p"))
    g.rows = stored(g.adj_rows.coalesce(1), "a")
    g.stats = moment(g)
    adj = {v: set() for v in range(46)}
    for a, b in pairs:
        if a % 3 == b % 3:
            adj[a].add(b)
            adj[b].add(a)

    def brute(p):
        def go(placed):
            v = len(placed)
            if v == p.n:
                return 1
            near = [adj[placed[w]] for w in p.neighbours[v] if w < v]
            return sum(go([*placed, x]) for x in (set.intersection(*near) if near else adj) if x not in placed)

        return go([])

    names = list(CATALOGUE) if mode == "subgraphs" else ["star3", "diamond", "house"]
    for name in names:
        p = CATALOGUE[name]
        whole = brute(p) if mode == "mappings" else brute(p) // len(automorphisms(p))
        for limit in (50, local.GROW_ROWS):
            order = plan_intra(p, g.stats)
            path = steps(p, order, full_constraints(p) if mode == "subgraphs" else None)
            monkeypatch.setattr(local, "GROW_ROWS", limit)
            got = 0
            for part in range(3):
                u, v = (np.array(x) for x in zip(*[(a, b) for a in adj for b in adj[a] if a % 3 == part], strict=True))
                one = local.Adjacency(u, v)
                x, y = (one.pairs // one.n).astype(np.int32), one.near
                for a, _ in path[0].smaller:
                    keep = x < y if a == 1 else y < x
                    x, y = x[keep], y[keep]
                got += one.count([x, y], path[1:])
            assert got == whole, name
    for name in ("diamond", "star3"):
        counts = [dict(phase_counts(g, name, EngineOptions(mode=mode, intra=i)).collect()) for i in ("arrays", "rows")]
        assert counts[0] == counts[1] and counts[0]["intra"] > 0
    assert local.fits(g)


@pytest.mark.parametrize("options", [{"compress": "last"}, {"compress": "tail"}, {"sharing": "prefix"}, {"sharing": "prefix", "theta_rows": 60}, {"theta_rows": 20}, {"strategy": "single", "compress": "tail"}], ids=str)
def test_options_do_not_change_rows(tiny, options):
    for name in ("diamond", "star3"):
        want = sorted(map(tuple, enumerate_subgraphs(tiny, name).collect()))
        assert sorted(map(tuple, enumerate_subgraphs(tiny, name, EngineOptions(**options)).collect())) == want


def test_full_buckets_are_halved(spark):
    """Estimated in too few buckets; those measured above their share are halved down to single anchors at most."""
    from cutloom.operators import batching

    g = graph(spark, [(a, b) for a in range(24) for b in range(a)], k=4)
    g.stats = GraphStats(24.0, 276.0, 1.0, 2.0, 2.0, 0.01)
    plan, theta = plan_inter(CATALOGUE["diamond"], GraphStats()), 4000
    todo = list(batching.batches(g, plan, "subgraphs", theta))
    assert len(todo) > batching.plan_batches(plan, g.stats, theta)
    finest = max(b for _, b in todo)
    load = batching.bucket_rows(g, plan, "subgraphs", finest)
    rows = {x: sum(n for f, n in load.items() if f % x[1] == x[0]) for x in todo}
    assert sum(rows.values()) == sum(load.values())  # every anchor is in one bucket
    assert all(n <= theta / 4 for n in rows.values())


@pytest.mark.parametrize("name", ["triangle", "diamond", "house", "star3", "path4", "bowtie"])
def test_bounded_counts_by_blocks(spark, monkeypatch, name):
    """One job for all blocks, whatever the bound, and no more candidates together than a task's share."""
    import numpy as np

    from cutloom.operators import batching

    rng = np.random.default_rng(2)
    g = graph(spark, [(int(a), int(b)) for a, b in rng.integers(0, 40, (120, 2)) if a != b], k=3)
    monkeypatch.setattr(batching, "BLOCK_ROWS", 200)
    monkeypatch.setattr("cutloom.operators.engine.batches", None)  # no bucket is a job of its own
    for mode in ("subgraphs", "mappings"):
        want = dict(phase_counts(g, name, EngineOptions(mode=mode)).collect())
        assert want["inter"] > 0
        for theta in (100, 100_000):
            assert dict(phase_counts(g, name, EngineOptions(mode=mode, theta_rows=theta)).collect()) == want


def test_hubs_that_a_task_cannot_hold_are_searched_in_buckets(tiny, monkeypatch):
    from cutloom.operators import batching

    monkeypatch.setattr(batching, "PART_ROWS", 20)
    assert batching.block_counts(tiny, plan_inter(CATALOGUE["diamond"], tiny.stats), "subgraphs", 60) is None
    assert counts(tiny, "diamond", theta_rows=60) == TINY["diamond"][2:]


def test_baseline_split(tiny):
    from cutloom.functions.metrics import baseline_breakdown, speedup

    for method in ("ondemand", "local_first"):
        got = baseline_breakdown(tiny, "diamond", method)
        assert got["lists"] > 0 and abs(got["communication_s"] + got["computation_s"] - got["total_s"]) < 1e-9
    assert speedup(3.0, 2.0) == 1.5 and speedup(1.0, 0) is None


@pytest.mark.parametrize("name", ["diamond", "star3", "path4", "house"])
def test_backtracking_of_a_graph_that_is_not_broadcast(spark, tiny, monkeypatch, name):
    want = sorted(map(tuple, baselines.on_demand(tiny, name).collect()))
    for limit, rows in ((300_000, 300_000), (2, 300_000), (2, 5)):
        monkeypatch.setattr(baselines, "BACKTRACK_EDGES", limit)
        monkeypatch.setattr(baselines, "BLOCK_ROWS", rows, raising=False)
        assert want and sorted(map(tuple, baselines.plain_backtrack(tiny, name).collect())) == want


def test_methods_agree_on_a_graph_that_is_not_broadcast(spark, sf, monkeypatch):
    from cutloom import workloads

    monkeypatch.setattr(baselines, "BACKTRACK_EDGES", 2)
    monkeypatch.setattr(baselines, "METHODS", {m: baselines.METHODS[m] for m in ("ondemand", "backtrack")})
    assert len({r.instances for r in workloads.compare_methods(spark, sf).collect()}) == 1


def test_edge_join_closes_cycles_first(spark, tiny):
    """The plan's second join of the diamond must not make open stars: the third is the one that closes the triangle."""
    plan = baselines.edge_join(tiny, "diamond")._jdf.queryExecution().optimizedPlan().toString()
    joins = [line for line in reversed(plan.splitlines()) if "Join Inner" in line]
    assert [line.count("(u") + line.count("= _b") for line in joins] and "= _b" in joins[1]
    assert baselines.edge_join(tiny, "diamond").count() == TINY["diamond"][2]


def test_partition_that_a_task_cannot_hold_is_joined(tiny):
    from cutloom.operators import local

    assert not local.fits(DataGraph(tiny.edges, tiny.parts, rows=tiny.rows, largest_part=3_000_000))
    assert local.fits(DataGraph(tiny.edges, tiny.parts, rows=tiny.rows, largest_part=1_000_000))


@pytest.mark.parametrize("key", ["orbits_catalogue", "plan_space_catalogue", "sharing_score_catalogue", "plan_table_diamond", "plan_table_house", "plan_table_triangle"])
def test_catalogue_reads_a_given_table(spark, sf, key, monkeypatch):
    """The statistics come from the brand graph; without its tables there is no result."""
    from cutloom import registry, workloads

    seen = []
    monkeypatch.setitem(workloads.BUILDERS, "brand", lambda s, d, f=workloads.BUILDERS["brand"]: seen.append(d) or f(s, d))
    assert registry.QUERIES[key](spark, sf).count() > 0 and seen == [sf]


@pytest.mark.parametrize("name", ["diamond", "house"])
def test_blocks_of_lists_find_what_joins_find(spark, monkeypatch, name):
    """No wedge is moved: common neighbours are found in blocks that hold the whole lists of both ends."""
    from dataclasses import replace

    from cutloom.operators import blocks

    ids = [5 + 8 * i if i % 3 else 10**12 + i for i in range(30)]
    pairs = [(ids[0], ids[b]) for b in range(1, 30)] + [(ids[a], ids[b]) for a in range(1, 30) for b in range(a + 1, 30) if (a * 31 + b * 17) % 7 == 0 or b == a + 1]
    g = build_graph(edges_from(spark.createDataFrame(pairs, "src long, dst long").coalesce(1)), 3, "modulo")
    g.stats = moment(g)

    def searched():
        rows = [sorted(map(tuple, baselines.METHODS[m](g, name).collect())) for m in ("ondemand", "edge_join")]
        return [*rows, counts(g, name), counts(g, name, intra="rows", mode="mappings")]

    expected = searched()
    assert not blocks.blocked(g) and g.packed is None
    for constant, value in (("WEDGE_ROWS", 0), ("PACK_ROWS", 20), ("WALK_ROWS", 30), ("MARK_BITS", 4), ("class_count", lambda g: 2)):
        monkeypatch.setattr(blocks, constant, value)
    assert searched() == expected and g.packed is not None
    g.stats = replace(g.stats, largest_degree=blocks.PART_ROWS + 1.0)  # a list that no task holds
    assert not blocks.blocked(g)


def test_diamonds_of_large_graphs_move_no_wedge(spark, monkeypatch):
    """Before, each method joined every wedge and shuffled it to the edge that may close it."""
    from cutloom.operators import blocks

    monkeypatch.setattr(blocks, "WEDGE_ROWS", 0)
    monkeypatch.setattr(blocks, "class_count", lambda g: 2)
    g = build_graph(edges_from(spark.range(300).selectExpr("id src", "300 + (id * 7) % 40 dst")), 3, "modulo")
    g.stats = moment(g)
    for method in ("ondemand", "edge_join"):
        plan = baselines.METHODS[method](g, "diamond")._jdf.queryExecution().optimizedPlan().toString()
        assert "Join" not in plan and "CoGroup" in plan
