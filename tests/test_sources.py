"""Sources, sinks, partitioners, streaming, SQL, and the stored graph."""

import duckdb
import pytest
from pyspark.sql import functions as F

from cutloom import registry
from cutloom.operators.engine import build_graph, count_subgraphs, enumerate_subgraphs
from cutloom.operators.partition import border_distance, partition_count, partition_graph, partition_quality
from cutloom.operators.search import intra_frontier
from cutloom.plans.pattern import CATALOGUE
from cutloom.sources.graph import DataGraph, load_graph, save_graph
from cutloom.sources.tables import read_edges, write_instances
from cutloom.sqlapi import count_in_view, register
from cutloom.streaming.delta import event_edges, fresh_instances, stream_new_instances, user_sessions, windowed_event_counts
from cutloom.workloads import prepared


def duck(sf):
    con = duckdb.connect()
    for t in ("part", "orders", "lineitem", "events", "customer", "supplier", "nation", "region", "conversations"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    return con


@pytest.mark.parametrize("key", ["count_triangle_brand", "list_diamond_brand", "phase_counts_diamond_event", "representative_rows_diamond", "edges_event", "edges_event_rank", "edges_custcommon", "border_distance_event", "induced_sample_20"])
def test_against_sql(spark, sf, key):
    got = registry.QUERIES[key](spark, sf)
    cur = duck(sf).execute(registry.ORACLES[key])
    names = [d[0] for d in cur.description]
    assert sorted(names) == sorted(got.columns)
    assert sorted(map(repr, (tuple(r[n] for n in names) for r in got.collect()))) == sorted(map(repr, cur.fetchall()))


def test_known_counts(spark, sf):
    assert count_subgraphs(prepared(spark, sf, "brand"), "triangle").first()[0] == 211
    assert count_subgraphs(prepared(spark, sf, "event"), "diamond").first()[0] == 3095


def test_rank_graph_closed_form(spark, sf):
    sizes = [r.n for r in spark.read.parquet(f"{sf}/events.parquet").groupBy("event_type").agg(F.count("*").alias("n")).collect()]
    g = prepared(spark, sf, "event_rank")
    assert g.edges.count() == sum((n - 1) + (n - 2) for n in sizes)
    assert count_subgraphs(g, "triangle").first()[0] == sum(n - 2 for n in sizes)


def test_files(spark, tiny, tmp_path):
    p = str(tmp_path)
    (tmp_path / "e.txt").write_text("# remark\n1 2\n2,3\n3\t1\n1 2\n")
    assert count_subgraphs(build_graph(read_edges(spark, f"{p}/e.txt"), 2), "triangle").first()[0] == 1
    for form in ("csv", "json", "orc", "parquet"):
        w = tiny.edges.coalesce(1).write.format(form)
        (w.option("header", True) if form == "csv" else w).save(f"{p}/{form}")
        assert read_edges(spark, f"{p}/{form}", form).count() == 9
    write_instances(enumerate_subgraphs(tiny, "triangle"), f"{p}/out")
    assert spark.read.parquet(f"{p}/out").groupBy("phase").count().count() == 2
    write_instances(enumerate_subgraphs(tiny, "triangle"), "", "noop")


def test_stored_graph_needs_no_exchange_inside_partitions(spark, tiny):
    for t in ("adj", "cut", "edges", "parts"):
        spark.sql(f"DROP TABLE IF EXISTS small_{t}")
    save_graph(tiny, "small", 2)
    g = load_graph(spark, "small")
    old = {k: spark.conf.get(k) for k in ("spark.sql.autoBroadcastJoinThreshold", "spark.sql.requireAllClusterKeysForCoPartition", "spark.sql.adaptive.enabled")}
    try:
        for k, v in zip(old, ("-1", "false", "false"), strict=True):
            spark.conf.set(k, v)
        rows = intra_frontier(g, CATALOGUE["triangle"], (0, 1, 2))
        plan = rows._jdf.queryExecution().executedPlan().toString()
        assert "Exchange" not in plan and "SortMergeJoin" in plan
        assert rows.count() == 2
    finally:
        for k, v in old.items():
            spark.conf.set(k, v)


def test_partitioners_keep_the_total(spark, sf):
    edges = prepared(spark, sf, "event").edges
    for method in ("hash", "modulo", "range", "lpa"):
        g = DataGraph(edges, partition_graph(edges, 3, method))
        q = partition_quality(g, 3).first()
        assert q.edges == 1446
        assert count_subgraphs(g, "triangle").first()[0] == 1045
    assert partition_count(100, 30, 10) == 5 and partition_count(1, 30, 10) == 1
    with pytest.raises(ValueError):
        partition_count(1, 10, 10)


def test_multilevel_cuts_less_than_hash(spark, sf):
    edges = prepared(spark, sf, "event").edges
    cut = {m: partition_quality(DataGraph(edges, partition_graph(edges, 2, m)), 2).first() for m in ("hash", "multilevel")}
    assert cut["multilevel"].cut_edges < 0.5 * cut["hash"].cut_edges
    assert cut["multilevel"].balance < 1.3


def test_border_distance(tiny):
    assert {r.v: r.dist for r in border_distance(tiny, 3).collect()} == {0: 1, 2: 1, 3: 1, 4: 1, 1: 2, 5: 2}


def test_fresh_instances_by_batches(spark, tiny):
    edges = sorted(tuple(r) for r in tiny.edges.collect())
    frame = lambda rows: spark.createDataFrame(rows, "src long, dst long")
    found = []
    for i in range(0, 9, 3):
        found += [tuple(r) for r in fresh_instances(frame(edges[:i]), frame(edges[i : i + 3]), "diamond").collect()]
    assert sorted(found) == sorted(tuple(r)[:4] for r in enumerate_subgraphs(tiny, "diamond").collect())


def test_stream_replay_equals_batch(spark, tiny, tmp_path):
    p = str(tmp_path)
    for i, part in enumerate(tiny.edges.randomSplit([0.5, 0.5], 3)):
        part.coalesce(1).write.parquet(f"{p}/in/{i}")
    source = spark.readStream.schema("src long, dst long").option("maxFilesPerTrigger", 1).parquet(f"{p}/in/*")
    query = stream_new_instances(source, "triangle", f"{p}/state", f"{p}/out", f"{p}/check")
    query.awaitTermination(120)
    got = sorted(tuple(r)[:3] for r in spark.read.parquet(f"{p}/out").collect())
    assert got == sorted(tuple(r)[:3] for r in enumerate_subgraphs(tiny, "triangle").collect())


def test_event_streams(spark, sf, tmp_path):
    schema = spark.read.parquet(f"{sf}/events.parquet").schema
    spark.read.parquet(f"{sf}/events.parquet").write.parquet(f"{tmp_path}/ev")
    for name, make, keep in (("edges", lambda s: event_edges(s, 60, "400 days"), None), ("win", lambda s: windowed_event_counts(s, "1 day"), "n"), ("ses", lambda s: user_sessions(s, "2 hours"), "n")):
        q = make(spark.readStream.schema(schema).parquet(f"{tmp_path}/ev")).writeStream.format("memory").queryName(name).trigger(availableNow=True).start()
        q.awaitTermination(120)
        rows = spark.table(name)
        assert rows.count() > 0
        if keep:
            assert rows.agg(F.sum(keep)).first()[0] <= 1000
        else:
            assert rows.filter("src >= dst").count() == 0


def test_sql_api(spark, tiny):
    register(spark)
    rows = spark.sql("SELECT * FROM pattern_plan('a-b, b-c, a-c')").collect()
    assert {r.phase for r in rows} == {"intra", "inter"} and len(rows) == 12
    tiny.edges.createOrReplaceTempView("tiny_edges")
    assert count_in_view(spark, "tiny_edges", "01 12 02", 2).first()[0] == 4


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 553
    assert set(e.oracle_sql()) <= set(e.queries())
