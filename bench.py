"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Graphs are prepared (edges, partition, adjacency) once outside the timed part, as the reference does; each
query's seconds are the mean of BENCH_REPEATS runs after one warm-up.
"""

from __future__ import annotations

import json
import os
import sys
import tempfile
import time


def main() -> None:
    sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
    from pyspark.sql import SparkSession

    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    repeats = int(os.environ.get("BENCH_REPEATS", "2"))
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "8g")).config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC")
        .config("spark.sql.shuffle.partitions", cpus).config("spark.checkpoint.dir", tempfile.mkdtemp(prefix="bench-")).config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from cutloom.operators import baselines
    from cutloom.operators.engine import EngineOptions, count_subgraphs
    from cutloom.operators.search import inter_counts
    from cutloom.plans.pattern import pattern
    from cutloom.plans.planner import plan_inter
    from cutloom.workloads import lists_of, prepared

    event, brand = prepared(spark, sf_dir, "event2"), prepared(spark, sf_dir, "brand")
    lists_of(event)
    count = lambda df: df.count()
    runs = {}
    for n in ("double_square", "diamond", "house", "k4"):
        runs[f"engine_{n}_event"] = lambda n=n: count_subgraphs(event, n).collect()
    for n in ("double_square", "diamond", "house", "k4"):
        runs[f"ondemand_{n}_event"] = lambda n=n: count(baselines.on_demand(event, n))
        runs[f"local_first_{n}_event"] = lambda n=n: count(baselines.local_first(event, n))
    for n in ("diamond", "k4"):
        runs[f"compressed_{n}_event"] = lambda n=n: count_subgraphs(event, n, EngineOptions(compress="tail")).collect()
    for n in ("diamond", "k4"):
        p = pattern(n)
        runs[f"shared_{n}_brand"] = lambda p=p: inter_counts(brand, plan_inter(p, brand.stats), "mappings").collect()
        runs[f"per_order_{n}_brand"] = lambda p=p: baselines.per_order_rows(brand, p).collect()
    runs["indexed_diamond_brand"] = lambda: count(baselines.indexed_backtrack(brand, "diamond"))
    out = {}
    for name, run in runs.items():
        run()
        began = time.perf_counter()
        for _ in range(repeats):
            run()
        out[name] = round((time.perf_counter() - began) / repeats, 3)
    ratios = {f"sharing_speedup_{n}": round(out[f"per_order_{n}_brand"] / out[f"shared_{n}_brand"], 2) for n in ("diamond", "k4")}
    ratios |= {f"over_{m}_{n}": round(out[f"{m}_{n}_event"] / out[f"engine_{n}_event"], 2) for n in ("double_square", "diamond", "house", "k4") for m in ("ondemand", "local_first")}
    print(json.dumps({"metric": "subgraph_queries_total", "value": round(sum(out.values()), 3), "unit": "sec", "queries": out, "ratios": ratios, "sf": sf_dir.rsplit("sf", 1)[-1].strip("/")}))
    spark.stop()


if __name__ == "__main__":
    main()
