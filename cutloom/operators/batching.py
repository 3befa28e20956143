"""Bounded intermediate results, in two ways.

Counts are made in tasks: each gets blocks of anchors with the lists around them, and halves frontiers before they
outgrow their share of theta_rows. Everything else goes in buckets of anchors that are searched one after another.
"""

from __future__ import annotations

from collections.abc import Iterator
from math import ceil

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cutloom.functions.shipping import ship
from cutloom.plans.cost import GraphStats, signature
from cutloom.plans.planner import InterPlan, anchor_constraints, steps
from cutloom.sources.graph import DataGraph

from .local import PART_ROWS, Adjacency
from .search import inter_frontier, searched_groups

#: How often a bucket may be halved, and the number of buckets beyond which none is halved further.
HALVINGS = 8
MOST_BUCKETS = 1 << 16
#: Adjacency rows that a block of anchors is expected to have around it.
BLOCK_ROWS = 300_000


def plan_batches(plan: InterPlan, stats: GraphStats, theta_rows: int) -> int:
    """Buckets so that no level is expected to hold more than its equal share of theta_rows rows."""
    share = theta_rows / plan.pattern.n
    most = max(stats.partials(signature(plan.pattern, g.representative)[:l]) for g in plan.groups for l in range(2, plan.pattern.n + 1))
    return max(1, ceil(most / share))


def bucket_rows(g: DataGraph, plan: InterPlan, mode: str, buckets: int) -> dict[int, int]:
    """Rows of the third level by anchor bucket, over all groups; one number a bucket comes to the driver."""
    bucket = F.pmod(F.xxhash64("a_lo", "a_hi"), F.lit(buckets)).alias("bucket")
    out = None
    for group in searched_groups(plan, mode):
        rows = inter_frontier(g, plan.pattern, group.representative, mode, upto=min(3, plan.pattern.n)).select(bucket)
        out = rows if out is None else out.unionByName(rows)
    return {r.bucket: r["count"] for r in out.groupBy("bucket").count().collect()}


def batches(g: DataGraph, plan: InterPlan, mode: str, theta_rows: int) -> Iterator[tuple[int, int]]:
    """Hash buckets of anchors (i of b); one whose third level holds more than its share of theta_rows is halved.

    A bucket can be run again by its numbers, and its output replaced. One anchor is never divided.
    """
    mode = "mappings" if plan.sharing == "prefix" else mode
    b = plan_batches(plan, g.stats, theta_rows)
    halvings = max(0, min(HALVINGS, (MOST_BUCKETS // b).bit_length() - 1))
    load = [bucket_rows(g, plan, mode, b << halvings)]
    for h in range(halvings, 0, -1):
        coarse: dict[int, int] = {}
        for i, n in load[0].items():
            coarse[i % (b << (h - 1))] = coarse.get(i % (b << (h - 1)), 0) + n
        load.insert(0, coarse)

    def halved(i: int, h: int) -> Iterator[tuple[int, int]]:
        n = load[h].get(i, 0)
        if n and (n * plan.pattern.n <= theta_rows or h == halvings):
            yield i, b << h
        elif n:
            yield from halved(i, h + 1)
            yield from halved(i + (b << h), h + 1)

    found = [x for i in range(b) for x in halved(i, 0)]
    return iter(found or [(0, b)])  # anchors without a third vertex are in no instance


def block_counts(g: DataGraph, plan: InterPlan, mode: str, theta_rows: int) -> DataFrame | None:
    """(group_id, orders, rows) of the inter phase; None where the lists around one vertex might not fit a task.

    A block is a hash class of first vertices. Its cut edges and the whole lists of all vertices from which a search
    may go on are read by one task. As many tasks run at once as the session has slots, so each looks at
    theta_rows / (vertices * slots) candidates together at most, or those of one row: over all tasks and levels no
    more than theta_rows. A block can be run again by its task.
    """
    p, spark = plan.pattern, g.edges.sparkSession
    searches = []
    for group in searched_groups(plan, mode):
        order = group.representative
        path = steps(p, order, anchor_constraints(p, order) if mode == "subgraphs" else None)
        searches.append((len(group.orders), path, max((p.reach(order[0])[order[b - 1]] for s in path for b in s.backs), default=0)))
    radius = max(r for _, _, r in searches)
    adj = g.adj_rows
    ends, wedges, most = adj.groupBy("u").agg(F.count("*").alias("d")).agg(F.sum("d"), F.sum(F.col("d") * F.col("d")), F.max("d")).first()
    if (most or 0) ** (radius + 1) > PART_ROWS:
        return None
    ship(spark)
    blocks = ceil((wedges * (wedges / ends) ** (radius - 1) if radius else ends) / BLOCK_ROWS) if ends else 1
    limit = max(1, theta_rows // (p.n * spark.sparkContext.defaultParallelism))
    home = F.pmod(F.xxhash64("u"), F.lit(blocks)).cast("int").alias("home")
    ball = adj.filter("ru <> rv").select(home, "u").distinct()
    for _ in range(radius):
        ball = ball.unionByName(ball.join(adj, "u").select("home", F.col("v").alias("u"))).distinct()
    around = ball.join(adj, "u").select("home", (F.col("home") == home).alias("own"), "u", "v", "ru", "rv")

    def search(table: pa.Table) -> pa.Table:
        u, v, ru, rv, own = (table.column(c).to_numpy() for c in ("u", "v", "ru", "rv", "own"))
        names, first = np.unique(np.concatenate([u, v]), return_index=True)
        graph = Adjacency(u, v, names, np.concatenate([ru, rv])[first], limit)
        cut = own & (ru != rv)
        seeds = np.searchsorted(names, u[cut]).astype(np.int32), np.searchsorted(names, v[cut]).astype(np.int32)
        rows = []
        for _, path, _ in searches:
            x, y = seeds
            for a, _ in path[0].smaller:
                keep = x < y if a == 1 else y < x
                x, y = x[keep], y[keep]
            rows.append(graph.count([x, y], path[1:]))
        return pa.table({"group_id": pa.array(range(len(rows)), pa.int32()), "rows": pa.array(rows, pa.int64())})

    found = around.groupBy("home").applyInArrow(search, "group_id int, rows long").groupBy("group_id").agg(F.sum("rows").alias("n"))
    groups = spark.createDataFrame([(k, n) for k, (n, _, _) in enumerate(searches)], "group_id int, orders int")
    return groups.join(found, "group_id", "left").select("group_id", "orders", F.coalesce("n", F.lit(0)).alias("rows"))
