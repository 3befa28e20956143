"""Graph statistics and the three estimators of crossing partial occurrences."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from cutloom.plans.cost import GraphStats, signature
from cutloom.plans.pattern import Pattern
from cutloom.plans.planner import connected_orders
from cutloom.sources.graph import DataGraph

from .search import inter_frontier


#: Neighbours of a vertex that are ordered together when wedges are sampled.
PAIR_CHUNK = 1024


def graph_stats(edges: DataFrame) -> DataFrame:
    """One row: vertices, edges, mean and largest degree, bytes of an id pair per edge."""
    degree = edges.select(F.explode(F.array("src", "dst")).alias("v")).groupBy("v").agg(F.count("*").alias("d"))
    return degree.agg(F.count("*").alias("vertices"), F.expr("cast(sum(d) / 2 as long)").alias("edges"), F.max("d").alias("largest_degree"), F.expr("cast(sum(d) * 8 as long)").alias("bytes"))


def moment(g: DataGraph, sample: int = 64) -> GraphStats:
    """Degree moments, cut size, and the closing probability of a hash sample of wedges; a few numbers come back."""
    degree = g.adj_rows.groupBy("u").agg(F.count("*").alias("d"), F.sum((F.col("ru") != F.col("rv")).cast("long")).alias("c"))
    r = degree.agg(F.count("*").alias("n"), F.sum("d").alias("m2"), F.sum(F.col("d") * F.col("d")).alias("d2"), F.sum("c").alias("c2"), F.max("d").alias("most")).first()
    n, m2 = r.n or 1, r.m2 or 1
    mid = g.adj_rows.filter(F.pmod(F.xxhash64("u"), F.lit(sample)) == 0) if n > 20 * sample else g.adj_rows
    # each neighbour is paired with the next one in a hashed order, so a hub has as many pairs as neighbours, not their
    # square; a pair stands for half its vertex's degree. Hubs are ordered in chunks, so no task sorts a whole list.
    chunk = F.pmod(F.xxhash64("v"), F.greatest(F.lit(1), F.expr(f"d div {PAIR_CHUNK}")))
    near = mid.join(degree.filter("d > 1").select("u", "d"), "u").withColumn("chunk", chunk)
    order = Window.partitionBy("u", "chunk").orderBy(F.xxhash64("u", "v"), "v")
    wedge = near.select(F.col("v").alias("a"), F.lead("v").over(order).alias("b"), "d").filter("b is not null")
    wedge = wedge.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"), (F.col("d") / 2).alias("w"))
    closed = wedge.join(g.edges.select(F.col("src").alias("a"), F.col("dst").alias("b"), F.lit(1).alias("hit")), ["a", "b"], "left")
    w = closed.agg(F.sum("w").alias("w"), F.sum(F.when(F.col("hit") == 1, F.col("w"))).alias("t")).first()
    closing = max((w.t or 0) / w.w if w.w else 0.0, m2 / n / max(1, n))
    return GraphStats(float(n), m2 / 2, (r.c2 or 0) / 2, m2 / n, (r.d2 or 1) / m2, min(1.0, closing), largest_degree=float(r.most or 0))


def exact(g: DataGraph, p: Pattern, base: GraphStats | None = None, batch: tuple[int, int] | None = None) -> GraphStats:
    """True numbers of crossing partial occurrences of every proper prefix, by running the search."""
    base = base or moment(g)
    rows: dict = {}
    for o in connected_orders(p):
        for l in range(2, p.n):
            sig = signature(p, o)[:l]
            if sig not in rows:
                rows[sig] = float(inter_frontier(g, p, o, "mappings", batch=batch, upto=l).count()) * (batch[1] if batch else 1)
    base.rows.update(rows)
    return base


def sampled(g: DataGraph, p: Pattern, one_in: int = 8) -> GraphStats:
    """The same from one anchor bucket of `one_in`, scaled up; the bucket is a hash, so runs agree."""
    return exact(g, p, batch=(0, one_in))
