"""Connected components of a link table, without the driver seeing links."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import stored


def components(links: DataFrame) -> DataFrame:
    """(v, c) for every vertex of links(a, b): c is the smallest vertex reachable from v.

    Each round gives the vertices a new hashed order, merges each with the first vertex within two links of it, and
    keeps only the links between merged vertices, until there are none. The last vertex of a group in the order is
    always merged away, so the loop ends; on a chain about a third of the vertices are left a round, and a star is one
    round. Groups reach a task only as partial minima, so a vertex with very many links does no harm.
    """
    links = stored(links.select("a", "b").unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "links")
    labels, turn = None, 0
    while True:
        place = lambda v, turn=turn: F.struct(F.xxhash64(F.lit(turn), v).alias("h"), v.alias("v"))
        first = links.groupBy(F.col("a").alias("u")).agg(_first(place(F.col("a")), F.min(place(F.col("b")))).alias("first"))
        met = stored(links.join(first, links["b"] == first["u"]).groupBy(F.col("a").alias("u")).agg(F.min("first")["v"].alias("to")), "merged")
        if labels is None:
            labels = met.select(F.col("u").alias("v"), F.col("to").alias("c"))
        else:
            labels = stored(labels.join(met, labels["c"] == met["u"], "left").select("v", F.coalesce("to", "c").alias("c")), "labels")
        left, right = met.select(F.col("u").alias("a"), F.col("to").alias("ta")), met.select(F.col("u").alias("b"), F.col("to").alias("tb"))
        links = stored(links.join(left, "a").join(right, "b").filter("ta <> tb").select(F.col("ta").alias("a"), F.col("tb").alias("b")).distinct(), "links")
        if links.isEmpty():
            break
        turn += 1
    least = labels.groupBy("c").agg(F.min("v").alias("least"))
    return stored(labels.join(least, "c").select("v", F.col("least").alias("c")), "labels")


def _first(own: Column, near: Column) -> Column:
    return F.when(own < near, own).otherwise(near)
