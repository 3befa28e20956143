"""The partitioned data graph and its stored form."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cutloom.plans.cost import GraphStats


@dataclass
class DataGraph:
    """edges (src < dst), parts (v, r) and what is derived from them; everything stays lazy.

    adj_rows has one row per direction with both partitions; adj_lists one row per vertex with its neighbours
    sorted by id, each with its partition. A list has one row per vertex, so kernels that read lists suit graphs
    whose largest degree fits a task; the join kernel has no such limit.
    """

    edges: DataFrame
    parts: DataFrame
    stats: GraphStats = field(default_factory=GraphStats)
    rows: DataFrame | None = None
    lists: DataFrame | None = None
    largest_part: int | None = None
    parts_count: int | None = None
    packed: DataFrame | None = None
    classes: int = 0

    @property
    def n_parts(self) -> int:
        """Number of partitions, counted once."""
        if self.parts_count is None:
            self.parts_count = self.parts.select("r").distinct().count()
        return self.parts_count

    @property
    def adj_rows(self) -> DataFrame:
        if self.rows is None:
            self.rows = adjacency(self.edges, self.parts)
        return self.rows

    @property
    def adj_lists(self) -> DataFrame:
        if self.lists is None:
            self.lists = adjacency_lists(self.adj_rows)
        return self.lists

    @property
    def cut(self) -> DataFrame:
        """Cut edges (src, dst, rs, rd): ends in different partitions."""
        return self.adj_rows.filter("u < v and ru <> rv").select(F.col("u").alias("src"), F.col("v").alias("dst"), F.col("ru").alias("rs"), F.col("rv").alias("rd"))

    def cached(self) -> DataGraph:
        """Keep adjacency in executor memory and disk while several searches read it."""
        self.rows = self.adj_rows.persist()
        return self

    def release(self) -> None:
        if self.rows is not None:
            self.rows.unpersist()


def adjacency(edges: DataFrame, parts: DataFrame) -> DataFrame:
    """(u, v, ru, rv) in both directions. An end without a partition raises an error when it is read."""
    left, right = (parts.select(F.col("v").alias(k), F.col("r").alias(f"r_{k}")) for k in ("src", "dst"))
    joined = edges.join(left, "src", "left").join(right, "dst", "left")
    checked = joined.select("src", "dst", *(F.coalesce(F.col(f"r_{k}"), F.raise_error(F.lit("a vertex has no partition")).cast("int")).cast("int").alias(f"r_{k}") for k in ("src", "dst")))
    # one scan of the joined edges makes both directions
    both = F.explode(F.array(F.struct(F.col("src").alias("u"), F.col("dst").alias("v"), F.col("r_src").alias("ru"), F.col("r_dst").alias("rv")), F.struct(F.col("dst").alias("u"), F.col("src").alias("v"), F.col("r_dst").alias("ru"), F.col("r_src").alias("rv"))))
    return checked.select(both.alias("e")).select("e.u", "e.v", "e.ru", "e.rv")


def adjacency_lists(adj_rows: DataFrame) -> DataFrame:
    """(u, r, deg, nbrs) with nbrs an array of (v, r) sorted by v."""
    grouped = adj_rows.groupBy("u", F.col("ru").alias("r")).agg(F.sort_array(F.collect_list(F.struct(F.col("v").alias("v"), F.col("rv").alias("r")))).alias("nbrs"))
    return grouped.select("u", "r", F.size("nbrs").alias("deg"), "nbrs")


def save_graph(g: DataGraph, name: str, buckets: int) -> None:
    """Stored graph: adjacency bucketed by the partition of u and sorted, cut edges apart.

    With spark.sql.requireAllClusterKeysForCoPartition=false the joins of the intra phase, keyed by partition and
    vertex, read these buckets without an exchange. Bucketing is kept by tables only, so these are tables.
    """
    g.adj_rows.repartition(buckets, "ru").write.mode("overwrite").format("parquet").bucketBy(buckets, "ru").sortBy("u").saveAsTable(f"{name}_adj")
    g.cut.write.mode("overwrite").format("parquet").saveAsTable(f"{name}_cut")
    g.edges.write.mode("overwrite").format("parquet").saveAsTable(f"{name}_edges")
    g.parts.write.mode("overwrite").format("parquet").saveAsTable(f"{name}_parts")


def load_graph(spark, name: str) -> DataGraph:
    return DataGraph(spark.table(f"{name}_edges"), spark.table(f"{name}_parts"), rows=spark.table(f"{name}_adj"))
