"""Table scans and edge lists: Parquet tables, text, CSV, JSON and ORC edge files, SQL views."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Lazy Parquet scan; columns are pruned by what is selected."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def register_views(spark: SparkSession, sf_dir: str, names=TABLES) -> None:
    """The tables as temporary views, for SQL users."""
    for name in names:
        read_table(spark, sf_dir, name).createOrReplaceTempView(name)


def _column(c: Column | str) -> Column:
    return F.col(c) if isinstance(c, str) else c


def edges_from(df: DataFrame, src: Column | str = "src", dst: Column | str = "dst") -> DataFrame:
    """Canonical edges (src < dst, distinct) of any pairs: loops, nulls, directions and repeats are cleaned."""
    pairs = df.select(_column(src).cast("long").alias("a"), _column(dst).cast("long").alias("b")).filter("a <> b")
    return pairs.select(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst")).distinct()


def read_edges(spark: SparkSession, path: str, form: str = "text", src: str = "src", dst: str = "dst", separator: str = r"[\s,]+") -> DataFrame:
    """Edges from a file: text (two ids a line; lines that begin with # are remarks), csv, json, orc or parquet."""
    if form == "text":
        cut = F.split(F.trim("value"), separator)
        lines = spark.read.text(path).filter(~F.col("value").startswith("#") & (F.trim("value") != ""))
        return edges_from(lines.select(F.get(cut, 0).alias("a"), F.get(cut, 1).alias("b")), "a", "b")
    schema = f"`{src}` long, `{dst}` long"
    reader = spark.read.schema(schema) if form in ("csv", "json") else spark.read
    if form == "csv":
        reader = reader.option("header", True)
    return edges_from(reader.format(form).load(path), src, dst)


def write_instances(instances: DataFrame, path: str, form: str = "parquet", by_phase: bool = True) -> None:
    """Instance sink: Parquet, ORC, CSV or JSON, a folder for each phase; form noop only runs the plan."""
    writer = instances.write.mode("overwrite").format(form)
    if form == "noop":
        writer.save()
        return
    if by_phase and "phase" in instances.columns:
        writer = writer.partitionBy("phase")
    writer.save(path)
