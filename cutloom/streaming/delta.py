"""New instances as edges arrive: each is emitted with the last of its edges to come.

A micro-batch's edges play the part that cut edges play in the inter phase: an occurrence is new if it holds a
fresh edge, and is found once, from the least fresh edge in it. State is a folder of edges by batch; a batch that
is run again replaces its own files, so the result is exactly-once for any replayable source.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from cutloom.operators.expand import relabel
from cutloom.operators.search import canonical
from cutloom.plans.cost import GraphStats
from cutloom.plans.pattern import Pattern, pattern
from cutloom.plans.planner import anchor_constraints, plan_inter, steps
from cutloom.sources.tables import edges_from


def fresh_instances(old: DataFrame, new: DataFrame, p: Pattern | str) -> DataFrame:
    """(u0..): subgraphs with at least one edge of `new`; both tables hold canonical edges, without common rows."""
    p = pattern(p)
    edges = old.select("src", "dst", F.lit(False).alias("fresh")).unionByName(new.select("src", "dst", F.lit(True).alias("fresh")))
    both = F.explode(F.array(F.struct(F.col("src").alias("u"), F.col("dst").alias("v"), "fresh"), F.struct(F.col("dst").alias("u"), F.col("src").alias("v"), "fresh")))
    adj = edges.select(both.alias("e")).select("e.*")
    out = None
    for group in plan_inter(p, GraphStats()).groups:
        order = group.representative
        path = steps(p, order, anchor_constraints(p, order))
        rows = adj.filter("fresh").select(F.col("u").alias("x1"), F.col("v").alias("x2"), F.least("u", "v").alias("a_lo"), F.greatest("u", "v").alias("a_hi"))
        rows = rows.filter(reduce(lambda m, n: m & n, [F.col(f"x{a}") < F.col(f"x{b}") for a, b in path[0].smaller], F.lit(True)))
        for s in path[1:]:
            x = f"x{s.level}"
            for i, b in enumerate(s.backs):
                e = adj.select(F.col("u").alias("_u"), F.col("v").alias("_v"), F.col("fresh").alias("_f"))
                if i == 0:
                    rows = rows.join(e, F.col(f"x{b}") == F.col("_u")).withColumnRenamed("_v", x)
                else:
                    rows = rows.join(e, (F.col(f"x{b}") == F.col("_u")) & (F.col(x) == F.col("_v"))).drop("_v")
                least = F.struct(F.least(x, f"x{b}").alias("lo"), F.greatest(x, f"x{b}").alias("hi")) >= F.struct(F.col("a_lo").alias("lo"), F.col("a_hi").alias("hi"))
                rows = rows.filter(~F.col("_f") | least).drop("_u", "_f")
            rules = [F.col(x) != F.col(f"x{j}") for j in range(1, s.level) if j not in s.backs] + [F.col(f"x{a}") < F.col(f"x{b}") for a, b in s.smaller]
            rows = rows.filter(reduce(lambda m, n: m & n, rules, F.lit(True)))
        found = canonical(relabel(rows, [order]), p)
        out = found if out is None else out.unionByName(found)
    return out


def stream_new_instances(edge_stream: DataFrame, p: Pattern | str, state_path: str, out_path: str, checkpoint: str, **trigger) -> StreamingQuery:
    """Start a query that writes each batch's new instances to out_path/batch=N."""
    p = pattern(p)

    def run(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        known = spark.read.schema("src long, dst long, batch long").parquet(state_path) if _exists(spark, state_path) else spark.createDataFrame([], "src long, dst long, batch long")
        old = known.filter(F.col("batch") < number).select("src", "dst")
        edges_from(batch, "src", "dst").join(old, ["src", "dst"], "left_anti").write.mode("overwrite").parquet(f"{state_path}/batch={number}")
        new = spark.read.schema("src long, dst long").parquet(f"{state_path}/batch={number}")
        fresh_instances(old, new, p).write.mode("overwrite").parquet(f"{out_path}/batch={number}")

    return edge_stream.writeStream.foreachBatch(run).option("checkpointLocation", checkpoint).trigger(**(trigger or {"availableNow": True})).start()


def _exists(spark, path: str) -> bool:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()).exists(p)


def timed(events: DataFrame, late: str) -> DataFrame:
    """The stream with its watermark; times without a zone count as the session's."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)


def event_edges(events: DataFrame, minutes: int, late: str = "10 minutes") -> DataFrame:
    """Edges between events of one type at most `minutes` apart: an interval join of the stream with itself.

    The watermark drops late events and bounds the join's state; repeated event ids within it count once.
    """
    seen = timed(events, late).dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "event_type", "ts")
    a, b = (seen.select(F.col("event_id").alias(f"{k}_id"), F.col("event_type").alias(f"{k}_type"), F.col("ts").alias(f"{k}_ts")) for k in ("a", "b"))
    near = (F.col("a_type") == F.col("b_type")) & (F.col("b_ts") >= F.col("a_ts")) & (F.col("b_ts") <= F.col("a_ts") + F.expr(f"interval {minutes} minutes"))
    joined = a.join(b, near & (F.col("a_id") != F.col("b_id")))
    return joined.select(F.least("a_id", "b_id").alias("src"), F.greatest("a_id", "b_id").alias("dst"), F.greatest("a_ts", "b_ts").alias("ts"))


def windowed_event_counts(events: DataFrame, length: str = "1 hour", slide: str | None = None, late: str = "10 minutes") -> DataFrame:
    """Events by type in tumbling or sliding windows, closed by the watermark."""
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    return timed(events, late).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "event_type", "n")


def user_sessions(events: DataFrame, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    """Sessions of users: runs of events without a longer gap."""
    s = F.session_window("ts", gap)
    return timed(events, late).groupBy(s.alias("s"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("s.start").alias("start"), F.col("s.end").alias("end"), "n")
