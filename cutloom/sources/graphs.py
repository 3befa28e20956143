"""Data graphs derived from the given tables, each with the SQL that defines it.

A builder gives canonical edges (src, dst); SQL[name] is the same query for DuckDB.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .tables import edges_from, read_table

#: Offset that keeps the two sides of a bipartite graph apart.
SIDE = 1_000_000_000
#: Minutes times events: the window of G_event shrinks with the table so that its density stays.
EVENT_MINUTES = 300_000


def _pairs(df: DataFrame, key: list[str], vertex: str) -> DataFrame:
    """Pairs of distinct vertices that share a key, by an equi join of distinct (key, vertex)."""
    rows = df.select(*key, F.col(vertex).alias("v")).distinct()
    left, right = rows.withColumnRenamed("v", "a"), rows.withColumnRenamed("v", "b")
    return edges_from(left.join(right, key).filter("a < b"), "a", "b")


def brand(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts of one brand in one order."""
    lines = read_table(spark, sf_dir, "lineitem").select("l_orderkey", F.col("l_partkey").alias("p_partkey")).distinct()
    return _pairs(lines.join(read_table(spark, sf_dir, "part").select("p_partkey", "p_brand"), "p_partkey"), ["l_orderkey", "p_brand"], "p_partkey")


def returned(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts that were returned from one order."""
    return _pairs(read_table(spark, sf_dir, "lineitem").filter("l_returnflag = 'R'"), ["l_orderkey"], "l_partkey")


def copurchase(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts in one order."""
    return _pairs(read_table(spark, sf_dir, "lineitem"), ["l_orderkey"], "l_partkey")


def event(spark: SparkSession, sf_dir: str, factor: int = 1) -> DataFrame:
    """Events of one type within a time window: each event meets its own and the next time bucket, then the exact filter."""
    events = read_table(spark, sf_dir, "events").select("event_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    width = factor * EVENT_MINUTES * 60_000_000 // max(1, events.count())
    own = events.withColumn("bucket", F.expr(f"us div {width}"))
    near = own.select("event_type", F.col("event_id").alias("b"), F.col("us").alias("us_b"), F.explode(F.array(F.col("bucket"), F.col("bucket") - 1)).alias("bucket"))
    met = own.join(near, ["event_type", "bucket"])
    return edges_from(met.filter(f"(us_b > us or us_b = us and b > event_id) and us_b - us <= {width}"), "event_id", "b")


def event_rank(spark: SparkSession, sf_dir: str, hops: int = 2) -> DataFrame:
    """Events of one type at most `hops` places apart in time order."""
    w = Window.partitionBy("event_type").orderBy("ts", "event_id")
    events = read_table(spark, sf_dir, "events")
    ahead = events.select("event_id", F.array(*[F.lead("event_id", k).over(w) for k in range(1, hops + 1)]).alias("next"))
    return edges_from(ahead.select("event_id", F.explode("next").alias("b")), "event_id", "b")


def user_next(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Users whose events follow one another in the stream of one type."""
    w = Window.partitionBy("event_type").orderBy("ts", "event_id")
    return edges_from(read_table(spark, sf_dir, "events").select("user_id", F.lead("user_id").over(w).alias("b")), "user_id", "b")


def customer_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers and the parts they ordered (part ids moved by SIDE)."""
    orders = read_table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("k"), "o_custkey")
    lines = read_table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("k"), (F.col("l_partkey") + SIDE).alias("p"))
    return edges_from(orders.join(lines, "k"), "o_custkey", "p")


def part_supplier(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts and their suppliers (supplier ids moved by SIDE)."""
    return edges_from(read_table(spark, sf_dir, "lineitem").select("l_partkey", (F.col("l_suppkey") + SIDE).alias("s")), "l_partkey", "s")


def customer_common(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers who bought the same part from the same supplier."""
    orders = read_table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    return _pairs(read_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey").join(orders, "l_orderkey"), ["l_partkey", "l_suppkey"], "o_custkey")


def nation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The tree region - nation - customer and supplier (ids moved apart)."""
    t = lambda n: read_table(spark, sf_dir, n)
    a = t("nation").select((F.col("n_regionkey") + 3 * SIDE).alias("a"), (F.col("n_nationkey") + 2 * SIDE).alias("b"))
    b = t("customer").select((F.col("c_nationkey") + 2 * SIDE).alias("a"), F.col("c_custkey").alias("b"))
    c = t("supplier").select((F.col("s_nationkey") + 2 * SIDE).alias("a"), (F.col("s_suppkey") + SIDE).alias("b"))
    return edges_from(a.unionByName(b).unionByName(c), "a", "b")


def conversation_turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Paths of consecutive turns; a turn's id is conv_id * 1000 + turn."""
    t = read_table(spark, sf_dir, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("v"), "conv_id", "turn")
    w = Window.partitionBy("conv_id").orderBy("turn", "v")
    return edges_from(t.select("v", F.lead("v").over(w).alias("b")), "v", "b")


BUILDERS = {
    "brand": brand, "returned": returned, "copurchase": copurchase, "event": event, "event2": lambda s, d: event(s, d, 2), "event4": lambda s, d: event(s, d, 4), "event_rank": event_rank,
    "usernext": user_next, "custpart": customer_part, "partsupp": part_supplier, "custcommon": customer_common, "nation": nation, "turns": conversation_turns,
}


def _event_sql(factor: int) -> str:
    return (
        f"SELECT least(a.event_id, b.event_id) src, greatest(a.event_id, b.event_id) dst FROM (SELECT *, epoch_us(ts) us FROM events) a JOIN (SELECT *, epoch_us(ts) us FROM events) b ON a.event_type = b.event_type "
        f"AND (b.us > a.us OR b.us = a.us AND b.event_id > a.event_id) AND b.us - a.us <= {factor} * {EVENT_MINUTES} * 60000000::BIGINT // (SELECT count(*) FROM events)"
    )


def _pairs_sql(rows: str, key: str) -> str:
    return f"SELECT DISTINCT a.v src, b.v dst FROM ({rows}) a JOIN ({rows}) b USING ({key}) WHERE a.v < b.v"


SQL = {
    "brand": _pairs_sql("SELECT DISTINCT l_orderkey, p_brand, p_partkey v FROM lineitem JOIN part ON l_partkey = p_partkey", "l_orderkey, p_brand"),
    "returned": _pairs_sql("SELECT DISTINCT l_orderkey, l_partkey v FROM lineitem WHERE l_returnflag = 'R'", "l_orderkey"),
    "copurchase": _pairs_sql("SELECT DISTINCT l_orderkey, l_partkey v FROM lineitem", "l_orderkey"),
    "event": _event_sql(1), "event2": _event_sql(2), "event4": _event_sql(4),
    "event_rank": "SELECT DISTINCT least(event_id, b) src, greatest(event_id, b) dst FROM (SELECT event_id, unnest([lead(event_id) OVER w, lead(event_id, 2) OVER w]) b FROM events WINDOW w AS (PARTITION BY event_type ORDER BY ts, event_id)) WHERE b IS NOT NULL",
    "usernext": "SELECT DISTINCT least(user_id, b) src, greatest(user_id, b) dst FROM (SELECT user_id, lead(user_id) OVER (PARTITION BY event_type ORDER BY ts, event_id) b FROM events) WHERE user_id <> b",
    "custpart": f"SELECT DISTINCT o_custkey src, l_partkey + {SIDE} dst FROM orders JOIN lineitem ON o_orderkey = l_orderkey",
    "partsupp": f"SELECT DISTINCT l_partkey src, l_suppkey + {SIDE} dst FROM lineitem",
    "custcommon": _pairs_sql("SELECT DISTINCT l_partkey, l_suppkey, o_custkey v FROM lineitem JOIN orders ON l_orderkey = o_orderkey", "l_partkey, l_suppkey"),
    "nation": f"SELECT n_nationkey + {2 * SIDE}::BIGINT src, n_regionkey + {3 * SIDE}::BIGINT dst FROM nation UNION SELECT c_custkey, c_nationkey + {2 * SIDE}::BIGINT FROM customer UNION SELECT s_suppkey + {SIDE}, s_nationkey + {2 * SIDE}::BIGINT FROM supplier",
    "turns": "SELECT DISTINCT least(v, b) src, greatest(v, b) dst FROM (SELECT conv_id * 1000 + turn v, lead(conv_id * 1000 + turn) OVER (PARTITION BY conv_id ORDER BY turn) b FROM conversations) WHERE v <> b",
}
