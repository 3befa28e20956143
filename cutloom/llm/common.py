"""Helpers that the corpus operators share: stored intermediates, checked broadcasts, hash folds."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cutloom.functions.durable import stored
from cutloom.functions.shipping import ship

#: Row bound under which a small side may be broadcast; rows are narrow (below about 100 bytes).
BROADCAST_ROWS = 200_000

A_Z, a_z = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def small_side(df: DataFrame, label: str, limit: int = BROADCAST_ROWS) -> DataFrame:
    """Store df and mark it for broadcast only if its counted rows stay under the limit."""
    kept = stored(df, label)
    return F.broadcast(kept) if kept.limit(limit + 1).count() <= limit else kept


def lower_ascii(text: Column) -> Column:
    """Lower-case A-Z only. Texts of one byte per character take the built-in's fast path."""
    return F.when(F.octet_length(text) == F.char_length(text), F.lower(text)).otherwise(F.translate(text, A_Z, a_z))


def fold(doc_id: Column, folds: int) -> Column:
    """crc32 of the id as text, modulo folds."""
    return F.crc32(doc_id.cast("string").cast("binary")) % folds


def text_or_empty(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, text) only, so that other columns of the input cannot clash; a null text is empty."""
    ship(docs.sparkSession)
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))


def sample_rate(spark_df: DataFrame, wanted: int) -> float:
    """Share of rows whose expected number is `wanted`, from a count of all rows."""
    n = spark_df.count()
    return 1.0 if n <= wanted else wanted / n


def hash_sample(key: Column, rate: float) -> Column:
    """Row filter that keeps about `rate` of the keys, the same ones in every run."""
    return F.pmod(F.xxhash64(key), F.lit(1_000_000)) < int(rate * 1_000_000)


def largest(df: DataFrame, key: str, limit: int, *ties: str) -> DataFrame:
    """The `limit` rows with the largest positive key (ties by `ties`, smaller first).

    Counts of the key by logarithmic steps come first, so that only rows at or above the step in which the limit
    is reached are sorted, and not `limit` rows of every task.
    """
    step = F.floor(F.log2(F.col(key)) * 16)
    steps = df.groupBy(step.alias("step")).agg(F.count("*").alias("n")).orderBy(F.desc("step")).collect()  # a thousand rows or so
    seen, cut = 0, None
    for r in steps:
        seen, cut = seen + r["n"], r["step"]
        if seen >= limit:
            break
    return df.filter(step >= F.lit(cut if cut is not None else 0)).orderBy(F.desc(key), *ties).limit(limit)
