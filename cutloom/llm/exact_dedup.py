"""Exact duplicates by progressive refinement: length, then hash of a prefix, then hash of the whole text.

Only DataFrame functions. The first pass reads lengths and a short prefix and counts (length, prefix hash)
groups; groups of two or more are marked in a bitmap of fixed size. The second pass hashes whole texts only
where the bitmap says the text may have a twin (a false mark costs one hash and changes no result). Texts
never cross the network: what is shuffled is an id, a length and digests.

Defined results: a null text counts as empty, so all null and empty texts are one group; of equal texts the
largest id stays; rows repeated with the same id are one group of as many rows; an empty table gives no rows;
other columns of the input are never read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import lower_ascii, stored

#: Bits of the survivor bitmap: 2^26 bits are 8 MB at most, whatever the input.
BITMAP_BITS = 26
PREFIX_CHARS = 128
#: A group with more than one in so many of the rows is hot; there are never more hot groups than this.
HOT_GROUPS = 10_000


def _slot(length: Column, prefix_hash: Column) -> Column:
    return F.pmod(F.xxhash64(length, prefix_hash), F.lit(1 << BITMAP_BITS))


def bit_set(bitmap: Column, position: Column) -> Column:
    byte = F.conv(F.hex(F.substring(bitmap, (position / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
    return F.getbit(byte, (position % 8).cast("int")) == 1


def refine(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", digest_all: bool = False) -> DataFrame:
    """Rows (doc_id, n_bytes, prefix_hash, sha256, survivor) of every document.

    sha256 is null where length and prefix already prove that no twin exists, unless digest_all asks for it.
    """
    raw = F.coalesce(F.col(text_col), F.lit(""))
    sized = docs.select(
        F.col(id_col).cast("long").alias("doc_id"),
        F.octet_length(raw).alias("n_bytes"),
        F.xxhash64(lower_ascii(F.substring(raw, 1, PREFIX_CHARS))).alias("prefix_hash"),
        raw.alias("body"),
    )
    twins = sized.groupBy("n_bytes", "prefix_hash").agg(F.count("*").alias("n")).filter("n > 1")
    slot = _slot(F.col("n_bytes"), F.col("prefix_hash"))
    # never more than 2^BITMAP_BITS / 32768 rows of 4 KB: a fixed bound, so the broadcast is safe
    bitmaps = (
        twins.select(F.bitmap_bucket_number(slot).alias("bucket"), F.bitmap_bit_position(slot).alias("bit"))
        .groupBy("bucket")
        .agg(F.bitmap_construct_agg("bit").alias("bits"))
    )
    marked = (
        sized.withColumn("bucket", F.bitmap_bucket_number(slot))
        .withColumn("bit", F.bitmap_bit_position(slot))
        .join(F.broadcast(stored(bitmaps, "dedup-bitmap")), "bucket", "left")
        .withColumn("survivor", F.coalesce(bit_set(F.col("bits"), F.col("bit")), F.lit(False)))
    )
    wanted = F.lit(True) if digest_all else F.col("survivor")
    digest = F.when(wanted, F.sha2(lower_ascii(F.col("body")).cast("binary"), 256))
    return marked.select("doc_id", "n_bytes", "prefix_hash", digest.alias("sha256"), "survivor")


def exact_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", digest_all: bool = False) -> DataFrame:
    """One row per input row: doc_id, keep_id, group_size, kept, sha256 (see refine)."""
    rows = stored(refine(docs, id_col, text_col, digest_all), "dedup-digests")
    alone = rows.filter(~F.col("survivor")).select(
        "doc_id", F.col("doc_id").alias("keep_id"), F.lit(1).cast("long").alias("group_size"), "sha256"
    )
    rest = rows.filter("survivor").select("doc_id", "n_bytes", "sha256")
    key, columns = ["n_bytes", "sha256"], ["doc_id", "keep_id", "group_size", "sha256"]
    groups = stored(rest.groupBy(*key).agg(F.max("doc_id").alias("keep_id"), F.count("*").alias("group_size")), "dedup-groups")
    # rows of a hot group meet it where they are; HOT_GROUPS rows at most are broadcast, whatever the input
    hot = F.col("group_size") * HOT_GROUPS > rest.count()
    met = rest.join(F.broadcast(groups.filter(hot)), key, "left")
    cold = met.filter("group_size is null").select("doc_id", *key).join(groups.filter(~hot), key).select(*columns)
    joined = met.filter("group_size is not null").select(*columns).unionByName(cold)
    return alone.unionByName(joined).withColumn("kept", F.col("doc_id") == F.col("keep_id"))


def drop_exact(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The input's rows without those that have an equal text under a larger id; all columns stay."""
    gone = exact_groups(docs, id_col, text_col).filter(~F.col("kept")).select(F.col("doc_id").alias("__gone"))
    return docs.join(gone, docs[id_col].cast("long") == F.col("__gone"), "left_anti")


ORACLE = """
WITH d AS (
  SELECT doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS body
  FROM documents)
SELECT doc_id, max(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size,
       doc_id = max(doc_id) OVER w AS kept, sha256(body) AS text_sha256
FROM d WINDOW w AS (PARTITION BY body)
"""
