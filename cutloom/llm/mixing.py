"""Mixing sources to target weights by hierarchical budgeting.

A tree domain - language - source carries weights. A token budget goes down the tree: each child gets its share
of the parent's budget; a child that cannot use its share (its tokens times the allowed epochs) passes the rest
to its siblings in proportion to their weights, and only what no sibling can take goes up to the next ancestor.
A leaf's budget is met by whole epochs and a token prefix of one more, each in an order seeded by the epoch.

The tree has one row per leaf and is solved on the driver; MAX_LEAVES bounds it. Documents are selected by
DataFrame functions: hash buckets turn the prefix into a comparison of bucket numbers, and only the one bucket
of a leaf in which the budget ends is sorted.

Defined results: a null or empty text has no tokens, costs nothing, and is taken with its bucket's prefix; null
languages or sources are a leaf of their own; ties in the order go by doc_id, then text; repeated rows count
each; an empty table gives no rows; other columns of the input are kept by apply_mix and never read otherwise.
"""

from __future__ import annotations

from collections.abc import Callable, Mapping

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import small_side, stored

MAX_LEAVES = 200_000
BUCKET_BITS = 10
SEED = 17
LEVELS = ("domain", "lang", "source")


def word_tokens(text: Column) -> Column:
    """Words between white space; none in an empty text."""
    bare = F.trim(F.regexp_replace(text, r"\s+", " "))
    return F.when(bare == "", 0).otherwise(F.octet_length(bare) - F.octet_length(F.replace(bare, F.lit(" "), F.lit(""))) + 1).cast("long")


def document_kind(text: Column) -> Column:
    """Domain of a document where the table has none: by length."""
    n = F.char_length(text)
    return F.when(n < 1000, "note").when(n < 10_000, "article").otherwise("book")


def fill(budget: float, weights: list[float], capacity: list[float]) -> list[float]:
    """Shares of a budget by weight; what a full child cannot take goes to the others by weight."""
    got = [0.0] * len(weights)
    open_ = [i for i, w in enumerate(weights) if w > 0 and capacity[i] > 0]
    left = budget
    while open_ and left > 1e-9:
        scale = left / sum(weights[i] for i in open_)
        full = [i for i in open_ if capacity[i] - got[i] <= weights[i] * scale]
        for i in full or open_:
            add = capacity[i] - got[i] if full else weights[i] * scale
            got[i] += add
            left -= add
        if not full:
            break
        open_ = [i for i in open_ if i not in set(full)]
    return got


def budgets(supply: Mapping[tuple, float], weight: Callable[[tuple, float], float], total: float, max_epochs: float) -> dict[tuple, float]:
    """Budget of each leaf. supply: tokens by leaf (domain, lang, source); weight(node path, its supply)."""
    nodes: dict[tuple, float] = {}
    for leaf, n in supply.items():
        for k in range(len(leaf) + 1):
            nodes[leaf[:k]] = nodes.get(leaf[:k], 0.0) + n
    children: dict[tuple, list[tuple]] = {}
    for node in nodes:
        if node:
            children.setdefault(node[:-1], []).append(node)
    out, stack = {}, [((), min(total, nodes.get((), 0.0) * max_epochs))]
    while stack:
        node, own = stack.pop()
        below = sorted(children.get(node, ()), key=str)
        if not below:
            if node:
                out[node] = own
            continue
        shares = fill(own, [weight(c, nodes[c]) for c in below], [nodes[c] * max_epochs for c in below])
        stack += zip(below, shares, strict=True)
    return out


def select(docs: DataFrame, total_share: float, weight: Callable[[tuple, float], float], max_epochs: int, seed: int = SEED, domain: Column | None = None) -> DataFrame:
    """(doc_id, domain, lang, source, n_tokens, epoch): a row for each time a document is taken."""
    text = F.coalesce(F.col("text"), F.lit(""))
    none = lambda c: F.coalesce(c.cast("string"), F.lit(""))
    rows = stored(
        docs.select(F.col("doc_id").cast("long").alias("doc_id"), none(document_kind(text) if domain is None else domain).alias("domain"), none(F.col("lang")).alias("lang"), none(F.col("source")).alias("source"), word_tokens(text).alias("n_tokens"), F.xxhash64(text).alias("mark")),
        "mix-rows",
    )
    leaves = rows.groupBy(*LEVELS).agg(F.sum("n_tokens").alias("tokens")).limit(MAX_LEAVES + 1).collect()
    if len(leaves) > MAX_LEAVES:
        raise ValueError(f"more than {MAX_LEAVES} leaves: merge sources into coarser ones")
    supply = {(r.domain, r.lang, r.source): float(r.tokens) for r in leaves}
    plan = budgets(supply, weight, total_share * sum(supply.values()), max_epochs)
    whole = {leaf: int((plan[leaf] + 1e-6) // supply[leaf]) if supply[leaf] else max_epochs for leaf in supply}
    table = [(*leaf, whole[leaf], int(plan[leaf] + 1e-6 - whole[leaf] * supply[leaf]) if supply[leaf] else 0) for leaf in supply]
    spark = docs.sparkSession
    goal = spark.createDataFrame(table, "domain string, lang string, source string, epochs int, rest long")  # MAX_LEAVES rows at most
    order = F.xxhash64(F.lit(seed), F.col("epochs"), F.col("doc_id"))
    ranked = rows.join(F.broadcast(goal), list(LEVELS)).withColumn("h", order).withColumn("bucket", F.shiftrightunsigned(F.col("h"), 64 - BUCKET_BITS))
    sums = ranked.filter("rest > 0").groupBy(*LEVELS, "rest", "bucket").agg(F.sum("n_tokens").alias("b"))
    run = Window.partitionBy(*LEVELS).orderBy("bucket")
    ends = sums.withColumn("upto", F.sum("b").over(run)).filter("upto >= rest")
    ends = ends.groupBy(*LEVELS).agg(F.min(F.struct("bucket", (F.col("upto") - F.col("b")).alias("before"))).alias("e"))
    ends = ends.select(*LEVELS, F.col("e.bucket").alias("last"), F.col("e.before").alias("before"))
    placed = ranked.join(small_side(ends, "mix-ends"), list(LEVELS), "left")
    columns = ["doc_id", *LEVELS, "n_tokens"]
    full = placed.filter("epochs > 0").select(*columns, F.explode(F.sequence(F.lit(0), F.col("epochs") - 1)).alias("epoch"))
    early = placed.filter("bucket < last").select(*columns, F.col("epochs").alias("epoch"))
    inside = Window.partitionBy(*LEVELS).orderBy("h", "doc_id", "mark").rowsBetween(Window.unboundedPreceding, 0)
    edge = placed.filter("bucket = last").withColumn("upto", F.sum("n_tokens").over(inside) + F.col("before")).filter("upto <= rest").select(*columns, F.col("epochs").alias("epoch"))
    return full.unionByName(early).unionByName(edge)


def apply_mix(docs: DataFrame, **options) -> DataFrame:
    """The input's rows that select() takes with at most one epoch; all columns stay."""
    taken = select(docs, max_epochs=1, **options).select(F.col("doc_id").alias("__taken")).distinct()
    return docs.join(stored(taken, "mix-taken"), docs["doc_id"].cast("long") == F.col("__taken"), "left_semi")
