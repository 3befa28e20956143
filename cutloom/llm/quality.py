"""Document quality by hierarchical empirical Bayes.

Boosted trees on form features give each document's own evidence. Hosts and paths (a path lies within a host)
get posterior rates by shrinking their mean evidence: a path toward its host, a host toward the global prior.
How strongly is estimated from all documents by analysis of variance, so sparse sites stay near the prior. A
document's posterior odds are its own odds times the ratio of its path's odds to the prior odds, where the rates of
its path and host leave its own evidence out, so that nothing is counted twice. Host and path are any two columns;
the registered query takes `source` as host and `lang` as path within it, as documents have no address.

The trees are fitted on a bounded hash sample of labelled rows (TRAIN_ROWS); rates use all documents.

Defined results: a null or empty text has all features zero and is scored like any other; null hosts or paths
are one host or path; without labels of both kinds the evidence is the smoothed label mean everywhere; repeated
rows are each scored and counted; an empty table gives no rows; other columns are never read.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import islice
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .boosting import BoostedTrees
from .common import hash_sample, sample_rate, ship, small_side, stored

TRAIN_ROWS = 20_000
KEEP_AT = 0.35
_UPPER, _LOWER, _DIGIT = (bytes(range(*r)) for r in ((65, 91), (97, 123), (48, 58)))
_SYMBOL = b"#&$%*@^~=+_|<>{}[]\\/"
N_FEATURES = 14


def form_features(text: str) -> list[float]:
    """Shares of kinds of characters, and repetition of words and lines, over the whole text."""
    if not text:
        return [0.0] * N_FEATURES
    raw, words, lines = text.encode(), text.split(), text.split("\n")
    n, k = len(raw), max(1, len(words))
    count = lambda chars: n - len(raw.translate(None, chars))
    upper, lower, symbols = count(_UPPER), count(_LOWER), count(_SYMBOL)
    return [
        float(np.log1p(n)), n / k, len(set(words)) / k, sum(map(eq, words, islice(words, 1, None))) / k, upper / max(1, upper + lower), symbols / k,
        count(_DIGIT) / n, raw.count(b"|") / k, raw.count(b"!") / k, raw.count(b"?") / k, raw.count(b".") / k, raw.count(b",") / k,
        len(set(lines)) / len(lines), len(max(words, key=len, default="")) / k,
    ]


def _own(docs: DataFrame, host: Column, path: Column, id_col: str, text_col: str) -> DataFrame:
    ship(docs.sparkSession)
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"), host.cast("string").alias("host"), path.cast("string").alias("path"))


def fit(docs: DataFrame, labels: DataFrame, label: str = "quality", rows: int = TRAIN_ROWS) -> tuple[BoostedTrees | None, float]:
    """(trees, smoothed label mean); the trees are None if the sample lacks one of the labels."""
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).cast("int").alias("y")).filter("doc_id is not null and y is not null").groupBy("doc_id").agg(F.max("y").alias("y"))
    chosen = small_side(known.filter(hash_sample(F.col("doc_id"), sample_rate(known, rows))), "quality-labels")

    def featured(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            f = [form_features(t) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(f, pa.list_(pa.float64()))], ["doc_id", "y", "f"])

    texts = _own(docs, F.lit(""), F.lit(""), "doc_id", "text").select("doc_id", "text")
    got = texts.join(chosen, "doc_id").select("doc_id", "text", "y").mapInArrow(featured, "doc_id long, y int, f array<double>").toPandas().sort_values("doc_id", kind="stable")
    y = (got["y"].to_numpy() == 1).astype(float)
    mean = float((y.sum() + 1) / (len(y) + 2))
    if len(y) < 20 or y.min() == y.max():
        return None, mean
    return BoostedTrees(rounds=60).fit(np.array(got["f"].tolist()), y), mean


def evidence(docs: DataFrame, model: BoostedTrees | None, mean: float, host: Column, path: Column, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, host, path, p) from whole texts, in one narrow pass."""
    own = _own(docs, host, path, id_col, text_col)
    state = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        trees = state.value
        for batch in batches:
            if trees is None:
                p = np.full(batch.num_rows, mean)
            else:
                p = trees.predict(np.array([form_features(t) for t in batch.column(1).to_pylist()]).reshape(-1, N_FEATURES))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), batch.column(3), pa.array(np.clip(p, 1e-4, 1 - 1e-4))], ["doc_id", "host", "path", "p"])

    return own.mapInArrow(run, "doc_id long, host string, path string, p double")


def _strength(groups: DataFrame, total: DataFrame) -> DataFrame:
    """One row (kappa): within-group over between-group variance, from grouped sums; large when groups do not differ."""
    sums = groups.agg(F.count("*").alias("g"), F.sum(F.col("s") * F.col("s") / F.col("n")).alias("sm"), F.sum(F.col("n") * F.col("n")).alias("nn"))
    both = sums.crossJoin(total)  # one row each
    within = F.greatest(F.lit(1e-9), (F.col("q") - F.col("sm")) / F.greatest(F.lit(1), F.col("N") - F.col("g")))
    between = (F.col("sm") - F.col("S") * F.col("S") / F.col("N") - (F.col("g") - 1) * within) / F.greatest(F.lit(1e-9), F.col("N") - F.col("nn") / F.col("N"))
    return both.select(F.least(F.lit(1e6), F.greatest(F.lit(1.0), within / F.greatest(F.lit(1e-9), between))).alias("kappa"))


def posteriors(rows: DataFrame) -> DataFrame:
    """evidence() rows with host_rate, path_rate and posterior; grouped sums only, shrunk level by level."""
    paths = stored(rows.groupBy("host", "path").agg(F.count("*").alias("n"), F.sum("p").alias("s"), F.sum(F.col("p") * F.col("p")).alias("q")), "quality-paths")
    hosts = paths.groupBy("host").agg(F.sum("n").alias("n"), F.sum("s").alias("s"))
    total = paths.agg(F.sum("n").alias("N"), F.sum("s").alias("S"), F.sum("q").alias("q"))
    top = total.crossJoin(_strength(hosts, total).withColumnRenamed("kappa", "kh")).crossJoin(_strength(paths, total).withColumnRenamed("kappa", "kp"))
    got = (top.select((F.col("S") / F.col("N")).alias("prior"), "kh", "kp").first()) or (None, None, None)
    prior, kh, kp = (x if x is not None else 1.0 for x in got)
    host_sums = hosts.select(F.col("host").alias("of"), F.col("n").alias("hn"), F.col("s").alias("hs"))
    sums = paths.join(host_sums, F.col("host").eqNullSafe(F.col("of"))).select(F.col("host").alias("h"), F.col("path").alias("w"), "hn", "hs", F.col("n").alias("pn"), F.col("s").alias("ps"))
    logit = lambda c: F.log(c / (1 - c))
    near = lambda c: F.least(F.lit(1 - 1e-4), F.greatest(F.lit(1e-4), c))
    joined = rows.join(small_side(sums, "quality-rates"), F.col("host").eqNullSafe(F.col("h")) & F.col("path").eqNullSafe(F.col("w")))
    rate = lambda s, n, kappa, above: (s + kappa * above) / (n + kappa)
    host_rate = rate(F.col("hs"), F.col("hn"), kh, F.lit(prior))
    others = rate(F.col("ps") - F.col("p"), F.col("pn") - 1, kp, rate(F.col("hs") - F.col("p"), F.col("hn") - 1, kh, F.lit(prior)))
    odds = logit(F.col("p")) + logit(near(others)) - logit(near(F.lit(prior)))
    return joined.select("doc_id", "host", "path", "p", host_rate.alias("host_rate"), rate(F.col("ps"), F.col("pn"), kp, host_rate).alias("path_rate"), (1 / (1 + F.exp(-odds))).alias("posterior"))


def judge(docs: DataFrame, labels: DataFrame, host: Column, path: Column, keep_at: float = KEEP_AT) -> DataFrame:
    """posteriors of every document, and keep: posterior at or above keep_at."""
    rows = stored(evidence(docs, *fit(docs, labels), host, path), "quality-evidence")
    return posteriors(rows).withColumn("keep", F.col("posterior") >= keep_at)


def drop_poor(docs: DataFrame, labels: DataFrame, host: Column, path: Column, keep_at: float = KEEP_AT) -> DataFrame:
    """The input's rows without the rejected documents; all columns stay."""
    gone = judge(docs, labels, host, path, keep_at).filter(~F.col("keep")).select(F.col("doc_id").alias("__gone")).distinct()
    return docs.join(small_side(gone, "quality-gone"), docs["doc_id"].cast("long") == F.col("__gone"), "left_anti")
