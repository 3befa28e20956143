"""The registered queries of the corpus operators, with production parameters, over whole tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import ann, exact_dedup, lm, mixing, ngram_join, packing, pii, quality, token_count, toxicity


def vocabulary(name: str) -> str:
    """Place of a public tokenizer file; always a parameter of the operators."""
    from cutloom import _tokenizer_assets

    return _tokenizer_assets.path(name)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_toxicity_counterfactual(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return toxicity.score(docs, toxicity.fit(docs, table(spark, sf_dir, "labels")))


def op2_pii_boosted(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return pii.find_spans(docs, *pii.fit(docs))


def op3_attention_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm.score(table(spark, sf_dir, "documents"), vocabulary("byte_bpe_50k.json"))


def op4_learned_partitions(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = ann.clean(table(spark, sf_dir, "embeddings"), "vec_id", "embedding")
    return ann.search(rows, rows.filter("vec_id % 20 = 0"), ann.fit(rows))


def op5_quality_bayes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.judge(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"), F.col("source"), F.col("lang"))


def op6_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"), vocabulary("byte_bpe_50k.json"))


def op7_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.near_components(table(spark, sf_dir, "documents"))


def mix_weight(node: tuple, supply: float) -> float:
    """Production weights: domains by the square root of their tokens, languages by the power 0.7, sources alike."""
    return supply ** {1: 0.5, 2: 0.7}.get(len(node), 0.0)


def op8_hierarchical_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.select(table(spark, sf_dir, "documents"), total_share=1.0, weight=mix_weight, max_epochs=4)


def op9_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    groups = exact_dedup.exact_groups(table(spark, sf_dir, "documents"), digest_all=True)
    return groups.select("doc_id", "keep_id", "group_size", "kept", groups["sha256"].alias("text_sha256"))


def op10_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_count.count_tokens(table(spark, sf_dir, "documents"), vocabulary("word_bpe_49k.json"))


QUERIES = {f.__name__: f for f in (op1_toxicity_counterfactual, op2_pii_boosted, op3_attention_scores, op4_learned_partitions, op5_quality_bayes, op6_best_fit_packing, op7_ngram_join, op8_hierarchical_mix, op9_exact_dedup, op10_token_counts)}
ORACLES = {"op9_exact_dedup": exact_dedup.ORACLE}
