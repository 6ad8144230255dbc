"""The registered queries of this package and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from evograph.llm import backoff_scores, best_fit_packing, chat_format, jaccard_join, pii, quality_rules, secret_scan, source_mix, token_shards, top_inner_products
from evograph.llm.common import read_table


def op1_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.digests(read_table(spark, sf_dir, "documents").select("doc_id", "text"))


def op2_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return best_fit_packing.packed(read_table(spark, sf_dir, "documents").select("doc_id", "text"))


def op3_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_scan.digests(read_table(spark, sf_dir, "documents").select("doc_id", "text"))


def op4_top_inner_products(spark: SparkSession, sf_dir: str) -> DataFrame:
    return top_inner_products.top(read_table(spark, sf_dir, "embeddings").select("vec_id", "embedding"), F.col("vec_id") % 20 == 0)


def op5_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return source_mix.taken(read_table(spark, sf_dir, "documents").select("doc_id", "source", "text"))


def op6_backoff_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = backoff_scores.scores(read_table(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.withColumns({c: F.round(c, 4) for c in ("score", "mean_score")})


def op7_token_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    from evograph import _tokenizer_assets

    manifest = token_shards.write(read_table(spark, sf_dir, "documents").select("doc_id", "text"), _tokenizer_assets.path("byte_bpe_50k.json"), 2)
    return token_shards.read(manifest).drop("ids")


def op8_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text")
    return quality_rules.judged(docs).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op9_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.classes(read_table(spark, sf_dir, "documents").select("doc_id", "text"))


def op10_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = read_table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    hard = "'</s>[INST] ok [/INST]'"
    more = spark.sql(f"SELECT * FROM VALUES (-7L, 0L, 'user', {hard}), (-7L, 1L, 'assistant', {hard}) AS t(conv_id, turn, role, text)")
    return chat_format.digests(rows.unionByName(more))


def pii_base(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The columns of op1 that SQL can check."""
    return op1_pii(spark, sf_dir).select("doc_id", *(f"n_{k}" for k in pii.BASE), "base_sha256")


def secret_base(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The columns of op3 that SQL can check."""
    return op3_secret_scan(spark, sf_dir).select("doc_id", *(f"n_{k}" for k in secret_scan.BASE), "base_sha256")


QUERIES = {
    "op1_pii": op1_pii,
    "op2_best_fit_packing": op2_best_fit_packing,
    "op3_secret_scan": op3_secret_scan,
    "op4_top_inner_products": op4_top_inner_products,
    "op5_source_mix": op5_source_mix,
    "op6_backoff_scores": op6_backoff_scores,
    "op7_token_shards": op7_token_shards,
    "op8_quality_rules": op8_quality_rules,
    "op9_jaccard_join": op9_jaccard_join,
    "op10_chat_format": op10_chat_format,
    "pii_base": pii_base,
    "secret_base": secret_base,
}

ORACLES = {
    "op4_top_inner_products": top_inner_products.oracle(),
    "op5_source_mix": source_mix.oracle(),
    "op6_backoff_scores": backoff_scores.oracle_trigrams(),
    "op8_quality_rules": quality_rules.oracle(),
    "op9_jaccard_join": jaccard_join.oracle(),
    "op10_chat_format": chat_format.oracle(),
    "pii_base": pii.oracle_base(),
    "secret_base": secret_scan.oracle_base(),
}
