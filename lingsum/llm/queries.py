"""The registered queries of this folder, thin wrappers over its operators, and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lingsum.llm.common import fold, table


def op1_exact_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    from lingsum.llm.vectors import exact_top

    return exact_top(table(spark, sf_dir, "embeddings"), every=20, k=20)


def op2_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    from lingsum.llm.langid import fit, identify

    docs = table(spark, sf_dir, "documents")
    held = fold("doc_id", 5) == 0
    trees = fit(docs.where(~held), key=F.col("doc_id"))
    return identify(docs.withColumn("held_out", held), trees, ["doc_id", "held_out"])


def op3_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from lingsum.llm.neardup import near_duplicates

    return near_duplicates(table(spark, sf_dir, "documents"), width=2)


def op4_contextual_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    from lingsum.llm.pii import digest

    return digest(table(spark, sf_dir, "documents"))


def op5_nearest_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    from lingsum.llm.vectors import nearest

    return nearest(table(spark, sf_dir, "embeddings"), every=100, k=10)


def op6_pitman_yor_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    from lingsum.llm.hpylm import score_documents

    return score_documents(table(spark, sf_dir, "documents"))


def op7_hash_tree_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    from lingsum.llm.sharding import place

    return place(table(spark, sf_dir, "documents"), shards=24)


def op8_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    from lingsum.llm.mixing import mix_digest

    return mix_digest(table(spark, sf_dir, "documents"))


def op9_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from lingsum import _tokenizer_assets

    from lingsum.llm.bpe import digests

    return digests(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from lingsum.llm.toxicity import fit, score

    docs = table(spark, sf_dir, "documents")
    held = fold("doc_id", 5) == 0
    model = fit(docs.where(~held), table(spark, sf_dir, "labels").where(~held))
    return score(docs.withColumn("held_out", held), model, ["doc_id", "held_out"])


def sharding_placement(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What SQL can say of op7: all of it but the texts' checksums."""
    return op7_hash_tree_sharding(spark, sf_dir).drop("text_crc32")


def personal_data_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What SQL can say of op4: the counts of base matches."""
    return op4_contextual_pii(spark, sf_dir).select("doc_id", "n_email", "n_ip", "n_card", "n_phone")


def queries() -> dict:
    return {f.__name__: f for f in (op1_exact_top_k, op2_language_id, op3_minhash_near_dedup, op4_contextual_pii, op5_nearest_neighbours, op6_pitman_yor_lm, op7_hash_tree_sharding, op8_mix_sources, op9_byte_bpe, op10_toxicity, sharding_placement, personal_data_counts)}


def oracle_sql() -> dict[str, str]:
    from lingsum.llm.sql import oracle_sql as sql

    return sql()
