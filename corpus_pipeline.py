"""From raw documents to tokens of a cleaned, deduplicated, masked and mixed corpus.

Stages: documents judged toxic go; of each group of near duplicates (five-word shingles,
similarity 0.8) the one of smallest id stays; personal data are masked; sources are mixed to target
weights; texts are encoded as byte-level BPE and decoded again.  All but the last return the columns
of documents.

Defined cases: null and empty texts are never judged toxic for that alone and pass through; rows
with a null id are kept as they are no one's copy; rows that repeat an id stay once if their text is the same.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lingsum.llm import bpe, mixing, neardup, pii, toxicity
from lingsum.llm.common import table
from lingsum.plans.ship import ensure_workers


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ensure_workers(spark)
    model = toxicity.fit(docs, table(spark, sf_dir, "labels"))
    # names that no column of a corpus has
    judged = toxicity.score(docs, model, docs.columns, score_as="_toxic_score", predicted_as="_toxic_predicted")
    return judged.where("_toxic_predicted = 0").select(*docs.columns)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ensure_workers(spark)
    judged = neardup.near_duplicates(docs, width=5, percent=80)
    gone = judged.where(F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.max("kept").alias("kept"), F.count("*").alias("rows"))
    kept = docs.join(gone.where(~F.col("kept")).select("doc_id"), "doc_id", "left_anti").select(*docs.columns)
    repeated = gone.where("kept and rows > 1").select("doc_id")
    if repeated.isEmpty():
        return kept
    once = kept.join(repeated, "doc_id", "left_semi").select(*docs.columns).dropDuplicates(["doc_id", "text"])
    return kept.join(repeated, "doc_id", "left_anti").select(*docs.columns).unionByName(once)


def mask_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pii.mask(docs).withColumn("n_chars", F.length("text").cast("long")).select(*docs.columns)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mix(docs)


def encode_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    from lingsum import _tokenizer_assets

    ensure_workers(spark)
    return bpe.digests(docs, _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN, keep=("lang", "source"), with_ids=True)


STAGES = [
    ("toxicity", drop_toxic),
    ("near_dedup", drop_near_copies),
    ("pii", mask_personal_data),
    ("mixing", mix_sources),
    ("bpe", encode_tokens),
]

#: Trained models and 64-bit hashes have no SQL twin; stages are tested against brute force.
ORACLE_SQL = None


def shared_folder(spark: SparkSession) -> str:
    """The folder that ``spark.checkpoint.dir`` names; without one, the warehouse if the session runs on one machine."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if folder is None and not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    return folder or spark.conf.get("spark.sql.warehouse.dir")


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Apply all stages to documents; between stages the table is written and read again."""
    docs = table(spark, sf_dir, "documents")
    folder = f"{shared_folder(spark)}/pipeline-{uuid.uuid4().hex}"
    for name, stage in STAGES[:-1]:
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{name}")
        docs = spark.read.parquet(f"{folder}/{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
