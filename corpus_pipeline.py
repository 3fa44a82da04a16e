"""Corpus pipeline: toxicity, near-dedup, secrets, mixing, packing.

Each stage takes (spark, docs, sf_dir), works on all rows its predecessor kept and returns
a DataFrame; run() writes each result as Parquet and reads it back for the next stage. All
but the last stage return the columns of ``docs``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from multisieve.llm import minhash, mixing, packing, secrets, toxicity
from multisieve.llm.common import Scratch, load
from multisieve.llm.queries import LANGUAGE_WEIGHTS, tokenizer_path


def without_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that the toxicity chain does not reject."""
    scored = toxicity.score_toxicity(docs, load(spark, sf_dir, "labels"), keep=docs.columns)
    return scored.filter(~F.col("toxic")).select(*(F.col(f"`{c}`") for c in docs.columns))


def without_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of near duplicates: of the smallest doc_id, and of one of its texts.

    Texts without words are in no group and all stay. Of rows that repeat a doc_id and a
    text one stays.
    """
    kept = minhash.representatives(docs).select(F.col("doc_id").alias("kept_id"), F.col("text_key").alias("kept_key"))
    same = F.col("doc_id").cast("long").eqNullSafe(F.col("kept_id")) & (F.col("near__key") == F.col("kept_key"))
    rows = docs.withColumn("near__key", F.xxhash64("text")).join(kept, same, "left_semi")
    return rows.dropDuplicates(["doc_id", "near__key"]).select(*(F.col(f"`{c}`") for c in docs.columns))


def without_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All rows, with the spans of secrets replaced in their texts."""
    return secrets.redact(docs)


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows repeated as the target shares of languages ask; none goes."""
    return mixing.mixed_documents(docs, load(spark, sf_dir, "labels"), LANGUAGE_WEIGHTS)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token pieces with their place in sequences of 2048."""
    return packing.pack(docs, tokenizer_path())


STAGES = [
    ("toxicity", without_toxic),
    ("minhash_near_dedup", without_near_duplicates),
    ("secret_scan", without_secrets),
    ("source_mixing", mixed),
    ("best_fit_packing", packed),
]

#: Linear models, sketches and the tokenizer have no SQL form; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages one after another over the documents table."""
    scratch = Scratch(spark)
    docs = load(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        out = stage(spark, docs, sf_dir)
        docs = out if k == len(STAGES) - 1 else scratch.stash(out)
    return docs
