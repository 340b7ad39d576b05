"""A training corpus from raw documents: clean, unique, uncontaminated, without secrets, packed into sequences.

Every stage takes (spark, docs, sf_dir) and returns a DataFrame; run() writes each result as Parquet to the shared
folder and reads it back as the next stage's docs. All but the last keep the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rangedraw.llm import decontaminate, near_dedup, packing, secrets, toxicity
from rangedraw.llm.tokens import vocabulary_path
from rangedraw.session import free_names, stored, table

def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Without the documents that the classifier rejects; it learns from the labelled rows of sf_dir."""
    model = toxicity.fit(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
    return toxicity.without_toxic(docs, model)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates stays: the smallest doc_id. Rows with a null doc_id all stay."""
    kept = near_dedup.near_duplicates(docs).filter("kept and doc_id is not null").select("doc_id").distinct()
    return docs.join(kept, "doc_id", "left_semi").unionByName(docs.filter("doc_id is null")).select(*docs.columns)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Without the documents that hold benchmark passages beyond the limit."""
    found = decontaminate.contamination(docs, table(spark, sf_dir, "benchmark"), keep_key=True).filter("contaminated")
    key, d, k = free_names(docs.columns, "text_key", "bad_id", "bad_key")
    bad = found.select(F.col("doc_id").alias(d), F.col("text_key").alias(k)).distinct()
    keyed = docs.withColumn(key, F.xxhash64("text"))
    return keyed.join(bad, F.col("doc_id").eqNullSafe(F.col(d)) & (F.col(key) == F.col(k)), "left_anti").select(*docs.columns)


def redact_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every secret in a text is replaced by a mark; n_chars follows."""
    return secrets.redact(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sequences of at most 1024 tokens: every piece with its ids and its place."""
    return packing.pack_documents(docs, vocabulary_path("byte_bpe_50k.json"), 1024, 0)


STAGES = [
    ("toxicity", drop_toxic),
    ("near_dedup", drop_near_duplicates),
    ("decontamination", drop_contaminated),
    ("secret_scan", redact_secrets),
    ("packing", pack),
]

#: Learnt scores and tokenizers are beyond SQL; tests/llm/test_pipeline.py compares every stage with brute force instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
