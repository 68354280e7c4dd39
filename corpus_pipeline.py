"""The corpus pipeline: five stages over `documents`, each written and read again.

Each stage takes (spark, docs, sf_dir) and works on all rows its predecessor kept.  All
take null, empty and very long texts (null counts as empty), repeated rows and ids (the
near-duplicate stage keeps one row for an id, and all rows whose id is null), empty tables,
and extra columns, which they pass on; the last replaces own columns of its names.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sketchsim.llm.common import forget, written
from sketchsim.llm.decontaminate import keep_clean
from sketchsim.llm.gbdt import fit_quality, keep_good
from sketchsim.llm.pieces import encode_texts_beside
from sketchsim.llm.pseudonyms import pseudonymise_texts, session_key
from sketchsim.llm.simhash import keep_one_similar


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier scores 0.7 or more."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    return keep_good(docs, fit_quality(docs, labels), 0.7)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the smallest id of each group whose five-word shingles are
    linked by a similarity of 0.8 or more."""
    return keep_one_similar(docs, similarity=0.8, words_per_shingle=5)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no passage of the benchmark."""
    return keep_clean(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def pseudonyms(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, personal data in their texts replaced by pseudonyms, and n_chars
    counted anew."""
    done = pseudonymise_texts(docs, session_key(spark))
    return done.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else done


def pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents with piece ids, their count and the outcome of the round trip."""
    return encode_texts_beside(docs)


STAGES = [
    ("quality", quality),
    ("near_dedup", near_dedup),
    ("decontaminate", decontaminate),
    ("pseudonyms", pseudonyms),
    ("pieces", pieces),
]

#: No SQL can express the classifier, so the whole is tested against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES[:-1]:
        made = stage(spark, docs, sf_dir)
        kept = written(made)
        forget(made)  # what the stage still read, and the stage before
        forget(docs)
        docs = kept
    return STAGES[-1][1](spark, docs, sf_dir)
