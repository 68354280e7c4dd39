"""The registered queries of the training-data operators and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .simhash import near_duplicates

    return near_duplicates(_table(spark, sf_dir, "documents"))


def op2_pii_pseudonyms(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's text with pseudonyms, and how many of each kind it got."""
    from .pseudonyms import KINDS, pseudonymise_texts, session_key

    done = pseudonymise_texts(_table(spark, sf_dir, "documents").select("doc_id", "text"), session_key(spark), count_col="counts")
    tallies = [F.coalesce(F.col("counts")[k], F.lit(0)).cast("long").alias(f"n_{k}") for k in KINDS]
    return done.select("doc_id", "text", *tallies)


def op3_url_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .urlrules import judge_urls, label_urls, mine_rules

    pages = _table(spark, sf_dir, "pages")
    return judge_urls(pages, mine_rules(label_urls(pages)))


def op4_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The documents that hold a benchmark item, with where and how closely."""
    from .decontaminate import find_leaks

    return find_leaks(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))


def op5_embedding_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .itq import near_vectors

    return near_vectors(_table(spark, sf_dir, "embeddings"))


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .toxicity import fit_toxicity, score_toxicity

    docs = _table(spark, sf_dir, "documents")
    return score_toxicity(docs, fit_toxicity(docs, _table(spark, sf_dir, "labels")))


def op7_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .secrets import digests, fit_secrets, scan_secrets

    docs = _table(spark, sf_dir, "documents")
    return digests(scan_secrets(docs, fit_secrets(docs, _table(spark, sf_dir, "labels"))))


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .gbdt import fit_quality, held_out, score_quality

    docs = _table(spark, sf_dir, "documents")
    scored = score_quality(docs, fit_quality(docs, _table(spark, sf_dir, "labels")))
    return scored.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"))


def op9_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .chat import HOSTILE, digests, format_conversations

    rows = _table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    extra = spark.sql(
        "SELECT * FROM VALUES " + ", ".join(f"({c}L, {t}L, '{r}', r'{x}')" for c, t, r, x in HOSTILE) + " AS v(conv_id, turn, role, text)"
    )
    return digests(format_conversations(rows.unionByName(extra)))


def op10_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ids of every text, their count, and whether they decode to the text again."""
    from .pieces import encode_texts

    return encode_texts(_table(spark, sf_dir, "documents"))


QUERIES = {
    f.__name__: f
    for f in (
        op1_simhash_near_dedup, op2_pii_pseudonyms, op3_url_rules, op4_benchmark_decontamination,
        op5_embedding_near_dedup, op6_toxicity, op7_secret_scan, op8_quality, op9_chat_format, op10_sentencepiece,
    )
}


def _oracles() -> dict[str, str]:
    from .chat import ORACLE as chat

    return {"op9_chat_format": chat}


ORACLES: dict[str, str] = _oracles()
