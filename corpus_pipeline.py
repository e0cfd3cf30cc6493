"""A corpus pipeline: language ID, near-duplicate removal, redaction, mixing, encoding.

Each stage takes (spark, docs, sf_dir), works on all rows its predecessor kept and
returns the columns of documents; the last returns token ids. run() applies them to
the documents table. SQL cannot express the trained network, so ORACLE_SQL is None and
tests compare the stages with brute force.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treelake.llm import byte_bpe, language_id, minhash, mixing, secrets
from treelake.llm.common import free_name

#: Least mean probability of a kept document's language; lower ones, and texts without a letter, go.
MIN_SCORE = 0.3


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop texts without a letter or without a clear language; learn from all labelled rows."""
    net = language_id.train(docs)
    label, score = free_name(docs, "lang_pred"), free_name(docs, "score")
    found = language_id.predict(docs, net, label=label, score=score)
    return found.where((F.col(label) != language_id.UNKNOWN) & (F.col(score) >= MIN_SCORE)).select(*docs.columns)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep one document of each group of five-word shingle sets at similarity 0.8 or more."""
    return minhash.keep_one(docs, settings=minhash.Settings(shingle=5, percent=80, bands=30, rows=4))


def redact_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replace secrets in the texts by their kind; n_chars follows."""
    clean = secrets.redact(docs)
    return clean.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else clean


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeat documents towards the target weights of their sources and shuffle them."""
    mixed = mixing.poisson_mix(docs, copy=free_name(docs, "copy"), shuffle_key=free_name(docs, "shuffle_key"))
    return mixed.select(*docs.columns)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every text."""
    encoded = byte_bpe.encode_documents(docs)
    return encoded.select("doc_id", F.size("ids").cast("long").alias("n_tokens"), "ids")


STAGES = [
    ("language_id", identify_language),
    ("minhash_near_dedup", drop_near_duplicates),
    ("secret_scan", redact_secrets),
    ("poisson_mixing", mix_sources),
    ("byte_bpe", encode),
]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES:
        docs = stage(spark, docs, sf_dir)
    return docs
