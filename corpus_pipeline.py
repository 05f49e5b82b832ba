"""Corpus pipeline: toxicity, near-duplicates, decontamination, personal data, tokens.

The stages share executors for long, so each cuts the session's Arrow batches small (`common.small_batches`).

Every stage takes (spark, docs, sf_dir) and works on all rows its predecessor kept; all but the
last return the columns of documents. Null ids and ids on several texts are no trouble: every stage
judges a row by its own text. Null, empty and blank texts pass all stages unchanged (tokens: none). run() writes each stage as Parquet in the shared scratch
folder and reads it again, so a lost executor costs part of one stage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rangesieve.llm import common, decontaminate, ngram_join, pii, sentencepiece_codec, toxicity
from rangesieve.llm.queries import tokenizer_path

CACHE_WORDS = 100_000


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Removes the documents that the ordinal model rejects."""
    common.small_batches(spark)
    return toxicity.drop_toxic(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the least doc_id of each group: five-word shingles, Jaccard similarity of 0.8 or more."""
    common.small_batches(spark)
    return ngram_join.keep_one(docs, words=5, threshold="0.8")


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Removes documents of which a twentieth of the words or more is benchmark text."""
    common.small_batches(spark)
    return decontaminate.drop_contaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def redact_pii(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replaces personal data in the texts; n_chars, where there is such a column, follows (null text: null)."""
    common.small_batches(spark)
    out = pii.redact(docs)
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))
    return out.select(docs.columns)


def tokenize(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every document that is left, and the digest of the text that they decode to."""
    common.small_batches(spark)
    got = sentencepiece_codec.encode_decode(docs, tokenizer_path("piece_bpe_32k.model"), cache_words=CACHE_WORDS)
    return got.select("doc_id", F.size("ids").cast("long").alias("n_tokens"), "ids", F.sha2("decoded", 256).alias("decoded_sha256"))


STAGES = [
    ("toxicity", drop_toxic),
    ("ngram_jaccard_join", drop_near_duplicates),
    ("benchmark_decontamination", drop_contaminated),
    ("pii", redact_pii),
    ("sentencepiece", tokenize),
]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch = common.Scratch(spark, "pipeline")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = scratch.save(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
