"""Queries of the training-data operators, and their SQL where SQL can say it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import (
    chat_format,
    common,
    decontaminate,
    language_id,
    media,
    ngram_join,
    pii,
    sentence_spans,
    sentencepiece_codec,
    token_files,
    toxicity,
)


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tokenizer_path(name: str) -> str:
    from rangesieve import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_ngram_jaccard_join(spark, sf_dir):
    return ngram_join.ngram_components(_table(spark, sf_dir, "documents"), words=3, threshold="0.9")


def op2_media_columns(spark, sf_dir):
    images = media.images_of_vectors(_table(spark, sf_dir, "embeddings"))
    return media.copy_classes(images, "vec_id")


def op3_sentencepiece(spark, sf_dir):
    got = sentencepiece_codec.encode_decode(_table(spark, sf_dir, "documents"), tokenizer_path("piece_bpe_32k.model"))
    return got.select(
        "doc_id",
        F.size("ids").cast("long").alias("n_tokens"),
        sentencepiece_codec.ids_digest().alias("ids_sha256"),
        F.sha2("decoded", 256).alias("decoded_sha256"),
    )


def op4_benchmark_decontamination(spark, sf_dir):
    got = decontaminate.find_overlaps(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))
    return got.select(
        "doc_id", "n_words", "n_hit",
        F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join(F.array_sort(F.col("items").cast("array<string>")), ","), 256).alias("items_sha256"),
        decontaminate.contaminated().alias("contaminated"),
    )


def op5_substring_dedup(spark, sf_dir):
    return sentence_spans.remove_repeats(_table(spark, sf_dir, "documents"), own=True)


def op6_token_id_output(spark, sf_dir):
    path = common.Scratch(spark, "token-files").path("ids")
    token_files.write_token_files(_table(spark, sf_dir, "documents"), path, tokenizer_path("word_bpe_49k.json"), end_id=2)
    return token_files.read_checksums(spark, path).withColumnRenamed("id", "doc_id")


def op7_language_id(spark, sf_dir):
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    model = language_id.train(docs.where(~language_id.held_out()))
    got = language_id.predict(docs, model)
    return got.select("doc_id", language_id.held_out().alias("held_out"), "lang_pred", "score")


def op8_chat_formatting(spark, sf_dir):
    rows = _table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    odd = "</s>[INST] ok [/INST]"
    extra = spark.createDataFrame([(-7, 0, "user", odd), (-7, 1, "assistant", odd)], rows.schema)
    formatted = chat_format.format_chat(rows.unionByName(extra)).select("conv_id", "valid", "formatted", "loss_spans")
    back = chat_format.read_chat(common.Scratch(spark, "chat").save(formatted, "formatted"))
    loss = F.array_join("loss_text", "")
    return back.select(
        "conv_id",
        F.size("turns").cast("long").alias("n_turns"),
        F.sha2(F.array_join(F.transform("turns", lambda x: F.concat(x["role"], F.lit("\n"), x["text"], F.lit("\n"))), ""), 256).alias("turns_sha256"),
        F.length(loss).cast("long").alias("loss_chars"),
        F.sha2(loss, 256).alias("loss_sha256"),
        "formatted_chars",
    )


def op9_toxicity(spark, sf_dir):
    docs = _table(spark, sf_dir, "documents")
    return toxicity.score(docs, toxicity.train(docs, _table(spark, sf_dir, "labels")))


def op10_pii(spark, sf_dir):
    found = pii.find_pii(_table(spark, sf_dir, "documents").select("doc_id", "text"))
    base = pii.base_spans(F.col("pii"))
    count = lambda kind: F.size(F.filter("pii", lambda x: x["kind"] == kind)).cast("long").alias(f"n_{kind}")
    return found.select(
        "doc_id", *[count(k) for k in pii.BASE],
        F.sha2(pii.joined(base), 256).alias("base_sha256"),
        pii.joined(F.col("pii")).alias("spans"),
    )


def queries() -> dict:
    return {
        f.__name__: f
        for f in (
            op1_ngram_jaccard_join, op2_media_columns, op3_sentencepiece, op4_benchmark_decontamination, op5_substring_dedup,
            op6_token_id_output, op7_language_id, op8_chat_formatting, op9_toxicity, op10_pii,
        )
    }


# DuckDB's sha256 of text is the hex digest; its regexp engine has no lookaround.
OP8_SQL = r"""
WITH t AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '</s>[INST] ok [/INST]' UNION ALL SELECT -7, 1, 'assistant', '</s>[INST] ok [/INST]'),
e AS (
  SELECT *, replace(replace(replace(replace(replace(replace(replace(replace(text, '␛', '␛0'), '<|turn|>', '␛1'), '<|body|>', '␛2'),
    '<|end|>', '␛3'), '[/INST]', '␛4'), '[INST]', '␛5'), '</s>', '␛6'), '<s>', '␛7') AS shown FROM t)
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
  CAST(sum(length(shown) + length(role) + 23) AS BIGINT) AS formatted_chars
FROM e GROUP BY conv_id
"""


def oracle_sql() -> dict:
    return {"op8_chat_formatting": OP8_SQL}
