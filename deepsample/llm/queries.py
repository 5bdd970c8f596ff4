"""The registered queries of the corpus operators: production parameters over whole tables."""

from __future__ import annotations

from collections.abc import Callable

from deepsample import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

import corpus_pipeline

from . import ann, bpe, chat, decontaminate, html, langid, linededup, quality, simhash, tokenfile
from .common import fresh_path, materialize, note, table


def op1_adaptive_dimension_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ann.search(table(spark, sf_dir, "embeddings"))


def op2_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_dups(table(spark, sf_dir, "documents"))


def op3_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html.main_text(table(spark, sf_dir, "pages"))


def op4_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return quality.score(docs, quality.train(docs, table(spark, sf_dir, "labels")))


def op5_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return linededup.report(table(spark, sf_dir, "documents"))


def op6_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = note(spark, fresh_path(spark, "token-files"))
    tokenfile.write(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"), path)
    return tokenfile.checksums(spark, path)


def op7_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op8_byte_level_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    vocabulary, pattern = _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN
    return bpe.digests(bpe.encode(table(spark, sf_dir, "documents"), vocabulary, pattern), vocabulary, pattern)


def op9_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return langid.predict(docs, langid.train(docs))


def op10_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    probe = spark.createDataFrame([(-7, 0, "user", chat.PROBE), (-7, 1, "assistant", chat.PROBE)], "conv_id long, turn long, role string, text string")
    vocabulary, pattern = _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN
    written = materialize(chat.format_conversations(rows.unionByName(probe), vocabulary, pattern), "chat")
    return chat.digests(written, vocabulary, pattern)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_adaptive_dimension_scan": op1_adaptive_dimension_scan,
    "op2_simhash_near_dedup": op2_simhash_near_dedup,
    "op3_html_extraction": op3_html_extraction,
    "op4_quality_classifier": op4_quality_classifier,
    "op5_line_dedup": op5_line_dedup,
    "op6_token_files": op6_token_files,
    "op7_benchmark_decontamination": op7_benchmark_decontamination,
    "op8_byte_level_bpe": op8_byte_level_bpe,
    "op9_language_id": op9_language_id,
    "op10_chat_formatting": op10_chat_formatting,
    "pipeline": corpus_pipeline.run,
}

ORACLES: dict[str, str] = {"op5_line_dedup": linededup.REPORT_SQL, "op10_chat_formatting": chat.DIGESTS_SQL}
if corpus_pipeline.ORACLE_SQL:
    ORACLES["pipeline"] = corpus_pipeline.ORACLE_SQL
