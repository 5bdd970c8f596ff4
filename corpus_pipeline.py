"""The corpus pipeline: quality, line dedup, near-dedup, decontamination, tokens. Part of the subpackage llm."""

from __future__ import annotations

from deepsample import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from deepsample.llm import bpe, common, decontaminate, linededup, quality, shingledup


def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier, fitted on the labels, does not reject."""
    return quality.keep_good(docs, quality.train(docs, common.table(spark, sf_dir, "labels")))


def cut_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return linededup.dedup(docs).drop("__n_lines", "__n_removed")


def keep_one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts count as copies if their SimHash fingerprints differ in at most two bits, as in the query op2_ and by its BK-trees, or if their
    five-word shingles have a Jaccard similarity of at least 0.8, by parity maps in shards of shared shingles.
    """
    return shingledup.keep_one(docs)


def drop_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate.keep_clean(docs, common.table(spark, sf_dir, "benchmark"))


def to_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, ids and the digests of ids and of the bytes they decode to.

    Written here, where batches are bounded, as the caller's session may hold 10,000 texts and their ids at once.
    """
    vocabulary, pattern = _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN
    return common.materialize(bpe.tokens(docs, vocabulary, pattern), "tokens")


STAGES = [
    ("quality_classifier", keep_good),
    ("line_dedup", cut_repeated_lines),
    ("simhash_near_dedup", keep_one_of_each),
    ("benchmark_decontamination", drop_leaks),
    ("byte_level_bpe", to_tokens),
]

#: The classifier and the fingerprints cannot be put in SQL; tests/llm holds every stage against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, kept = common.table(spark, sf_dir, "documents"), None
    for number, (name, stage) in enumerate(STAGES):
        before = common.written()
        docs = stage(spark, docs, sf_dir)
        if number < len(STAGES) - 1:
            read, docs = kept, common.materialize(docs, name)
            # What the stage wrote for itself, and what it read, is needed no more.
            common.sweep(spark, before, docs)
            if read is not None:
                common.discard(read)
            kept = docs
    return docs
