"""From raw documents to token ids: five stages, each over all that its predecessor kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from graphfold.llm import langid, line_dedup, mixing, ngram_join, piece_codec
from graphfold.llm.common import Scratch


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows whose language is identified; null texts and texts without a letter go, whole rows stay as they are."""
    return langid.known_language(docs)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows with their kept lines only; one that had lines and keeps none goes, one without lines stays."""
    return line_dedup.documents_with_own_lines(docs)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of linked documents the one of smallest doc_id, and of repeated rows one; texts without words stay."""
    return ngram_join.keep_one(docs)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows as often as the mix takes them, whole; a null source is a source of its own, documents without words stay once."""
    return mixing.mixed_documents(docs)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 of every row, repeated ones each; a null text counts as empty."""
    # the spans are made here too; their hash is no column of the pipeline's result
    return piece_codec.digest(docs).drop("spans_sha256")


STAGES = [("language_id", language), ("line_dedup", lines), ("ngram_jaccard_join", near_copies), ("source_mix", mix), ("sentencepiece", tokens)]

#: No SQL states a trained network, min-hashes or a tokenizer; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages in turn over documents, each written and read again; an empty table gives no rows."""
    docs, scratch = spark.read.parquet(f"{sf_dir}/documents.parquet"), Scratch(spark)
    for _, stage in STAGES:
        docs = scratch.cut(stage(spark, docs, sf_dir))
    return docs
