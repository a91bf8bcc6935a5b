"""A training-data pipeline of five stages over ``documents``.

Each stage takes (spark, docs, sf_dir) and works on all that its predecessor kept; ``run`` writes each
stage's rows as Parquet in the shared folder and reads them again for the next one.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from placegraph.llm import line_dedup, ngram_join, packing, quality, secrets
from placegraph.llm.queries import tokenizer_path
from placegraph.llm.tables import table
from placegraph.session import Scratch, ship


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality rules reject go."""
    ship(spark)
    return quality.keep_good(docs)


def line_dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that repeat an earlier one, nearly or exactly, go; so do documents that lose all their lines."""
    ship(spark)
    return line_dedup.without_repeated_lines(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near copies stays, the one with the smallest id."""
    ship(spark)
    return ngram_join.keep_one_of_each(docs)


def secret_scan(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets are masked; all documents stay."""
    ship(spark)
    return secrets.without_secrets(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sequences of at most 2048 tokens, one row for each piece."""
    ship(spark)
    return packing.packed(docs, tokenizer_path("word_bpe_49k.json"), "word", end_id=1)


STAGES = [("quality_rules", quality_rules), ("line_dedup", line_dedup_stage), ("ngram_jaccard_join", near_duplicates), ("secret_scan", secret_scan), ("packing", pack)]

#: SQL can't express the stages with tokenizers, novelty and edit distance; tests hold each against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The rows of the last stage."""
    docs, scratch = table(spark, sf_dir, "documents"), Scratch(spark)
    for _, stage in STAGES[:-1]:
        before, docs = docs, scratch.keep(stage(spark, docs, sf_dir))
        scratch.free(before)
    return STAGES[-1][1](spark, docs, sf_dir)
