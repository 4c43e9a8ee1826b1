"""A training corpus from documents in five stages; each is written as Parquet and read again by the next.

1. quality: documents that the base rules or the robust outlier test reject go.
2. lines: common blocks of lines go from the later document; a document of which no word is left goes.
3. near: of documents whose sets of 5-word shingles are linked by a similarity of 0.8, one stays.
4. mix: every document as often as the mix of the sources takes it.
5. pack: token sequences of at most 2048.

Every stage takes nulls in any column, empty and very long texts, ties, repeated rows, no rows at all, and other columns, whatever
their names but for those that begin with two underscores; each function says what becomes of them.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from kbforge.llm import linededup, mixing, nearsets, packing, quality
from kbforge.llm.tables import word_count, written


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents that pass the quality rules, as they are, with all their columns.

    A null or short text fails; a null lang or source is a group of its own; equal rows share a verdict."""
    return quality.filtered(docs)


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents less the common blocks that an earlier one has, and less those with nothing of their own.

    Rows without id come after the others; rows that repeat id and text share their fate; a null text stays."""
    kept = linededup.without_common_blocks(docs)
    return kept.where((F.col("n_deleted") == 0) | (word_count(F.col("text")) > 0)).select(*docs.columns)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, that of the smallest id, of each linked group.

    Empty and null texts link with nothing; of rows that repeat an id and a text one stays; rows without id stay."""
    return nearsets.one_of_each(docs, 5, 80, 100)


def source_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents, each as often as the mix takes it.

    Documents without words are never taken; a null source is a source; rows that repeat are documents of their own."""
    return mixing.mixed(docs)


def best_fit(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Where each piece of each document lies in the packed sequences.

    A null or empty text would be one end; rows that repeat are packed each."""
    return packing.pack(docs)


STAGES = [("quality_rules", quality_rules), ("line_dedup", line_dedup), ("near_duplicates", near_duplicates), ("source_mix", source_mix), ("best_fit", best_fit)]

#: The estimates, the mix and the packing can't be said in SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last stage's rows over the documents of sf_dir."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), spark)
    return docs
