"""From raw documents to packed sequences: each stage works on all that the one before it kept.

Stages are written as Parquet and read again between each other. All but the last return the columns of documents.
Language identification drops texts without letters and those that score below the lowest hundredth of held-out documents; line dedup deletes
later copies of line runs; the similarity join keeps the least document of each class of near copies; the suffix array
cuts byte strings that a smaller document holds; packing returns pieces of token sequences.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from blockvar.llm.common import materialise, table
from blockvar.llm.language_id import keep_identified
from blockvar.llm.line_dedup import remove_line_runs_from
from blockvar.llm.ngram_jaccard import keep_one_of_each
from blockvar.llm.packing import pack_documents
from blockvar.llm.suffix_array import remove_repeats_from

Stage = Callable[[SparkSession, DataFrame, str], DataFrame]


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return keep_identified(docs)


def deduplicate_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return remove_line_runs_from(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return keep_one_of_each(docs)


def cut_repeated_strings(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return remove_repeats_from(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pack_documents(docs)


STAGES: list[tuple[str, Stage]] = [
    ("language_id", identify_language),
    ("line_dedup", deduplicate_lines),
    ("ngram_jaccard", drop_near_copies),
    ("suffix_array", cut_repeated_strings),
    ("packing", pack),
]

#: Trained weights, min-hashes and token ids have no SQL form; tests compare the stages with brute force.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
