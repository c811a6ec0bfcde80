"""Queries of the training-data operators: each applies its operator to its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from blockvar.llm import flac, html_text, language_id, line_dedup, ngram_jaccard, packing, piece_transducer, quality_rules, suffix_array, warc
from blockvar.llm.common import table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_suffix_array": lambda spark, sf_dir: suffix_array.remove_repeats(table(spark, sf_dir, "documents"), keep="digest"),
    "op2_line_dedup": lambda spark, sf_dir: line_dedup.remove_line_runs(table(spark, sf_dir, "documents"), keep="digest"),
    "op3_ngram_jaccard": lambda spark, sf_dir: ngram_jaccard.jaccard_table(table(spark, sf_dir, "documents")),
    "op4_flac": lambda spark, sf_dir: flac.media_table(table(spark, sf_dir, "documents")),
    "op5_sentencepiece": lambda spark, sf_dir: piece_transducer.piece_table(table(spark, sf_dir, "documents")),
    "op6_html_text": lambda spark, sf_dir: html_text.text_table(table(spark, sf_dir, "pages")),
    "op7_quality_rules": lambda spark, sf_dir: quality_rules.quality_rules(table(spark, sf_dir, "documents")),
    "op8_language_id": lambda spark, sf_dir: language_id.language_table(table(spark, sf_dir, "documents")),
    "op9_warc": lambda spark, sf_dir: warc.warc_table(table(spark, sf_dir, "pages")),
    "op10_packing": lambda spark, sf_dir: packing.pack_documents(table(spark, sf_dir, "documents")),
}

ORACLES: dict[str, str] = {"op2_line_dedup": line_dedup.ORACLE_SQL, "op7_quality_rules": quality_rules.ORACLE_SQL, "op9_warc": warc.ORACLE_SQL}
