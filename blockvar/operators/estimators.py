"""Moments of blocks and their medians."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockvar.operators.sampling import SAMPLE

#: Attributes of one aggregate; wider ones leave generated code behind.
WIDTH = 64


def block_moments(blocks: DataFrame, attrs: list[str]) -> DataFrame:
    """run, round, block, b, kept, visited, and m_i, v_i, n_i for the i-th attribute: mean, unbiased variance, rows that are not null."""
    aggregates = [F.count("*").alias("kept"), ((F.max("chunk") + 1) * F.col("b")).alias("visited")]
    for i, a in enumerate(attrs):
        aggregates += [F.avg(a).alias(f"m_{i}"), F.var_samp(a).alias(f"v_{i}"), F.count(a).alias(f"n_{i}")]
    return blocks.groupBy(*SAMPLE, "b").agg(*aggregates)


def median_of_blocks(moments: DataFrame, attrs: list[str]) -> DataFrame:
    """run, round, b, attr: medians of block variances and means, rows of the smallest block, blocks, rows visited.

    Moments are unpivoted first, so one plan serves any number of attributes.
    """
    rows = F.explode(F.array(*[F.struct(F.lit(a).alias("attr"), F.col(f"m_{i}").alias("mean"), F.col(f"v_{i}").alias("variance"), F.col(f"n_{i}").alias("n")) for i, a in enumerate(attrs)]))
    long = moments.select("run", "round", "b", "kept", "visited", rows.alias("x")).select("run", "round", "b", "kept", "visited", "x.*")
    return long.groupBy("run", "round", "b", "attr").agg(
        F.percentile("variance", 0.5).alias("median"), F.percentile("mean", 0.5).alias("mean"), F.min("n").alias("rows"), F.count("*").alias("blocks"), F.min("kept").alias("least_kept"), F.sum("visited").alias("visited")
    )
