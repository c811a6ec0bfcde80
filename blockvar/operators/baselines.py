"""Exact answers, and the statistics that rivals on independent rows need."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from blockvar.functions.scale import without_nan
from blockvar.operators.estimators import WIDTH
from blockvar.sources.shared import materialise

#: Rows of a draw that one task may sort to find the first ones; beyond it they are found by counts of ranges.
SORTED_ROWS = 100_000


def exact_variance(df: DataFrame, attrs: list[str], where: str | None = None) -> DataFrame:
    """attr, n, variance (population) of the rows that satisfy a predicate: one pass, partial aggregates in each task. Nulls and NaNs do not count.

    More than ``WIDTH`` attributes are aggregated in several groups of columns of the same scan.
    """
    rows = df.where(where) if where else df
    parts = []
    for a in range(0, len(attrs), WIDTH):
        some = attrs[a : a + WIDTH]
        wide = rows.agg(*[f(without_nan(rows, c)).alias(f"{n}_{i}") for i, c in enumerate(some) for n, f in (("v", F.var_pop), ("n", F.count))])
        parts.append(wide.select(F.explode(F.array(*[F.struct(F.lit(c).alias("attr"), F.col(f"n_{i}").alias("n"), F.col(f"v_{i}").alias("variance")) for i, c in enumerate(some)])).alias("x")).select("x.*"))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def exact_topk(df: DataFrame, attrs: list[str], k: int, where: str | None = None) -> DataFrame:
    """rank, attr, variance of the k largest; ties by name."""
    best = exact_variance(df, attrs, where).orderBy(F.desc("variance"), "attr").limit(k)


    return best.select(F.row_number().over(Window.orderBy(F.desc("variance"), "attr")).alias("rank"), "attr", "variance")  # k rows


def row_sums(rows: DataFrame, attrs: list[str], m: int) -> DataFrame:
    """attr, m, sum_x, sum_x2, variance (unbiased), visited over the first ``m`` kept rows of a draw."""
    kept = rows.where("keep").orderBy("j").limit(m) if m <= SORTED_ROWS else first_rows(materialise(rows.where("keep"), "drawn"), m)
    wide = kept.agg(F.max("j").alias("last"), *[f.alias(f"{n}_{i}") for i, a in enumerate(attrs) for n, f in (("n", F.count(a)), ("x", F.sum(a)), ("y", F.sum(F.col(a) * F.col(a))), ("v", F.var_samp(a)))])
    return wide.select("last", F.explode(F.array(*[F.struct(F.lit(a).alias("attr"), F.col(f"n_{i}").alias("m"), F.col(f"x_{i}").alias("sum_x"), F.col(f"y_{i}").alias("sum_x2"), F.col(f"v_{i}").alias("variance")) for i, a in enumerate(attrs)])).alias("x")).select("x.*", (F.col("last") + 1).alias("visited"))


def first_rows(rows: DataFrame, m: int, parts: int = 1000) -> DataFrame:
    """The first ``m`` rows by ``j`` (all if there are fewer), without sorting them in one task: counts of ever smaller ranges of ``j`` find the last one."""
    top = rows.agg(F.max("j")).first()[0]
    low, high, need = 0, 0 if top is None else top + 1, m
    while high - low > 1:
        width = max(1, (high - low) // parts)
        inside = rows.where((F.col("j") >= low) & (F.col("j") < high)).groupBy(F.expr(f"(j - {low}) DIV {width}").alias("k")).count().orderBy("k").collect()  # some ``parts`` rows
        for r in inside:
            if r["count"] >= need:
                low, high = low + r["k"] * width, min(high, low + (r["k"] + 1) * width)
                break
            need -= r["count"]
        else:
            return rows
    return rows.where(F.col("j") <= low)


def crossval_rows(moments: DataFrame) -> DataFrame:
    """run, round, b and the disagreement of two halves of the blocks: the distance of their median variances (first attribute)."""
    half = lambda h: F.percentile(F.when(F.col("block") % 2 == h, F.col("v_0")), 0.5)
    return moments.groupBy("run", "round", "b").agg(F.percentile("v_0", 0.5).alias("median"), F.abs(half(0) - half(1)).alias("gap"), F.sum("visited").alias("visited"))
