"""Accuracy and cost measures over runs of the loops."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from blockvar.functions import bounds as B
from blockvar.operators.baselines import exact_variance
from blockvar.operators.estimators import block_moments, median_of_blocks
from blockvar.operators.sampling import keep_flag, round_draws, sample_blocks
from blockvar.plans.engine import Options, Sampler, with_nulls
from blockvar.sources.layout import Layout

#: Values of a page: 4096 bytes of 8-byte doubles.
PAGE = 512


def study(layout: Layout, attr: str, seeds: list[int], rounds: int, eps: list[float], bound: str, where: str | None = None, chunks: int = 1, redraw: bool = True, pf: float = 0.05, b0: int = 64) -> DataFrame:
    """eps, seed, err, med_err, covered for every seed and eps, from one job over all seeds and rounds.

    ``err`` is the answer's distance from the truth, null if no round stops (the exact answer); ``covered`` says that
    the intervals of all rounds hold the truth.
    """
    o = Options(pf=pf, b0=b0, bound=bound, where=where, redraw=redraw)
    plan, n = Sampler(layout, o, 1).plan, layout.n_rows
    usable = [i for i in range(min(rounds, plan.rounds)) if plan.blocks * b0 * (2**i - 1) < n]
    draws = [d for s in seeds for i in usable for d in round_draws(n, plan.blocks, b0 * 2**i, s, i)]
    med = median_of_blocks(block_moments(sample_blocks(layout, draws, [attr], with_nulls([attr], o), chunks, redraw), [attr]), [attr])
    b = F.col("b").cast("double")
    low, high = B.interval_basic(F.col("median"), b, plan.share) if bound == "basic" else B.interval_refined(F.col("median"), F.col("mean"), b, plan.share)
    before = F.coalesce(F.sum("visited").over(Window.partitionBy("run").orderBy("round").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    ran = med.select("run", "round", "median", "visited", low.alias("lower"), high.alias("upper")).withColumn("before", before).where(F.col("before") < n)
    truth = exact_variance(layout.read().where(keep_flag(where)), [attr]).select(F.col("variance").alias("v"))
    each = ran.crossJoin(F.broadcast(truth)).select("*", F.explode(F.array(*[F.lit(e) for e in eps])).alias("eps"))  # one row of truth
    each = each.withColumn("first", F.min(F.when(F.col("upper") - F.col("lower") <= 2 * F.col("eps"), F.col("round"))).over(Window.partitionBy("eps", "run")))
    at = F.col("round") == F.col("first")
    return each.groupBy("eps", F.col("run").alias("seed")).agg(
        F.max(F.when(at, F.abs((F.col("lower") + F.col("upper")) / 2 - F.col("v")))).alias("err"),
        F.max(F.when(at, F.abs(F.col("median") - F.col("v")))).alias("med_err"),
        F.min(((F.col("lower") <= F.col("v") + 1e-12) & (F.col("v") <= F.col("upper") + 1e-12))).alias("covered"),
    )


def page_switches(rows: DataFrame, group: list[str], ordered_by_page: bool = False) -> DataFrame:
    """method, records, pages, switches_per_1000: how often the page changes along each group's order ``j``.

    A scan in the order of positions changes page once per page, so it is only counted.
    """
    page = rows.withColumn("page", F.expr(f"pos DIV {PAGE}"))
    if ordered_by_page:
        found = page.groupBy(group[0], "page").agg(F.count("*").alias("n")).groupBy(group[0]).agg(F.sum("n").alias("records"), F.count("*").alias("pages"), F.count("*").alias("switches"))
    else:
        last = F.lag("page").over(Window.partitionBy(*group).orderBy("j"))
        found = page.withColumn("switch", (F.col("page") != F.coalesce(last, F.lit(-1))).cast("long")).groupBy(group[0]).agg(F.count("*").alias("records"), F.countDistinct("page").alias("pages"), F.sum("switch").alias("switches"))
    return found.select(group[0], "records", "pages", F.round(1000.0 * F.col("switches") / F.col("records"), 3).alias("switches_per_1000"))


def precision(found: list[str], truth: list[str]) -> float:
    return len(set(found) & set(truth)) / len(truth)
