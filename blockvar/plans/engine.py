"""The doubling loops: variance of one attribute, and the k attributes of largest variance.

A round reads r blocks of b rows from fresh random positions, takes medians of their moments, and turns them into
intervals on the driver; only one row per attribute leaves the executors. The loop stops when the interval is narrow
enough, doubles b otherwise, and scans exactly once the rows visited reach the table's.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from blockvar.functions import bounds as B
from blockvar.functions.scale import without_nan
from blockvar.operators.baselines import crossval_rows, exact_variance, row_sums
from blockvar.operators.estimators import block_moments, median_of_blocks
from blockvar.operators.sampling import fill_blocks, keep_flag, kept_rows, round_draws, sample_blocks, sample_rows
from blockvar.sources.layout import Layout
from blockvar.sources.shared import materialise

RESULT = "attr string, estimate double, lower double, upper double, rounds int, block_rows long, blocks int, rows_visited long, rows_total long, median double, status string"
TRACE = "round int, attr string, block_rows long, blocks int, median double, lower double, upper double, rows_visited long, stop boolean"
CROSSVAL = "attr string, estimate double, gap double, rounds int, block_rows long, blocks int, rows_visited long, rows_total long, status string"
BLOCK_BOUNDS, ROW_BOUNDS = ("basic", "refined"), ("chernoff", "sd")


@dataclass(frozen=True)
class Options:
    eps: float = 0.01
    pf: float | None = None  # 1 / rows
    where: str | None = None
    b0: int = 512
    bound: str = "refined"
    seed: int = 0
    blocks: int | None = None
    growth: int = 2
    redraw: bool = True
    on_exhaust: str = "exact"  # or 'interval': the wide but valid interval of the last round
    strict_budget: bool = False  # exact as soon as a round would visit more rows than the table has
    null_policy: str = "skip"  # or 'fail'
    most_rounds: int | None = None  # after so many rounds the answer is exact


@dataclass(frozen=True)
class Interval:
    attr: str
    median: float
    lower: float
    upper: float

    @property
    def estimate(self) -> float:
        return (self.lower + self.upper) / 2

    @property
    def width(self) -> float:
        return self.upper - self.lower


def check(layout: Layout, attrs: list[str], o: Options, k: int = 1) -> None:
    if o.eps <= 0:
        raise ValueError("eps must be positive")
    if o.bound not in BLOCK_BOUNDS + ROW_BOUNDS:
        raise ValueError(f"unknown bound {o.bound}")
    if o.on_exhaust not in ("exact", "interval") or o.null_policy not in ("skip", "fail"):
        raise ValueError("unknown policy")
    if not 1 <= k <= len(attrs):
        raise ValueError("k must be from 1 to the number of attributes")
    if missing := [a for a in attrs if a not in layout.schema.names]:
        raise ValueError(f"no such attributes: {missing}")


def with_nulls(attrs: list[str], o: Options) -> str | None:
    """The predicate; for a single attribute its nulls and NaNs fail it."""
    if len(attrs) > 1:
        return o.where
    skip = f"`{attrs[0]}` IS NOT NULL AND NOT isnan(`{attrs[0]}`)"
    return f"({o.where}) AND {skip}" if o.where else skip


class Sampler:
    """Rounds of one query: draws, remembers the selectivity seen, and counts visited rows."""

    def __init__(self, layout: Layout, o: Options, h: int):
        self.layout, self.o = layout, o
        n = layout.n_rows
        self.plan = B.plan_rounds(n, o.b0, o.pf or 1 / max(2, n), h, o.bound, o.blocks if o.bound in BLOCK_BOUNDS else None)
        self.visited, self.theta = 0, None  # the share of rows that the first chunk kept

    def round(self, i: int, attrs: list[str]) -> list[Interval] | None:
        """Intervals of the attributes; None if the predicate leaves too few rows."""
        return self.block_round(i, attrs) if self.o.bound in BLOCK_BOUNDS else self.row_round(i, attrs)

    def rows_of(self, i: int) -> int:
        return self.o.b0 * self.o.growth**i

    def chunks_of(self, b: int) -> int:
        """Chunks that should fill a block of b rows at the share of rows seen, with a margin for chance."""
        return 1 if self.theta in (None, 1.0) else math.ceil((1 + 4 / math.sqrt(b)) / self.theta)

    def block_round(self, i: int, attrs: list[str]) -> list[Interval] | None:
        """Blocks are read chunk by chunk: what was read is kept, and only blocks that lack rows are read further.

        The first chunk of all says what share of rows is kept; from then on a block's first read should fill it. Without
        a predicate nothing is written down; if nulls turn up then, the first chunk is read once more, and counted twice.
        """
        n, b, plan, where = self.layout.n_rows, self.rows_of(i), self.plan, with_nulls(attrs, self.o)
        lacking = draws = round_draws(n, plan.blocks, b, self.o.seed, i)
        probe, first, last, parts = self.theta is None, 0, self.chunks_of(b), None
        while True:
            rows = kept_rows(self.layout, lacking, attrs, where, last, self.o.redraw, first)
            loaded = len(lacking) * (min(n, b * last) - min(n, b * first))
            self.visited += loaded
            held = self.o.where is not None or self.theta not in (None, 1.0)
            rows = materialise(rows, "kept") if held else rows
            parts = rows if parts is None else parts.unionByName(rows)
            found = median_of_blocks(block_moments(fill_blocks(parts.withColumn("keep", F.lit(True))), attrs), attrs).collect()
            full = bool(found) and found[0]["blocks"] == plan.blocks and found[0]["least_kept"] == b
            if full and not held:
                self.theta = 1.0
                break
            have = {r["block"]: r["count"] for r in parts.groupBy("block").count().collect()}  # a row for each block
            self.theta = sum(have.values()) / loaded if self.theta is None else self.theta
            if full:
                break
            if b * last >= n or self.visited >= 4 * n or not self.theta:  # beyond that a scan is cheaper
                return None
            if not held:
                parts = None
                continue
            lacking = [d for d in draws if have.get(d.block, 0) < b]
            first, last = last, max(2, self.chunks_of(b)) if probe and last == 1 else 2 * last
        out = []
        for r in found:
            rows = min(b, r["rows"])
            if rows < 4:
                return None
            ends = B.interval_basic(r["median"], rows, plan.share) if self.o.bound == "basic" else B.interval_refined(r["median"], r["mean"], rows, plan.share)
            out.append(Interval(r["attr"], r["median"], *ends))
        return out

    def row_round(self, i: int, attrs: list[str]) -> list[Interval] | None:
        n, m, a = self.layout.n_rows, self.rows_of(i), self.plan.a
        where, draws = with_nulls(attrs, self.o), int(m * 1.3 / (self.theta or 1.0)) + 64
        while True:
            found = row_sums(sample_rows(self.layout, self.o.seed, i, draws, attrs, where), attrs, m).collect()
            if max(r["m"] for r in found) == m or draws >= 64 * n:
                break
            draws *= 4
        if max(r["m"] for r in found) < m or min(r["m"] for r in found) < 2:
            self.visited += draws
            return None
        self.visited += found[0]["visited"]
        self.theta = min(1.0, m / found[0]["visited"])
        out = []
        for r in found:
            ends = B.interval_sd(r["variance"], r["m"], a) if self.o.bound == "sd" else B.interval_chernoff(r["sum_x"], r["sum_x2"], r["m"], a)
            out.append(Interval(r["attr"], r["variance"], *ends))
        return out

    def may_go_on(self, i: int) -> bool:
        """Rounds go on while fewer rows were visited than the table has; tables of less than two first blocks never start."""
        n = self.layout.n_rows
        if n < 2 * self.o.b0 or i >= min(self.plan.rounds, self.o.most_rounds or self.plan.rounds):
            return False
        if self.o.strict_budget:
            per = self.plan.blocks if self.o.bound in BLOCK_BOUNDS else 1
            return self.visited + per * self.rows_of(i) / (self.theta or 1.0) <= n
        return self.visited < n


def exact_rows(layout: Layout, attrs: list[str], o: Options) -> dict[str, tuple[float | None, int]]:
    found = exact_variance(layout.read(attrs + [c for c in layout.schema.names if c not in attrs]).where(keep_flag(o.where)), attrs).collect()
    return {r["attr"]: (r["variance"], r["n"]) for r in found}


def _result(layout: Layout, s: Sampler, i: int, x: Interval | None, attr: str, exact: tuple[float | None, int] | None) -> tuple:
    blocks = s.plan.blocks if s.o.bound in BLOCK_BOUNDS else 1
    rows = s.rows_of(i - 1) if i else 0
    if exact is None:
        return (attr, x.estimate, x.lower, x.upper, i, rows, blocks, s.visited, layout.n_rows, x.median, "interval")
    v, n = exact
    return (attr, v, v, v, i, rows, blocks, s.visited + layout.n_rows, layout.n_rows, x.median if x else None, "exact" if n else "empty")


def refuse_nulls(layout: Layout, attrs: list[str], o: Options) -> None:
    """With ``null_policy='fail'``: raise if an attribute has a null or a NaN, which are else left out of every answer."""
    if o.null_policy != "fail":
        return
    rows = layout.read(attrs)
    seen = rows.agg(*[F.count(F.when(without_nan(rows, a).isNull(), 1)).alias(f"n_{k}") for k, a in enumerate(attrs)]).first()
    if bad := [a for k, a in enumerate(attrs) if seen[f"n_{k}"]]:
        raise ValueError(f"nulls in {bad}")


def approx_variance(layout: Layout, attr: str, trace: list | None = None, **options) -> DataFrame:
    """Variance of one attribute under a predicate, within eps with probability 1 - pf. One row of ``RESULT``."""
    o = Options(**options)
    check(layout, [attr], o)
    refuse_nulls(layout, [attr], o)
    s, i, last = Sampler(layout, o, 1), 0, None
    while s.may_go_on(i):
        found = s.round(i, [attr])
        i += 1
        if found is None:
            break
        last = found[0]
        stop = last.width <= 2 * o.eps
        if trace is not None:
            trace.append((i - 1, attr, s.rows_of(i - 1), s.plan.blocks if o.bound in BLOCK_BOUNDS else 1, last.median, last.lower, last.upper, s.visited, stop))
        if stop:
            return layout.spark.createDataFrame([_result(layout, s, i, last, attr, None)], RESULT)
    if o.on_exhaust == "interval" and last is not None:
        return layout.spark.createDataFrame([_result(layout, s, i, last, attr, None)], RESULT)
    return layout.spark.createDataFrame([_result(layout, s, i, last, attr, exact_rows(layout, [attr], o)[attr])], RESULT)


def variance_trace(layout: Layout, attr: str, **options) -> DataFrame:
    """One row of ``TRACE`` for each round of ``approx_variance`` that gave an interval."""
    rows: list = []
    approx_variance(layout, attr, rows, **options)
    return layout.spark.createDataFrame(rows, TRACE)


def crossval_variance(layout: Layout, attr: str, **options) -> DataFrame:
    """The rival that doubles its blocks until the median variances of two halves of them differ by ``eps`` at most. One row of ``CROSSVAL``.

    Each block is one run of rows, of which those that satisfy the predicate count, however few. Agreement is all that
    stops it, so the answer has no guarantee; halves that never agree end in the exact scan, as in the other loops.
    """
    o = Options(**{"bound": "basic", **options})
    check(layout, [attr], o)
    if o.bound not in BLOCK_BOUNDS:
        raise ValueError("cross-validation needs blocks")
    refuse_nulls(layout, [attr], o)
    s, i, gap = Sampler(layout, o, 1), 0, None
    while s.may_go_on(i):
        b = s.rows_of(i)
        draws = round_draws(layout.n_rows, s.plan.blocks, b, o.seed, i)
        found = crossval_rows(block_moments(sample_blocks(layout, draws, [attr], with_nulls([attr], o), redraw=o.redraw), [attr])).first()
        s.visited += len(draws) * min(layout.n_rows, b)
        i += 1
        gap = found["gap"] if found else None
        if gap is not None and gap <= o.eps:
            return layout.spark.createDataFrame([(attr, found["median"], gap, i, b, s.plan.blocks, s.visited, layout.n_rows, "agreed")], CROSSVAL)
    v, n = exact_rows(layout, [attr], o)[attr]
    return layout.spark.createDataFrame([(attr, v, gap, i, s.rows_of(i - 1) if i else 0, s.plan.blocks, s.visited + layout.n_rows, layout.n_rows, "exact" if n else "empty")], CROSSVAL)


def choose(found: list[Interval], k: int) -> list[Interval]:
    """The k largest upper ends, in falling order of lower ends; ties by name."""
    best = sorted(found, key=lambda x: (-x.upper, x.attr))[:k]
    return sorted(best, key=lambda x: (-x.lower, x.attr))


def prune_candidates(found: list[Interval], k: int) -> list[str]:
    """Attributes that can still be among the k largest: upper end at least the k-th largest lower end."""
    bar = sorted((x.lower for x in found), reverse=True)[k - 1]
    return [x.attr for x in found if x.upper >= bar]


def approx_topk(layout: Layout, attrs: list[str], k: int, trace: list | None = None, **options) -> DataFrame:
    """The k attributes of largest variance, each within eps of the true value of its rank. rank, then ``RESULT``.

    All candidates share a round's blocks; a pruned candidate's column is not read again.
    """
    o = Options(**options)
    check(layout, attrs, o, k)
    refuse_nulls(layout, attrs, o)
    s, i, left, last = Sampler(layout, o, len(attrs)), 0, sorted(attrs), {}
    chosen: list[Interval] | None = None
    while chosen is None and s.may_go_on(i):
        found = s.round(i, left)
        i += 1
        if found is None:
            break
        last = {x.attr: x for x in found}
        best = choose(found, k)
        stop = all(x.width <= 2 * o.eps for x in best)
        kept = sorted(prune_candidates(found, k))
        if trace is not None:
            trace += [(i - 1, x.attr, s.rows_of(i - 1), s.plan.blocks if o.bound in BLOCK_BOUNDS else 1, x.median, x.lower, x.upper, s.visited, stop, x.attr not in kept) for x in found]
        if stop:
            chosen = best
        left = kept
    if chosen is not None:
        rows = [(n + 1, *_result(layout, s, i, x, x.attr, None)) for n, x in enumerate(chosen)]
    else:
        exact = exact_rows(layout, left, o)
        best = sorted(left, key=lambda a: (-(exact[a][0] if exact[a][0] is not None else -1), a))[:k]
        rows = [(n + 1, *_result(layout, s, i, last.get(a), a, exact[a])) for n, a in enumerate(best)]
    return layout.spark.createDataFrame(rows, f"rank int, {RESULT}")


def topk_trace(layout: Layout, attrs: list[str], k: int, **options) -> DataFrame:
    """One row per round and candidate, with ``pruned``."""
    rows: list = []
    approx_topk(layout, attrs, k, rows, **options)
    return layout.spark.createDataFrame(rows, TRACE + ", pruned boolean")


def as_stddev(result: DataFrame) -> DataFrame:
    """Standard deviations from a result of variances."""


    return result.withColumns({c: F.sqrt(c) for c in ("estimate", "lower", "upper", "median")})


def many_traces(spark: SparkSession, layout: Layout, attrs: list[str], seeds: list[int], rounds: int, o: Options) -> DataFrame:
    """Medians of every seed and round up to ``rounds`` in one job, for studies over many runs (no predicate): run, round, b, attr, median, mean, visited."""
    s = Sampler(layout, o, len(attrs))
    draws = [d for seed in seeds for i in range(rounds) for d in round_draws(layout.n_rows, s.plan.blocks, s.rows_of(i), seed, i)]
    found = median_of_blocks(block_moments(sample_blocks(layout, draws, attrs, o.where, 1, o.redraw), attrs), attrs)
    return found.select("run", "round", "b", "attr", "median", "mean", "visited")
