"""Closed forms: schedules, tail bounds and confidence intervals.

Every form is written once and works on numbers and on Spark columns alike. Notation: values lie in [0, 1]; ``b`` rows
of each of ``r`` blocks; ``a`` the logarithm in the failure probability; ``d`` the tail share left to one block when the
median of ``r`` blocks fails with probability exp(-a); ``V`` and ``M`` the medians of block variances and means.
"""

from __future__ import annotations

import math
from dataclasses import dataclass
from typing import Any

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Largest variance of values in [0, 1].
MOST_VARIANCE = 0.25
Value = Any  # float or Column


def _sqrt(x: Value) -> Value:
    return F.sqrt(x) if isinstance(x, Column) else math.sqrt(x)


def _least(x: Value, y: Value) -> Value:
    if isinstance(x, Column) or isinstance(y, Column):
        return F.least(x if isinstance(x, Column) else F.lit(float(x)), y if isinstance(y, Column) else F.lit(float(y)))
    return min(x, y)


def _greatest(x: Value, y: Value) -> Value:
    if isinstance(x, Column) or isinstance(y, Column):
        return F.greatest(x if isinstance(x, Column) else F.lit(float(x)), y if isinstance(y, Column) else F.lit(float(y)))
    return max(x, y)


def clamp(x: Value, low: float, high: float) -> Value:
    return _least(_greatest(x, low), high)


# Schedules


def log_terms(pf: float, bound: str) -> float:
    """The ``a`` of a bound at failure probability ``pf``: how many events its proof lets fail."""
    return math.log({"basic": 1, "refined": 2, "sd": 2, "chernoff": 4}[bound] / pf)


def block_count(a: float) -> int:
    """Blocks that make b * d largest for a fixed number of rows."""
    return math.ceil(4.5 * a)


def tail_share(r: Value, a: float) -> Value:
    """The share of bad blocks that the median of ``r`` blocks stands with probability 1 - exp(-a)."""
    if not isinstance(r, Column) and r <= 2 * a:
        raise ValueError("the median needs more than 2a blocks")
    return 0.5 - _sqrt(a / (2 * r))


def sharpness(r: Value, a: float) -> Value:
    """b * d for a row budget of 1, as a function of the number of blocks."""
    return tail_share(r, a) / r


@dataclass(frozen=True)
class RoundPlan:
    rounds: int
    pf_round: float
    a: float
    blocks: int
    share: float
    first_rows: int


def plan_rounds(n_rows: int, b0: int, pf: float, h: int = 1, bound: str = "basic", blocks: int | None = None) -> RoundPlan:
    """Rounds of doubling until the table is used up, and the parameters that hold in each of them."""
    if not 0 < pf < 1:
        raise ValueError("the failure probability lies between 0 and 1")
    rounds = max(1, math.ceil(math.log2(n_rows / b0))) if n_rows > b0 else 1
    share = pf / (rounds * h)
    a = log_terms(share, bound)
    r = blocks or block_count(a)
    return RoundPlan(rounds, share, a, r, tail_share(r, a), b0)


# Tail bounds


def tail_block(variance: Value, b: Value, eps: Value, c: Value = 1.0) -> Value:
    """Chance at most that one block's variance is off by ``eps``: the variance of a sample variance over eps squared."""
    g = (b - 3) / (b - 1)
    return _least(variance * (c - g * variance) / (b * eps * eps), 1.0)


def tail_mean_block(mean: Value, b: Value, eps: Value) -> Value:
    """The same for a block's mean, from its fourth central moment."""
    q = mean * (1 - mean)
    return _least((q + 3 * b * q * q) / (b * b * b * eps * eps * eps * eps), 1.0)


def tail_median(r: Value, p: Value) -> Value:
    """Chance at most that half of ``r`` blocks are bad if each one is with probability p < 1/2."""
    e = -2 * r * (0.5 - p) * (0.5 - p)
    return F.when(p < 0.5, F.exp(e)).otherwise(F.lit(1.0)) if isinstance(e, Column) else math.exp(e) if p < 0.5 else 1.0


# Intervals of the variance and the mean from medians of blocks


def raw_interval(V: Value, b: Value, d: Value, c: Value = 1.0) -> tuple[Value, Value]:
    """Ends before clamping: where (V - s)^2 b d = s (c - g s)."""
    g = (b - 3) / (b - 1)
    middle, spread = 2 * b * d * V + c, _sqrt(c * c + 4 * b * d * V * (c - g * V))
    scale = 2 * (b * d + g)
    return (middle - spread) / scale, (middle + spread) / scale


def interval_basic(V: Value, b: Value, d: Value) -> tuple[Value, Value]:
    low, high = raw_interval(V, b, d)
    return clamp(low, 0.0, MOST_VARIANCE), clamp(high, 0.0, MOST_VARIANCE)


def interval_mean(M: Value, b: Value, d: Value) -> tuple[Value, Value]:
    k = math.sqrt(3) / (b * _sqrt(d))
    spread = _sqrt(k * k + 4 * k * M * (1 - M) + 2 * k / (3 * b) + 2 * k * k / (3 * b))
    return clamp((2 * M + k - spread) / (2 * (1 + k)), 0.0, 1.0), clamp((2 * M + k + spread) / (2 * (1 + k)), 0.0, 1.0)


def moment_factor(low: Value, high: Value) -> Value:
    """Square of the largest distance from the mean that a value can have, if the mean lies in [low, high]."""
    far = _greatest(high, 1 - low)
    return _least(far * far, 1.0)


def interval_refined(V: Value, M: Value, b: Value, d: Value) -> tuple[Value, Value]:
    """The basic interval with the fourth moment bounded through the mean; the basic one where noise leaves no real root."""
    c = moment_factor(*interval_mean(M, b, d))
    g = (b - 3) / (b - 1)
    inner = c * c + 4 * b * d * V * (c - g * V)
    if isinstance(inner, Column):
        basic = interval_basic(V, b, d)
        middle, spread, scale = 2 * b * d * V + c, F.sqrt(F.greatest(inner, F.lit(0.0))), 2 * (b * d + g)
        ends = [clamp(x / scale, 0.0, MOST_VARIANCE) for x in (middle - spread, middle + spread)]
        return tuple(F.when(inner >= 0, e).otherwise(f) for e, f in zip(ends, basic, strict=True))
    if inner < 0:
        return interval_basic(V, b, d)
    low, high = raw_interval(V, b, d, c)
    return clamp(low, 0.0, MOST_VARIANCE), clamp(high, 0.0, MOST_VARIANCE)


def enough_block_rows(V: Value, eps: Value, d: Value) -> Value:
    """Rows of a block from which the basic interval is at most 2 eps wide."""
    return (V + _sqrt(V * V + eps * eps)) / (2 * d * eps * eps)


def sample_cap(eps: float, r: int, d: float) -> float:
    """Rows of all rounds together that suffice whatever the data are: four times the last round's."""
    return 4 * r * (eps + 2) / (2 * d * eps * eps)


# Rivals on independent rows


def moment_ends(total: Value, m: Value, a: Value) -> tuple[Value, Value]:
    """Ends of a moment, from the sum of ``m`` independent values in [0, 1]; not clamped."""
    half = _sqrt(a / 2)
    down, up = _sqrt(total + 2 * a / 9) - half, _sqrt(total + a / 2) + half
    return (down * down - a / 18) / m, up * up / m


def chernoff_raw(sum_x: Value, sum_x2: Value, m: Value, a: Value) -> tuple[Value, Value]:
    """Variance as the difference of two moments, each bounded on both sides; nothing clamped."""
    (low1, high1), (low2, high2) = moment_ends(sum_x, m, a), moment_ends(sum_x2, m, a)
    return low2 - high1 * high1, high2 - low1 * low1


def interval_chernoff(sum_x: Value, sum_x2: Value, m: Value, a: Value) -> tuple[Value, Value]:
    """The same with every moment's ends kept in [0, 1] and the result in [0, 1/4]."""
    (low1, high1), (low2, high2) = (tuple(clamp(e, 0.0, 1.0) for e in moment_ends(s, m, a)) for s in (sum_x, sum_x2))
    return clamp(low2 - high1 * high1, 0.0, MOST_VARIANCE), clamp(high2 - low1 * low1, 0.0, MOST_VARIANCE)


def interval_sd(variance: Value, m: Value, a: Value) -> tuple[Value, Value]:
    """From the sample standard deviation, which is off by at most t = sqrt(2a / (m - 1))."""
    t, s = _sqrt(2 * a / (m - 1)), _sqrt(variance)
    low = _greatest(s - t, 0.0)
    return clamp(low * low, 0.0, MOST_VARIANCE), clamp((s + t) * (s + t), 0.0, MOST_VARIANCE)
