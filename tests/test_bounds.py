from __future__ import annotations

import math

import pytest
from hypothesis import given
from hypothesis import strategies as st
from pyspark.sql import functions as F

from blockvar.functions import bounds as B

PF = 1 / 420000


def test_schedules():
    p = B.plan_rounds(60_000, 512, 1 / 60_000)
    assert (p.rounds, p.blocks) == (7, 59)
    assert p.pf_round == pytest.approx(2.380952380952381e-06, abs=1e-18) and p.a == pytest.approx(12.948009990259552, abs=1e-12) and p.share == pytest.approx(0.16874647439983592, abs=1e-12)
    q = B.plan_rounds(60_000, 512, 1 / 60_000, bound="refined")
    assert q.blocks == 62 and q.a == pytest.approx(13.641157170819497) and q.share == pytest.approx(0.16832345270921267)


def test_golden_intervals():
    p, q = B.plan_rounds(60_000, 512, 1 / 60_000), B.plan_rounds(60_000, 512, 1 / 60_000, bound="refined")
    assert B.interval_basic(0.08, 512, p.share) == pytest.approx((0.055388695568904016, 0.1142300828395762), abs=1e-12)
    mean = B.interval_mean(0.5, 512, q.share)
    assert mean == pytest.approx((0.4547541670266339, 0.545245832973366), abs=1e-12)
    assert B.moment_factor(*mean) == pytest.approx(0.29729301837481975, abs=1e-12)
    assert B.interval_refined(0.08, 0.5, 512, q.share) == pytest.approx((0.0666377395719781, 0.09494430779941032), abs=1e-12)
    a = math.log(4 / PF)
    assert B.chernoff_raw(256, 168.96, 512, a) == pytest.approx((-0.2752524077725755, 0.37406966241822137), abs=1e-12)
    assert B.interval_chernoff(256, 168.96, 512, a) == (0.0, 0.25)
    assert B.interval_sd(0.08, 512, math.log(2 / PF)) == pytest.approx((0.002681152592552128, 0.25), abs=1e-12)


@given(st.floats(0, 0.25), st.sampled_from([16, 64, 512, 4096]), st.floats(0.05, 0.3))
def test_ends_solve_the_quadratic(v, b, d):
    g = (b - 3) / (b - 1)
    low, high = B.raw_interval(v, b, d)
    for s in (low, high):
        assert b * d * (v - s) ** 2 == pytest.approx(s * (1 - g * s), abs=1e-6)
    low, high = B.interval_basic(v, b, d)
    assert 0 <= low <= v + 1e-12 and v <= high + 1e-12 <= 0.25 + 1e-9


@given(st.floats(0, 0.25), st.floats(0.05, 0.95))
def test_refined_lies_in_basic_and_shrinks(v, m):
    d, widths = 0.168, []
    for b in (64, 512, 4096):
        low, high = B.interval_basic(v, b, d)
        r = B.interval_refined(v, m, b, d)
        if v <= B.moment_factor(*B.interval_mean(m, b, d)):
            assert low - 1e-9 <= r[0] and r[1] <= high + 1e-9
        widths.append(high - low)
    assert widths == sorted(widths, reverse=True)


def test_best_number_of_blocks():
    curve = {r: B.sharpness(r, 10.0) for r in range(21, 200)}
    assert max(curve, key=curve.get) == B.block_count(10.0) == 45
    with pytest.raises(ValueError):
        B.tail_share(20, 10.0)


@given(st.floats(0.001, 0.25), st.floats(0.002, 0.1))
def test_enough_rows_is_enough(v, eps):
    d = 0.168
    b = math.ceil(B.enough_block_rows(v, eps, d)) + 4
    low, high = B.raw_interval(v, b, d)
    assert high - low <= 2 * eps * (1 + 1e-2)


def test_columns_equal_numbers(spark):
    rows = [(v, m, float(b), 0.168) for v in (0.0, 0.05, 0.25) for m in (0.1, 0.5) for b in (64, 512)]
    df = spark.createDataFrame(rows, "v double, m double, b double, d double")
    v, m, b, d = (F.col(c) for c in "vmbd")
    forms = [(B.interval_basic, (v, b, d), (0, 2, 3)), (B.interval_mean, (m, b, d), (1, 2, 3)), (B.interval_refined, (v, m, b, d), (0, 1, 2, 3))]
    got = df.select("*", *[e.alias(f"x{i}_{j}") for i, (f, args, _) in enumerate(forms) for j, e in enumerate(f(*args))]).collect()
    for r in got:
        for i, (f, _, pick) in enumerate(forms):
            assert (r[f"x{i}_0"], r[f"x{i}_1"]) == pytest.approx(f(*[r[k] for k in pick]), abs=1e-12)
