from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from blockvar.operators.baselines import exact_variance, first_rows
from blockvar.plans.engine import Interval, approx_topk, approx_variance, choose, crossval_variance, prune_candidates, variance_trace
from blockvar.sources.catalog import VIEWS, synthetic
from blockvar.sources.layout import view_layout, write_layout
from blockvar.sources.shared import fresh_path

SMALL = {"pf": 0.05, "b0": 64}


@pytest.fixture(scope="module")
def line(spark, data):
    return view_layout(spark, data, "lineitem")


def truth(layout, attr, where=None):
    return exact_variance(layout.read(), [attr], where).first()["variance"]


@pytest.mark.parametrize("bound,eps", [("basic", 0.05), ("refined", 0.05), ("refined", 0.025)])
def test_answers_are_within_eps(line, bound, eps):
    for seed in range(3):
        r = approx_variance(line, "l_extendedprice", eps=eps, bound=bound, seed=seed, **SMALL).first()
        v = truth(line, "l_extendedprice")
        assert r["status"] == "interval" and abs(r["estimate"] - v) <= eps and r["lower"] <= v <= r["upper"] and r["rows_visited"] < r["rows_total"]


def test_visited_rows_follow_the_schedule(line):
    if line.n_rows == 60_000:
        assert [r["rows_visited"] for r in variance_trace(line, "l_extendedprice", eps=0.05, bound="basic", **SMALL).collect()] == [1536, 4608, 10752]
        assert [r["rows_visited"] for r in variance_trace(line, "l_extendedprice", eps=0.025, bound="refined", **SMALL).collect()] == [1728, 5184, 12096]


def test_predicate_nulls_and_fallback(spark, data, line):
    where = "raw_l_quantity <= 12"
    r = approx_variance(line, "l_tax", eps=0.05, where=where, **SMALL).first()
    assert abs(r["estimate"] - truth(line, "l_tax", where)) <= 0.05
    r = approx_variance(line, "l_tax", eps=0.0001, **SMALL).first()
    assert r["status"] == "exact" and r["estimate"] == pytest.approx(truth(line, "l_tax"), abs=1e-12)
    assert approx_variance(line, "l_tax", eps=0.01, where="raw_l_quantity > 1000", **SMALL).first()["status"] == "empty"
    docs = view_layout(spark, data, "docs")
    assert approx_variance(docs, "quality", eps=0.05).first()["estimate"] == pytest.approx(truth(docs, "quality"), abs=1e-9)
    with pytest.raises(ValueError):
        approx_variance(docs, "quality", eps=0.05, null_policy="fail")
    wide = approx_variance(line, "l_tax", eps=0.0001, on_exhaust="interval", **SMALL).first()
    assert wide["status"] == "interval" and wide["lower"] <= truth(line, "l_tax") <= wide["upper"]


def test_nans_count_nowhere(spark, data):
    """Loops, the exact scan and top-k leave rows out that are null or not a number."""
    layout = view_layout(spark, data, "gaps")
    v = layout.read(["value"]).where("value IS NOT NULL AND NOT isnan(value)").agg(F.var_pop("value")).first()[0]
    loop = approx_variance(layout, "value", eps=0.1, **SMALL).first()
    assert loop["status"] == "interval" and loop["lower"] <= v <= loop["upper"]
    assert approx_variance(layout, "value", eps=0.0001, **SMALL).first()["estimate"] == pytest.approx(v, abs=1e-12)
    for eps in (0.0001, 0.1):
        best = {r["attr"]: r["estimate"] for r in approx_topk(layout, VIEWS["gaps"].attrs, 3, eps=eps, **SMALL).collect()}
        assert abs(best["value"] - v) <= eps and max(best, key=best.get) != "value"
    for run in (lambda: approx_variance(layout, "value", eps=0.1, null_policy="fail"), lambda: approx_topk(layout, VIEWS["gaps"].attrs, 1, eps=0.1, null_policy="fail")):
        with pytest.raises(ValueError):
            run()


def test_every_loaded_row_counts(spark, data, monkeypatch):
    """Under a predicate: what the layout is asked for, chunk by chunk, is what is reported, and no chunk is read twice."""
    from blockvar.operators import sampling

    layout, asked, read = view_layout(spark, data, "lineitem"), [], sampling.read_blocks

    def counted(layout, draws, chunks, columns, first=0):
        asked.append((sum(min(layout.n_rows, d.rows * chunks) - min(layout.n_rows, d.rows * first) for d in draws), first, chunks, draws[0].round))
        return read(layout, draws, chunks, columns, first)

    monkeypatch.setattr(sampling, "read_blocks", counted)
    r = approx_variance(layout, "l_extendedprice", eps=0.05, where="raw_l_quantity <= 12", **SMALL).first()
    assert r["status"] == "interval" and r["rows_visited"] == sum(a for a, *_ in asked)
    for i in {x[3] for x in asked}:
        windows = [(x[1], x[2]) for x in asked if x[3] == i]
        assert all(b[0] == a[1] for a, b in zip(windows, windows[1:], strict=False)) and len(windows) <= 3


@pytest.mark.parametrize("m", [1, 700, 4999, 9000])
def test_first_rows_without_one_task(spark, m):
    rows = spark.range(20_000).where("id % 4 = 1").select(F.col("id").alias("j"))
    got = sorted(r["j"] for r in first_rows(rows, m, 10).collect())
    assert got == [4 * k + 1 for k in range(min(m, 5000))]


@pytest.mark.parametrize("bad", [{"eps": 0}, {"eps": 0.1, "bound": "x"}, {"eps": 0.1, "blocks": 3}, {"eps": 0.1, "pf": 2}])
def test_bad_arguments(line, bad):
    with pytest.raises(ValueError):
        approx_variance(line, "l_tax", **{**SMALL, **bad})


def test_unknown_columns_and_k(line):
    with pytest.raises(ValueError):
        approx_variance(line, "nope", eps=0.1)
    with pytest.raises(ValueError):
        approx_topk(line, ["l_tax"], 2)


def test_topk_meets_its_definition(spark, data):
    layout, attrs, eps = view_layout(spark, data, "wide"), VIEWS["wide"].attrs, 0.05
    exact = sorted((r["variance"] for r in exact_variance(layout.read(), attrs).collect()), reverse=True)
    value = {r["attr"]: r["variance"] for r in exact_variance(layout.read(), attrs).collect()}
    for k in (1, 3):
        rows = approx_topk(layout, attrs, k, eps=eps, **SMALL).orderBy("rank").collect()
        assert len(rows) == k
        for i, r in enumerate(rows):
            assert abs(r["estimate"] - value[r["attr"]]) <= eps and value[r["attr"]] >= exact[i] - 2 * eps
    assert {r["attr"] for r in approx_topk(layout, attrs, 1, eps=0.025, **SMALL).collect()} == {"l_linestatus_code"}


def test_pruning_and_choice():
    xs = [Interval("a", 0, 0.1, 0.2), Interval("b", 0, 0.15, 0.16), Interval("c", 0, 0.0, 0.14), Interval("d", 0, 0.14, 0.3)]
    assert [x.attr for x in choose(xs, 2)] == ["d", "a"]
    assert prune_candidates(xs, 2) == ["a", "b", "c", "d"] and prune_candidates(xs, 1) == ["a", "b", "d"]


def test_known_variances(spark):
    layout = write_layout(synthetic(spark, 40_000), fresh_path(spark, "synth"), unique=True)
    for attr, v in (("constant", 0.0), ("bernoulli", 0.25), ("uniform", 1 / 12), ("triangular", 1 / 24)):
        r = approx_variance(layout, attr, eps=0.05, **SMALL).first()
        assert abs(r["estimate"] - v) <= 0.05
        assert layout.read().agg(F.var_pop(attr)).first()[0] == pytest.approx(v, abs=0.004)


def test_cross_validation_stops_on_agreement_or_scans(line):
    loose = crossval_variance(line, "l_tax", eps=0.05, **SMALL).first()
    assert loose["status"] == "agreed" and loose["gap"] <= 0.05 and loose["rounds"] == 1
    where = "raw_l_quantity <= 12"
    never = crossval_variance(line, "l_tax", eps=1e-12, where=where, **SMALL).first()
    assert never["status"] == "exact" and never["estimate"] == pytest.approx(truth(line, "l_tax", where)) and never["rows_visited"] > line.n_rows
    assert crossval_variance(line, "l_tax", eps=0.01, where="raw_l_quantity < 0", **SMALL).first()["status"] == "empty"
    with pytest.raises(ValueError):
        crossval_variance(line, "l_tax", eps=0.01, bound="sd", **SMALL)
