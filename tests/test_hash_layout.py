from __future__ import annotations

import re
from collections import Counter
from itertools import combinations, product

import numpy as np
import pytest
from pyspark.sql import functions as F

from blockvar.functions.hashing import WIDE_PRIME, FourWiseHash
from blockvar.operators.sampling import Draw, block_starts, fill_blocks, keep_flag, read_blocks, redraw_runs
from blockvar.sources.layout import coarsened, merge_ranges, view_layout, write_layout, write_natural
from blockvar.sources.shared import fresh_path
from blockvar.workloads import GOLDEN


def test_hash_agrees_in_spark_duckdb_and_python(spark, duck, data):
    if "sf0.01" in data:
        n, s = duck.sql(f"SELECT count(DISTINCT h), sum(h) FROM (SELECT {GOLDEN.sql('o_orderkey')} AS h FROM orders)").fetchall()[0]
        assert (n, s) == (6464, 56687354)
    keys = [0, 1, 2, 12345, 2**31 - 2, 2**31, 10**12, -1, -(2**31), -(10**15), 2**62]
    for h in (GOLDEN, FourWiseHash.seeded(3, 1000, WIDE_PRIME)):
        got = [r[0] for r in spark.createDataFrame([(k,) for k in keys], "k long").select(h.expr(F.col("k"))).collect()]
        assert got == [h.py(k) for k in keys] == [duck.sql(f"SELECT {h.sql(str(k))}").fetchall()[0][0] for k in keys]


def test_four_values_are_independent_and_three_of_a_line_are_not():
    p = 5
    for keys in combinations(range(p), 4):
        seen = Counter(tuple(sum(c * k**i for i, c in enumerate(cs)) % p for k in keys) for cs in product(range(p), repeat=4))
        assert set(seen.values()) == {1} and len(seen) == p**4
    seen = {(keys, tuple((a + b * k) % p for k in keys)) for keys in combinations(range(p), 3) for a, b in product(range(p), repeat=2)}
    assert len(seen) == 250 < 1250


def test_positions_are_dense_sorted_and_pruned(spark, data):
    layout = view_layout(spark, data, "orders")
    rows = layout.read(["pos", "slot", "rec_key", "file_no"]).orderBy("pos").collect()
    assert [r["pos"] for r in rows] == list(range(layout.n_rows))
    assert [(r["slot"], r["rec_key"]) for r in rows] == sorted((r["slot"], r["rec_key"]) for r in rows)
    for f, first, n in layout.manifest:
        assert {r["file_no"] for r in rows[first : first + n]} == {f}
    some = layout.read(["pos"], [(10, 40), (30, 60)])
    assert sorted(r["pos"] for r in some.collect()) == list(range(10, 60))
    plan = some._jdf.queryExecution().toString()
    assert re.search(r"PartitionFilters: \[[^]]*file_no", plan) and re.search(r"PushedFilters: \[[^]]*GreaterThan", plan) and "o_totalprice" not in plan.split("ReadSchema")[1]


def test_merge_ranges():
    assert merge_ranges([(5, 9), (0, 2), (8, 12), (2, 3)]) == [(0, 3), (5, 12)]


def test_duplicate_keys_are_refused(spark):
    df = spark.createDataFrame([(1, 0.5), (1, 0.2), (2, 0.1)], "rec_key long, x double")
    with pytest.raises(ValueError):
        write_layout(df, fresh_path(spark, "dup"))


@pytest.mark.parametrize("keys", [list(range(-2000, 2000)), [k * (2**31 - 1) for k in range(-50, 2000)], [2**61 + k for k in range(3000)], [-(2**40) + k**2 for k in range(2500)]])
def test_no_row_is_lost_for_odd_keys(spark, keys):
    layout = write_layout(spark.createDataFrame([(k, float(k % 7)) for k in keys], "rec_key long, x double"), fresh_path(spark, "odd"))
    rows = layout.read(["rec_key", "slot", "pos"]).collect()
    assert sum(n for _, _, n in layout.manifest) == layout.n_rows == len(keys)
    assert sorted(r["pos"] for r in rows) == list(range(len(keys))) and {r["rec_key"] for r in rows} == set(keys)
    assert all(r["slot"] == layout.hash.py(r["rec_key"]) for r in rows) and len({r["slot"] for r in rows}) > len(keys) // 4


def test_other_and_composite_keys(spark):
    df = spark.createDataFrame([(f"k{i % 50}", i // 50, float(i)) for i in range(1000)], "a string, b int, x double")
    layout = write_layout(df, fresh_path(spark, "pair"), ["a", "b"])
    assert sorted(r["pos"] for r in layout.read(["pos"]).collect()) == list(range(1000))
    assert len({r["slot"] for r in layout.read(["slot"]).collect()}) > 300
    with pytest.raises(ValueError):
        write_layout(df, fresh_path(spark, "dup"), "a")
    with pytest.raises(ValueError):
        write_layout(spark.createDataFrame([(1, 0.5), (None, 0.2)], "rec_key long, x double"), fresh_path(spark, "null"))


def test_ranges_are_joined_over_small_gaps():
    ranges = [(10 * k, 10 * k + (9 if k % 5 else 2)) for k in range(1000)]
    some = coarsened(ranges, 200)
    assert len(some) == 200 and all(any(a <= x and y <= b for a, b in some) for x, y in ranges) and sum(b - a for a, b in some) < 9_000


def test_draws_behave_as_independent():
    """Pairs, triples and longer runs of starts: as uniform as random numbers are, and none repeats another round's."""
    a = np.array([block_starts(2**20, 200, run, i) for run in range(5) for i in range(20)]) / 2**20
    assert abs(np.corrcoef(a[:, :-1].ravel(), a[:, 1:].ravel())[0, 1]) < 0.03
    high = (a > 0.5).astype(int)
    runs8 = sum(high[:, k : 193 + k] << k for k in range(8)).ravel()
    counts = np.bincount(runs8, minlength=256)
    assert ((counts - counts.mean()) ** 2 / counts.mean()).sum() < 255 + 5 * (2 * 255) ** 0.5 * 3
    assert len(np.unique(a)) > 19_600


def test_blocks_wrap_and_overlap(spark):
    layout = write_natural(spark.range(10).select(F.col("id").alias("rec_key"), (F.col("id") / 10).alias("x")), fresh_path(spark, "wrap"), files=3)
    rows = read_blocks(layout, [Draw(0, 0, 0, 7, 6), Draw(0, 0, 1, 8, 2)], 1, ["rec_key"]).collect()
    assert [r["rec_key"] for r in sorted(rows, key=lambda r: r["i"]) if r["block"] == 0] == [7, 8, 9, 0, 1, 2]
    assert [r["rec_key"] for r in sorted(rows, key=lambda r: r["i"]) if r["block"] == 1] == [8, 9]


def test_redraw_stays_in_its_run_and_the_predicate_comes_after(spark):
    slots = [1, 1, 1, 2, 3, 3, 4, 4, 4, 4, 5, 6]
    rows = spark.createDataFrame([(0, 0, 0, 12, i, s, 100 * s + i, i % 2 == 0) for i, s in enumerate(slots)], "run int, round int, block int, b long, i long, slot long, rec_key long, keep boolean")
    drawn = redraw_runs(rows, ["rec_key", "keep"])
    got = sorted((r["i"], r["rec_key"], r["keep"]) for r in drawn.collect())
    assert len(got) == 12 and all(k // 100 == s and (k % 100 % 2 == 0) == keep for (_, k, keep), s in zip(got, slots, strict=True))
    kept = fill_blocks(drawn.withColumn("b", F.lit(3).cast("long"))).collect()
    assert [r["rec_key"] for r in sorted(kept, key=lambda r: r["draw_no"])] == [k for _, k, keep in got if keep][:3]
    plan = fill_blocks(drawn)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 1


def test_starts_are_uniform_and_fresh():
    a = [s for i in range(40) for s in block_starts(1000, 50, 1, i)]
    assert min(a) < 20 and max(a) > 980 and abs(sum(a) / len(a) - 500) < 30
    assert block_starts(1000, 5, 1, 0) != block_starts(1000, 5, 1, 1)


def test_null_flag(spark):
    df = spark.createDataFrame([(None,), (1,)], "x int").select(keep_flag("x > 0").alias("k"))
    assert [r["k"] for r in df.collect()] == [False, True]
