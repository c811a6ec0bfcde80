from __future__ import annotations

import random

import pytest
from compare import same

from blockvar.llm import line_dedup as ld
from blockvar.llm.queries import ORACLES, QUERIES


def brute(rows, m, words):
    seen, out = set(), {}
    for i, t in sorted(rows):
        lines, gone = [x for x in t.split("\n") if x.strip()], set()
        for k in range(len(lines) - m + 1):
            w = tuple(lines[k : k + m])
            if w in seen and sum(len(x.split()) for x in w) >= words:
                gone |= set(range(k, k + m))
            seen.add(w)
        out[i] = len(gone)
    return out


@pytest.mark.parametrize("m", [1, 2, 3, 5])
def test_equals_brute_force(spark, m):
    rng = random.Random(2)
    rows = [(i, "\n".join(rng.choice(["a", "b b", "c", "", "d d d"]) for _ in range(rng.choice([0, 1, 3, 30])))) for i in range(60)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert {r["doc_id"]: r["n_removed"] for r in ld.remove_line_runs(df, m, 3, floor="stretch").collect()} == brute(rows, m, 3)


def test_query_equals_sql(spark, data, duck):
    assert same(QUERIES["op2_line_dedup"](spark, data), duck.sql(ORACLES["op2_line_dedup"]))


def test_hot_groups_cross_partitions(spark):
    rows = [(i, "the same first line of words here\nthe same second line of words here\n" + f"own {i}") for i in range(300)]
    got = {r["doc_id"]: (r["n_removed"], r["n_runs"]) for r in ld.remove_line_runs(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {i: (2, 1) if i else (0, 0) for i in range(300)}


def test_odd_tables(odd_docs):
    got = sorted(((r["doc_id"] or -1), r["_n_removed"]) for r in ld.remove_line_runs(odd_docs).collect())
    assert got == [(-1, 0), (1, 0), (2, 0), (3, 0), (3, 0), (4, 0), (5, 2), (2**60 + 1, 0)]
    assert ld.remove_line_runs_from(odd_docs).columns == odd_docs.columns
    assert ld.remove_line_runs(odd_docs.limit(0)).count() == 0


def brute_runs(rows, m, words):
    seen, out = set(), {}
    for i, t in sorted(rows):
        lines, gone = [x for x in t.split("\n") if x.strip()], set()
        for k in range(len(lines)):
            for n in range(1, len(lines) - k + 1):
                w = tuple(lines[k : k + n])
                if w in seen and n >= m and sum(len(x.split()) for x in w) >= words:
                    gone |= set(range(k, k + n))
                seen.add(w)
        out[i] = len(gone)
    return out


@pytest.mark.parametrize("m,words", [(1, 4), (2, 9), (3, 1)])
def test_whole_runs_equal_brute_force(spark, m, words):
    rng = random.Random(3)
    rows = [(i, "\n".join(rng.choice(["a", "b b", "c", "", "d d d", "e e e e e"]) for _ in range(rng.choice([0, 1, 3, 20])))) for i in range(40)]
    df = spark.createDataFrame(rows + rows[:5], "doc_id long, text string")
    assert {r["doc_id"]: r["n_removed"] for r in ld.remove_line_runs(df, m, words).collect()} == brute_runs(rows, m, words)


def test_stage_deletes_long_runs_of_short_lines(spark):
    poem = "\n".join(f"verse {k} is short" for k in range(20))
    rows = [(i, f"own {i} first\n{poem}\nown {i} last") for i in range(3)]
    got = {r["doc_id"]: r["text"] for r in ld.remove_line_runs_from(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {0: rows[0][1], 1: "own 1 first\nown 1 last", 2: "own 2 first\nown 2 last"}


def test_stage_deletes_passages_on_one_line(spark):
    passage = " ".join(f"word{k}" for k in range(60))
    rows = [(i, f"own {i} first\n{passage}\nown {i} last") for i in range(3)]
    got = {r["doc_id"]: r["text"] for r in ld.remove_line_runs_from(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {0: rows[0][1], 1: "own 1 first\nown 1 last", 2: "own 2 first\nown 2 last"}
