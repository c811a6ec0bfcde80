from __future__ import annotations

import hashlib
import random

import numpy as np
import pytest

from blockvar.llm import suffix_array as sa
from blockvar.llm.queries import QUERIES


def brute(rows, length):
    first = {}
    for i, t in sorted(rows, key=lambda r: r[0]):
        for p in range(len(t) - length + 1):
            first.setdefault(t[p : p + length], i)
    out = []
    for i, t in rows:
        gone = bytearray(len(t))
        for p in range(len(t) - length + 1):
            if first[t[p : p + length]] < i:
                gone[p : p + length] = b"\1" * length
        spans = sum(1 for j, g in enumerate(gone) if g and (j == 0 or not gone[j - 1]))
        out.append((i, len(t), sum(gone), spans, hashlib.sha256(bytes(b for b, g in zip(t, gone, strict=True) if not g)).hexdigest()))
    return sorted(out)


def rows_of(df):
    return sorted((r["doc_id"], r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in df.collect())


@pytest.mark.parametrize("length", [10, 50])
def test_equals_brute_force(spark, length):
    rng = random.Random(1)
    base = [bytes(rng.choice(b"ab \n") for _ in range(rng.choice([0, 49, 50, 51, 200, 900]))) for _ in range(30)]
    base += [b"x" * k for k in (49, 50, 51, 500)] + [b"xy" * 100, b"ab" * 40 + b"z" * 70]
    rows = [(3 * i, b"".join([a[rng.randrange(5) :], b])) for i in range(120) for a, b in [rng.sample(base, 2)]]
    df = spark.createDataFrame([(i, t.decode()) for i, t in rows], "doc_id long, text string")
    assert rows_of(sa.remove_repeats(df, length, keep="digest", buckets=5)) == brute(rows, length)


def test_query_equals_brute_force(spark, data):
    rows = [(r["doc_id"], (r["text"] or "").encode()) for r in spark.read.parquet(f"{data}/documents.parquet").collect()]
    assert rows_of(QUERIES["op1_suffix_array"](spark, data)) == brute(rows, 50)


def test_equal_strings_have_equal_anchors():
    rng = np.random.default_rng(3)
    a, b, c = (rng.integers(97, 105, n, dtype=np.uint8).tobytes() for n in (300, 120, 77))
    raw = [a, b + a[40:200] + c]
    doc, _, where, first, last, data = sa.anchors(raw)
    chosen = {int(s): int(w) - int(s) for w, f, e in zip(where, first, last, strict=True) for s in range(f, e + 1)}
    base = len(a) + len(b)
    assert all(chosen[40 + k] == chosen[base + k] for k in range(160 - 50 + 1))


def test_multikey_sort_orders_like_bytes():
    rng = np.random.default_rng(4)
    rows = rng.integers(0, 3, (500, 20), dtype=np.uint8)
    order, run = sa.multikey_sort(sa.whole_words(rows))
    got = [rows[i].tobytes() for i in order]
    assert got == sorted(r.tobytes() for r in rows)
    assert [got[i] == got[i - 1] for i in range(1, 500)] == [bool(run[i] == run[i - 1]) for i in range(1, 500)]


def test_runs_are_compared_across_boundaries(spark, monkeypatch):
    """One string in most documents, and far more buckets than strings: its run is cut, and the first bucket still decides."""
    rng = random.Random(6)
    own = lambda n: "".join(rng.choice("cdefgh") for _ in range(n))
    hot = own(64)
    rows = [(i, (own(30) + (hot if i % 5 else own(64)) + own(30)).encode()) for i in range(400)]
    keys = sa.suffix_splitters(spark.createDataFrame([(i, t.decode()) for i, t in rows], "doc_id long, text string"), 40)
    heads = [k[:51] for k in keys.tolist()]
    assert max(heads.count(h) for h in heads) > 2  # one string splits more than once
    df = spark.createDataFrame([(i, t.decode()) for i, t in rows], "doc_id long, text string")
    assert rows_of(sa.remove_repeats(df, keep="digest", buckets=40)) == brute(rows, 50)


def test_repeated_and_missing_ids_are_spread(spark):
    rows = [(None if i % 2 else 7, f"text number {i} " * 9) for i in range(300)]
    found = sa.remove_repeats(spark.createDataFrame(rows, "doc_id long, text string"), keep="digest", buckets=6)
    assert found.count() == 300 and {r["n_removed"] for r in found.where("doc_id IS NULL").collect()} == {0}


def test_odd_tables(odd_docs):
    found = sa.remove_repeats(odd_docs)
    got = sorted(((r["doc_id"] or -1), r["n_spans"]) for r in found.collect())
    assert got == [(-1, 0), (1, 0), (2, 0), (3, 0), (3, 0), (4, 0), (5, 1), (2**60 + 1, 0)]
    assert set(odd_docs.columns) - {"text"} <= set(found.columns)
    assert sa.remove_repeats_from(odd_docs).columns == odd_docs.columns and sa.remove_repeats_from(odd_docs).count() == 7
    assert sa.remove_repeats(odd_docs.limit(0)).count() == 0
    with pytest.raises(ValueError):
        sa.remove_repeats(odd_docs, 1)


def test_documents_are_dealt_to_homes_once(spark, data):
    found = sa.remove_repeats(spark.read.parquet(f"{data}/documents.parquet").select("doc_id", "text"), keep="digest")
    found.collect()
    plan = found._jdf.queryExecution().executedPlan().toString()
    final = plan.split("== Initial Plan ==")[0]
    assert final.count("FlatMapCoGroupsInArrow") == 2 and "ReusedExchange" in final
