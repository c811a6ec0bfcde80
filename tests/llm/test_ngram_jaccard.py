from __future__ import annotations

import random
import re
from collections import Counter

import numpy as np
import pytest

from blockvar.llm import ngram_jaccard as nj
from blockvar.llm.components import connected_components
from blockvar.llm.queries import QUERIES


def shingles(text):
    w = re.findall(r"[^\x20\x09-\x0D]+", text or "")
    return frozenset(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else [])


def brute(rows):
    sets, where = {}, {}
    for i, t in rows:
        sets.setdefault(shingles(t), []).append(i)
    keys, links = [k for k in sets if k], Counter()
    parent = list(range(len(keys)))

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for n, k in enumerate(keys):
        common = Counter(m for g in k for m in where.get(g, ()))
        for m, c in common.items():
            if c / (len(k) + len(keys[m]) - c) >= 0.8 - 1e-12:
                links[n] += 1
                links[m] += 1
                parent[root(n)] = root(m)
        for g in k:
            where.setdefault(g, []).append(n)
    least = {}
    for n, k in enumerate(keys):
        least[root(n)] = min(least.get(root(n), 2**62), *sets[k])
    out = [(i, least[root(n)], links[n], len(sets[k])) for n, k in enumerate(keys) for i in sets[k]]
    return sorted(out + [(i, i, 0, 1) for i in sets.get(frozenset(), [])])


def rows_of(df):
    return sorted((r["doc_id"], r["class_id"], r["n_links"], r["n_copies"]) for r in df.collect())


def test_query_equals_brute_force(spark, data):
    rows = [(r["doc_id"], r["text"]) for r in spark.read.parquet(f"{data}/documents.parquet").select("doc_id", "text").collect()]
    assert rows_of(QUERIES["op3_ngram_jaccard"](spark, data)) == brute(rows)


def test_large_groups_are_cut_into_blocks(spark, monkeypatch):
    rng = random.Random(5)
    base = [f"word{rng.randrange(10**6)}" for _ in range(120)]
    rows = []
    for i in range(90):
        w = list(base)
        for _ in range(rng.randrange(4)):
            w[rng.randrange(120)] = f"new{rng.randrange(10**6)}"
        rows.append((i, " ".join(w)))
    rows += [(100 + i, " ".join(f"x{rng.randrange(10**6)}" for _ in range(50))) for i in range(20)]
    monkeypatch.setattr(nj, "BLOCK_NODES", 16)
    monkeypatch.setattr(nj, "RUN_NODES", 12)
    assert rows_of(nj.jaccard_table(spark.createDataFrame(rows, "doc_id long, text string"))) == brute(rows)


def test_empty_blocks_add_no_links(spark, monkeypatch):
    base = [f"word{k}" for k in range(60)]
    rows = [(i, " ".join([*base, f"end{i}"])) for i in range(4)]
    monkeypatch.setattr(nj, "BLOCK_BYTES", 64)  # many more blocks than nodes
    assert rows_of(nj.jaccard_table(spark.createDataFrame(rows, "doc_id long, text string"))) == brute(rows)


def test_worst_case_depth():
    depth = nj.prefix_depth()
    assert nj.found_share(0.8, depth) >= nj.RECALL > nj.found_share(0.8, depth + 1)
    with pytest.raises(ValueError):
        nj.prefix_depth(0.2)


def near_copies(seed, groups, size, words=80, changes=9):
    rng, rows = random.Random(seed), []
    for g in range(groups):
        base = [f"w{g}x{rng.randrange(10**6)}" for _ in range(words)]
        for _ in range(size):
            w = list(base)
            for _ in range(rng.randrange(changes)):
                w[rng.randrange(words)] = f"n{rng.randrange(10**6)}"
            rows.append((len(rows), " ".join(w)))
    return rows


def test_descent_goes_on_until_the_measured_recall(spark):
    """Pairs near the threshold force short prefixes; almost equal texts are found by long ones."""
    frame = lambda rows: spark.createDataFrame(rows, "doc_id long, text string")
    loose, tight = near_copies(3, 40, 5), [(i, " ".join(f"g{i // 4}w{k}" for k in range(400)) + f" end{i}") for i in range(80)]
    steps = {}
    for name, rows in (("loose", loose), ("tight", tight)):
        steps[name] = []
        assert rows_of(nj.join_documents(frame(rows), report=steps[name])) == brute(rows)
        assert steps[name][-1][1] >= nj.RECALL and all(r < nj.RECALL or nj.found_share(0.8, d) < nj.UNSEEN for d, r in steps[name][:-1])
    assert steps["tight"][-1][0] > steps["loose"][-1][0]


def test_tries_are_whole_across_partitions(spark):
    """Common prefixes of neighbours, and so the runs, do not depend on where a trie is cut."""
    rng = random.Random(4)
    rows = [(i, bytes(rng.choice([0, 1]) for _ in range(12))) for i in range(200)]
    reps = spark.createDataFrame([(i, i, i, x) for i, x in rows], "d long, th long, n long, sig binary").selectExpr("struct(d, th) AS node", "sig")
    got = {(r["tree"], r["node"]["d"]): (bytes(r["label"]), r["up"], r["down"]) for r in nj.sorted_tries(reps, 2, 3, 1).collect()}
    for t in range(2):
        order = sorted((x[6 * t : 6 * t + 6], i) for i, x in rows)
        shared = [next((k for k in range(3) if a[0][2 * k : 2 * k + 2] != b[0][2 * k : 2 * k + 2]), 3) for a, b in zip(order[:-1], order[1:], strict=True)]
        for k, (label, i) in enumerate(order):
            up, down = (shared[k - 1] if k else 0), (shared[k] if k < len(shared) else 0)
            assert got.get((t, i), (label, up, down)) == (label, up, down) and ((t, i) in got) == (max(up, down) >= 1)


def test_rows_that_hang_together():
    rng = np.random.default_rng(1)
    sig = rng.integers(0, 9, (60, 24))
    for k in range(20, 40):
        sig[k] = sig[k - 1]
        sig[k, rng.integers(0, 24, 4)] = 99
    want, root = list(range(60)), nj.hang_together(sig, 0.8)
    for _ in range(60):
        for i in range(60):
            for j in range(60):
                if (sig[i] == sig[j]).mean() >= 0.8:
                    want[i] = want[j] = min(want[i], want[j])
    assert root.tolist() == want


def test_components(spark):
    edges = [(i, i + 1) for i in range(40)] + [(100, 101), (7, 7), (200, 150)]
    got = {r["node"]: r["root"] for r in connected_components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {**{i: 0 for i in range(1, 41)}, 101: 100, 200: 150}


def test_odd_tables(odd_docs):
    got = sorted(((r["doc_id"] or -1), (r["class_id"] or -1), r["n_links"]) for r in nj.jaccard_table(odd_docs).collect())
    assert got == [(-1, -1, 0), (1, 1, 0), (2, 2, 0), (3, 3, 0), (3, 3, 0), (4, 4, 0), (5, 4, 0), (2**60 + 1, 2**60 + 1, 0)]
    kept = nj.keep_one_of_each(odd_docs)
    assert kept.columns == odd_docs.columns and sorted((r["doc_id"] or -1) for r in kept.collect()) == [-1, 1, 2, 3, 4, 2**60 + 1]
    assert nj.jaccard_table(odd_docs.limit(0)).count() == 0


def test_blocks_of_near_copies_join_by_few_edges():
    import pyarrow as pa

    rng = np.random.default_rng(6)
    sig = np.repeat(rng.integers(0, 1 << 16, (3, 120)).astype(">u2"), 40, axis=0)  # three groups of 40 copies
    sig[np.arange(120), rng.integers(0, 120, 120)] += 1
    side = rng.integers(0, 2, 120)

    def edges(at, i, j):
        n = len(at)
        rows = pa.RecordBatch.from_pydict({"tree": [0] * n, "prefix": [b""] * n, "label": [b""] * n, "node": [{"d": int(k), "th": 0} for k in at], "sig": [sig[k].tobytes() for k in at], "block": [int(side[k]) for k in at], "i": [i] * n, "j": [j] * n})
        return [(r["a"]["d"], r["b"]["d"]) for b in nj.run_rows([rows], 0.8, 4, 20) for r in b.to_pylist() if r["a"]]

    across = edges(np.arange(120), 0, 1)
    assert len(across) == 3
    every = across + edges(np.flatnonzero(side == 0), 0, 0) + edges(np.flatnonzero(side == 1), 1, 1)
    root = list(range(120))
    for _ in range(4):
        for a, b in every:
            root[a] = root[b] = min(root[a], root[b])
    assert root == [0] * 40 + [40] * 40 + [80] * 40
