"""Similarity self-join on shingles of words by a MinHash LSH forest.

Texts are sets of hashes of ``WORDS`` consecutive words (a text of fewer words is one shingle). Sets that are equal are
one node; only nodes are joined. Every tree of the forest labels a node with ``LEVELS`` min-hashes, and the labels of a
tree, range-partitioned and sorted, are its prefix trie: the longest common prefix of neighbours says at which depth two
subtries meet, and the ends of neighbouring partitions are compared with each other.

The forest is descended in all trees at once, from whole labels to shorter prefixes. At each depth the runs of nodes with
a common prefix that are new there are compared by their whole signatures, and nodes whose estimated similarity may reach
the threshold become candidates. The recall is measured as the descent goes on: neighbours in a trie with estimated
similarity s were found with probability 1 - (1 - s^depth)^trees, and every band of similarities must reach ``RECALL`` in
the mean over its pairs; pairs at the threshold that nobody has seen yet must have ``UNSEEN`` at least. The descent ends
there, at the latest where a pair at the threshold itself reaches ``RECALL``.

Candidates that hang together form clusters, and inside a cluster every pair is compared exactly, on 64-bit shingles, by
matrix products of blocks. A run beyond ``RUN_NODES`` and a cluster beyond ``BLOCK_NODES`` or ``BLOCK_BYTES`` are cut into
blocks, and pairs of blocks are dealt to tasks by ranges, so no group meets in one task, and links are counted where they
are found instead of being written out.

Defined cases: a null text, or one without words, is linked to nothing and is its own class, as is a document with no
near copy; a null id is the smallest; rows equal in id and text are one document; ties go to the smallest id; an empty
table gives an empty result; other columns are ignored, or returned unchanged by ``keep_one_of_each``.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from blockvar.llm.common import SPACES, freeing, free_column, join_bytes, materialise, mix64, partitions, slices
from blockvar.llm.components import connected_components

WORDS, SIMILARITY, TREES, LEVELS, RECALL, UNSEEN = 5, 0.8, 20, 6, 0.9999, 0.99
#: Bytes of a min-hash in a label; similarity bands whose recall is measured; standard errors by which an estimate may fall short.
LEVEL_BYTES, BANDS, DOUBT = 2, 4, 5.0
RUN_NODES = 256
BLOCK_NODES, BLOCK_BYTES = 256, 8 << 20
NO_ID = -(2**63)
STEP_BYTES = 1 << 20
SPACE = np.zeros(256, bool)
SPACE[[ord(c) for c in SPACES]] = True


def found_share(similarity, depth: int, trees: int = TREES):  # noqa: ANN001, ANN201
    """Probability that a pair has a common prefix of ``depth`` in some tree."""
    return 1 - (1 - similarity**depth) ** trees


def prefix_depth(similarity: float = SIMILARITY, trees: int = TREES, levels: int = LEVELS, recall: float = RECALL) -> int:
    """The longest prefix at which a pair at ``similarity`` is found with probability ``recall``; it must exist."""
    for depth in range(levels, 0, -1):
        if found_share(similarity, depth, trees) >= recall:
            return depth
    raise ValueError(f"{trees} trees cannot find pairs at {similarity} with probability {recall}")


def least_estimate(similarity: float, hashes: int) -> float:
    """The estimate that a pair at ``similarity`` stays above, but for ``DOUBT`` standard errors."""
    return similarity - DOUBT * (similarity * (1 - similarity) / hashes) ** 0.5


def word_hashes(raw: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """A hash of every word of the texts, and the text that each is in."""
    data, starts, lens = join_bytes([x + b"\n" for x in raw])
    word = ~SPACE[data]
    begin = np.flatnonzero(word & ~np.r_[False, word[:-1]])
    if not len(begin):
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    end = np.flatnonzero(word & ~np.r_[word[1:], False]) + 1
    size = end - begin
    at = np.flatnonzero(word)
    first = np.cumsum(size) - size
    with np.errstate(over="ignore"):
        powers = np.cumprod(np.full(int(size.max()), 0x9E3779B97F4A7C15, np.uint64))
        place = np.arange(len(at)) - np.repeat(first, size)
        h = np.add.reduceat((data[at].astype(np.uint64) + np.uint64(1)) * powers[place], first)
        return mix64(h + size.astype(np.uint64)), np.searchsorted(starts, begin, side="right") - 1


def shingle_sets(raw: list[bytes], words: int = WORDS) -> tuple[np.ndarray, np.ndarray]:
    """The distinct shingles of every text, joined, ascending in each; and where each text's begin (one more for the end)."""
    h, doc = word_hashes(raw)
    n = np.bincount(doc, minlength=len(raw)) if len(doc) else np.zeros(len(raw), np.int64)
    first = np.cumsum(n) - n
    with np.errstate(over="ignore"):
        g, d = np.zeros(0, np.uint64), np.zeros(0, np.int64)
        if len(h) >= words:
            g = h[: len(h) - words + 1].copy()
            for k in range(1, words):
                g = g * np.uint64(0xD6E8FEB86659FD93) + h[k : len(h) - words + 1 + k]
            inside = doc[: len(g)] == doc[words - 1 :]
            g, d = mix64(g[inside]), doc[: len(g)][inside]
        short = np.flatnonzero((n > 0) & (n < words))
        if len(short):
            own = np.zeros(len(short), np.uint64)
            for k in range(words - 1):
                on = n[short] > k
                own[on] = own[on] * np.uint64(0xD6E8FEB86659FD93) + h[first[short[on]] + k]
            g, d = np.r_[g, mix64(own + n[short].astype(np.uint64))], np.r_[d, short]
    order = np.lexsort((g, d))
    g, d = g[order], d[order]
    fresh = np.r_[True, (g[1:] != g[:-1]) | (d[1:] != d[:-1])] if len(g) else np.zeros(0, bool)
    g, d = g[fresh], d[fresh]
    return g, np.searchsorted(d, np.arange(len(raw) + 1))


def forest_labels(shingles: np.ndarray, edges: np.ndarray, hashes: int) -> np.ndarray:
    """``hashes`` min-hashes of 16 bits for each text, big-endian. Texts without shingles get zeros."""
    full = np.flatnonzero(np.diff(edges) > 0)
    out = np.zeros((len(edges) - 1, hashes), ">u2")
    if not len(full):
        return out
    small = (shingles >> np.uint64(32)).astype(np.uint32)
    rng = np.random.default_rng(20)
    with np.errstate(over="ignore"):
        for k in range(hashes):
            a, b = (np.uint32(int(x)) for x in rng.integers(0, 1 << 32, 2))
            v = (small ^ b) * (a | np.uint32(1))
            v ^= v >> np.uint32(15)
            v *= np.uint32(0x2C1B3C6D)
            least = np.minimum.reduceat(v, edges[full])
            least = (least ^ (least >> np.uint32(16))) * np.uint32(0x45D9F3B)  # the least value has leading zeros: spread it
            out[full, k] = least >> np.uint32(16)
    return out


def node_key(doc_id: Column, text: Column) -> Column:
    """A document's key: its id, and a hash of its text for ids that repeat. Smaller ids come first."""
    return F.struct(F.coalesce(doc_id.cast("long"), F.lit(NO_ID)).alias("d"), F.xxhash64(text).alias("th"))


def signature_rows(batches: Iterable[pa.RecordBatch], words: int, hashes: int) -> Iterator[pa.RecordBatch]:
    """Columns node, text in; node, s1, s2 (128 bits of the set), n (shingles), sig (the min-hashes) out."""
    for whole in batches:
        for batch in slices(whole, "text", STEP_BYTES):
            part = pc.cast(batch.column("text"), pa.binary()).to_pylist()
            g, edges = shingle_sets(part, words)
            n = np.diff(edges)
            full = np.flatnonzero(n > 0)
            s1, s2 = np.zeros(len(part), np.uint64), np.zeros(len(part), np.uint64)
            with np.errstate(over="ignore"):
                if len(full):
                    s1[full] = np.add.reduceat(mix64(g), edges[full])
                    s2[full] = np.add.reduceat(mix64(g ^ np.uint64(0x5851F42D4C957F2D)), edges[full])
            sig = [row.tobytes() for row in forest_labels(g, edges, hashes)]
            yield pa.RecordBatch.from_arrays([batch.column("node"), pa.array(s1.view(np.int64)), pa.array(s2.view(np.int64)), pa.array(n, pa.int64()), pa.array(sig, pa.binary())], names=["node", "s1", "s2", "n", "sig"])


def set_rows(batches: Iterable[pa.RecordBatch], words: int) -> Iterator[pa.RecordBatch]:
    """Columns node, cluster, text in; the shingles as bytes instead of the text out."""
    for whole in batches:
        for batch in slices(whole, "text", STEP_BYTES):
            g, edges = shingle_sets(pc.cast(batch.column("text"), pa.binary()).to_pylist(), words)
            out = [g[a:b].tobytes() for a, b in zip(edges[:-1], edges[1:], strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column("node"), batch.column("cluster"), pa.array(out, pa.binary())], names=["node", "cluster", "shingles"])


# The tries


def common_levels(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Levels that rows of min-hashes share from the first on."""
    return np.logical_and.accumulate(a == b, axis=1).sum(1)


def trie_rows(batches: Iterable[pa.RecordBatch], levels: int, least: int) -> Iterator[pa.RecordBatch]:
    """A range of the sorted tries: rows that share ``least`` levels with a neighbour, with the levels shared with the one
    before and the one after. The range's first and last rows are always returned (``edge`` 1, 2 or 3 for both)."""
    from pyspark import TaskContext

    part, held, before, index = TaskContext.get().partitionId(), None, None, 0

    def matrix(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
        raw = b"".join(batch.column("label").to_pylist())
        return batch.column("tree").to_numpy(), np.frombuffer(raw, ">u2").reshape(-1, levels)

    def done(batch: pa.RecordBatch, after: tuple | None) -> pa.RecordBatch:
        nonlocal before, index
        tree, label = matrix(batch)
        first, last = before or (np.int32(-1), label[0]), after or (np.int32(-1), label[-1])
        trees = np.r_[first[0], tree, last[0]]
        shared = common_levels(np.vstack([first[1], label]), np.vstack([label, last[1]])) * (trees[:-1] == trees[1:])
        edge = np.zeros(len(tree), np.int32)
        edge[0] |= before is None
        edge[-1] |= 2 * (after is None)
        keep = np.flatnonzero((np.maximum(shared[:-1], shared[1:]) >= least) | (edge > 0))
        before, index = (tree[-1], label[-1]), index + len(tree)
        some = batch.take(pa.array(keep))
        extra = [pa.array(np.full(len(keep), part, np.int32)), pa.array(edge[keep]), pa.array(shared[:-1][keep].astype(np.int32)), pa.array(shared[1:][keep].astype(np.int32))]
        return pa.RecordBatch.from_arrays([*some.columns, *extra], names=[*batch.schema.names, "part", "edge", "up", "down"])

    for batch in batches:
        if batch.num_rows:
            if held is not None:
                tree, label = matrix(batch.slice(0, 1))
                yield done(held, (tree[0], label[0]))
            held = batch
    if held is not None:
        yield done(held, None)


def joined_ends(ends: list[dict], levels: int) -> list[tuple[int, int, int]]:
    """For each range: the levels that its first row shares with the range before, and its last one with the range after."""
    def shared(a: dict, b: dict) -> int:
        if a["tree"] != b["tree"]:
            return 0
        x, y = (np.frombuffer(bytes(r["label"]), ">u2").reshape(1, levels) for r in (a, b))
        return int(common_levels(x, y)[0])

    firsts = sorted((r for r in ends if r["edge"] & 1), key=lambda r: r["part"])
    lasts = sorted((r for r in ends if r["edge"] & 2), key=lambda r: r["part"])
    gaps = [0, *[shared(a, b) for a, b in zip(lasts[:-1], firsts[1:], strict=True)], 0]
    return [(r["part"], gaps[k], gaps[k + 1]) for k, r in enumerate(firsts)]


def hang_together(sig: np.ndarray, least: float) -> np.ndarray:
    """Component of each row, if rows whose signatures agree in a share ``least`` are joined.

    Found by search from one row after another; rows that were reached are not compared again, so a run of near copies
    takes a few passes.
    """
    n, most = len(sig), sig.shape[1]
    root, left = np.arange(n), np.arange(n)
    while len(left) > 1:
        start, left = left[0], left[1:]
        queue = [start]
        while queue and len(left):
            at = queue.pop()
            near = (sig[left] == sig[at]).sum(1) >= least * most
            reached = left[near]
            if len(reached):
                root[reached] = start
                queue += reached.tolist()
                left = left[~near]
    return root


def joining_edges(sig: np.ndarray, side: np.ndarray, least: float) -> list[tuple[int, int]]:
    """Pairs of rows that join what hangs together only across two sides.

    Each side's own components are joined where the side meets itself, so a pair of sides adds one edge for every
    component that it joins, not one for every row: near copies in one run cost as many edges as rows, whatever the run's size.
    """
    own = np.arange(len(sig))
    for s in np.unique(side):
        at = np.flatnonzero(side == s)
        own[at] = at[hang_together(sig[at], least)]
    both = hang_together(sig, least)
    heads = np.flatnonzero(own == np.arange(len(sig)))  # a row for each component of a side
    return [(int(k), int(both[k])) for k in heads if both[k] != k]


FOUND = pa.schema([("a", pa.struct([("d", pa.int64()), ("th", pa.int64())])), ("b", pa.struct([("d", pa.int64()), ("th", pa.int64())])), ("band", pa.int32()), ("pairs", pa.float64()), ("seen", pa.float64())])
FOUND_DDL = "a struct<d:bigint,th:bigint>, b struct<d:bigint,th:bigint>, band int, pairs double, seen double"


def run_rows(batches: Iterable[pa.RecordBatch], similarity: float, depth: int, trees: int) -> Iterator[pa.RecordBatch]:
    """Runs of nodes with a common prefix (in order of tree, prefix, i, j, label) in; edges between nodes that may be
    similar, and for each band how many pairs neighbours stand for and how many of those are found at this depth, out."""
    key, nodes, sigs, side = None, [], [], []
    edges: list[tuple] = []
    pairs, seen = np.zeros(BANDS), np.zeros(BANDS)

    def done() -> None:
        if len(nodes) < 2 or (key[2] != key[3] and len(set(side)) < 2):
            return
        sig = np.frombuffer(b"".join(sigs), ">u2").reshape(len(nodes), -1)
        least = least_estimate(similarity, sig.shape[1])
        if key[2] != key[3]:
            edges.extend((nodes[k], nodes[r]) for k, r in joining_edges(sig, np.array(side), least))
            return
        edges.extend((nodes[k], nodes[r]) for k, r in enumerate(hang_together(sig, least)) if k != r)
        s = (sig[1:] == sig[:-1]).mean(1)
        s = s[s >= similarity]
        band = np.minimum(BANDS - 1, ((s - similarity) / (1 - similarity) * BANDS).astype(int)) if similarity < 1 else np.zeros(len(s), int)
        weight = 1 / (trees * s**depth)  # a pair is met in so many trees
        np.add.at(pairs, band, weight)
        np.add.at(seen, band, weight * found_share(s, depth, trees))

    def table(rows: list[tuple], bands: list[int]) -> pa.RecordBatch:
        n, m = len(rows), len(bands)
        struct = lambda c: pa.array([{"d": r[c][0], "th": r[c][1]} for r in rows] + [None] * m, FOUND.field(c).type)
        return pa.RecordBatch.from_arrays([struct(0), struct(1), pa.array([None] * n + bands, pa.int32()), pa.array([None] * n + [float(pairs[k]) for k in bands], pa.float64()), pa.array([None] * n + [float(seen[k]) for k in bands], pa.float64())], schema=FOUND)

    for batch in batches:
        for row in batch.to_pylist():
            now = (row["tree"], row["prefix"], row["i"], row["j"])
            if now != key:
                done()
                key, nodes, sigs, side = now, [], [], []
            nodes.append((row["node"]["d"], row["node"]["th"]))
            sigs.append(row["sig"])
            side.append(row["block"])
        yield table(edges, [])
        edges = []
    done()
    yield table(edges, [k for k in range(BANDS) if pairs[k]])


def pair_blocks(rows: DataFrame, node: str = "node") -> DataFrame:
    """Each row once for every pair of blocks (i <= j) of its group that holds its own; column blocks says into how many the group is cut."""
    cut = rows.withColumn("block", F.pmod(F.xxhash64(node, F.lit(5)), F.col("blocks")).cast("int"))
    others = F.transform(F.sequence(F.lit(0), F.col("blocks") - 1), lambda o: F.struct(F.least("block", o).alias("i"), F.greatest("block", o).alias("j")))
    return cut.withColumn("at", F.explode(others)).select(*[c for c in rows.columns if c != "blocks"], "block", "at.i", "at.j")


def by_ranges(rows: DataFrame, group: list[str], order: list[str], name: str) -> DataFrame:
    """Groups in ranges of about equal numbers of rows, each whole and sorted."""
    rows = materialise(rows, name)
    return rows.repartitionByRange(partitions(rows.sparkSession), *group).sortWithinPartitions(*group, *order)


def sorted_tries(reps: DataFrame, trees: int, levels: int, least: int) -> DataFrame:
    """tree, label, node, up, down, sig: the rows of the tries that share ``least`` levels with a neighbour."""
    spark, width, pair = reps.sparkSession, LEVEL_BYTES * levels, "struct<d:bigint,th:bigint>"
    labels = F.transform(F.sequence(F.lit(0), F.lit(trees - 1)), lambda t: F.struct(t.cast("int").alias("tree"), F.substring(F.col("sig"), t * width + 1, F.lit(width)).alias("label")))
    spots = reps.select("node", F.explode(labels).alias("at")).select("at.tree", "at.label", "node")
    order = ["tree", "label", "node"]
    sorted_ = spots.repartitionByRange(partitions(spark), *order).sortWithinPartitions(*order)
    found = materialise(sorted_.mapInArrow(freeing(lambda b: trie_rows(b, levels, least)), f"tree int, label binary, node {pair}, part int, edge int, up int, down int"), "forest-tries")
    ends = [r.asDict() for r in found.where("edge > 0").select("part", "edge", "tree", "label").collect()]  # two rows for each partition
    marks = F.broadcast(spark.createDataFrame(joined_ends(ends, levels), "part int, before int, after int"))
    whole = found.join(marks, "part").withColumns({"up": F.when(F.col("edge").bitwiseAND(1) > 0, F.col("before")).otherwise(F.col("up")), "down": F.when(F.col("edge").bitwiseAND(2) > 0, F.col("after")).otherwise(F.col("down"))})
    whole = whole.where(F.greatest("up", "down") >= least).select("tree", "label", "node", "up", "down")
    return materialise(whole.join(reps.select(F.col("node").alias("k"), "sig").hint("merge"), F.col("node") == F.col("k")).drop("k"), "forest-members")


def candidate_edges(reps: DataFrame, similarity: float, trees: int, levels: int, recall: float, report: list | None = None) -> DataFrame:
    """a, b: nodes that may be similar, from the descent of all trees. ``report`` gets (depth, measured recall) of every step."""
    shortest = prefix_depth(similarity, trees, levels, recall)
    members, edges = sorted_tries(reps, trees, levels, shortest), None
    for depth in range(levels, shortest - 1, -1):
        now = members.where(F.greatest("up", "down") >= depth).withColumn("prefix", F.substring("label", 1, LEVEL_BYTES * depth))
        runs = now.groupBy("tree", "prefix").agg(F.ceil(F.count("*") / RUN_NODES).cast("int").alias("blocks"), F.max((F.col("up") == depth).cast("int")).alias("fresh")).where("fresh = 1")
        runs = materialise(runs.select(F.col("tree").alias("t"), F.col("prefix").alias("p"), "blocks"), "forest-runs")
        fresh = now.join(runs.hint("merge"), (F.col("tree") == F.col("t")) & (F.col("prefix") == F.col("p"))).select("tree", "prefix", "label", "node", "sig", "blocks")
        groups = pair_blocks(fresh)
        found = by_ranges(groups, ["tree", "prefix", "i", "j"], ["label", "node"], "forest-groups").mapInArrow(freeing(lambda b, d=depth: run_rows(b, similarity, d, trees)), FOUND_DDL)
        found = materialise(found, "forest-found")
        bands = found.where("band IS NOT NULL").groupBy("band").agg(F.sum("pairs").alias("pairs"), F.sum("seen").alias("seen")).collect()  # BANDS rows
        measured = min((r["seen"] / r["pairs"] for r in bands), default=1.0)
        some = found.where("a IS NOT NULL").select("a", "b")
        edges = some if edges is None else edges.unionByName(some)
        if report is not None:
            report.append((depth, measured))
        if measured >= recall and found_share(similarity, depth, trees) >= min(UNSEEN, recall):
            break
    return edges


def overlaps(sets: list[np.ndarray]) -> np.ndarray:
    """Sizes of all intersections, from products of 0-1 matrices over the shingles that two sets share, some columns at a time."""
    n, lens = len(sets), np.array([len(s) for s in sets])
    every, owner = np.concatenate(sets), np.repeat(np.arange(len(sets)), lens)
    order = np.argsort(every, kind="stable")
    every, owner = every[order], owner[order]
    fresh = np.r_[True, every[1:] != every[:-1]] if len(every) else np.zeros(0, bool)
    column = np.cumsum(fresh) - 1
    shared = np.bincount(column, minlength=1)[column] > 1 if len(every) else fresh
    owner, column = owner[shared], column[shared]
    total = np.zeros((n, n), np.float64)
    if len(column):
        column = np.cumsum(np.r_[True, column[1:] != column[:-1]]) - 1
        width = max(64, (8 << 20) // (4 * n))
        for a in range(0, int(column[-1]) + 1, width):
            lo, hi = np.searchsorted(column, [a, a + width])
            x = np.zeros((n, min(width, int(column[-1]) + 1 - a)), np.float32)
            x[owner[lo:hi], column[lo:hi] - a] = 1
            total += x @ x.T
    return total


def linked(sets: list[np.ndarray], similarity: float) -> np.ndarray:
    """Whether each pair's Jaccard similarity is at least ``similarity``; the diagonal is False."""
    lens, common = np.array([len(s) for s in sets], np.float64), overlaps(sets)
    out = common >= similarity * (lens[:, None] + lens[None, :] - common) - 1e-9
    np.fill_diagonal(out, False)
    return out & (common > 0)


def group_links(nodes: list[tuple[int, int]], side: np.ndarray, sets: list[np.ndarray], similarity: float, across: bool) -> list[tuple]:
    """Links of each node in its group (``across``: only between its sides, of which one may be empty), and the least node it hangs together with here."""
    if across and (side.all() or not side.any()):
        return []
    adjacent = linked(sets, similarity)
    if across:
        adjacent &= side[:, None] != side[None, :]
    rank = np.empty(len(nodes), np.int64)
    order = sorted(range(len(nodes)), key=nodes.__getitem__)
    rank[order] = np.arange(len(nodes))
    label, wide = rank.copy(), len(nodes)
    while True:
        least = np.minimum(label, np.where(adjacent, label[None, :], wide).min(1))
        least = np.minimum(least, least[np.array(order)[least]])
        if (least == label).all():
            break
        label = least
    return [(nodes[i], int(k), nodes[order[label[i]]]) for i, k in enumerate(adjacent.sum(1)) if k]


LINKS = pa.schema([("node", pa.struct([("d", pa.int64()), ("th", pa.int64())])), ("links", pa.int64()), ("root", pa.struct([("d", pa.int64()), ("th", pa.int64())]))])


def link_rows(batches: Iterable[pa.RecordBatch], similarity: float) -> Iterator[pa.RecordBatch]:
    """Groups in order of (cluster, i, j) in; a row for each node with links in its group out."""
    key, nodes, side, sets = None, [], [], []

    def done() -> list[tuple]:
        return group_links(nodes, np.array(side), sets, similarity, key[2] != key[3]) if len(nodes) > 1 else []

    def table(rows: list[tuple]) -> pa.RecordBatch:
        columns = list(zip(*rows, strict=True)) if rows else [(), (), ()]
        return pa.RecordBatch.from_arrays([pa.array([{"d": a, "th": b} for a, b in columns[0]], LINKS.field(0).type), pa.array(columns[1], pa.int64()), pa.array([{"d": a, "th": b} for a, b in columns[2]], LINKS.field(2).type)], schema=LINKS)

    for batch in batches:
        out = []
        for row in batch.to_pylist():
            now = (row["cluster"]["d"], row["cluster"]["th"], row["i"], row["j"])
            if now != key:
                out += done()
                key, nodes, side, sets = now, [], [], []
            nodes.append((row["node"]["d"], row["node"]["th"]))
            side.append(row["block"] != row["i"])
            sets.append(np.frombuffer(row["shingles"], np.uint64))
        yield table(out)
    yield table(done())


def join_documents(
    docs: DataFrame, words: int = WORDS, similarity: float = SIMILARITY, trees: int = TREES, levels: int = LEVELS, recall: float = RECALL, text: str = "text", doc_id: str = "doc_id", report: list | None = None
) -> DataFrame:
    """doc_id, key, class_id (the least id that the document hangs together with), class_key, n_links, n_copies.

    ``n_links`` counts the other sets of shingles that the document's set is linked to, ``n_copies`` the rows with the
    same set. ``report`` gets depth and measured recall of every step of the descent. Written tables cut the lineage
    between steps. Joins with texts and signatures are always merged, not broadcast when small, so that what is
    shuffled grows in proportion to the input.
    """
    pair = "struct<d:bigint,th:bigint>"
    body = F.coalesce(F.col(f"`{text}`"), F.lit(""))
    rows = docs.select(node_key(F.col(f"`{doc_id}`"), body).alias("node"), body.alias("text"))
    signs = materialise(rows.mapInArrow(freeing(lambda b: signature_rows(b, words, trees * levels)), f"node {pair}, s1 long, s2 long, n long, sig binary"), "jaccard-signs")
    # equal sets: the least document stands for them
    reps = materialise(signs.where("n > 0").groupBy("s1", "s2").agg(F.min(F.struct("node", "sig")).alias("least"), F.count("*").alias("copies")).select("s1", "s2", "least.node", "copies", "least.sig"), "jaccard-reps")
    roots = connected_components(candidate_edges(reps, similarity, trees, levels, recall, report))
    members = materialise(roots.select("node", F.col("root").alias("cluster")).unionByName(roots.select(F.col("root").alias("node"), F.col("root").alias("cluster")).distinct()), "jaccard-members")
    # one text for each node, then its shingles
    wanted = members.select(F.col("node").alias("k"), "cluster")
    sets = rows.join(wanted.hint("merge"), F.col("node") == F.col("k")).select("node", "cluster", "text").dropDuplicates(["node"])
    sets = materialise(sets.mapInArrow(freeing(lambda b: set_rows(b, words)), f"node {pair}, cluster {pair}, shingles binary"), "jaccard-sets")
    sizes = sets.groupBy("cluster").agg(F.greatest(F.ceil(F.count("*") / BLOCK_NODES), F.ceil(F.sum(F.length("shingles")) / BLOCK_BYTES)).cast("int").alias("blocks")).where("blocks > 1")
    sizes = materialise(sizes.withColumnRenamed("cluster", "c"), "jaccard-blocks")
    cut = sets.join(sizes, F.col("cluster") == F.col("c"), "left").drop("c").withColumn("blocks", F.coalesce("blocks", F.lit(1)))
    groups = by_ranges(pair_blocks(cut), ["cluster", "i", "j"], ["node"], "jaccard-groups")
    found = materialise(groups.mapInArrow(freeing(lambda b: link_rows(b, similarity)), f"node {pair}, links long, root {pair}"), "jaccard-links")
    classes = connected_components(found.select(F.col("node").alias("a"), F.col("root").alias("b")))
    links = found.groupBy("node").agg(F.sum("links").alias("links"))
    known = reps.select("s1", "s2", "node", "copies").join(links.withColumnRenamed("node", "k"), F.col("node") == F.col("k"), "left").drop("k").join(classes.withColumnRenamed("node", "k"), F.col("node") == F.col("k"), "left").drop("k")
    known = materialise(known.select(F.col("s1").alias("r1"), F.col("s2").alias("r2"), F.coalesce("root", "node").alias("class_key"), F.coalesce("links", F.lit(0)).alias("links"), "copies"), "jaccard-classes")
    keyed = signs.select("node", "s1", "s2", "n").join(known.hint("merge"), (F.col("s1") == F.col("r1")) & (F.col("s2") == F.col("r2")) & (F.col("n") > 0), "left")
    klass = F.coalesce("class_key", "node")
    null_id = lambda c: F.when(c != NO_ID, c)
    return keyed.select(null_id(F.col("node.d")).alias("doc_id"), F.col("node").alias("key"), null_id(klass["d"]).alias("class_id"), klass.alias("class_key"), F.coalesce("links", F.lit(0)).alias("n_links"), F.coalesce("copies", F.lit(1)).alias("n_copies"))


def jaccard_table(docs: DataFrame) -> DataFrame:
    """doc_id, class_id, n_links, n_copies."""
    return join_documents(docs).select("doc_id", "class_id", "n_links", "n_copies")


def keep_one_of_each(docs: DataFrame) -> DataFrame:
    """The documents without those whose class has a smaller one; rows equal in id and text stay once."""
    found = join_documents(docs)
    key, lost = free_column(docs, "row_key"), free_column(docs, "lost_key")
    losers = materialise(found.where(F.col("key") != F.col("class_key")).select(F.col("key").alias(lost)).distinct(), "jaccard-losers")
    keyed = docs.withColumn(key, node_key(F.col("doc_id"), F.coalesce(F.col("text"), F.lit(""))))
    return keyed.join(losers.hint("merge"), F.col(key) == F.col(lost), "left_anti").dropDuplicates([key]).select(*[f"`{c}`" for c in docs.columns])
