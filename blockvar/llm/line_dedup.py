"""Removal of repeated runs of lines by a suffix array over line ids, built by distributed prefix doubling.

The lines with a word of all documents form one sequence per document. A round of prefix doubling ranks suffixes by
their first 2^k lines: suffixes are range-partitioned and sorted by (rank of the first half, rank of the second half),
with the document and line as last keys, so that even a group that holds a third of all suffixes is spread over
partitions. Groups that go on in the next partition are joined by comparing neighbouring partitions' ends, a few
numbers for each. A suffix alone in its group has no repeat at that depth and is dropped, so rounds shrink quickly.
Depths that are no power of two are put together from the levels of their binary digits.

A group of suffixes that agree in n lines is an interval of the suffix array whose longest common prefix has n lines or
more; all members but the first, in the order of documents and lines, are later copies.

The word floor holds for a repeated run as a whole (``floor='run'``): a line goes if it lies in some run of ``min_lines``
lines and ``min_words`` words or more, of any length, that occurs before. Such a run, up to the maximal ones, is a union
of runs that are just large enough on one side, and those have at most as many lines as the floor has words. Each is
named by its length and the ranks of the two blocks of 2^k lines that cover it, so levels of prefix doubling suffice, and
the interval that it names in the suffix array says whether it is a later copy. Chains of deleted lines are the maximal
repeated runs, counted in ``n_runs``.

With ``floor='stretch'`` every stretch of exactly ``min_lines`` lines must have the words by itself.

Defined cases: a null text has no lines; lines without a word are never counted nor deleted; a null id is the smallest;
rows equal in id and text are one document (all of them are treated alike); overlapping copies inside a document count
as copies; an empty table gives an empty result; other columns are returned unchanged and may have any names.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from blockvar.llm.common import SPACES, free_column, freeing, materialise, partitions, slices

#: A run is deleted from this many lines on, if it has so many words as a whole.
MIN_LINES, MIN_WORDS = 1, 10
NO_ID = -(2**63)
RANKED = "d long, th long, i int, w long, k1 long, k2 long, part int, idx long, head long, twin boolean"


def keys_of(doc_id: Column, text: Column) -> list[Column]:
    """The key of a document: its id, and a hash of its text for ids that repeat."""
    return [F.coalesce(doc_id.cast("long"), F.lit(NO_ID)).alias("d"), F.xxhash64(text).alias("th")]


def line_table(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """d, th, i (number among the lines with a word), w (words), k1 and k2 (128 bits of the line)."""
    body = F.coalesce(F.col(f"`{text}`"), F.lit(""))
    lines = F.filter(F.split(body, "\n", -1), lambda x: F.btrim(x, F.lit(SPACES)) != "")
    rows = docs.select(*keys_of(F.col(f"`{doc_id}`"), body), lines.alias("ls")).select("d", "th", F.posexplode("ls").alias("i", "line"))
    words = F.array_remove(F.split(F.translate("line", SPACES[1:], " " * (len(SPACES) - 1)), " "), "")  # split at one character needs no pattern
    return rows.select("d", "th", "i", F.size(words).cast("long").alias("w"), F.xxhash64("line").alias("k1"), F.xxhash64("line", F.lit(41)).alias("k2"))


def number_rows(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """In a sorted partition: each row's index, the index of the first row with its keys, and whether a neighbour has them."""
    from pyspark import TaskContext

    part, held, before, idx, head = TaskContext.get().partitionId(), None, None, 0, 0

    def done(batch: pa.RecordBatch, after: tuple | None) -> pa.RecordBatch:
        nonlocal before, idx, head
        k1, k2 = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("k1", "k2"))
        n = len(k1)
        prev = np.zeros(n, bool)
        prev[1:] = (k1[1:] == k1[:-1]) & (k2[1:] == k2[:-1])
        prev[0] = before is not None and before == (k1[0], k2[0])
        follow = np.r_[prev[1:], after is not None and after == (k1[-1], k2[-1])]
        at = idx + np.arange(n)
        heads = np.maximum.accumulate(np.where(prev, head, at))
        before, idx, head = (k1[-1], k2[-1]), idx + n, int(heads[-1])
        extra = [pa.array(np.full(n, part, np.int32)), pa.array(at), pa.array(heads), pa.array(prev | follow)]
        return pa.RecordBatch.from_arrays([*batch.columns, *extra], names=[*batch.schema.names, "part", "idx", "head", "twin"])

    for batch in batches:
        if batch.num_rows:
            if held is not None:
                yield done(held, (batch.column("k1")[0].as_py(), batch.column("k2")[0].as_py()))
            held = batch
    if held is not None:
        yield done(held, None)


def rank_suffixes(rows: DataFrame) -> DataFrame:
    """Rank suffixes by (k1, k2); those alone in their group go. Returns d, th, i, w, rank and ``later`` (not the first of its group).

    The rank of a group is the place of its first member in the suffix array, so ranks sort like the prefixes do.
    """
    spark = rows.sparkSession
    order = ["k1", "k2", "d", "th", "i"]
    table = materialise(rows.repartitionByRange(partitions(spark), *order).sortWithinPartitions(*order).select("d", "th", "i", "w", "k1", "k2").mapInArrow(freeing(number_rows), RANKED), "line-ranks")
    ends = table.groupBy("part").agg(F.count("*").alias("n"), F.min(F.struct("idx", "k1", "k2")).alias("first"), F.max(F.struct("idx", "k1", "k2", "head")).alias("last")).orderBy("part").collect()  # a row for each partition
    marks, offset, last_key, last_head = [], 0, None, 0
    for e in ends:
        goes_on = last_key == (e["first"]["k1"], e["first"]["k2"])
        if goes_on:
            marks[-1][3] = marks[-1][4]
        carry = last_head if goes_on else -1
        marks.append([e["part"], offset, carry, -1, e["last"]["head"]])
        last_head = carry if goes_on and e["last"]["head"] == 0 else offset + e["last"]["head"]
        last_key, offset = (e["last"]["k1"], e["last"]["k2"]), offset + e["n"]
    marks = spark.createDataFrame([tuple(m[:4]) for m in marks], "part int, start long, carry long, open_head long")
    joined = table.join(F.broadcast(marks), "part")  # a row for each partition
    carried = (F.col("head") == 0) & (F.col("carry") >= 0)
    rank = F.when(carried, F.col("carry")).otherwise(F.col("start") + F.col("head"))
    kept = joined.where(F.col("twin") | carried | (F.col("head") == F.col("open_head")))
    return kept.select("d", "th", "i", "w", rank.alias("rank"), (F.col("start") + F.col("idx") != rank).alias("later"))


def deepen(left: DataFrame, right: DataFrame, shift: int) -> DataFrame:
    """Suffixes by the rank of their first part and of the part ``shift`` lines on."""
    a = left.select("d", "th", "i", F.col("w").alias("wa"), F.col("rank").alias("k1"))
    b = right.select("d", "th", (F.col("i") - shift).alias("i"), F.col("w").alias("wb"), F.col("rank").alias("k2"))
    return rank_suffixes(a.join(b, ["d", "th", "i"]).select("d", "th", "i", (F.col("wa") + F.col("wb")).alias("w"), "k1", "k2"))


def repeated_suffixes(lines: DataFrame, depth: int) -> DataFrame:
    """The suffixes whose first ``depth`` lines occur elsewhere: d, th, i, w, rank, later."""
    level, size, whole, have = rank_suffixes(materialise(lines, "lines")), 1, None, 0
    while True:
        if depth & size:
            whole, have = (level, size) if whole is None else (deepen(whole, level, have), have + size)
        if 2 * size > depth:
            return whole
        level, size = deepen(level, level, size), 2 * size


def smallest_runs(lines: DataFrame, min_lines: int, min_words: int) -> DataFrame:
    """d, th, i, n: from each line on, and up to each line, the shortest run of n lines with ``min_lines`` lines and ``min_words`` words."""
    doc = Window.partitionBy("d", "th")
    placed = lines.withColumn("stop", F.sum("w").over(doc.orderBy("i"))).withColumn("start", F.col("stop") - F.col("w")).withColumn("total", F.count("*").over(doc))
    after, before = doc.orderBy("start").rangeBetween(0, min_words - 1), doc.orderBy("stop").rangeBetween(1 - min_words, 0)
    sides = placed.select("d", "th", "i", "total", F.count("*").over(after).alias("n"), F.sum("w").over(after).alias("nw"), F.count("*").over(before).alias("m"), F.sum("w").over(before).alias("mw"))
    n, m = (F.greatest(F.col(c), F.lit(min_lines)).cast("int") for c in ("n", "m"))
    ahead = F.when((F.col("nw") >= min_words) & (F.col("i") + n <= F.col("total")), F.struct(F.col("i").alias("i"), n.alias("n")))
    back = F.when((F.col("mw") >= min_words) & (F.col("i") + 1 >= m), F.struct((F.col("i") + 1 - m).alias("i"), m.alias("n")))
    return sides.select("d", "th", F.explode(F.array_compact(F.array(ahead, back))).alias("run")).select("d", "th", "run.i", "run.n").dropDuplicates()


def repeated_runs(lines: DataFrame, min_lines: int, min_words: int) -> DataFrame:
    """d, th, i: the lines in later copies of runs of ``min_lines`` lines and ``min_words`` words or more."""
    lines = lines.repartition(partitions(lines.sparkSession), "d", "th").dropDuplicates(["d", "th", "i"])  # rows equal in id and text are one
    lines, min_words = materialise(lines, "lines"), max(1, min_words)
    most = max(min_lines, min_words)
    level, size, levels = rank_suffixes(lines), 1, None
    while True:
        named = level.select("d", "th", "i", F.lit(size).alias("size"), "rank")
        levels = named if levels is None else levels.unionByName(named)
        if 2 * size > most or level.isEmpty():
            break
        level, size = deepen(level, level, size), 2 * size
    runs = smallest_runs(lines, min_lines, min_words).withColumn("size", F.pow(F.lit(2), F.floor(F.log2("n"))).cast("int"))
    head, tail = levels.withColumnRenamed("rank", "r1"), levels.select("d", "th", F.col("i").alias("at"), "size", F.col("rank").alias("r2"))
    both = runs.join(head.hint("merge"), ["d", "th", "i", "size"]).withColumn("at", F.col("i") + F.col("n") - F.col("size")).join(tail.hint("merge"), ["d", "th", "at", "size"])
    found = rank_suffixes(both.select("d", "th", "i", F.col("n").cast("long").alias("w"), (F.col("r1") * (most + 1) + F.col("n")).alias("k1"), F.col("r2").alias("k2")))
    return found.where("later").select("d", "th", F.explode(F.sequence("i", (F.col("i") + F.col("w") - 1).cast("int"))).alias("i"))


def rebuild(batches: Iterable[pa.RecordBatch], depth: int, keep: str) -> Iterator[pa.RecordBatch]:
    """Texts without the lines of later copies; columns body and starts are replaced."""
    for batch in (part for whole in batches for part in slices(whole, "body", 4 << 20)):
        texts, starts = batch.column("body").to_pylist(), batch.column("starts").to_pylist()
        n_lines, n_removed, n_runs, kept = [], [], [], []
        for text, begin in zip(texts, starts, strict=True):
            lines = text.split("\n")
            worded = [j for j, x in enumerate(lines) if x.strip(SPACES)]
            n_lines.append(len(worded))
            gone = np.zeros(len(worded) + 1, bool)
            for s in begin or ():
                gone[s : s + depth] = True
            n_removed.append(int(gone.sum()))
            n_runs.append(int((gone[:-1] & ~gone[1:]).sum()))
            if begin:
                out = {worded[j] for j in np.flatnonzero(gone)}
                text = "\n".join(x for j, x in enumerate(lines) if j not in out)
            kept.append(hashlib.sha256(text.encode("utf-8", "surrogatepass")).hexdigest() if keep == "digest" else text)
        names = [c for c in batch.schema.names if c not in ("body", "starts")]
        extra = [pa.array(n_lines, pa.int64()), pa.array(n_removed, pa.int64()), pa.array(n_runs, pa.int64()), pa.array(kept, pa.string())]
        yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in names), *extra], names=[*names, "n_lines", "n_removed", "n_runs", "kept"])


def remove_line_runs(docs: DataFrame, min_lines: int = MIN_LINES, min_words: int = MIN_WORDS, text: str = "text", doc_id: str = "doc_id", keep: str = "text", floor: str = "run") -> DataFrame:
    """doc_id, the other columns of ``docs`` (not with ``keep='digest'``), n_lines, n_removed, n_runs, kept.

    ``kept`` is the text that stays, or its SHA-256 in hex. Added columns take an underscore where ``docs`` has such a name.
    ``floor`` says where ``min_words`` must lie: in the ``run`` as a whole, or in each ``stretch`` of ``min_lines`` lines.
    """
    if min_lines < 1:
        raise ValueError("min_lines must be 1 or more")
    if floor not in ("stretch", "run"):
        raise ValueError("floor must be stretch or run")
    others = [] if keep == "digest" else [c for c in docs.columns if c not in (text, doc_id)]
    body = F.coalesce(F.col(f"`{text}`"), F.lit(""))
    lines = line_table(docs, text, doc_id)
    if floor == "run":
        later, depth = repeated_runs(lines, min_lines, min_words), 1  # single lines
    else:
        later, depth = repeated_suffixes(lines, min_lines).where(F.col("later") & (F.col("w") >= min_words)), min_lines
    starts = later.groupBy("d", "th").agg(F.collect_set("i").alias("starts"))
    rows = docs.select(F.col(f"`{doc_id}`").alias("id"), *keys_of(F.col(f"`{doc_id}`"), body), body.alias("body"), *[F.col(f"`{c}`").alias(f"c{j}") for j, c in enumerate(others)])
    found = rows.join(starts.hint("merge"), ["d", "th"], "left")  # merged at any size: texts move in proportion to the input
    found = found.drop("d", "th")
    fields = [f"{f.name} {f.dataType.simpleString()}" for f in found.schema if f.name not in ("body", "starts")]
    done = found.mapInArrow(freeing(lambda b: rebuild(b, depth, keep)), ", ".join([*fields, "n_lines long", "n_removed long", "n_runs long", "kept string"]))
    names = [free_column(docs.select(*[f"`{c}`" for c in others]), c) for c in done.columns[-4:]]
    return done.select(F.col("id").alias("doc_id"), *[F.col(f"c{j}").alias(c) for j, c in enumerate(others)], *[F.col(c).alias(n) for c, n in zip(done.columns[-4:], names, strict=True)])


def remove_line_runs_from(docs: DataFrame, min_lines: int = MIN_LINES, min_words: int = MIN_WORDS) -> DataFrame:
    """The columns of ``docs`` without later copies of runs that have the words as a whole, on one line or more; ``n_chars`` counted anew; documents left without a word by it go."""
    found = remove_line_runs(docs, min_lines, min_words)
    removed, kept = found.columns[-3], found.columns[-1]
    new = {"text": F.col(kept), "n_chars": F.length(kept).cast("long")}
    return found.where((F.col(removed) == 0) | (F.translate(kept, SPACES, "") != "")).select(*[new.get(c, F.col(f"`{c}`")).alias(c) for c in docs.columns])


ORACLE_SQL = r"""
WITH sp AS (SELECT ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13) AS s),
x AS (SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS p FROM documents),
y AS (SELECT doc_id, line, p, translate(line, s, '') <> '' AS worded FROM x, sp),
z AS (SELECT *, sum(CAST(worded AS INT)) OVER (PARTITION BY doc_id ORDER BY p) AS i FROM y),
l AS (SELECT doc_id, i, line, len(list_filter(string_split_regex(line, '[\x20\x09-\x0D]+'), lambda x: x <> '')) AS w FROM z WHERE worded),
g AS (SELECT doc_id, i, n, array_to_string(list(line) OVER (PARTITION BY doc_id, n ORDER BY i ROWS BETWEEN CURRENT ROW AND n - 1 FOLLOWING), chr(10)) AS run,
      sum(w) OVER (PARTITION BY doc_id, n ORDER BY i ROWS BETWEEN CURRENT ROW AND n - 1 FOLLOWING) AS words,
      count(*) OVER (PARTITION BY doc_id, n ORDER BY i ROWS BETWEEN CURRENT ROW AND n - 1 FOLLOWING) AS have FROM l, range(1, 11) t(n)),
r AS (SELECT doc_id, i, n, row_number() OVER (PARTITION BY n, run ORDER BY doc_id, i) AS nth FROM g WHERE words >= 10 AND have = n),
gone AS (SELECT DISTINCT doc_id, i + j AS i FROM (SELECT doc_id, i, unnest(range(n)) AS j FROM r WHERE nth > 1)),
m AS (SELECT z.*, worded AND gone.i IS NOT NULL AS out FROM z LEFT JOIN gone ON gone.doc_id = z.doc_id AND gone.i = z.i AND worded),
e AS (SELECT *, CASE WHEN out AND NOT coalesce(lag(out) OVER (PARTITION BY doc_id, worded ORDER BY p), FALSE) THEN 1 ELSE 0 END AS opens FROM m)
SELECT doc_id, CAST(count(*) FILTER (worded) AS BIGINT) AS n_lines, CAST(count(*) FILTER (out) AS BIGINT) AS n_removed,
       CAST(sum(opens) AS BIGINT) AS n_runs, sha256(coalesce(string_agg(line, chr(10) ORDER BY p) FILTER (NOT out), '')) AS kept
FROM e GROUP BY doc_id
"""
