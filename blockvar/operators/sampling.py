"""Block and row sampling from a layout.

Several samples can be drawn in one job: a draw carries its run (seed) and round, and every step groups by them. Rows are
placed by a 4-wise independent hash, but starts, members and rows are drawn by a keyed digest, so that the draws of
different numbers behave as fully independent, as medians of blocks and bounds on sums of rows need.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from blockvar.functions.hashing import keyed_py, keyed_spark
from blockvar.functions.scale import without_nan
from blockvar.sources.layout import Layout
from blockvar.sources.shared import inline_rows

#: Kinds of draws: block starts, members of a run, and single rows.
START, MEMBER, ROW = "start", "member", "row"
SAMPLE = ["run", "round", "block"]


@dataclass(frozen=True)
class Draw:
    """One block to read: ``rows`` kept rows from position ``start`` on."""

    run: int
    round: int
    block: int
    start: int
    rows: int


def block_starts(n_rows: int, blocks: int, run: int, round_: int) -> list[int]:
    """Uniform start positions, new in every round."""
    return [keyed_py(START, run, round_, k) % n_rows for k in range(blocks)]


def round_draws(n_rows: int, blocks: int, rows: int, run: int, round_: int) -> list[Draw]:
    return [Draw(run, round_, k, s, rows) for k, s in enumerate(block_starts(n_rows, blocks, run, round_))]


def read_blocks(layout: Layout, draws: list[Draw], chunks: int, columns: list[str], first: int = 0) -> DataFrame:
    """Rows of the blocks with run, round, block, b (its rows), i (place in the block); blocks wrap at the table's end.

    Chunks of b rows each are read from number ``first`` to before ``chunks``. A row that lies in several blocks comes
    once for each. The segments are joined on position buckets, a hash join whose broadcast side has a few rows per
    block, whatever the table's size.
    """
    n, segments = layout.n_rows, []
    for d in draws:
        low, high = min(n, d.rows * first), min(n, d.rows * chunks)
        start = (d.start + low) % n if n else 0
        head = min(high - low, n - start)
        if head:
            segments.append((d, start, start + head, low))
        if high - low > head:
            segments.append((d, 0, high - low - head, low + head))
    width = max(64, max((d.rows for d in draws), default=64) * (chunks - first))
    local = [(k, d.run, d.round, d.block, d.rows, low, high, base) for d, low, high, base in segments for k in range(low // width, (high - 1) // width + 1)]
    spots = inline_rows(layout.spark, local, "bucket long, run int, round int, block int, b long, low long, high long, base long")
    rows = layout.read(["slot", "pos", *columns], [(low, high) for _, low, high, _ in segments])
    inside = F.expr(f"pos DIV {width} = bucket AND pos >= low AND pos < high")
    return rows.join(F.broadcast(spots), inside).select(*SAMPLE, "b", (F.col("pos") - F.col("low") + F.col("base")).alias("i"), "slot", *columns)


def redraw_runs(rows: DataFrame, columns: list[str], redraw: bool = True) -> DataFrame:
    """Within a chunk of b rows, every row of a slot's run gives way to a draw with replacement from that run.

    Rows are dealt by block first, so the window, the fill and the moments after it share one exchange. All columns
    travel inside the drawn struct: a filter on them stays above the draw.
    """
    rows = rows.withColumn("chunk", F.expr("i DIV b"))
    if not redraw:
        return rows.repartition(*SAMPLE).select(*SAMPLE, "b", "i", "chunk", *columns)
    run = Window.partitionBy(*SAMPLE, "chunk", "slot").orderBy("i").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    members = F.collect_list(F.struct(*columns)).over(run)
    dealt = rows.repartition(*SAMPLE).withColumn("members", members)
    choice = keyed_spark(MEMBER, "run", "round", "block", "i")
    drawn = dealt.select(*SAMPLE, "b", "i", "chunk", F.expr(f"get(members, CAST({choice} % size(members) AS INT))").alias("drawn"))
    return drawn.select(*SAMPLE, "b", "i", "chunk", *[F.col(f"drawn.{c}").alias(c) for c in columns])


def fill_blocks(rows: DataFrame, keep: str = "keep") -> DataFrame:
    """The first b rows of each block whose drawn row satisfies the predicate, with their number ``draw_no``."""
    order = Window.partitionBy(*SAMPLE).orderBy("i")
    return rows.where(F.col(keep)).withColumn("draw_no", F.row_number().over(order)).where(F.col("draw_no") <= F.col("b"))


def keep_flag(where: str | None) -> Column:
    return F.coalesce(F.expr(where), F.lit(False)) if where else F.lit(True)


def predicate_columns(layout: Layout, where: str | None) -> list[str]:
    """Columns of the layout that the predicate's text may name; too many is harmless, the planner prunes them."""
    if not where:
        return []
    names = set(re.findall(r"[A-Za-z_][A-Za-z_0-9]*", re.sub(r"'[^']*'", "", where)))
    return [f.name for f in layout.schema if f.name in names]


def kept_rows(layout: Layout, draws: list[Draw], attrs: list[str], where: str | None = None, chunks: int = 1, redraw: bool = True, first: int = 0) -> DataFrame:
    """Rows of the chunks from ``first`` to before ``chunks`` that satisfy the predicate after the draws in their runs: run, round, block, b, i, chunk, rec_key and the attributes (null where they are not numbers)."""
    needed = list(dict.fromkeys([c for c in ("rec_key", *attrs) if c in layout.schema.names]))
    extra = [c for c in predicate_columns(layout, where) if c not in needed]
    rows = read_blocks(layout, draws, chunks, needed + extra, first).withColumn("keep", keep_flag(where)).drop(*extra)
    rows = rows.withColumns({a: without_nan(rows, a) for a in attrs})
    return redraw_runs(rows, [*needed, "keep"], redraw).where("keep").drop("keep")


def sample_blocks(layout: Layout, draws: list[Draw], attrs: list[str], where: str | None = None, chunks: int = 1, redraw: bool = True) -> DataFrame:
    """Filled blocks: run, round, block, b, i, chunk, draw_no, rec_key and the attributes."""
    return fill_blocks(kept_rows(layout, draws, attrs, where, chunks, redraw).withColumn("keep", F.lit(True))).drop("keep")


def sample_rows(layout: Layout, run: int, round_: int, draws: int, attrs: list[str], where: str | None = None) -> DataFrame:
    """``draws`` independent uniform rows in draw order: j, keep, rec_key and the attributes."""
    wanted = layout.spark.range(draws).select(F.col("id").alias("j"), F.expr(f"{keyed_spark(ROW, str(run), str(round_), 'id')} % {max(1, layout.n_rows)}").alias("want"))
    needed = list(dict.fromkeys([c for c in ("rec_key", *attrs) if c in layout.schema.names]))
    extra = [c for c in predicate_columns(layout, where) if c not in needed]
    rows = layout.read(["pos", *needed, *extra])
    found = wanted.join(rows, F.col("want") == F.col("pos")).select("j", "pos", keep_flag(where).alias("keep"), *needed)
    return found.withColumns({a: without_nan(found, a) for a in attrs})
