"""The hash-organised layout: rows in the order of a 4-wise independent hash of the key, with their positions.

A layout is a Parquet folder with one sub-folder per range of slots (``file_no``), and a manifest on the driver that
says which positions each holds; a reader opens only the folders that its positions touch.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce
from operator import or_

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from blockvar.functions.hashing import DIGITS, PRIME, WIDE_PRIME, FourWiseHash
from blockvar.sources.catalog import scaled_view
from blockvar.sources.shared import fresh_path, number_rows, state_of

SEED, FILES = 42, 8
#: Bytes of a folder that the number of folders aims at, if it is not given; ranges of a pushed predicate at most.
FOLDER_BYTES, PUSHED_RANGES = 256 << 20, 200
#: Beyond this many slots the smaller field would bias the hash noticeably.
SMALL_FIELD_SLOTS = 2**25


@dataclass(frozen=True)
class Layout:
    spark: SparkSession
    path: str
    schema: T.StructType
    n_rows: int
    slots: int
    hash: FourWiseHash | None
    manifest: tuple[tuple[int, int, int], ...]  # file_no, first position, rows

    def files_for(self, ranges: list[tuple[int, int]]) -> list[int]:
        """Folders that hold a position of half-open ranges."""
        return [f for f, first, rows in self.manifest if any(low < first + rows and high > first for low, high in ranges)]

    def read(self, columns: list[str] | None = None, ranges: list[tuple[int, int]] | None = None) -> DataFrame:
        """Rows of position ranges, and of small gaps between them where there are many (all if None). Folders are pruned by the manifest, row groups by pushed ranges."""
        df = self.spark.read.schema(self.schema).parquet(self.path)
        if ranges is not None:
            df = df.where(F.col("file_no").isin(self.files_for(ranges)))
            merged = coarsened(merge_ranges(ranges), PUSHED_RANGES)  # a longer predicate costs more to plan than it saves
            df = df.where(" OR ".join(f"(pos >= {low} AND pos < {high})" for low, high in merged) or "FALSE")
        return df.select(*columns) if columns else df


def merge_ranges(ranges: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for low, high in sorted(ranges):
        if out and low <= out[-1][1]:
            out[-1] = (out[-1][0], max(out[-1][1], high))
        else:
            out.append((low, high))
    return out


def coarsened(ranges: list[tuple[int, int]], most: int) -> list[tuple[int, int]]:
    """Sorted ranges joined over their smallest gaps, until there are at most ``most``."""
    if len(ranges) <= most:
        return ranges
    gaps = sorted(range(1, len(ranges)), key=lambda k: ranges[k][0] - ranges[k - 1][1], reverse=True)
    cuts = [0, *sorted(gaps[: most - 1]), len(ranges)]
    return [(ranges[a][0], ranges[b - 1][1]) for a, b in zip(cuts[:-1], cuts[1:], strict=True)]


def layout_hash(n_rows: int, slots: int | None = None, seed: int = SEED, span: int = 0) -> FourWiseHash:
    """The hash for keys whose largest and least value are ``span`` apart: its field is large enough to tell all of them apart."""
    slots = slots or max(1, n_rows // 2)
    if span >= WIDE_PRIME:
        raise ValueError("keys lie too far apart; give a digest of them")
    return FourWiseHash.seeded(seed, slots, PRIME if slots <= SMALL_FIELD_SLOTS and span < PRIME else WIDE_PRIME)


def key_number(df: DataFrame, keys: list[str]) -> Column:
    """The number that is hashed: an integer key itself; 60 bits of a digest of other and composite keys."""
    kinds = [df.schema[k].dataType for k in keys]
    if len(keys) == 1 and isinstance(kinds[0], (T.ByteType, T.ShortType, T.IntegerType, T.LongType)):
        return F.col(f"`{keys[0]}`").cast("bigint")
    text = F.to_json(F.struct(*[F.col(f"`{k}`").alias(f"k{i}") for i, k in enumerate(keys)]))
    return F.conv(F.substring(F.md5(text), 1, DIGITS), 16, 10).cast("bigint")


def write_layout(df: DataFrame, path: str, key: str | list[str] = "rec_key", slots: int | None = None, files: int | None = None, seed: int = SEED, unique: bool | None = None) -> Layout:
    """Lay a view out by the hash of its key: one shuffle by slot range, one sort inside each range.

    The key may be any integers, negative and wide ones too, or other columns, alone or several, of which 60 bits of a
    digest are hashed. Null keys raise. ``unique`` says that the key is known to be unique; otherwise it is checked, and
    duplicates raise. Counts of the ranges come from a pass over the key alone, so positions are known while the rows
    are written; they must add up to the rows of the table. ``files`` follows from the table's size if it is not given.
    """
    spark, keys = df.sparkSession, [key] if isinstance(key, str) else list(key)
    number = key_number(df, keys)
    known = df.agg(F.count("*").alias("n"), F.count(F.when(reduce(or_, [F.col(f"`{k}`").isNull() for k in keys]), 1)).alias("nulls"), F.min(number).alias("low"), F.max(number).alias("high")).first()
    n_rows = known["n"]
    if known["nulls"]:
        raise ValueError(f"{known['nulls']} rows have no key")
    if not unique and df.groupBy(*keys).count().where("count > 1").limit(1).count():
        raise ValueError(f"{key} is not unique: rows of one key would not be independent draws")
    files = files or max(FILES, -(-n_rows * 8 * (len(df.columns) + 2) // FOLDER_BYTES))
    hashed = layout_hash(n_rows, slots, seed, (known["high"] or 0) - (known["low"] or 0))
    placed = df.withColumn("slot", hashed.expr(number)).withColumn("file_no", F.expr(f"CAST(slot * {files} DIV {hashed.slots} AS INT)"))
    counts = {r["file_no"]: r["count"] for r in placed.groupBy("file_no").count().collect()}  # a row for each folder
    if sum(counts.get(f, 0) for f in range(files)) != n_rows:
        raise RuntimeError("rows fall outside the layout's folders")
    manifest, total = [], 0
    for f in range(files):
        manifest.append((f, total, counts.get(f, 0)))
        total += counts.get(f, 0)
    starts = F.array(*[F.lit(first).cast("bigint") for _, first, _ in manifest])
    place = F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1))
    rows = placed.repartitionById(files, "file_no").sortWithinPartitions("slot", *keys).withColumn("pos", F.get(starts, F.col("file_no")) + place)
    rows.write.partitionBy("file_no").parquet(path)
    return Layout(spark, path, _fields(rows), n_rows, hashed.slots, hashed, tuple(m for m in manifest if m[2]))


def write_natural(df: DataFrame, path: str, key: str = "rec_key", files: int = FILES) -> Layout:
    """The rows in the order of their key, every row a slot of its own: plain block sampling, without a guarantee."""
    spark, n_rows = df.sparkSession, df.count()
    rows = number_rows(df, [key], "pos").withColumn("slot", F.col("pos")).withColumn("file_no", F.expr(f"CAST(pos * {files} DIV {max(1, n_rows)} AS INT)"))
    rows.write.partitionBy("file_no").parquet(path)
    bounds = [-(-f * n_rows // files) for f in range(files + 1)]
    return Layout(spark, path, _fields(rows), n_rows, n_rows, None, tuple((f, a, b - a) for f, (a, b) in enumerate(zip(bounds, bounds[1:], strict=False)) if b > a))


def _fields(rows: DataFrame) -> T.StructType:
    return T.StructType([f for f in rows.schema if f.name != "file_no"] + [T.StructField("file_no", T.IntegerType())])


_written: dict[tuple, Layout] = {}


def view_layout(spark: SparkSession, sf_dir: str, view: str, natural: bool = False) -> Layout:
    """The layout of a catalogued view, written once per session, folder and state of its files."""
    key = (spark.sparkContext.applicationId, sf_dir, view, natural, state_of(spark, sf_dir))
    if key not in _written:
        df, path = scaled_view(spark, sf_dir, view), fresh_path(spark, f"layout-{view}")
        _written[key] = write_natural(df, path) if natural else write_layout(df, path, unique=True)
    return _written[key]
