"""Helpers that the training-data operators share."""

from __future__ import annotations

import ctypes
import tempfile
import uuid
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: White space of the word pattern ``[^\x20\x09-\x0D]+``.
SPACES = " \t\n\x0b\x0c\r"
SPACE_CLASS = "[\\x20\\x09-\\x0D]"


def shared_dir(spark: SparkSession) -> str:
    """Folder that the driver and all executors see: ``spark.checkpoint.dir``, or a local one where that is unset and all runs in one process (tests)."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not found:
        if spark.sparkContext.master.split("[")[0] != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        found = getattr(shared_dir, "own", None) or tempfile.mkdtemp(prefix="blockvar-shared-")
        shared_dir.own = found
    return found.rstrip("/")


def materialise(df: DataFrame, name: str, **options: str) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it again: lineage ends there and a lost executor costs nothing. ``options`` are the writer's."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.options(compression="zstd", **options).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def partitions(spark: SparkSession) -> int:
    """Partitions of a shuffle; sized by the session for the cluster and the input."""
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))


def utf8(text: object) -> bytes:
    """UTF-8 of a text as Arrow hands it over; nulls are empty."""
    if isinstance(text, str):
        return text.encode("utf-8", "surrogatepass")
    return b"" if text is None or isinstance(text, float) else bytes(text)


#: Stands for a null id while rows pass through Python, where nulls would turn ids into floats.
NO_ID = -(2**63)


def id_in(name: str) -> Column:
    return F.coalesce(F.col(f"`{name}`").cast("long"), F.lit(NO_ID))


def id_out(df: DataFrame, name: str) -> DataFrame:
    return df.withColumn(name, F.when(F.col(name) != NO_ID, F.col(name)))


def free_column(df: DataFrame, base: str) -> str:
    """A column name that ``df`` does not have (case-insensitively)."""
    taken, name = {c.lower() for c in df.columns}, base
    while name.lower() in taken:
        name = f"_{name}"
    return name


def by_bytes(frames: Iterable[pd.DataFrame], column: str, most: int = 1 << 20) -> Iterator[tuple[pd.DataFrame, list[bytes]]]:
    """Cut Arrow batches into runs of rows of about ``most`` bytes, so that numpy temporaries stay small."""
    for frame in frames:
        raw = [utf8(x) for x in frame[column].to_numpy()]
        start, size = 0, 0
        for i, x in enumerate(raw):
            size += len(x)
            if size >= most:
                yield frame.iloc[start : i + 1], raw[start : i + 1]
                start, size = i + 1, 0
        if start < len(raw):
            yield frame.iloc[start:], raw[start:]


def join_bytes(raw: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """One array of all bytes, and the start and length of each text in it."""
    lens = np.fromiter(map(len, raw), np.int64, len(raw))
    starts = np.cumsum(lens) - lens
    return np.frombuffer(b"".join(raw), np.uint8), starts, lens


def mix64(x: np.ndarray) -> np.ndarray:
    """Finaliser that spreads every input bit over the 64-bit word."""
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xFF51AFD7ED558CCD)
    x ^= x >> np.uint64(33)
    x *= np.uint64(0xC4CEB9FE1A85EC53)
    x ^= x >> np.uint64(33)
    return x


def words_column(text: Column) -> Column:
    """Words ``[^\\x20\\x09-\\x0D]+`` of a text; a null has none."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), f"{SPACE_CLASS}+"), lambda w: w != "")


def give_back() -> None:
    """Return freed memory of a Python worker to the system: workers are used again, and would keep their largest size."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library: nothing to trim
        return


def freeing(run: Callable[[Iterable], Iterator]) -> Callable[[Iterable], Iterator]:
    """``run`` of a task's batches, after which the worker gives its memory back."""

    def wrapped(batches: Iterable) -> Iterator:
        yield from run(batches)
        give_back()

    return wrapped


def slices(batch: pa.RecordBatch, column: str, most: int = 1 << 20) -> Iterator[pa.RecordBatch]:
    """Cut a batch where the bytes of a text or binary column reach ``most``; views, not copies. An empty batch comes as it is."""
    size = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False)
    total = np.cumsum(size, dtype=np.int64)
    at = 0
    while at < len(total):
        done = total[at - 1] if at else 0
        stop = max(at + 1, int(np.searchsorted(total, done + most, side="left")) + 1)
        yield batch.slice(at, stop - at)
        at = stop
    if not len(total):
        yield batch
