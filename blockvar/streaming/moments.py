"""Running moments: (n, mean, m2) per attribute, merged in the numerically stable form.

They answer unfiltered variances at once, and cannot serve a predicate.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def merge(a: tuple[int, float, float], b: tuple[int, float, float]) -> tuple[int, float, float]:
    """Moments of two sets of rows together."""
    n = a[0] + b[0]
    if not n:
        return (0, 0.0, 0.0)
    gap = b[1] - a[1]
    return n, a[1] + gap * b[0] / n, a[2] + b[2] + gap * gap * a[0] * b[0] / n


def batch_moments(df: DataFrame, attrs: list[str]) -> list[tuple[str, int, float, float]]:
    """One row per attribute, from one pass."""
    row = df.agg(*[f.alias(f"{n}_{i}") for i, a in enumerate(attrs) for n, f in (("n", F.count(a)), ("m", F.avg(a)), ("v", F.var_pop(a)))]).first()
    return [(a, row[f"n_{i}"], row[f"m_{i}"] or 0.0, (row[f"v_{i}"] or 0.0) * row[f"n_{i}"]) for i, a in enumerate(attrs)]


class MomentStore:
    """Moments of a table that grows by batches; ``update`` also serves as the body of ``foreachBatch``.

    Batch ids rise, as a stream's do, and one that is not above the last is skipped. With a ``path`` in a shared folder the
    moments are written there after each batch, with the batch's id, as one file of a row for each attribute that appears
    whole or not at all; a store opened on the same path goes on from the last of them, so a restarted stream does not
    count a batch twice. Without a path they live as long as the driver.
    """

    SCHEMA = "version long, last_id long, attr string, n long, mean double, m2 double"

    def __init__(self, spark: SparkSession, attrs: list[str], path: str | None = None):
        self.spark, self.attrs, self.path = spark, attrs, path
        self.state, self.last_id, self.version = {a: (0, 0.0, 0.0) for a in attrs}, None, 0
        if path is not None:
            self.restore()

    def restore(self) -> None:
        """Take the newest written moments; attributes that they lack raise."""
        self.spark.createDataFrame([], self.SCHEMA).coalesce(1).write.mode("append").parquet(self.path)  # the folder exists
        written = self.spark.read.schema(self.SCHEMA).parquet(self.path)
        self.version = written.agg(F.max("version")).first()[0] or 0
        rows = written.where(F.col("version") == self.version).collect()  # a row for each attribute
        if rows and {r["attr"] for r in rows} != set(self.attrs):
            raise ValueError(f"moments of other attributes in {self.path}")
        for r in rows:
            self.state[r["attr"]], self.last_id = (r["n"], r["mean"], r["m2"]), r["last_id"]

    def update(self, batch: DataFrame, batch_id: int | None = None) -> None:
        if batch_id is not None and self.last_id is not None and batch_id <= self.last_id:
            return
        state = {a: merge(self.state[a], tuple(moments)) for a, *moments in batch_moments(batch, self.attrs)}
        last = self.last_id if batch_id is None else batch_id
        if self.path is not None:
            rows = [(self.version + 1, last, a, *state[a]) for a in self.attrs]
            self.spark.createDataFrame(rows, self.SCHEMA).coalesce(1).write.mode("append").parquet(self.path)
        self.state, self.last_id, self.version = state, last, self.version + 1

    def variance(self) -> DataFrame:
        rows = [(a, n, m, m2 / n if n else None) for a, (n, m, m2) in self.state.items()]
        return self.spark.createDataFrame(rows, "attr string, n long, mean double, variance double")


def stateful_moments(stream: DataFrame, key: str, value: str) -> DataFrame:
    """key, n, mean, variance after every micro-batch, with the moments in the stream's own state."""
    out = T.StructType([T.StructField("key", T.StringType()), T.StructField("n", T.LongType()), T.StructField("mean", T.DoubleType()), T.StructField("variance", T.DoubleType())])
    kept = T.StructType([T.StructField("n", T.LongType()), T.StructField("mean", T.DoubleType()), T.StructField("m2", T.DoubleType())])

    def step(group: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:  # noqa: ANN001
        now = state.get if state.exists else (0, 0.0, 0.0)
        for frame in frames:
            x = frame["value"].dropna()
            if len(x):
                now = merge(now, (len(x), float(x.mean()), float(((x - x.mean()) ** 2).sum())))
        state.update(now)
        yield pd.DataFrame({"key": [group[0]], "n": [now[0]], "mean": [now[1]], "variance": [now[2] / now[0] if now[0] else None]})

    rows = stream.select(F.col(key).cast("string").alias("key"), F.col(value).cast("double").alias("value"))
    return rows.groupBy("key").applyInPandasWithState(step, out, kept, "update", "NoTimeout")
