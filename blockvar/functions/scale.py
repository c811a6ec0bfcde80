"""Scaling of attributes to [0, 1] and other normalisers."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


def as_number(df: DataFrame, name: str) -> Column:
    """An attribute as a number whose differences are exact where its type's are: dates in days, timestamps in microseconds."""
    kind = df.schema[name].dataType
    column = F.col(f"`{name}`")
    if isinstance(kind, T.TimestampNTZType):
        return F.expr(f"timestampdiff(MICROSECOND, TIMESTAMP_NTZ '1970-01-01 00:00:00', `{name}`)")
    if isinstance(kind, T.TimestampType):
        return F.unix_micros(column)
    if isinstance(kind, T.DateType):
        return F.unix_date(column).cast("bigint")
    if isinstance(kind, T.BooleanType):
        return column.cast("int")
    if isinstance(kind, T.NumericType):
        return column
    raise TypeError(f"{name} is {kind.simpleString()}; give a number, date, timestamp, boolean, or a code of it")


def without_nan(df: DataFrame, name: str, value: Column | None = None) -> Column:
    """An attribute, null where it is not a number: no method counts such rows."""
    value = F.col(f"`{name}`") if value is None else value
    return F.when(~F.isnan(value), value) if isinstance(df.schema[name].dataType, (T.FloatType, T.DoubleType)) else value


def unit_scale(value: Column, low: object, high: object) -> Column:
    """Min-max scaled to [0, 1]; 0 for a constant. The shift comes before the cast, so large integers keep their digits."""
    low, high = (x if isinstance(x, Column) else F.lit(x) for x in (low, high))
    width = (high - low).cast("double")
    return F.when(value.isNull(), None).when(width == 0, F.lit(0.0)).otherwise((value - low).cast("double") / width)


def column_stats(df: DataFrame, attrs: list[str]) -> dict[str, tuple[object, object]]:
    """Least and largest value of each attribute over all rows; one pass, or footers alone with a source that pushes aggregates down."""
    row = df.agg(*[f(without_nan(df, a, as_number(df, a))).alias(f"{n}_{i}") for i, a in enumerate(attrs) for n, f in (("lo", F.min), ("hi", F.max))]).first()
    return {a: (row[f"lo_{i}"], row[f"hi_{i}"]) for i, a in enumerate(attrs)}


def scaled(df: DataFrame, attrs: list[str], keep: list[str]) -> DataFrame:
    """``df`` with its attributes scaled by their own extremes; other columns of ``keep`` untouched."""
    stats = column_stats(df, attrs)
    return df.select(*[c for c in keep if c not in attrs], *[unit_scale(as_number(df, a), *stats[a]).alias(a) for a in attrs])


def selectivity(df: DataFrame, where: str) -> Column:
    """Share of rows that satisfy a predicate, as an aggregate."""
    return F.avg(F.coalesce(F.expr(where), F.lit(False)).cast("int"))
