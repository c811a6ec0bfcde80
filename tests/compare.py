"""Comparison of a Spark result with a DuckDB one."""

from __future__ import annotations


def same(spark_rows, duck_rows) -> bool:
    """Equal columns and rows, whatever their order."""
    a, b = spark_rows.toPandas(), duck_rows.df()
    columns = sorted(a.columns)
    if columns != sorted(b.columns) or len(a) != len(b):
        return False
    x, y = (f[columns].astype(str).sort_values(columns).reset_index(drop=True) for f in (a, b))
    return bool((x == y).all().all())
