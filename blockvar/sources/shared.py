"""The folder that the driver and the executors share, and tables written there."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_own: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``; a local folder where that is unset and all runs in one process, as in tests."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not found:
        if spark.sparkContext.master.split("[")[0] != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        _own[:] = _own or [tempfile.mkdtemp(prefix="blockvar-")]
        found = _own[0]
    return found.rstrip("/")


def fresh_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def state_of(spark: SparkSession, folder: str) -> int:
    """A number that changes when a file in a folder of tables does: from names, lengths and times of change."""
    jvm = spark.sparkContext._jvm
    path = jvm.org.apache.hadoop.fs.Path(folder)
    system = path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    return hash(tuple(sorted((str(f.getPath().getName()), f.getLen(), f.getModificationTime()) for f in system.listStatus(path))))


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Written as Parquet and read back; lineage ends there."""
    path = fresh_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def inline_rows(spark: SparkSession, rows: list[tuple[int, ...]], schema: str, most: int = 4000) -> DataFrame:
    """Integers as a table that is part of the plan (no job makes it); beyond ``most`` rows, a distributed one."""
    if not rows or len(rows) > most:
        return spark.createDataFrame(rows, schema)
    names = [f.split()[0] for f in schema.split(", ")]
    kinds = ", ".join(f"CAST({f.split()[0]} AS {f.split()[1]}) AS {f.split()[0]}" for f in schema.split(", "))
    return spark.sql(f"SELECT {kinds} FROM VALUES {', '.join(map(str, rows))} AS t({', '.join(names)})")


def number_rows(df: DataFrame, order: list[str], name: str = "rec_key") -> DataFrame:
    """Add 0, 1, 2, ... in the order of columns, without a single-partition window.

    Rows are range-partitioned and sorted, written with their place in the partition, and shifted by the sizes of the
    partitions before theirs (one number for each partition).
    """
    spark = df.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    sorted_ = materialise(df.repartitionByRange(parts, *order).sortWithinPartitions(*order).withColumn("__place", F.monotonically_increasing_id()), "numbered")
    part = F.shiftright("__place", 33)
    sizes = sorted_.groupBy(part.alias("p")).count().orderBy("p").collect()
    starts, total = [], 0
    for row in sizes:
        starts.append((row["p"], total))
        total += row["count"]
    shifts = spark.createDataFrame(starts or [(0, 0)], "__p long, __shift long")
    joined = sorted_.join(F.broadcast(shifts), part == F.col("__p"))  # a row for each partition
    return joined.withColumn(name, F.col("__shift") + F.col("__place").bitwiseAND(F.lit((1 << 33) - 1))).drop("__place", "__p", "__shift")
