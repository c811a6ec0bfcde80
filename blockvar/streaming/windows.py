"""Streams of events: windowed variances with watermarks, de-duplication, enrichment, upkeep of moments, and ingest into a layout."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from blockvar.functions.hashing import FourWiseHash
from blockvar.sources.shared import fresh_path
from blockvar.streaming.moments import MomentStore, stateful_moments

LATE = "10 minutes"
PROVIDER = "spark.sql.streaming.stateStore.providerClass"
ON_DISK = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
PARTITIONS = "spark.sql.shuffle.partitions"
#: Keys of a stream's state lie on the executors' disks, not on their heaps; they are not counted, which would look each up once more.
STATE = {PROVIDER: ON_DISK, "spark.sql.streaming.stateStore.rocksdb.trackTotalNumberOfRows": "false"}
#: A partition of a state opens its own store and saves it for every batch; it is worth that for so many bytes of a table.
STATE_BYTES = 8 << 20


def stream_of(spark: SparkSession, path: str, schema: T.StructType, files: int = 1) -> DataFrame:
    """Parquet files of a folder as a stream, oldest first."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path)


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream; times are instants of the session's zone."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    df = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return df.withColumn("ts", F.col("ts").cast("timestamp"))


def tumbling(events: DataFrame, width: str = "1 hour", late: str = LATE) -> DataFrame:
    """Variance of the values by window and type; rows older than the watermark are dropped."""
    return events.withWatermark("ts", late).groupBy(F.window("ts", width), "event_type").agg(F.count("*").alias("n"), F.var_pop("value").alias("variance"))


def sliding(events: DataFrame, width: str = "1 hour", step: str = "15 minutes", late: str = LATE) -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.window("ts", width, step)).agg(F.count("*").alias("n"), F.var_pop("value").alias("variance"))


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = LATE) -> DataFrame:
    return events.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap)).agg(F.count("*").alias("n"), F.var_pop("value").alias("variance"))


def unique_events(events: DataFrame, late: str = LATE) -> DataFrame:
    """Keys must be unique for blocks to be independent: repeats within the watermark go."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def enriched(events: DataFrame, customers: DataFrame) -> DataFrame:
    """Events with static attributes of their user."""
    return events.join(customers.select(F.col("c_custkey").alias("user_id"), "c_mktsegment"), "user_id", "left")


def slot_ingest(hashed: FourWiseHash, path: str, files: int, key: str = "event_id"):  # noqa: ANN201
    """A ``foreachBatch`` body that appends to slot ranges, so that every range mixes all times.

    Positions are dense again after ``write_layout`` of the appended folder.
    """

    def write(batch: DataFrame, batch_id: int) -> None:
        slot = hashed.expr(F.col(key))
        rows = batch.withColumn("slot", slot).withColumn("file_no", (F.col("slot") * files / hashed.slots).cast("int"))
        rows.repartition(files, "file_no").sortWithinPartitions("slot", key).write.mode("overwrite").partitionBy("file_no").parquet(f"{path}/batch={batch_id}")

    return write


def state_partitions(spark: SparkSession, path: str) -> int:
    """The session's partitions, or fewer where a table is small: one for each core at least."""
    table = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    size = table.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(table).getLength()
    return min(int(spark.conf.get(PARTITIONS)), max(spark.sparkContext.defaultParallelism, -(-size // STATE_BYTES)))


def drain(df: DataFrame, mode: str = "append", partitions: int | None = None) -> DataFrame:
    """Run a stream over all that is there and return what it wrote.

    Appended rows go to Parquet files in the shared folder, never through the driver. Modes that write rows again
    replace their keys' rows, which a memory table on the driver holds: as many as there are groups. ``partitions`` are
    those of an appended stream's state, else the session's.
    """
    spark, name = df.sparkSession, "stream_" + uuid.uuid4().hex
    writer = df.writeStream.outputMode(mode).option("checkpointLocation", fresh_path(spark, "stream")).trigger(availableNow=True)
    if mode != "append":
        writer.format("memory").queryName(name).start().awaitTermination()
        return spark.table(name)
    path, settings = fresh_path(spark, name), STATE | ({PARTITIONS: str(partitions)} if partitions else {})
    before = {k: spark.conf.get(k, None) for k in settings}
    try:
        for k, v in settings.items():  # a stream takes the session's settings as it starts
            spark.conf.set(k, v)
        query = writer.format("parquet").start(path)
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)
    query.awaitTermination()
    return spark.read.schema(df.schema).parquet(path)


def fifth(column: str) -> Column:
    """Rounded to five places. Values are in hundredths, so exact halves are common in small windows: they all go up, in the SQL as here."""
    return F.round(F.col(column) + 1e-9, 5).alias(column)


def _stateful(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = drain(stateful_moments(event_stream(spark, sf_dir), "event_type", "value"), "update")
    return out.select(F.col("key").alias("event_type"), "n", F.round("variance", 5).alias("variance"))


def _kept_up(spark: SparkSession, sf_dir: str) -> DataFrame:
    store = MomentStore(spark, ["value"])
    query = event_stream(spark, sf_dir).writeStream.foreachBatch(store.update).option("checkpointLocation", fresh_path(spark, "stream")).trigger(availableNow=True).start()
    query.awaitTermination()
    return store.variance()


def _ingest(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = fresh_path(spark, "ingest")
    hashed = FourWiseHash.seeded(42, 5000)
    query = event_stream(spark, sf_dir).writeStream.foreachBatch(slot_ingest(hashed, path, 4)).option("checkpointLocation", fresh_path(spark, "stream")).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.parquet(path).groupBy("file_no").agg(F.count("*").alias("n"))


#: Streams into files, or into memory tables where rows are written again; unit tests compare them with the batch answers.
QUERIES = {
    "stream_tumbling": lambda s, d: drain(tumbling(event_stream(s, d)), "complete").select("event_type", "n", fifth("variance")),
    "stream_sliding": lambda s, d: drain(sliding(event_stream(s, d)), "complete").select("n", fifth("variance")),
    "stream_sessions": lambda s, d: drain(sessions(event_stream(s, d)), "append").select("user_id", "n"),
    "stream_unique": lambda s, d: drain(unique_events(event_stream(s, d)), partitions=state_partitions(s, f"{d}/events.parquet")).select("event_id"),
    "stream_enriched": lambda s, d: drain(enriched(event_stream(s, d), s.read.parquet(f"{d}/customer.parquet"))).select("event_id", "c_mktsegment"),
    "stream_moments_state": _stateful,
    "stream_moments_store": _kept_up,
    "stream_slot_ingest": _ingest,
}
ORACLES = {
    "stream_tumbling": "SELECT event_type, count(*) AS n, round(var_pop(value) + 1e-9, 5) AS variance FROM events WHERE ts IS NOT NULL GROUP BY epoch_us(ts) // 3600000000, event_type",
    "stream_sliding": "SELECT count(*) AS n, round(var_pop(value) + 1e-9, 5) AS variance FROM (SELECT value, epoch_us(ts) // 900000000 - unnest(range(4)) AS w FROM events WHERE ts IS NOT NULL) GROUP BY w",
    # a session is written once the watermark, 10 minutes before the newest event, has passed its end
    "stream_sessions": """WITH e AS (SELECT user_id, ts, coalesce(ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) <= INTERVAL 30 MINUTE, FALSE) AS goes_on FROM events WHERE ts IS NOT NULL),
s AS (SELECT user_id, ts, sum(CASE WHEN goes_on THEN 0 ELSE 1 END) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e)
SELECT user_id, count(*) AS n FROM s GROUP BY user_id, k HAVING max(ts) + INTERVAL 30 MINUTE <= (SELECT max(ts) - INTERVAL 10 MINUTE FROM e)""",
    "stream_moments_state": "SELECT event_type, count(*) AS n, round(var_pop(value), 5) AS variance FROM events GROUP BY event_type",
    "stream_unique": "SELECT event_id FROM events",
    "stream_enriched": "SELECT event_id, c_mktsegment FROM events LEFT JOIN customer ON c_custkey = user_id",
}
