"""Edges from event streams: windows with watermarks, deduplication, and user-kind edge counts kept up to date."""

from __future__ import annotations

from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

#: State on the executors' disks, with bounded memory; the default keeps every key on the heap.
STATE = {
    "spark.sql.streaming.stateStore.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider",
    "spark.sql.streaming.stateStore.rocksdb.boundedMemoryUsage": "true",
    "spark.sql.streaming.stateStore.rocksdb.maxMemoryUsageMB": "256",
}


def event_stream(spark: SparkSession, path: str, late: str = "10 minutes", files_per_trigger: int = 1) -> DataFrame:
    """Events with a watermark; times without a zone are read in the session's zone.  path: a folder of files, or one file."""
    schema = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
    raw = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger)
    folder, _, name = spark.read.schema(schema).parquet(path).inputFiles()[0].rpartition("/")
    if name == path.rstrip("/").rpartition("/")[2]:  # a stream reads folders: the file's, and of it this file
        raw, path = raw.option("pathGlobFilter", name), folder
    raw = raw.parquet(path)
    return raw.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)


def tumbling_edges(events: DataFrame, width: str = "1 hour") -> DataFrame:
    return events.groupBy(F.window("ts", width).alias("w"), "user_id", "event_type").agg(F.count(F.lit(1)).alias("mult")).select(F.col("w.start").alias("start"), "user_id", "event_type", "mult")


def sliding_edges(events: DataFrame, width: str = "1 hour", step: str = "15 minutes") -> DataFrame:
    return events.groupBy(F.window("ts", width, step).alias("w"), "user_id", "event_type").agg(F.count(F.lit(1)).alias("mult")).select(F.col("w.start").alias("start"), "user_id", "event_type", "mult")


def sliding_from_panes(panes: DataFrame, panes_each: int = 4, minutes: int = 15) -> DataFrame:
    """sliding_edges of the tumbling_edges whose width is its step: a stream then keeps one row of state where it would keep one for each window."""
    back = F.explode(F.sequence(F.lit(0), F.lit(panes_each - 1))).alias("_k")
    placed = panes.select("start", "user_id", "event_type", "mult", back).withColumn("start", F.timestamp_micros(F.unix_micros("start") - F.col("_k") * F.lit(minutes * 60_000_000).cast("long")))
    return placed.groupBy("start", "user_id", "event_type").agg(F.sum("mult").alias("mult"))


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return events.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("events"), F.sum("value").alias("value")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "user_id", "events", "value")


def deduplicated(events: DataFrame) -> DataFrame:
    """Each event id once within the watermark."""
    return events.dropDuplicatesWithinWatermark(["event_id"])


def incremental_counts(events: DataFrame, target: str, checkpoint: str) -> StreamingQuery:
    """User-kind edge counts as a table at target: a batch adds its own counts as a part named by the batch, so a batch that is run again replaces itself."""

    def add(batch: DataFrame, number: int) -> None:
        counted = batch.groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("mult"))
        counted.write.mode("overwrite").parquet(f"{target}/batch={number}")

    return events.writeStream.foreachBatch(add).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def counts_at(spark: SparkSession, target: str) -> DataFrame:
    """The edges now: sums over the parts written so far."""
    return spark.read.parquet(target).groupBy("user_id", "event_type").agg(F.sum("mult").alias("mult"))


def late_rows(q: StreamingQuery) -> int:
    """Rows that came behind the watermark and were dropped, over the batches that the query still remembers."""
    return sum(op.numRowsDroppedByWatermark for p in q.recentProgress for op in p.stateOperators)


def run_to_memory(df: DataFrame, name: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """A bounded run of a streaming query, its rows as a table in memory; for tests and small results."""
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)


@contextmanager
def state_on_disk(spark: SparkSession) -> Iterator[None]:
    """Queries that start here keep their state by STATE; a running one keeps the settings it began with."""
    before = {k: spark.conf.get(k, None) for k in STATE}
    for k, v in STATE.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def run_to_table(df: DataFrame, target: str, checkpoint: str, mode: str = "append", keys: list[str] | None = None) -> DataFrame:
    """A bounded run of a streaming query, its rows as a table at target; no row comes to the driver.

    append: every batch's rows.  update: a batch holds the rows that it changed, and of those of equal keys the last
    batch's counts.  complete: each batch holds all rows, and the last one's count; only two batches lie on disk.
    """
    last: list[int] = []

    def add(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{target}/{number % 2}" if mode == "complete" else f"{target}/batch={number}")
        last[:] = [number]

    with state_on_disk(df.sparkSession):
        q = df.writeStream.foreachBatch(add).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    if not last:
        return df.sparkSession.createDataFrame([], df.schema)
    if mode == "complete":
        return df.sparkSession.read.schema(df.schema).parquet(f"{target}/{last[0] % 2}")
    rows = df.sparkSession.read.schema(df.schema.add("batch", "long")).parquet(target)
    if mode == "update" and last[0]:
        rest = [c for c in df.columns if c not in keys]
        return rows.groupBy(*keys).agg(F.max_by(F.struct(*rest), "batch").alias("_now")).select(*keys, *(F.col(f"_now.{c}") for c in rest)).select(*df.columns)
    return rows.select(*df.columns)
