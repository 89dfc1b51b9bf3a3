"""Structured Streaming over events: windows, late rows, joins, and a stratified sample kept up to date."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from sampleforge.functions.columns import row_hash

SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def source(spark: SparkSession, path: str, files_per_batch: int = 1) -> DataFrame:
    """Events from files as they arrive; time is read as UTC, since watermarks need a time zone."""
    return spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", files_per_batch).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def tumbling(events: DataFrame, width: str = "1 day", delay: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", delay).groupBy(F.window("ts", width), "event_type").agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("cents"))


def sliding(events: DataFrame, width: str = "2 days", step: str = "1 day", delay: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", delay).groupBy(F.window("ts", width, step)).agg(F.count("*").alias("n"))


def session(events: DataFrame, gap: str = "6 hours", delay: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", delay).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))


def without_repeats(events: DataFrame, delay: str = "1 day") -> DataFrame:
    """Each event once while the watermark allows to tell."""
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def with_static(events: DataFrame, static: DataFrame, key: str) -> DataFrame:
    return events.join(static, key, "left")


def within(left: DataFrame, right: DataFrame, interval: str = "1 hour", delay: str = "1 day") -> DataFrame:
    """Pairs of one user's rows, the right one at most an interval after the left."""
    a = left.withWatermark("ts", delay).select(F.col("user_id").alias("u"), F.col("ts").alias("at"), F.col("event_id").alias("first_id"))
    b = right.withWatermark("ts", delay).select("user_id", "ts", F.col("event_id").alias("second_id"))
    return a.join(b, F.expr(f"u = user_id AND ts >= at AND ts <= at + interval {interval}"))


def bottom_k(events: DataFrame, k: int, path: str, checkpoint: str, stratum: str = "event_type") -> DataFrame:
    """A stream's sample: the k rows of least hash of each stratum, kept in versioned tables by batch.

    Bottom-k by hash merges: a batch is folded into the last version, and a replayed batch gives the same table again.
    """
    spark = events.sparkSession

    def fold(batch: DataFrame, number: int) -> None:
        new = batch.withColumn("row_hash", F.expr(row_hash("events")))
        if number:
            new = new.unionByName(spark.read.parquet(f"{path}/v{number - 1}"))
        new = new.dropDuplicates(["event_id"])
        rank = F.row_number().over(Window.partitionBy(stratum).orderBy("row_hash"))
        new.withColumn("__rank", rank).where(F.col("__rank") <= k).drop("__rank").write.mode("overwrite").parquet(f"{path}/v{number}")

    query = events.writeStream.foreachBatch(fold).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.parquet(f"{path}/v{query.lastProgress['batchId']}") if query.lastProgress else None


def drain(df: DataFrame, path: str, mode: str = "append") -> DataFrame:
    """Runs a stream over what is there and gives its output, written to one table a batch: all batches of "append", the last of
    "complete", and for "update" every batch, told apart by the column `batch`.

    A batch that is replayed after a failure overwrites its own table, so nothing is counted twice.
    """
    spark, schema, batches = df.sparkSession, df.schema, []

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/rows/batch={number}")
        batches.append(number)

    query = df.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", f"{path}/log").trigger(availableNow=True).start()
    query.awaitTermination()
    if not batches:
        empty = spark.createDataFrame([], schema)
        return empty.withColumn("batch", F.lit(0)) if mode == "update" else empty
    rows = spark.read.schema(T.StructType([*schema.fields, T.StructField("batch", T.IntegerType())])).parquet(f"{path}/rows")
    if mode == "complete":
        rows = rows.where(F.col("batch") == max(batches))
    return rows if mode == "update" else rows.drop("batch")


def arrivals(events: DataFrame, path: str, late: str, files: int = 4) -> str:
    """events as files that arrive one after the other, by even stretches of time; rows of the first stretch that satisfy `late` come
    with the last file."""
    lo, hi = events.agg(F.min(F.unix_timestamp(F.col("ts").cast("timestamp"))), F.max(F.unix_timestamp(F.col("ts").cast("timestamp")))).first()
    at = F.least(F.lit(files - 1), F.floor(files * (F.unix_timestamp(F.col("ts").cast("timestamp")) - lo) / F.lit(max(1, hi - lo))))
    placed = events.withColumn("__at", F.when((at == 0) & F.expr(late), files - 1).otherwise(at))
    for k in range(files):
        placed.where(F.col("__at") == k).drop("__at").coalesce(1).write.mode("append").parquet(path)
    return path
