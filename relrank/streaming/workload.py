"""Query logs as streams: demand by window, and its merge into side tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def read_log(spark: SparkSession, path: str, schema, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def _marked(conditions: DataFrame, late: str) -> DataFrame:
    """A stream with its watermark, which needs times with a zone."""
    return conditions.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late) if conditions.isStreaming else conditions


def windowed_rqf(conditions: DataFrame, window: str = "1 day", late: str = "1 day", slide: str | None = None) -> DataFrame:
    """window_start, attr, val, rqf of a stream or a table of conditions with a time. Queries later than the watermark
    are dropped, and state of closed windows goes."""
    marked = _marked(conditions, late)
    w = F.window("ts", window, slide) if slide else F.window("ts", window)
    return marked.groupBy(w.alias("w"), "attr", "val").agg(F.count("*").alias("rqf")).select(F.col("w.start").cast("timestamp_ntz").alias("window_start"), "attr", "val", "rqf")


def sessions(conditions: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """user_id, begin, n: runs of a user's queries without a longer gap."""
    marked = _marked(conditions, late)
    return marked.groupBy("user_id", F.session_window("ts", gap).alias("s")).agg(F.count("*").alias("n")).select("user_id", F.col("s.start").alias("begin"), "n")


def merge_into(path: str):
    """A foreachBatch sink: each batch's counts become one more part of the table, keyed by batch so that a repeated
    batch replaces itself; totals() sums the parts."""

    def upsert(batch: DataFrame, batch_id: int) -> None:
        batch.groupBy("attr", "val").agg(F.sum("rqf").alias("rqf")).write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return upsert


def totals(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.option("basePath", path).parquet(path).groupBy("attr", "val").agg(F.sum("rqf").alias("rqf"))


def decayed(windows: DataFrame, now, half_life_days: float = 30.0) -> DataFrame:
    """attr, val, rqf with older windows counting less: a plain sum at reading time, no state."""
    age = (F.unix_timestamp(F.lit(now)) - F.unix_timestamp(F.col("window_start").cast("timestamp"))) / 86400.0
    return windows.groupBy("attr", "val").agg(F.sum(F.col("rqf") * F.pow(F.lit(2.0), -age / half_life_days)).alias("rqf"))
