"""Windowed counts of event streams."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from stlake.sources.feeds import micros


def events(spark: SparkSession, path: str, per_trigger: int = 1) -> DataFrame:
    """The event files of a folder as a stream, with event time ``at`` (the wall clock, read as UTC)."""
    schema = spark.read.parquet(path).schema
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).parquet(path)
    return stream.withColumn("at", F.timestamp_micros(micros("ts")))


def windowed(df: DataFrame, by: Column, late: str = "10 minutes", keys: tuple[str, ...] = ()) -> DataFrame:
    """Events of each window (and key); a window is final once the watermark has passed it."""
    out = df.withWatermark("at", late).groupBy(by.alias("w"), *keys).agg(F.count(F.lit(1)).alias("n"))
    return out.select(F.unix_micros("w.start").alias("start_us"), F.unix_micros("w.end").alias("end_us"), *keys, "n")


def tumbling(width: str = "1 day") -> Column:
    return F.window("at", width)


def sliding(width: str = "1 day", step: str = "12 hours") -> Column:
    return F.window("at", width, step)


def session(gap: str = "6 hours") -> Column:
    return F.session_window("at", gap)
