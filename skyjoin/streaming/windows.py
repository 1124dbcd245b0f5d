"""Windowed counts that batch and streaming DataFrames share."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.astro import epoch_micros


def zoned(df: DataFrame, height: float = 30) -> DataFrame:
    return df.withColumn("zone", F.floor((F.col("dec") + 90) / height))


def cell_counts(df: DataFrame, size: str, slide: str | None = None) -> DataFrame:
    """(start_us, zone, n): rows for each window, tumbling or sliding, and zone."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return df.groupBy(w.alias("w"), "zone").agg(F.count("*").alias("n")).select(epoch_micros(F.col("w.start")).alias("start_us"), "zone", "n")


def sessions(df: DataFrame, gap: str) -> DataFrame:
    """(obj_id, start_us, n): runs of an object's observations less than a gap apart."""
    return df.groupBy(F.session_window("ts", gap).alias("w"), "obj_id").agg(F.count("*").alias("n")).select("obj_id", epoch_micros(F.col("w.start")).alias("start_us"), "n")
