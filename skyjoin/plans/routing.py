"""Sending cells to the tasks that a plan gives them to."""

from __future__ import annotations

from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .workload import Plan

_CO = "spark.sql.requireAllClusterKeysForCoPartition"


@contextmanager
def keep_partitioning(spark: SparkSession) -> Iterator[None]:
    """Lets a join use a partitioning by some of its keys, so that data dealt by bin is not shuffled again.

    The join must be planned inside: read its queryExecution, or run it, before leaving."""
    before = spark.conf.get(_CO)
    spark.conf.set(_CO, "false")
    try:
        yield
    finally:
        spark.conf.set(_CO, before)


def plan_tables(spark: SparkSession, plan: Plan) -> tuple[DataFrame, DataFrame]:
    """Ranges (bin, lo, hi) and exceptions (sid, bin) of a plan; as many rows as bins and leftovers, made on the driver."""
    return spark.createDataFrame(list(plan.ranges) or [], "bin int, lo bigint, hi bigint"), spark.createDataFrame(list(plan.leftovers) or [], "sid bigint, bin int")


def route(df: DataFrame, plan: Plan) -> DataFrame:
    """df with the bin of each row's cell; rows of cells outside the plan get bin 0 (they meet no partner).

    Ranges are looked up by the position of a cell among the range starts, an array literal of as many entries as bins;
    exceptions are broadcast."""
    spark = df.sparkSession
    ranges, exceptions = plan_tables(spark, plan)
    starts = sorted((lo, hi, b) for b, lo, hi in plan.ranges)
    in_range = _lookup(F.col("sid"), starts)
    out = df.join(F.broadcast(exceptions.withColumnRenamed("bin", "leftover")), "sid", "left")
    return out.withColumn("bin", F.coalesce("leftover", in_range, F.lit(0))).drop("leftover")


def _lookup(sid: Column, starts: list[tuple[int, int, int]]) -> Column:
    """A balanced tree of comparisons: as deep as the logarithm of the number of ranges."""
    if not starts:
        return F.lit(None).cast("int")
    if len(starts) == 1:
        lo, hi, b = starts[0]
        return F.when(sid.between(lo, hi), F.lit(b))
    half = len(starts) // 2
    return F.when(sid < starts[half][0], _lookup(sid, starts[:half])).otherwise(_lookup(sid, starts[half:]))


def redistribute(df: DataFrame, bins: int) -> DataFrame:
    """One partition a bin, as far as hashing allows: bins that collide share a task."""
    return df.repartition(bins, "bin")
