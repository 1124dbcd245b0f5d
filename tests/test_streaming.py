"""Streams give what batches give; late rows, repeats and restarts behave."""

from __future__ import annotations

from pyspark.sql import functions as F

from skyjoin.cells import ZoneCells
from skyjoin.fixtures import catalog
from skyjoin.operators import match
from skyjoin.operators.match import MatchConfig
from skyjoin.streaming import match as streams
from skyjoin.streaming import windows

from .conftest import SF


def stream_of(spark, df, path, parts=3):
    df.repartitionByRange(parts, "obs_id").write.parquet(path)
    return spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(path)


def finish(df, tmp_path, name, mode="append"):
    sink = f"{tmp_path}/{name}"
    streams.run_stream(df, f"{tmp_path}/{name}-cp", streams.numbered_parquet(sink), mode).awaitTermination()
    return df.sparkSession.read.parquet(sink)


def events(spark):
    return catalog(spark, SF, "E", payload=True).withColumn("ts", F.col("ts").cast("timestamp"))


def test_stream_static_equals_batch(spark, tmp_path):
    o = catalog(spark, SF, "O")
    out = finish(streams.match_stream(stream_of(spark, events(spark), f"{tmp_path}/in"), o), tmp_path, "pairs")
    want = match.match_pairs(o, events(spark), MatchConfig(scheme=ZoneCells()))
    assert out.select("ref_id", "sam_id").exceptAll(want.select("ref_id", "sam_id")).count() == 0
    assert out.count() == want.count() == 7524
    again = finish(streams.match_stream(spark.readStream.schema(events(spark).schema).parquet(f"{tmp_path}/in"), o), tmp_path, "pairs")
    assert again.count() == 7524  # a restart finds nothing new


def test_stream_stream_equals_batch(spark, tmp_path):
    e = events(spark)
    a, b = stream_of(spark, e, f"{tmp_path}/a", 1), stream_of(spark, e, f"{tmp_path}/b", 1)
    out = finish(streams.match_streams(a, b, within_s=3600), tmp_path, "both").select("ref_id", "sam_id")
    want = match.match_pairs(e, e, MatchConfig(scheme=ZoneCells(), build_ref="first"), time_tol=3600.0).select("ref_id", "sam_id")
    assert out.exceptAll(want).count() == 0 and want.exceptAll(out).count() == 0


def test_windows_and_late_rows(spark, tmp_path):
    e = events(spark)
    late = e.limit(1).withColumns({"obs_id": F.lit(10**9).cast("bigint"), "ts": F.col("ts") - F.expr("INTERVAL 30 DAYS")})
    path = f"{tmp_path}/in"
    e.coalesce(1).write.parquet(path)
    first = spark.readStream.schema(e.schema).parquet(path)
    counts = lambda df: windows.cell_counts(windows.zoned(df.withWatermark("ts", "3 hours")), "1 day")
    out = finish(counts(first), tmp_path, "w", "append")
    closed = out.agg(F.sum("n")).first()[0]
    assert 0 < closed <= 1000
    late.coalesce(1).write.mode("append").parquet(path)
    out = finish(counts(spark.readStream.schema(e.schema).parquet(path)), tmp_path, "w", "append")
    assert out.where(F.col("start_us") < 1_703_000_000_000_000).count() == 0  # the row behind the watermark is dropped


def test_repeats_within_the_watermark(spark, tmp_path):
    e = events(spark).limit(50)
    out = finish(streams.distinct_observations(stream_of(spark, e.unionByName(e), f"{tmp_path}/in", 1)), tmp_path, "d")
    assert out.count() == 50


def test_new_sources(spark, tmp_path):
    e = events(spark)
    out = finish(streams.new_sources(stream_of(spark, e, f"{tmp_path}/in", 1), ttl_ms=10**12), tmp_path, "n")
    assert {r.obj_id for r in out.collect()} == {r.obj_id for r in e.select("obj_id").distinct().collect()}
