"""Queries of sources, sinks and streams: each writes to the shared folder, reads back or runs a stream over what is
there until it ends, and returns what came out."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..fixtures import THETA, catalog
from ..operators import match
from ..scratch import cut, scratch
from ..sources import binary, files
from ..streaming import match as streams
from . import sql
from .methods import EO, PUBLISHED, ZONES, rounded

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
POSITIONS = f"{sql.with_catalogs('O')} SELECT ra, dec FROM O"


def add(name: str, oracle: str) -> Callable[[Query], Query]:
    def keep(f: Query) -> Query:
        QUERIES[name], ORACLES[name] = f, oracle
        return f

    return keep


def observations(spark: SparkSession, d: str) -> DataFrame:
    e = catalog(spark, d, "E", payload=True)
    return e.withColumn("ts", F.col("ts").cast("timestamp"))


def arriving(df: DataFrame, parts: int = 1) -> DataFrame:
    """A catalog as a stream of files, one a batch, in the order of ids."""
    path = scratch(df.sparkSession, "stream")
    df.repartitionByRange(parts, "obs_id").write.parquet(path)
    return df.sparkSession.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(path)


def finished(df: DataFrame) -> DataFrame:
    """What a stream gives over all that has arrived."""
    spark = df.sparkSession
    out = scratch(spark, "sink")
    streams.run_stream(df, scratch(spark, "stream-checkpoint"), streams.numbered_parquet(out)).awaitTermination()
    return spark.read.schema(df.schema).option("recursiveFileLookup", "true").parquet(out)


# --- streams


@add("t_stream_static", sql.pairs("O", "E"))
def stream_static(spark, d):
    return rounded(finished(streams.match_stream(arriving(observations(spark, d), 3), catalog(spark, d, "O"))))


@add("t_stream_stream", f"{sql.with_catalogs('E', payload=True)} SELECT a.obs_id AS ref_id, b.obs_id AS sam_id FROM E a JOIN E b ON b.dec BETWEEN a.dec - 0.006 AND a.dec + 0.006 WHERE {sql.sep()} <= {THETA} AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 3600000000")
def stream_stream(spark, d):
    e = observations(spark, d)
    return finished(streams.match_streams(arriving(e), arriving(e), within_s=3600)).select("ref_id", "sam_id")


@add("t_repeats", f"{sql.with_catalogs('E')} SELECT obs_id FROM E")
def repeats(spark, d):
    e = observations(spark, d)
    return finished(streams.distinct_observations(arriving(e.unionByName(e)))).select("obs_id")


@add("t_new_sources", f"{sql.with_catalogs('E', payload=True)} SELECT obj_id, arg_min(obs_id, (ts, obs_id)) AS obs_id FROM ({sql.zone_cells('FROM E', 1.0)}) GROUP BY sid, obj_id")
def new_sources(spark, d):
    return finished(streams.new_sources(arriving(observations(spark, d)), ttl_ms=10**12)).select("obj_id", "obs_id")


# --- sources and sinks


@add("f_formats", f"{sql.with_catalogs('O')} SELECT fmt, obs_id, ra, dec FROM O, (VALUES ('csv'), ('json'), ('orc'), ('parquet')) AS v(fmt)")
def formats(spark, d):
    rows, out = catalog(spark, d, "O").select("obs_id", "ra", "dec"), None
    for fmt in ("csv", "json", "orc", "parquet"):
        path = scratch(spark, fmt)
        rows.write.format(fmt).option("header", "true").save(path)
        schema = "obs_id bigint, ra double, dec double" if fmt in ("csv", "json") else None
        part = files.read_catalog(spark, path, fmt, schema, ["obs_id", "ra", "dec"], header="true").select(F.lit(fmt).alias("fmt"), "obs_id", "ra", "dec")
        out = part if out is None else out.unionByName(part)
    return out


@add("f_text_positions", POSITIONS)
def text_positions(spark, d):
    path = scratch(spark, "text")
    catalog(spark, d, "O").select(F.concat_ws(" ", "ra", "dec")).write.text(path)
    return files.read_positions_text(spark, path).select("ra", "dec")


@add("f_binary_positions", POSITIONS)
def binary_positions(spark, d):
    path = scratch(spark, "binary")
    binary.write_positions_binary(catalog(spark, d, "O").repartition(3), path)
    return binary.read_positions_binary(spark, path).select("ra", "dec")


@add("f_text_search", f"{sql.with_catalogs('O')} SELECT obs_id, ra, dec FROM O WHERE dec >= 0")
def text_search(spark, d):
    """Positions found again in free text."""
    o = catalog(spark, d, "O").where("dec >= 0")
    number = lambda x, form: F.format_string(form, x)
    notes = o.select("obs_id", F.concat(F.lit("seen near "), number("ra", "%.6f"), F.lit(", "), number("dec", "%+.6f"), F.lit(" at night")).alias("note"))
    return files.extract_positions(notes, "note").select("obs_id", "ra", "dec")


@add("f_pairs_text", f"{EO} SELECT ref_id, sam_id, round(sep, 6) AS sep_deg FROM ({sql.pair_rows('E', 'O')})")
def pairs_text(spark, d):
    path = scratch(spark, "pairs-text")
    files.write_pairs(match.match_pairs(catalog(spark, d, "E"), catalog(spark, d, "O"), PUBLISHED), path, "text")
    part = F.split("value", " ")
    return spark.read.text(path).select(part[0].cast("bigint").alias("ref_id"), part[1].cast("bigint").alias("sam_id"), F.round(part[2].cast("double"), 6).alias("sep_deg"))


@add("f_indexed", f"{sql.with_catalogs('O')} SELECT obs_id, sid FROM ({sql.zone_cells('FROM O')})")
def indexed(spark, d):
    """A catalog written clustered by cell; sorted within its files."""
    return files.write_indexed(catalog(spark, d, "O"), scratch(spark, "indexed"), ZONES, 4).select("obs_id", "sid")


@add("f_bucketed", sql.pairs("E", "O"))
def bucketed(spark, d):
    """A match with a sample that a bucketed table holds: only the copies are shuffled."""
    name = scratch(spark, "bucketed")
    table = f"sky_{name.rsplit('-', 1)[1]}"
    sam = files.save_bucketed(match.points(catalog(spark, d, "O"), "sam"), table, ZONES, 8, name, "sam_ra", "sam_dec")
    copies = ZONES.explode_over(match.points(catalog(spark, d, "E"), "ref"), "ref_ra", "ref_dec", THETA)
    out = cut(copies.join(sam, "sid").where(match.close(THETA)).select("ref_id", "sam_id", match.separation_of().alias("sep_deg")), "bucketed-pairs")
    spark.sql(f"DROP TABLE {table}")
    return rounded(out)


@add("f_nights", f"{sql.with_catalogs('E', payload=True)} SELECT epoch_us(date_trunc('day', ts)) // 86400000000 AS night, count(*) * CASE WHEN day(ts) % 2 = 0 THEN 2 ELSE 1 END AS n FROM E GROUP BY epoch_us(date_trunc('day', ts)) // 86400000000, day(ts) % 2 = 0")
def nights(spark, d):
    """An archive by night; every other night is replaced by one of twice its rows, the rest stays."""
    path = scratch(spark, "nights")
    e = observations(spark, d).select("obs_id", F.unix_date(F.to_date("ts")).cast("bigint").alias("night"), F.dayofmonth("ts").alias("day"))
    files.append_night(e, path)
    even = e.where("day % 2 = 0")
    files.append_night(even.unionByName(even), path)
    return spark.read.parquet(path).groupBy(F.col("night").cast("bigint").alias("night")).agg(F.count("*").alias("n"))


@add("q_sort_within", f"{sql.with_catalogs('O')} SELECT obs_id, true AS sorted FROM ({sql.zone_cells('FROM O')})")
def sort_within(spark, d):
    """Rows dealt by ranges of cells and sorted inside each partition: none comes before its predecessor."""
    rows = ZONES.assign(catalog(spark, d, "O"), "ra", "dec").select("obs_id", "sid").repartitionByRange(4, "sid").sortWithinPartitions("sid", "obs_id")
    rows = cut(rows.withColumns({"part": F.spark_partition_id(), "at": F.monotonically_increasing_id()}), "sorted")
    before = F.lag("sid").over(Window.partitionBy("part").orderBy("at"))
    return rows.select("obs_id", F.coalesce(F.col("sid") >= before, F.lit(True)).alias("sorted"))
