"""Catalogs in Parquet, ORC, JSON, CSV and text; cuts and extracts; sinks for indexed catalogs and pairs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..cells import Cells


def read_catalog(spark: SparkSession, path: str, fmt: str = "parquet", schema: T.StructType | str | None = None, columns: list[str] | None = None, recursive: bool = False, **options) -> DataFrame:
    """A file, a folder or a glob of any built-in format; a folder of many files is one catalog. Only `columns` are read."""
    reader = spark.read.format(fmt).options(**options).option("recursiveFileLookup", str(recursive).lower())
    df = (reader.schema(schema) if schema is not None else reader).load(path)
    return df.select(*columns) if columns else df


def read_positions_text(spark: SparkSession, path: str) -> DataFrame:
    """Lines `ra dec`, separated by blanks: (obs_id, ra, dec). Lines of another form are left out; a distributed reader
    does not number lines, so obs_id is a unique number in file order within a partition."""
    part = F.split(F.trim("value"), r"\s+")
    rows = spark.read.text(path).select(F.get(part, F.lit(0)).try_cast("double").alias("ra"), F.get(part, F.lit(1)).try_cast("double").alias("dec"), F.size(part).alias("n"))
    return rows.where("n = 2 and ra is not null and dec is not null").select(F.monotonically_increasing_id().alias("obs_id"), "ra", "dec")


def extract_positions(df: DataFrame, text: str) -> DataFrame:
    """Every decimal position `<ra> <+|-dec>` that free text holds, as rows (ra, dec) beside df's columns."""
    found = F.expr(f"regexp_extract_all(`{text}`, '([0-9]{{1,3}}\\\\.[0-9]+)[ ,]+([+-][0-9]{{1,2}}\\\\.[0-9]+)', 0)")
    out = df.withColumn("__hit", F.explode(found))
    part = F.split("__hit", "[ ,]+")
    return out.withColumns({"ra": part[0].cast("double"), "dec": part[1].cast("double")}).drop("__hit")


def region_cut(df: DataFrame, dec_lo: float, dec_hi: float, ra_lo: float, ra_hi: float) -> DataFrame:
    """A box; ra_lo > ra_hi means that it crosses 0."""
    ra = F.col("ra")
    across = (ra >= ra_lo) & (ra <= ra_hi) if ra_lo <= ra_hi else (ra >= ra_lo) | (ra <= ra_hi)
    return df.where(F.col("dec").between(dec_lo, dec_hi) & across)


def extract(df: DataFrame, n: int, key: str = "obs_id") -> DataFrame:
    """n rows in an order that is like random and the same each time: by a multiplicative hash of a number."""
    return df.orderBy((F.pmod(F.col(key), F.lit(2**31)) * 2654435761) % 4294967296, key).limit(n)


def split_even(df: DataFrame, n: int) -> DataFrame:
    """n parts of equal count."""
    return df.repartition(n)


def write_indexed(df: DataFrame, path: str, scheme: Cells, parts: int | None = None, ra: str = "ra", dec: str = "dec", mode: str = "errorifexists") -> DataFrame:
    """A catalog clustered by cell: range-partitioned and sorted by sid, so that readers prune by it."""
    indexed = scheme.assign(df, ra, dec)
    indexed = indexed.repartitionByRange(parts, "sid") if parts else indexed.repartitionByRange("sid")
    indexed.sortWithinPartitions("sid").write.mode(mode).parquet(path)
    return df.sparkSession.read.parquet(path)


def save_bucketed(df: DataFrame, name: str, scheme: Cells, buckets: int, path: str | None = None, ra: str = "ra", dec: str = "dec") -> DataFrame:
    """A table bucketed and sorted by sid: later matches do not shuffle it."""
    writer = scheme.assign(df, ra, dec).repartition(buckets, F.col("sid")).write.format("parquet").mode("overwrite").bucketBy(buckets, "sid").sortBy("sid")
    (writer.option("path", path) if path else writer).saveAsTable(name)
    return df.sparkSession.table(name)


def append_night(df: DataFrame, path: str, night: str = "night") -> None:
    """Adds or replaces the partitions of the nights in df, and leaves the others as they are."""
    df.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy(night).parquet(path)


def write_pairs(pairs: DataFrame, path: str, fmt: str = "parquet", mode: str = "errorifexists") -> None:
    """Pairs in a columnar format, or as text lines `ref sam separation`."""
    if fmt == "text":
        pairs.select(F.concat_ws(" ", "ref_id", "sam_id", "sep_deg")).write.mode(mode).text(path)
    else:
        pairs.write.format(fmt).mode(mode).save(path)
