"""Sky catalogs derived from the given tables by integer arithmetic, and the same as DuckDB SQL.

A catalog has obs_id, obj_id (the true object), ra in [0, 360) and dec in [-90, 90], besides payload columns."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: The threshold in degrees and the cell level of the published experiments.
THETA, LEVEL = 0.0056, 13
#: The least declination of the partial-sky catalog.
SOUTH_CUT = -17.7573


@dataclass(frozen=True)
class Source:
    """Which table a catalog comes from; obj, obs and key are SQL expressions that both engines read alike."""

    table: str
    obj: str
    obs: str
    key: str
    jitter: int
    cut: float | None = None
    payload: tuple[str, ...] = ()


_LINE = "((l_orderkey * 8 + l_linenumber) * 1000000 + l_partkey) * 10000 + l_suppkey"
_LINE_KEY = "(l_orderkey * 8 + l_linenumber) * 31 + l_partkey * 131 + l_suppkey * 17"

SOURCES: dict[str, Source] = {
    "E": Source("events", "user_id", "event_id", "event_id", 4000, None, ("ts", "event_type", "value")),
    "O": Source("orders", "o_custkey", "o_orderkey", "o_orderkey", 4000, None, ("o_orderpriority", "o_totalprice")),
    "L": Source("lineitem", "l_partkey", _LINE, _LINE_KEY, 4000, SOUTH_CUT, ("l_returnflag", "l_quantity")),
    "P": Source("part", "p_partkey", "p_partkey", "p_partkey", 0, None, ("p_brand", "p_size")),
    "C": Source("customer", "c_custkey", "c_custkey", "c_custkey", 0, None, ("c_nationkey", "c_mktsegment")),
    "H": Source("lineitem", "l_suppkey", _LINE, _LINE_KEY, 4000),
}


def _position(s: Source, cast: str) -> tuple[str, str]:
    g, k, j = f"({s.obj})", f"(({s.key}) % 1000000007)", s.jitter
    base_ra = f"(({g} * 2654435761) % 4294967296) % 360000000"
    base_dec = f"((({g} + 7) * 1597334677) % 4294967296) % 170000000 - 85000000"
    ra_off = f"(({k} * 2246822519) % 4294967296) % {2 * j + 1} - {j}"
    dec_off = f"(({k} * 1540483477 + 12345) % 4294967296) % {2 * j + 1} - {j}"
    return f"CAST(({base_ra} + {ra_off} + 360000000) % 360000000 AS {cast}) / 1e6", f"CAST({base_dec} + {dec_off} AS {cast}) / 1e6"


def catalog(spark: SparkSession, sf_dir: str, name: str, payload: bool = False) -> DataFrame:
    """A catalog by its letter; V (unit vectors) comes from embeddings."""
    if name == "V":
        return vectors(spark, sf_dir)
    s = SOURCES[name]
    ra, dec = _position(s, "DOUBLE")
    extra = list(s.payload) if payload else []
    out = spark.read.parquet(f"{sf_dir}/{s.table}.parquet").selectExpr(f"CAST({s.obs} AS BIGINT) AS obs_id", f"CAST({s.obj} AS BIGINT) AS obj_id", f"{ra} AS ra", f"{dec} AS dec", *extra)
    return out if s.cut is None else out.where(F.col("dec") >= s.cut)


def catalog_sql(name: str, payload: bool = False) -> str:
    """The same catalog as a DuckDB query."""
    if name == "V":
        return VECTORS_SQL
    s = SOURCES[name]
    ra, dec = _position(s, "DOUBLE")
    extra = "".join(f", {c}" for c in s.payload) if payload else ""
    inner = f"SELECT CAST({s.obs} AS BIGINT) AS obs_id, CAST({s.obj} AS BIGINT) AS obj_id, {ra} AS ra, {dec} AS dec{extra} FROM {s.table}"
    return inner if s.cut is None else f"SELECT * FROM ({inner}) WHERE dec >= {s.cut}"


def vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = F.col("embedding")
    x, y, z = (e[i].cast("double") for i in range(3))
    r = F.sqrt(x * x + y * y + z * z)
    return spark.read.parquet(f"{sf_dir}/embeddings.parquet").select(
        F.col("vec_id").cast("bigint").alias("obs_id"), F.col("label").cast("bigint").alias("obj_id"), from_vector_ra(x, y).alias("ra"), F.degrees(F.asin(z / r)).alias("dec")
    )


def from_vector_ra(x: Column, y: Column) -> Column:
    return F.pmod(F.degrees(F.atan2(y, x)), F.lit(360.0))


VECTORS_SQL = """SELECT CAST(vec_id AS BIGINT) AS obs_id, CAST(label AS BIGINT) AS obj_id,
 (degrees(atan2(y, x)) + 360) % 360 AS ra, degrees(asin(z / sqrt(x*x + y*y + z*z))) AS dec
 FROM (SELECT vec_id, label, embedding[1]::DOUBLE AS x, embedding[2]::DOUBLE AS y, embedding[3]::DOUBLE AS z FROM embeddings)"""
