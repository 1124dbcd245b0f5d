"""Angular separation, match predicates, unit vectors and small-field projections. Angles are in degrees."""

from __future__ import annotations

from math import radians, sin

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

FORMULAS = ("haversine", "chord", "vincenty")


def _half_chord2(ra1: Column, dec1: Column, ra2: Column, dec2: Column) -> Column:
    """The haversine of the separation."""
    a, b = F.sin(F.radians(dec2 - dec1) / 2), F.sin(F.radians(ra2 - ra1) / 2)
    return a * a + F.cos(F.radians(dec1)) * F.cos(F.radians(dec2)) * b * b


def separation(ra1: Column, dec1: Column, ra2: Column, dec2: Column, formula: str = "haversine") -> Column:
    """The angle between two points.

    haversine keeps its digits at small angles; chord goes through unit vectors; vincenty holds near 180 degrees."""
    if formula == "haversine":
        return F.degrees(F.asin(F.least(F.lit(1.0), F.sqrt(_half_chord2(ra1, dec1, ra2, dec2)))) * 2)
    if formula == "chord":
        u, v = unit_vector(ra1, dec1), unit_vector(ra2, dec2)
        d2 = sum(((p - q) * (p - q) for p, q in zip(u, v, strict=True)), start=F.lit(0.0))
        return F.degrees(F.asin(F.least(F.lit(1.0), F.sqrt(d2) / 2)) * 2)
    if formula == "vincenty":
        d1, d2, da = F.radians(dec1), F.radians(dec2), F.radians(ra2 - ra1)
        across = F.cos(d2) * F.sin(da)
        along = F.cos(d1) * F.sin(d2) - F.sin(d1) * F.cos(d2) * F.cos(da)
        return F.degrees(F.atan2(F.sqrt(across * across + along * along), F.sin(d1) * F.sin(d2) + F.cos(d1) * F.cos(d2) * F.cos(da)))
    raise ValueError(f"no formula {formula}; there are {FORMULAS}")


def within(ra1: Column, dec1: Column, ra2: Column, dec2: Column, theta: float | Column, formula: str = "haversine") -> Column:
    """Whether two points are at most theta apart: cheap tests first, the arc only for what passes them."""
    sep = separation(ra1, dec1, ra2, dec2, formula)
    if isinstance(theta, Column):
        return (F.abs(dec1 - dec2) <= theta + 1e-9) & (sep <= theta)
    if theta >= 180:
        return F.lit(True)
    near = sin(radians(theta) / 2) ** 2 * (1 + 1e-9) + 1e-30
    return (F.abs(dec1 - dec2) <= theta * (1 + 1e-9) + 1e-12) & (_half_chord2(ra1, dec1, ra2, dec2) <= near) & (sep <= theta)


def unit_vector(ra: Column, dec: Column) -> tuple[Column, Column, Column]:
    a, d = F.radians(ra), F.radians(dec)
    return F.cos(d) * F.cos(a), F.cos(d) * F.sin(a), F.sin(d)


def position_angle(ra1: Column, dec1: Column, ra2: Column, dec2: Column) -> Column:
    """Direction from the first point to the second, from north through east, in [0, 360)."""
    d1, d2, da = F.radians(dec1), F.radians(dec2), F.radians(ra2 - ra1)
    east = F.sin(da) * F.cos(d2)
    north = F.cos(d1) * F.sin(d2) - F.sin(d1) * F.cos(d2) * F.cos(da)
    return F.pmod(F.degrees(F.atan2(east, north)), F.lit(360.0))


def tangent_offsets(ra0: Column, dec0: Column, ra: Column, dec: Column) -> tuple[Column, Column]:
    """Gnomonic offsets (east, north) of a point from a field centre less than 90 degrees away."""
    d0, d, da = F.radians(dec0), F.radians(dec), F.radians(ra - ra0)
    down = F.sin(d0) * F.sin(d) + F.cos(d0) * F.cos(d) * F.cos(da)
    return F.degrees(F.cos(d) * F.sin(da) / down), F.degrees((F.cos(d0) * F.sin(d) - F.sin(d0) * F.cos(d) * F.cos(da)) / down)


def arcsec(deg: Column) -> Column:
    return deg * 3600


def mas(deg: Column) -> Column:
    return deg * 3_600_000


def cap_area(theta: Column) -> Column:
    """Square degrees inside a disc."""
    s = F.sin(F.radians(theta) / 2)
    return s * s * 4 * F.pi() * F.pow(F.degrees(F.lit(1.0)), F.lit(2.0))


def mean_direction(df: DataFrame, key: str, ra: str = "ra", dec: str = "dec") -> DataFrame:
    """(key, ra, dec): the mean direction of each group by built-in aggregates, which combine before the shuffle."""
    g = df.select(key, *(v.alias(n) for v, n in zip(unit_vector(F.col(ra), F.col(dec)), "xyz", strict=True))).groupBy(key).agg(*(F.avg(n).alias(n) for n in "xyz"))
    r = F.sqrt(F.col("x") * F.col("x") + F.col("y") * F.col("y") + F.col("z") * F.col("z"))
    return g.select(key, F.pmod(F.degrees(F.atan2("y", "x")), F.lit(360.0)).alias("ra"), F.degrees(F.asin(F.col("z") / r)).alias("dec"))


def mean_direction_pandas(df: DataFrame, key: str, ra: str = "ra", dec: str = "dec") -> DataFrame:
    """The same by grouped pandas aggregates, which gather each group in a worker: a twin for tests."""
    @F.pandas_udf("double")
    def mean(v: pd.Series) -> float:
        return v.mean()

    g = df.select(key, *(v.alias(n) for v, n in zip(unit_vector(F.col(ra), F.col(dec)), "xyz", strict=True))).groupBy(key).agg(*(mean(n).alias(n) for n in "xyz"))
    r = F.sqrt(F.col("x") * F.col("x") + F.col("y") * F.col("y") + F.col("z") * F.col("z"))
    return g.select(key, F.pmod(F.degrees(F.atan2("y", "x")), F.lit(360.0)).alias("ra"), F.degrees(F.asin(F.col("z") / r)).alias("dec"))
