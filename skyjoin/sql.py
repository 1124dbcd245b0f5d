"""SQL functions and table functions for matching, and the SQL text of a match."""

from __future__ import annotations

from math import asin, cos, degrees, floor, radians, sin

import numpy as np
import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from .cells import ZoneCells
from .fixtures import THETA

ZONES = ZoneCells()


def register(spark: SparkSession, scheme: ZoneCells = ZONES) -> None:
    """Creates sky_sep(ra, dec, ra, dec), sky_cell(ra, dec) and sky_cover(ra, dec, theta): SQL functions that the
    analyzer inlines, so they run as built-ins do. sky_cover_table is a table function."""
    h, top = scheme.height, scheme.zones - 1
    zone = lambda d: f"least({top}L, greatest(0L, floor(({d} + 90) / {h}D)))"
    bins = lambda k: f"greatest(1L, floor(cos(radians(least(90D, greatest(abs({k} * {h}D - 90), abs({k} * {h}D - 90 + {h}D))))) * 360 / {h}D))"
    wide = "CASE WHEN abs(dec) + theta >= 90 THEN 180D ELSE degrees(asin(least(1D, sin(radians(theta)) / cos(radians(dec))))) + 1e-10D END"
    spark.sql(
        """CREATE OR REPLACE TEMPORARY FUNCTION sky_sep(ra1 DOUBLE, dec1 DOUBLE, ra2 DOUBLE, dec2 DOUBLE) RETURNS DOUBLE
        RETURN 2 * degrees(asin(least(1D, sqrt(power(sin(radians(dec2 - dec1) / 2), 2) + cos(radians(dec1)) * cos(radians(dec2)) * power(sin(radians(ra2 - ra1) / 2), 2)))))"""
    )
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION sky_cell(ra DOUBLE, dec DOUBLE) RETURNS BIGINT RETURN {zone('dec')} * 1048576 + least({bins(zone('dec'))} - 1, floor(ra * {bins(zone('dec'))} / 360))")
    spark.sql(
        f"""CREATE OR REPLACE TEMPORARY FUNCTION sky_cover(ra DOUBLE, dec DOUBLE, theta DOUBLE) RETURNS ARRAY<BIGINT>
        RETURN flatten(transform(sequence({zone('(dec - theta - 1e-10D)')}, {zone('(dec + theta + 1e-10D)')}), k -> transform(
        sequence(floor((ra - {wide}) * {bins('k')} / 360), least(floor((ra + {wide}) * {bins('k')} / 360), floor((ra - {wide}) * {bins('k')} / 360) + {bins('k')} - 1)),
        p -> k * 1048576 + pmod(p, {bins('k')}))))"""
    )
    spark.udtf.register("sky_cover_table", cover_table)


def match_sql(ref: str, sam: str, theta: float = THETA) -> str:
    """A match of two views with obs_id, ra and dec, written with the registered functions."""
    return f"""SELECT r.obs_id AS ref_id, s.obs_id AS sam_id, sky_sep(r.ra, r.dec, s.ra, s.dec) AS sep_deg
    FROM (SELECT obs_id, ra, dec, explode(cells) AS sid FROM (SELECT obs_id, ra, dec, sky_cover(ra, dec, {theta}D) AS cells FROM {ref})) r
    JOIN (SELECT obs_id, ra, dec, sky_cell(ra, dec) AS sid FROM {sam}) s ON r.sid = s.sid
    WHERE abs(r.dec - s.dec) <= {theta}D + 1e-9D AND sky_sep(r.ra, r.dec, s.ra, s.dec) <= {theta}D"""


@udtf(returnType="sid: bigint")
class cover_table:  # noqa: N801  the name in SQL
    """sky_cover_table(ra, dec, theta): the cover of one disc as a table, by a scalar twin of the zone cells."""

    def eval(self, ra: float, dec: float, theta: float):
        for sid in zone_cover(ra, dec, theta):
            yield (sid,)


def zone_cover(ra: float, dec: float, theta: float, scheme: ZoneCells = ZONES) -> list[int]:
    """The zone cells of a disc, in plain Python: a slow reference for tests and for the table function."""
    h, top = scheme.height, scheme.zones - 1
    zone = lambda d: min(top, max(0, floor((d + 90) / h)))
    wide = 180.0 if abs(dec) + theta >= 90 else degrees(asin(min(1.0, sin(radians(theta)) / cos(radians(dec))))) + 1e-10
    out = []
    for k in range(zone(dec - theta - 1e-10), zone(dec + theta + 1e-10) + 1):
        b = max(1, floor(cos(radians(min(90.0, max(abs(k * h - 90), abs(k * h - 90 + h))))) * 360 / h))
        lo = floor((ra - wide) * b / 360)
        out += [k * 2**20 + p % b for p in range(lo, min(floor((ra + wide) * b / 360), lo + b - 1) + 1)]
    return out


def cover_arrow(ra: Column, dec: Column, theta: float, scheme: ZoneCells = ZONES) -> Column:
    """The zone cells of discs as an Arrow-batched function in numpy: a twin of ZoneCells.cells_over for tests and for
    comparison. The built-in expressions stay inside generated code and are the ones to use."""
    h, top = scheme.height, scheme.zones - 1

    @F.pandas_udf("array<bigint>")
    def covers(a: pd.Series, d: pd.Series) -> pd.Series:
        a, d = a.to_numpy(float), d.to_numpy(float)
        zone = lambda x: np.clip(np.floor((x + 90) / h), 0, top).astype(np.int64)
        first, last = zone(d - theta - 1e-10), zone(d + theta + 1e-10)
        with np.errstate(divide="ignore", invalid="ignore"):
            reach = np.degrees(np.arcsin(np.minimum(1.0, np.sin(np.radians(theta)) / np.cos(np.radians(d))))) + 1e-10
        wide = np.where(np.abs(d) + theta >= 90, 180.0, reach)
        rows, cells = [], []
        for step in range(int((last - first).max(initial=0)) + 1):  # zones of a disc, all discs at once
            at = np.flatnonzero(first + step <= last)
            k = first[at] + step
            low = k * h - 90
            bins = np.maximum(1, np.floor(np.cos(np.radians(np.minimum(90.0, np.maximum(np.abs(low), np.abs(low + h))))) * 360 / h)).astype(np.int64)
            lo = np.floor((a[at] - wide[at]) * bins / 360).astype(np.int64)
            many = np.minimum(np.floor((a[at] + wide[at]) * bins / 360).astype(np.int64), lo + bins - 1) - lo + 1
            own = np.repeat(np.arange(len(at)), many)
            place = lo[own] + np.arange(len(own)) - np.repeat(np.cumsum(many) - many, many)
            rows.append(at[own])
            cells.append(k[own] * 2**20 + place % bins[own])
        rows, cells = (np.concatenate(x) if x else np.empty(0, np.int64) for x in (rows, cells))
        order = np.argsort(rows, kind="stable")
        return pd.Series(np.split(cells[order], np.cumsum(np.bincount(rows, minlength=len(a)))[:-1]) if len(a) else [], dtype=object)

    return covers(ra, dec)
