"""Declination zones with bins of right ascension, as in the published zone technique."""

from __future__ import annotations

from dataclasses import dataclass
from math import ceil

from pyspark.sql import Column
from pyspark.sql import functions as F

from .base import Cells

#: Degrees by which covers are widened against rounding.
EPS = 1e-10


def half_width(dec: Column, theta: Column) -> Column:
    """How far in right ascension a disc reaches; 180 if it holds a pole."""
    reach = F.sin(F.radians(theta)) / F.cos(F.radians(dec))
    return F.when(F.abs(dec) + theta >= 90, 180.0).otherwise(F.degrees(F.asin(F.least(F.lit(1.0), reach))) + EPS)


@dataclass(frozen=True)
class ZoneCells(Cells):
    """Zones of some height in degrees; a zone has as many bins of at least that width as fit at its edge nearer a pole.

    sid = zone * 2^20 + bin, so the height must be over 360 / 2^20 degrees."""

    height: float = 0.00716

    def __post_init__(self) -> None:
        if not 360 / 2**20 < self.height <= 180:
            raise ValueError("a zone's height must be over 360 / 2^20 and at most 180 degrees")

    @property
    def zones(self) -> int:
        return ceil(180 / self.height)

    def zone(self, dec: Column) -> Column:
        return F.least(F.lit(self.zones - 1).cast("bigint"), F.greatest(F.lit(0).cast("bigint"), F.floor((dec + 90) / self.height)))

    def bins(self, zone: Column) -> Column:
        low = zone * self.height - 90
        edge = F.least(F.lit(90.0), F.greatest(F.abs(low), F.abs(low + self.height)))
        return F.greatest(F.lit(1).cast("bigint"), F.floor(F.cos(F.radians(edge)) * 360 / self.height))

    def cell_of(self, ra: Column, dec: Column) -> Column:
        k = self.zone(dec)
        b = self.bins(k)
        return k * 2**20 + F.least(b - 1, F.floor(ra * b / 360))

    def rows_over(self, ra: Column, dec: Column, theta: Column) -> tuple[Column, Column]:
        return self.zone(dec - theta - EPS), self.zone(dec + theta + EPS)

    def row_over(self, ra: Column, dec: Column, theta: Column, row: Column) -> tuple[Column, Column]:
        b, wide = self.bins(row), half_width(dec, theta)
        lo = F.floor((ra - wide) * b / 360)
        return lo, F.least(F.floor((ra + wide) * b / 360), lo + b - 1)

    def cell_at(self, ra: Column, dec: Column, theta: Column, row: Column, place: Column) -> Column:
        return row * 2**20 + F.pmod(place, self.bins(row))

    def parent(self, sid: Column, zones: int = 64) -> Column:
        """Strips of so many zones."""
        return F.floor(F.shiftright(sid, 20) / zones)
