"""A plain grid of right ascension and declination: the naive scheme, poor near the poles."""

from __future__ import annotations

from dataclasses import dataclass
from math import ceil

from pyspark.sql import Column
from pyspark.sql import functions as F

from .base import Cells
from .zones import EPS, half_width


@dataclass(frozen=True)
class LatLonCells(Cells):
    step: float = 0.01

    @property
    def across(self) -> int:
        return ceil(360 / self.step)

    @property
    def up(self) -> int:
        return ceil(180 / self.step)

    def _row(self, dec: Column) -> Column:
        return F.least(F.lit(self.up - 1).cast("bigint"), F.greatest(F.lit(0).cast("bigint"), F.floor((dec + 90) / self.step)))

    def cell_of(self, ra: Column, dec: Column) -> Column:
        return self._row(dec) * self.across + F.least(F.lit(self.across - 1).cast("bigint"), F.floor(ra / self.step))

    def rows_over(self, ra: Column, dec: Column, theta: Column) -> tuple[Column, Column]:
        return self._row(dec - theta - EPS), self._row(dec + theta + EPS)

    def row_over(self, ra: Column, dec: Column, theta: Column, row: Column) -> tuple[Column, Column]:
        wide = half_width(dec, theta)
        west, east = ra - wide, ra + wide
        # beyond 0 and 360 degrees, counted from the other side, since the last cell of a row may be narrower
        lo = F.when(west < 0, F.floor((west + 360) / self.step) - self.across).otherwise(F.floor(west / self.step))
        hi = F.when(east >= 360, F.floor((east - 360) / self.step) + self.across).otherwise(F.floor(east / self.step))
        return lo, F.least(hi, lo + self.across - 1)

    def cell_at(self, ra: Column, dec: Column, theta: Column, row: Column, place: Column) -> Column:
        return row * self.across + F.pmod(place, F.lit(self.across).cast("bigint"))
