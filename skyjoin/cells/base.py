"""What every cell scheme offers."""

from __future__ import annotations

from abc import ABC, abstractmethod

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


class Cells(ABC):
    """Cells are numbered by bigint. A cover is any set of cells that holds all of a disc, without repeats.

    A cover is found in two steps, rows of cells first, then the cells of each row, so that both steps can be an
    explode of a sequence inside generated code."""

    @abstractmethod
    def cell_of(self, ra: Column, dec: Column) -> Column: ...

    @abstractmethod
    def rows_over(self, ra: Column, dec: Column, theta: Column) -> tuple[Column, Column]:
        """The first and last row of cells that a disc may touch."""

    @abstractmethod
    def row_over(self, ra: Column, dec: Column, theta: Column, row: Column) -> tuple[Column, Column]:
        """The first and last place in a row that a disc may touch; last < first if none."""

    @abstractmethod
    def cell_at(self, ra: Column, dec: Column, theta: Column, row: Column, place: Column) -> Column:
        """The cell at a place of a row; places may run around the circle."""

    def cells_over(self, ra: Column, dec: Column, theta: Column | float) -> Column:
        """The cover of a disc as an array."""
        t = theta if isinstance(theta, Column) else F.lit(float(theta))
        first, last = self.rows_over(ra, dec, t)

        def row(r: Column) -> Column:
            lo, hi = self.row_over(ra, dec, t, r)
            return F.when(hi >= lo, F.transform(F.sequence(lo, hi), lambda p: self.cell_at(ra, dec, t, r, p))).otherwise(F.array().cast("array<bigint>"))

        return F.flatten(F.transform(F.sequence(first, last), row))

    def explode_over(self, df: DataFrame, ra: str, dec: str, theta: Column | float, out: str = "sid") -> DataFrame:
        """df with a row for each cell of the cover: two explodes of sequences, no lambda."""
        t = theta if isinstance(theta, Column) else F.lit(float(theta))
        a, d = F.col(ra), F.col(dec)
        rows = df.withColumn("__row", F.explode(F.sequence(*self.rows_over(a, d, t))))
        lo, hi = self.row_over(a, d, t, F.col("__row"))
        cells = rows.withColumn("__lo", lo).withColumn("__hi", hi).where("__hi >= __lo")
        cells = cells.withColumn("__place", F.explode(F.sequence("__lo", "__hi")))
        return cells.withColumn(out, self.cell_at(a, d, t, F.col("__row"), F.col("__place"))).drop("__row", "__lo", "__hi", "__place")

    def assign(self, df: DataFrame, ra: str, dec: str, out: str = "sid") -> DataFrame:
        """df with the cell of each point."""
        return df.withColumn(out, self.cell_of(F.col(ra), F.col(dec)))

    def parent(self, sid: Column) -> Column:
        """A coarser cell that holds this one; the cell itself where a scheme has none."""
        return sid
