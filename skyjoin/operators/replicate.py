"""The two map steps of a match: copies of each reference point, one cell for each sample point."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame

from ..cells import Cells


def replicate(ref: DataFrame, theta: float | Column, scheme: Cells, ra: str = "ra", dec: str = "dec", out: str = "sid") -> DataFrame:
    """A row for each point and cell that its disc touches; narrow, inside generated code."""
    return scheme.explode_over(ref, ra, dec, theta, out)


def assign_cell(sample: DataFrame, scheme: Cells, ra: str = "ra", dec: str = "dec", out: str = "sid") -> DataFrame:
    """Every point with the one cell that it is in."""
    return scheme.assign(sample, ra, dec, out)
