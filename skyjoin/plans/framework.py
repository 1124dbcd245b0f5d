"""The three phases of a parallel match as separate steps: prepare and decompose, redistribute, join."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.match import MatchConfig, join_cells, points
from ..operators.replicate import assign_cell, replicate
from .routing import redistribute, route
from .workload import Plan, cell_histogram, greedy, planned_units


@dataclass
class MatchPlan:
    """A match whose cells are dealt into bins of like cost. Steps are lazy but for the histogram that decompose() reads.

    bits: how many trailing bits of a cell's number a planned unit leaves out; decompose() raises it until the driver
    sees few units."""

    ref: DataFrame
    sam: DataFrame
    config: MatchConfig = MatchConfig()
    bins: int = 8
    bits: int = 0
    copies: DataFrame | None = field(default=None, init=False)
    single: DataFrame | None = field(default=None, init=False)
    plan: Plan | None = field(default=None, init=False)

    def prepare(self) -> MatchPlan:
        """Copies of the reference and cells of the sample; the two do not depend on one another, and Spark runs them
        side by side where slots are free."""
        self.copies = replicate(points(self.ref, "ref"), self.config.theta, self.config.scheme, "ref_ra", "ref_dec")
        self.single = assign_cell(points(self.sam, "sam"), self.config.scheme, "sam_ra", "sam_dec")
        return self

    def decompose(self) -> MatchPlan:
        """Bins from exact costs, summed over planned units on the executors."""
        if self.copies is None:
            self.prepare()
        units, self.bits = planned_units(cell_histogram(self.copies, self.single, "inner"), self.bits)
        self.plan = greedy(units, self.bins)
        return self

    def redistribute(self) -> tuple[DataFrame, DataFrame]:
        """Both sides with the bin of each row, a partition for each bin."""
        if self.plan is None:
            self.decompose()

        def dealt(df: DataFrame) -> DataFrame:
            units = df.withColumnRenamed("sid", "cell").withColumn("sid", F.shiftright("cell", self.bits))
            return redistribute(route(units, self.plan).drop("sid").withColumnRenamed("cell", "sid"), self.bins)

        return dealt(self.copies), dealt(self.single)

    def join(self) -> DataFrame:
        """The single join inside each bin."""
        return join_cells(*self.redistribute(), self.config.theta, self.config.strategy, self.config.formula, keys=("bin", "sid"))
