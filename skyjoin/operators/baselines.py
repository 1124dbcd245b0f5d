"""What a replicated match is compared with: nested loop, interval index, single assignment, zone band."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..cells import Cells, ZoneCells
from ..cells.zones import half_width
from ..fixtures import THETA
from .match import MatchConfig, close, join_cells, match_pairs, points, separation_of
from .replicate import assign_cell, replicate

#: The least height in degrees of a nested loop's bands.
BAND = 0.01


def baseline_nested(ref: DataFrame, sam: DataFrame, theta: float = THETA) -> DataFrame:
    """Tests every pair, but for those that declination alone rules out: a nested loop in each band of declination.

    Bands are as high as the radius, BAND at least, and a reference point goes to each band that its disc touches. Of
    points spread over the sky about 3 theta / 180 of the n * m pairs are tested, all of them from 90 degrees on."""
    r, s = points(ref, "ref"), points(sam, "sam")
    if theta >= 90:
        pairs = r.join(s, close(theta))
    else:
        high, wide = max(theta, BAND), theta * (1 + 1e-9) + 1e-9  # wider than close() by more than rounding
        band = lambda dec: F.floor(dec / high)
        r = r.withColumn("band", F.explode(F.sequence(band(F.col("ref_dec") - wide), band(F.col("ref_dec") + wide))))
        pairs = r.join(s.withColumn("band", band(F.col("sam_dec"))), "band").where(close(theta))
    return pairs.select("ref_id", "sam_id", separation_of().alias("sep_deg"))


def cover_intervals(ref: DataFrame, theta: float, scheme: Cells) -> DataFrame:
    """(ref columns, sid_lo, sid_hi): each reference point's cells as few runs of consecutive numbers (gaps and islands)."""
    cells = replicate(ref, theta, scheme, "ref_ra", "ref_dec").withColumn("__point", F.struct("ref_id", "ref_ra", "ref_dec"))
    own = Window.partitionBy("ref_id", "ref_ra", "ref_dec").orderBy("sid")
    runs = cells.drop("__point").distinct().withColumn("island", F.col("sid") - F.row_number().over(own))
    return runs.groupBy("ref_id", "ref_ra", "ref_dec", "island").agg(F.min("sid").alias("sid_lo"), F.max("sid").alias("sid_hi")).drop("island")


def baseline_interval(ref: DataFrame, sam: DataFrame, theta: float = THETA, scheme: Cells = ZoneCells(), passes: int = 2, bits: int = 12) -> DataFrame:
    """The interval-index method: the sample indexed by cell, each reference point's cover as cell intervals, and the
    sample filtered by interval, then by distance; the reference comes in passes, the whole sample in each.

    A range join has no equi-key, so intervals are opened into coarse blocks of 2^bits cells, which are."""
    index = interval_index(sam, scheme, bits)
    out = None
    for i in range(passes):
        part = ref.where(F.pmod(F.xxhash64("obs_id"), F.lit(passes)) == i)
        pairs = interval_pairs(interval_blocks(part, theta, scheme, bits), index, theta)
        out = pairs if out is None else out.unionByName(pairs)
    return out


def interval_index(sam: DataFrame, scheme: Cells = ZoneCells(), bits: int = 12) -> DataFrame:
    """The whole sample with its cells and their blocks."""
    return assign_cell(points(sam, "sam"), scheme, "sam_ra", "sam_dec").withColumn("block", F.shiftright("sid", bits))


def interval_blocks(ref: DataFrame, theta: float, scheme: Cells = ZoneCells(), bits: int = 12) -> DataFrame:
    """The reference's intervals, each in every block that it touches."""
    spans = cover_intervals(points(ref, "ref"), theta, scheme)
    return spans.withColumn("block", F.explode(F.sequence(F.shiftright("sid_lo", bits), F.shiftright("sid_hi", bits))))


def interval_pairs(blocks: DataFrame, index: DataFrame, theta: float) -> DataFrame:
    """The sample's points in the intervals, filtered by distance."""
    pairs = blocks.join(index, "block").where(F.col("sid").between(F.col("sid_lo"), F.col("sid_hi")) & close(theta))
    return pairs.select("ref_id", "sam_id", separation_of().alias("sep_deg"))


def baseline_single_cell(ref: DataFrame, sam: DataFrame, theta: float = THETA, scheme: Cells = ZoneCells()) -> DataFrame:
    """No copies: points meet only in their own cell, so pairs across a border are lost."""
    r = assign_cell(points(ref, "ref"), scheme, "ref_ra", "ref_dec")
    return join_cells(r, assign_cell(points(sam, "sam"), scheme, "sam_ra", "sam_dec"), theta)


def baseline_zone_band(ref: DataFrame, sam: DataFrame, theta: float = THETA, height: float = 0.1) -> DataFrame:
    """The published zone join: equal zones, then a right-ascension window and the distance. Copies go to zones only,
    so a whole zone's points of both sides meet."""
    scheme = ZoneCells(height)
    r = points(ref, "ref")
    lo, hi = scheme.rows_over(F.col("ref_ra"), F.col("ref_dec"), F.lit(theta))
    r = r.withColumn("zone", F.explode(F.sequence(lo, hi))).withColumn("wide", half_width(F.col("ref_dec"), F.lit(theta)))
    s = points(sam, "sam").withColumn("zone", scheme.zone(F.col("sam_dec")))
    apart = F.abs(F.col("ref_ra") - F.col("sam_ra"))
    window = (apart <= F.col("wide")) | (F.lit(360.0) - apart <= F.col("wide"))
    return r.join(s, "zone").where(window & close(theta)).select("ref_id", "sam_id", separation_of().alias("sep_deg"))


def baseline_larger(ref: DataFrame, sam: DataFrame, config: MatchConfig = MatchConfig()) -> DataFrame:
    """Copies the larger catalog."""
    return match_pairs(ref, sam, config.but(build_ref="larger"))
