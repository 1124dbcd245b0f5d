"""How much work a match is, and how to deal it into tasks of like cost.

Work is counted in distance evaluations: a cell costs its copies times its sample points."""

from __future__ import annotations

import heapq
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..cells.healpix import settled
from ..scratch import cut

#: Cells of a histogram that may come to the driver; coarsen before, or use decompose_prefix.
MOST_CELLS = 1_000_000


def cell_histogram(copies: DataFrame, single: DataFrame, how: str = "full") -> DataFrame:
    """(sid, n_ref, n_sam) of occupied cells; how `inner` leaves out cells that only one side occupies."""
    return histogram_of(cell_counts(copies, "n_ref"), cell_counts(single, "n_sam"), how)


def cell_counts(df: DataFrame, name: str) -> DataFrame:
    """How many rows of one side each cell has."""
    return df.withColumn("sid", settled(F.col("sid"))).groupBy("sid").agg(F.count("*").alias(name))


def histogram_of(n_ref: DataFrame, n_sam: DataFrame, how: str = "full") -> DataFrame:
    """The histogram from both sides' counts."""
    both = n_ref.join(n_sam, "sid", how)
    return both.select("sid", F.coalesce("n_ref", F.lit(0).cast("bigint")).alias("n_ref"), F.coalesce("n_sam", F.lit(0).cast("bigint")).alias("n_sam"))


def sampled_histogram(copies: DataFrame, single: DataFrame, fraction: float) -> DataFrame:
    """An estimate of the histogram of occupied cells from both sides of a sample: of this fraction of the points, drawn
    before they are copied."""
    rough = cell_histogram(copies, single, "inner")
    return rough.select("sid", *((F.col(c) / fraction).cast("bigint").alias(c) for c in ("n_ref", "n_sam")))


def costs(histogram: DataFrame) -> DataFrame:
    """(sid, cost) of cells that cost anything."""
    return histogram.select("sid", (F.col("n_ref") * F.col("n_sam")).alias("cost")).where("cost > 0")


def match_cost(histogram: DataFrame) -> DataFrame:
    """One row: cost, the number of distance evaluations of the join."""
    return histogram.agg(F.coalesce(F.sum(F.col("n_ref").cast("decimal(19,0)") * F.col("n_sam")), F.lit(0)).cast("bigint").alias("cost"))


def default_load(histogram: DataFrame, bins: int) -> DataFrame:
    """One row: the load of a task if all were equal."""
    return match_cost(histogram).select((F.col("cost") / bins).alias("load"))


def bucket_pairs(copies: DataFrame, single: DataFrame) -> DataFrame:
    """(sid, ref_ids, sam_ids) of cells that both sides occupy, ids sorted; for inspection, since a cell is one row."""
    ids = lambda df, c, name: df.groupBy("sid").agg(F.sort_array(F.collect_list(c)).alias(name))
    return ids(copies, "ref_id", "ref_ids").join(ids(single, "sam_id", "sam_ids"), "sid")


@dataclass(frozen=True)
class Plan:
    """Bins of cells: ranges (bin, first sid, last sid) and single cells (sid, bin) outside them, with loads."""

    loads: tuple[int, ...]
    ranges: tuple[tuple[int, int, int], ...]
    leftovers: tuple[tuple[int, int], ...]
    oversized: tuple[int, ...]
    cells: tuple[int, ...]


def greedy(cells: list[tuple[int, int]], bins: int, largest_first: bool = False) -> Plan:
    """Merges consecutive cells (sid, cost) into bins while their load stays within the mean, then deals what is left
    to the least loaded bin, ties to the lowest.

    A cell that alone exceeds the mean gets a bin to itself and is named as oversized; split_hot_cells is for those."""
    if bins < 1:
        raise ValueError("there must be a bin at least")
    cells = sorted((s, c) for s, c in cells if c > 0)
    mean = sum(c for _, c in cells) / bins
    loads, ranges, count, left = [0] * bins, [], [0] * bins, []
    at = -1
    for k, (sid, cost) in enumerate(cells):
        if at < 0 or (count[at] and loads[at] + cost > mean):
            if at + 1 == bins:
                left = cells[k:]
                break
            at += 1
            ranges.append([at, sid, sid])
        loads[at] += cost
        count[at] += 1
        ranges[-1][2] = sid
    heap = [(load, b) for b, load in enumerate(loads)]
    heapq.heapify(heap)
    dealt = []
    for sid, cost in sorted(left, key=lambda x: (-x[1], x[0])) if largest_first else left:
        load, b = heapq.heappop(heap)
        dealt.append((sid, b))
        loads[b], count[b] = load + cost, count[b] + 1
        heapq.heappush(heap, (load + cost, b))
    return Plan(tuple(loads), tuple(map(tuple, ranges)), tuple(dealt), tuple(s for s, c in cells if c > mean), tuple(count))


def coarsen(histogram: DataFrame, bits: int) -> DataFrame:
    """Sums over cells that agree but for their last bits; in NESTED order these share a parent."""
    return histogram.groupBy(F.shiftright("sid", bits).alias("sid")).agg(F.sum("n_ref").alias("n_ref"), F.sum("n_sam").alias("n_sam"))


def coarse_costs(histogram: DataFrame, bits: int) -> DataFrame:
    """Costs of cells summed by their leading bits: exact sums, unlike the products of a coarse histogram."""
    return costs(histogram).groupBy(F.shiftright("sid", bits).alias("sid")).agg(F.sum("cost").alias("cost"))


def planned_units(histogram: DataFrame, bits: int = 0) -> tuple[list[tuple[int, int]], int]:
    """Costs (unit, cost) for the driver, at most MOST_CELLS, and how many bits of a cell's number a unit leaves out.

    The costs are written once; more than MOST_CELLS are summed by two bits fewer until they fit."""
    found = cut(coarse_costs(histogram, bits) if bits else costs(histogram), "costs")
    while found.count() > MOST_CELLS:
        bits += 2
        found = found.groupBy(F.shiftright("sid", 2).alias("sid")).agg(F.sum("cost").alias("cost"))
    return [(r["sid"], r["cost"]) for r in found.collect()], bits


def decompose_greedy(histogram: DataFrame, bins: int, bits: int = 0, largest_first: bool = False) -> Plan:
    """The greedy plan on the driver, over at most MOST_CELLS units of cells."""
    return greedy(planned_units(histogram, bits)[0], bins, largest_first)


def decompose_prefix(histogram: DataFrame, bins: int, zones: int | None = None) -> DataFrame:
    """(sid, cost, bin): contiguous bins from running sums, without a walk on the driver.

    A cell's bin is where the middle of its cost interval falls; a bin's load is at most the mean plus one cell.
    Running sums are taken inside ranges of cells and offset by the ranges' totals. Ranges are bounded by approximate
    quantiles of the cells' numbers, as many as shuffle partitions, so that dense sky does not gather in one task."""
    c = cut(costs(histogram), "costs")
    zones = zones or int(histogram.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    total = c.agg(F.coalesce(F.sum("cost"), F.lit(0)).alias("total"), F.percentile_approx("sid", [i / zones for i in range(1, zones)] or [0.5], 10 * zones).alias("borders"))
    c = c.crossJoin(F.broadcast(total))  # one row
    c = c.withColumn("zone", F.size(F.filter("borders", lambda x: x < F.col("sid")))).drop("borders")
    sums = c.groupBy("zone").agg(F.sum("cost").alias("zone_cost"))  # at most `zones` rows
    before = sums.withColumn("before", F.coalesce(F.sum("zone_cost").over(Window.orderBy("zone").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0).cast("bigint")))
    c = c.join(F.broadcast(before.select("zone", "before")), "zone")
    inside = F.coalesce(F.sum("cost").over(Window.partitionBy("zone").orderBy("sid").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0).cast("bigint"))
    middle = (F.col("before") + inside) * 2 + F.col("cost")
    return c.withColumn("mid2", middle).select("sid", "cost", F.least(F.lit(bins - 1).cast("bigint"), F.floor(F.col("mid2") * bins / (F.col("total") * 2))).alias("bin"))


def split_hot_cells(copies: DataFrame, single: DataFrame, histogram: DataFrame, limit: int, ids: tuple[str, str] = ("ref_id", "sam_id")) -> tuple[DataFrame, DataFrame]:
    """Both sides with a column salt, cells that cost over `limit` cut into parts of about that cost. Join on (sid, salt).

    Parts are a grid of a by b: each copy goes to one row and all its columns, each sample point to one column and all
    its rows, so pairs still arise once. a and b are in proportion to the two counts, so that neither side is multiplied
    more than it must be, and each part holds at most about sqrt(limit) rows of either side. Hot cells are at most total
    cost / limit, and are broadcast only while few."""
    hot = histogram.where(F.col("n_ref").cast("double") * F.col("n_sam") > limit)
    size = float(limit) ** 0.5
    rows, columns = (F.greatest(F.lit(1), F.ceil(F.col(n) / F.lit(size))).cast("bigint") for n in ("n_ref", "n_sam"))
    hot = cut(hot.select("sid", rows.alias("a"), columns.alias("b")), "hot-cells")
    if hot.count() <= MOST_CELLS:
        hot = F.broadcast(hot)
    a, b = (F.coalesce(x, F.lit(1).cast("bigint")) for x in ("a", "b"))
    upto = lambda x: F.explode(F.sequence(F.lit(0).cast("bigint"), x - 1))
    drawn = lambda column, seed, x: F.pmod(F.xxhash64(column, F.lit(seed)), x)
    r = copies.join(hot, "sid", "left").withColumn("at", upto(b)).withColumn("salt", F.col("at") + drawn(ids[0], 1, a) * b)
    s = single.join(hot, "sid", "left").withColumn("at", upto(a)).withColumn("salt", F.col("at") * b + drawn(ids[1], 2, b))
    return r.drop("a", "b", "at"), s.drop("a", "b", "at")


def both_sides(copies: DataFrame, single: DataFrame, histogram: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Both sides without cells that only one occupies; those cost nothing but their shuffle."""
    live = histogram.where("n_ref > 0 and n_sam > 0").select("sid")
    return copies.join(live, "sid", "left_semi"), single.join(live, "sid", "left_semi")


def choose_level(theta: float, weight: float = 1.0) -> int:
    """The cell level with the least copies plus weight times candidate area, for evenly spread points of density 1 a
    square of side theta: copies 1 + 4 t + pi t^2 and candidates (1 + 4 t + pi t^2) / t^2 with t = theta / side."""
    from math import pi

    from ..cells import HealpixCells

    def load(level: int) -> float:
        t = theta / HealpixCells(level).area ** 0.5
        spread = 1 + 4 * t + pi * t * t
        return spread + weight * spread / (t * t)

    return min(range(30), key=load) if theta > 0 else 13
