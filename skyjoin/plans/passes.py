"""One pass, slices, overlapped slices, two-level and chunked matches: the same pairs in different orders of work."""

from __future__ import annotations

from collections.abc import Iterator
from concurrent.futures import ThreadPoolExecutor
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..cells import ZoneCells
from ..fixtures import THETA
from ..operators.match import MatchConfig, join_cells, match_pairs, points, separation_of, close
from ..operators.replicate import assign_cell, replicate
from ..scratch import cut, scratch


def one_pass(ref: DataFrame, sam: DataFrame, config: MatchConfig = MatchConfig()) -> DataFrame:
    """All copies against all of the sample in one shuffle."""
    return match_pairs(ref, sam, config.but(build_ref="first"))


def slices(df: DataFrame, k: int, key: str = "obs_id") -> list[DataFrame]:
    """k parts by a hash of the id: the same parts whenever asked."""
    return [df.where(F.pmod(F.xxhash64(key), F.lit(k)) == i) for i in range(k)]


def dealt_sample(sam: DataFrame, config: MatchConfig, parts: int | None = None) -> DataFrame:
    """The sample with its cells, dealt and sorted by cell once, as a table in the shared folder."""
    n = parts or int(sam.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return cut(assign_cell(points(sam, "sam"), config.scheme, "sam_ra", "sam_dec").repartition(n, "sid").sortWithinPartitions("sid"), "sample")


def _slice_pairs(ref: DataFrame, kept: DataFrame, config: MatchConfig, k: int) -> list[DataFrame]:
    """The pairs of each slice. The copies' plan is made once; the optimizer takes a slice's filter below the copying."""
    copies = replicate(points(ref, "ref"), config.theta, config.scheme, "ref_ra", "ref_dec")
    return [join_cells(part, kept, config.theta, config.strategy, config.formula) for part in slices(copies, k, "ref_id")]


def sliced(ref: DataFrame, sam: DataFrame, config: MatchConfig = MatchConfig(), k: int = 4) -> DataFrame:
    """The reference in k slices, each joined with the whole sample; copies of one slice exist at a time.

    The sample with its cells is written once, dealt by cell, to the shared folder, and read by each slice: nothing is
    pinned on executors, and a lost one costs a task."""
    kept = dealt_sample(sam, config)
    return reduce(DataFrame.unionByName, _slice_pairs(ref, kept, config, k))


def overlapped(ref: DataFrame, sam: DataFrame, config: MatchConfig = MatchConfig(), k: int = 4, inflight: int = 2, path: str | None = None) -> DataFrame:
    """Slices as jobs of their own, some in flight at once, so that one shuffles while another joins; each writes its
    pairs to a path of its own in the shared folder, and a slice that failed can be run again alone."""
    spark = ref.sparkSession
    path = path or scratch(spark, "pairs")
    kept = dealt_sample(sam, config)

    def run(job: tuple[int, DataFrame]) -> None:
        i, pairs = job
        pairs.write.mode("overwrite").parquet(f"{path}/slice={i}")

    with ThreadPoolExecutor(inflight) as pool:
        list(pool.map(run, enumerate(_slice_pairs(ref, kept, config, k))))
    return spark.read.parquet(path).select("ref_id", "sam_id", "sep_deg")


def two_level(ref: DataFrame, sam: DataFrame, theta: float = THETA, scheme: ZoneCells = ZoneCells(), zones: int = 64) -> DataFrame:
    """Ships each reference point once to every strip of zones that its disc touches, and makes the fine copies there.

    A fine copy counts only in its own strip, so pairs still arise once. The strip is a join key beside the cell, and
    with keep_partitioning() around the action the dealing by strip is the only shuffle of the reference."""
    r, s = points(ref, "ref"), points(sam, "sam")
    lo, hi = scheme.rows_over(F.col("ref_ra"), F.col("ref_dec"), F.lit(theta))
    coarse = r.withColumn("coarse", F.explode(F.sequence(F.floor(lo / zones), F.floor(hi / zones))))
    n = int(ref.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    fine = replicate(coarse.repartition(n, "coarse"), theta, scheme, "ref_ra", "ref_dec").where(F.col("coarse") == scheme.parent(F.col("sid"), zones))
    single = assign_cell(s, scheme, "sam_ra", "sam_dec").withColumn("coarse", scheme.parent(F.col("sid"), zones)).repartition(n, "coarse")
    return join_cells(fine, single, theta, keys=("coarse", "sid"))


def _separations(ra1, dec1, ra2, dec2) -> np.ndarray:
    a, b = np.sin(np.radians(dec2 - dec1) / 2), np.sin(np.radians(ra2 - ra1) / 2)
    return np.degrees(2 * np.arcsin(np.minimum(1.0, np.sqrt(a * a + np.cos(np.radians(dec1)) * np.cos(np.radians(dec2)) * b * b))))


def chunked(ref: DataFrame, sam: DataFrame, config: MatchConfig = MatchConfig(), chunk: int = 1_024, probe: str = "binary", groups: int | None = None) -> DataFrame:
    """A comparator: both sides of a group of cells sorted by cell; sample chunks of fixed size look up the matching
    range of the reference by their first and last cell and probe it by binary search or by a loop over its cells.

    The last chunk may be shorter. Groups hold a bounded share of the cells (by hash)."""
    if probe not in ("binary", "loop"):
        raise ValueError("probe must be binary or loop")
    n = groups or 4 * int(ref.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    copies = replicate(points(ref, "ref"), config.theta, config.scheme, "ref_ra", "ref_dec").withColumn("g", F.pmod(F.xxhash64("sid"), F.lit(n)))
    single = assign_cell(points(sam, "sam"), config.scheme, "sam_ra", "sam_dec").withColumn("g", F.pmod(F.xxhash64("sid"), F.lit(n)))
    theta = config.theta

    def join(left: pa.Table, right: pa.Table) -> pa.Table:
        left, right = left.sort_by("sid"), right.sort_by("sid")
        r = {c: left.column(c).to_numpy() for c in ("sid", "ref_id", "ref_ra", "ref_dec")}
        s = {c: right.column(c).to_numpy() for c in ("sid", "sam_id", "sam_ra", "sam_dec")}
        ref_at, sam_at = [], []
        for start in range(0, len(s["sid"]), chunk):
            cells = s["sid"][start : start + chunk]
            lo, hi = np.searchsorted(r["sid"], cells[0], "left"), np.searchsorted(r["sid"], cells[-1], "right")
            window = r["sid"][lo:hi]
            if probe == "binary":
                first, last = np.searchsorted(window, cells, "left"), np.searchsorted(window, cells, "right")
            else:
                first = last = np.zeros(len(cells), np.int64)
                first, last = first.copy(), last.copy()
                for i, cell in enumerate(cells):
                    same = np.flatnonzero(window == cell)
                    if len(same):
                        first[i], last[i] = same[0], same[-1] + 1
            counts = last - first
            own = np.repeat(np.arange(start, start + len(cells)), counts)
            steps = np.arange(counts.sum()) - np.repeat(np.cumsum(counts) - counts, counts)
            at = lo + np.repeat(first, counts) + steps
            sep = _separations(r["ref_ra"][at], r["ref_dec"][at], s["sam_ra"][own], s["sam_dec"][own])
            ref_at.append(at[sep <= theta])
            sam_at.append(own[sep <= theta])
        at, own = (np.concatenate(x) if x else np.empty(0, np.int64) for x in (ref_at, sam_at))
        sep = _separations(r["ref_ra"][at], r["ref_dec"][at], s["sam_ra"][own], s["sam_dec"][own])
        return pa.table({"ref_id": pa.array(r["ref_id"][at], pa.int64()), "sam_id": pa.array(s["sam_id"][own], pa.int64()), "sep_deg": pa.array(sep, pa.float64())})

    return copies.groupBy("g").cogroup(single.groupBy("g")).applyInArrow(join, "ref_id bigint, sam_id bigint, sep_deg double")


def match_rdd(ref: DataFrame, sam: DataFrame, theta: float = THETA, scheme: ZoneCells = ZoneCells()) -> DataFrame:
    """The pair-RDD build: flat-map, map, join, filter in Python rows. A slow comparator."""
    from math import asin, cos, degrees, floor, radians, sin, sqrt

    h, top = scheme.height, scheme.zones - 1

    def bins(k: int) -> int:
        low = k * h - 90
        return max(1, floor(cos(radians(min(90.0, max(abs(low), abs(low + h))))) * 360 / h))

    def zone(dec: float) -> int:
        return min(top, max(0, floor((dec + 90) / h)))

    def copies(row) -> Iterator[tuple]:
        _, ra, dec = row
        wide = 180.0 if abs(dec) + theta >= 90 else degrees(asin(min(1.0, sin(radians(theta)) / cos(radians(dec))))) + 1e-10
        for k in range(zone(dec - theta - 1e-10), zone(dec + theta + 1e-10) + 1):
            b = bins(k)
            lo = floor((ra - wide) * b / 360)
            for p in range(lo, min(floor((ra + wide) * b / 360), lo + b - 1) + 1):
                yield (k, p % b), tuple(row)

    def single(row) -> tuple:
        _, ra, dec = row
        k = zone(dec)
        b = bins(k)
        return (k, min(b - 1, floor(ra * b / 360))), tuple(row)

    def pair(x) -> tuple:
        (i, ra1, dec1), (j, ra2, dec2) = x[1]
        a, b = sin(radians(dec2 - dec1) / 2), sin(radians(ra2 - ra1) / 2)
        return i, j, degrees(asin(min(1.0, sqrt(a * a + cos(radians(dec1)) * cos(radians(dec2)) * b * b))) * 2)

    spark = ref.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    r, s = (df.select("obs_id", "ra", "dec").rdd for df in (ref, sam))
    pairs = r.flatMap(copies).join(s.map(single), n).map(pair).filter(lambda x: x[2] <= theta)
    return spark.createDataFrame(pairs, "ref_id bigint, sam_id bigint, sep_deg double")
