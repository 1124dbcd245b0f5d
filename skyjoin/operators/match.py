"""Cross-match of two catalogs: every pair of points within a distance.

Each point of one catalog is copied into all cells that its disc touches, each point of the other gets the one cell
it is in, and an equi-join on the cell followed by the distance test gives every pair exactly once."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..cells import Cells, HealpixCells, LatLonCells
from ..fixtures import LEVEL, THETA
from ..functions.geometry import separation, within
from ..scratch import cut
from .replicate import assign_cell, replicate

JOINS = {"auto": None, "merge": "merge", "shuffle_hash": "shuffle_hash", "broadcast": "broadcast"}
#: Bytes of a catalog's plan up to which the hint `broadcast` is followed; beyond it the join is a merge.
BROADCAST_BYTES = 512 << 20
#: Estimated bytes of both catalogs from which hot cells are looked for unasked, on a sample of this fraction; the cost of a
#: cell that is a task's work of some seconds. The optimizer's stand-in for an unknown size is UNKNOWN or more.
SPLIT_BYTES, SPLIT_SAMPLE, LARGE_CELL, UNKNOWN = 64 << 30, 1 / 64, 1 << 28, 1 << 60


@dataclass(frozen=True)
class MatchConfig:
    """How to match; the defaults are the threshold and the cell level of the published experiments."""

    theta: float = THETA
    scheme: Cells = HealpixCells(LEVEL)
    strategy: str = "auto"
    build_ref: str = "smaller"
    formula: str = "haversine"
    #: Distance evaluations above which a cell is cut into parts; None: LARGE_CELL for catalogs over SPLIT_BYTES, else no cut.
    hot: int | None = None

    def but(self, **changes) -> MatchConfig:
        return replace(self, **changes)


def plan_bytes(df: DataFrame) -> int:
    """The optimizer's estimate of a DataFrame's size."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def choose_reference(ref: DataFrame, sam: DataFrame, exact: bool = False) -> bool:
    """Whether the first catalog is the one to copy, being no larger: by plan estimates, or by counting."""
    return ref.count() <= sam.count() if exact else plan_bytes(ref) <= plan_bytes(sam)


def points(df: DataFrame, side: str, *extra: str) -> DataFrame:
    """Only what a match ships: id, position, and columns that its condition needs."""
    names = {"obs_id": f"{side}_id", "ra": f"{side}_ra", "dec": f"{side}_dec"} | {c: f"{side}_{c}" for c in extra}
    return df.select(*(F.col(c).alias(n) for c, n in names.items()))


def separation_of(formula: str = "haversine") -> Column:
    return separation(F.col("ref_ra"), F.col("ref_dec"), F.col("sam_ra"), F.col("sam_dec"), formula)


def close(theta: float | Column, formula: str = "haversine") -> Column:
    return within(F.col("ref_ra"), F.col("ref_dec"), F.col("sam_ra"), F.col("sam_dec"), theta, formula)


def join_cells(copies: DataFrame, single: DataFrame, theta: float | Column, strategy: str = "auto", formula: str = "haversine", also: Column | None = None, keys: tuple[str, ...] = ("sid",)) -> DataFrame:
    """The single join: equal cells, then the distance test inside the join; (ref_id, sam_id, sep_deg).

    Rows without a cell get numbers that meet nothing: a key that cannot be null needs no filter, and the optimizer
    would compute every cell a second time inside one."""
    copies, single = copies.withColumn("sid", F.coalesce("sid", F.lit(-1).cast("bigint"))), single.withColumn("sid", F.coalesce("sid", F.lit(-2).cast("bigint")))
    hint = JOINS[strategy]
    if hint == "broadcast" and plan_bytes(single) > BROADCAST_BYTES:
        hint = "merge"
    test = close(theta, formula) if also is None else close(theta, formula) & also
    pairs = copies.join(single.hint(hint) if hint else single, list(keys)).where(test)
    return pairs.select("ref_id", "sam_id", separation_of(formula).alias("sep_deg"))


def match_pairs(ref: DataFrame, sam: DataFrame, config: MatchConfig = MatchConfig(), radius: str | None = None, time_tol: float | None = None, time_col: str = "ts") -> DataFrame:
    """(ref_id, sam_id, sep_deg) of all pairs within config.theta; radius names a column of ref with a threshold of its
    own for each row, time_tol bounds the seconds between the two time columns as well."""
    extra = (time_col,) if time_tol is not None else ()
    if config.theta >= 180 and radius is None:
        both = points(ref, "ref", *extra).crossJoin(points(sam, "sam", *extra))  # a disc of the whole sphere
        return both.select("ref_id", "sam_id", separation_of(config.formula).alias("sep_deg"))
    r, s = points(ref, "ref", *extra, *((radius,) if radius else ())), points(sam, "sam", *extra)
    near = F.abs(F.timestamp_diff("MICROSECOND", F.col(f"ref_{time_col}"), F.col(f"sam_{time_col}"))) <= int(time_tol * 1e6) if time_tol is not None else None
    sizes = plan_bytes(r), plan_bytes(s)  # of what is shipped
    first = {"smaller": sizes[0] <= sizes[1], "larger": sizes[0] > sizes[1], "first": True, "second": False}[config.build_ref] or radius
    theta = F.col(f"ref_{radius}") if radius else config.theta
    side, other = ("ref", "sam") if first else ("sam", "ref")
    copied, kept = (r, s) if first else (s, r)
    sides = lambda a, b: (replicate(a, theta, config.scheme, f"{side}_ra", f"{side}_dec"), assign_cell(b, config.scheme, f"{other}_ra", f"{other}_dec"))
    hot = config.hot or (LARGE_CELL if SPLIT_BYTES < sum(sizes) < UNKNOWN else None)
    if hot is None:
        return join_cells(*sides(copied, kept), theta, config.strategy, config.formula, near)
    from ..plans.workload import sampled_histogram, split_hot_cells

    f = SPLIT_SAMPLE if config.hot is None else 1.0
    found = sampled_histogram(*sides(copied.sample(f, 7), kept.sample(f, 8)), f)
    split = split_hot_cells(*sides(copied, kept), found, hot, ids=(f"{side}_id", f"{other}_id"))
    return join_cells(*split, theta, config.strategy, config.formula, near, keys=("sid", "salt"))


def cross_match(ref: DataFrame, sam: DataFrame, config: MatchConfig = MatchConfig(), how: str = "inner", **options) -> DataFrame:
    """A match in any join form.

    Outer forms add the ids without a partner to the pairs; they never join outer on copies, which would give a null
    row for each copy. semi and anti return rows of ref."""
    pairs = match_pairs(ref, sam, config, **options)
    if how == "inner":
        return pairs
    if how in ("semi", "anti"):
        return ref.join(pairs.select(F.col("ref_id").alias("obs_id")).distinct(), "obs_id", f"left_{how}")
    if how not in ("left", "right", "full"):
        raise ValueError(f"no join form {how}")
    if how == "full":
        pairs = cut(pairs, "pairs")  # read twice below
    out = _with_lone(pairs, ref, "ref") if how in ("left", "full") else _with_lone(pairs, sam, "sam")
    if how == "full":
        lone = sam.select(F.col("obs_id").alias("sam_id")).join(pairs.select("sam_id").distinct(), "sam_id", "left_anti")
        out = out.unionByName(lone.select(F.lit(None).cast("bigint").alias("ref_id"), "sam_id", F.lit(None).cast("double").alias("sep_deg")))
    return out


def _with_lone(pairs: DataFrame, side: DataFrame, name: str) -> DataFrame:
    """Pairs, and a row for each row of one side without a partner; the match runs once.

    Ids are counted first, since one that repeats has all its pairs already and must not meet them again."""
    ids = side.groupBy(F.col("obs_id").alias(f"{name}_id")).agg(F.count("*").alias("__rows"))
    out = ids.join(pairs.withColumnRenamed(f"{name}_id", "__id"), F.col(f"{name}_id").eqNullSafe(F.col("__id")), "left")
    again = F.when(F.col("sep_deg").isNull(), F.col("__rows")).otherwise(F.lit(1).cast("bigint"))
    return out.withColumn("__rows", F.explode(F.sequence(F.lit(1).cast("bigint"), again))).select("ref_id", "sam_id", "sep_deg")


def self_match(df: DataFrame, config: MatchConfig = MatchConfig(), pairs: str = "all") -> DataFrame:
    """A catalog with itself: all pairs, without each point's pair with itself, or each unordered pair once."""
    keep = {"all": F.lit(True), "no_self": F.col("ref_id") != F.col("sam_id"), "unordered": F.col("ref_id") < F.col("sam_id")}[pairs]
    return match_pairs(df, df, config.but(build_ref="first")).where(keep)


def cone_search(catalog: DataFrame, centres: DataFrame, radius: str = "radius", scheme: Cells = HealpixCells(9)) -> DataFrame:
    """A batch of point-in-circle queries: centres have a radius column of their own."""
    return match_pairs(centres, catalog, MatchConfig(scheme=scheme), radius=radius)


def nearest_k(pairs: DataFrame, k: int = 1, side: str = "ref") -> DataFrame:
    """The k nearest partners of each point, ties by id, with their rank."""
    other = "sam" if side == "ref" else "ref"
    rank = F.row_number().over(Window.partitionBy(f"{side}_id").orderBy("sep_deg", f"{other}_id"))
    return pairs.withColumn("rank", rank.cast("bigint")).where(F.col("rank") <= k)


def nearest(pairs: DataFrame, side: str = "ref") -> DataFrame:
    """The nearest partner of each point, by an aggregate that combines before the shuffle."""
    other = "sam" if side == "ref" else "ref"
    best = F.min(F.struct("sep_deg", f"{other}_id")).alias("best")
    return pairs.groupBy(f"{side}_id").agg(best).select(f"{side}_id", F.col(f"best.{other}_id"), F.col("best.sep_deg")).select("ref_id", "sam_id", "sep_deg")


def mutual_nearest(pairs: DataFrame) -> DataFrame:
    """Pairs of points that are each other's nearest."""
    return nearest(pairs, "ref").join(nearest(pairs, "sam").select("ref_id", "sam_id"), ["ref_id", "sam_id"])


def unique_pairs(pairs: DataFrame) -> DataFrame:
    """Pairs whose points have no other partner."""
    one = lambda side: pairs.groupBy(f"{side}_id").count().where("count = 1").select(f"{side}_id")
    return pairs.join(one("ref"), "ref_id", "left_semi").join(one("sam"), "sam_id", "left_semi").select("ref_id", "sam_id", "sep_deg")


def common_sky(ref: DataFrame, sam: DataFrame, theta: float = THETA, step: float = 2.0) -> tuple[DataFrame, DataFrame]:
    """Both catalogs without the points whose coarse grid cells the other does not come near.

    The occupied cells of either side, 16,200 at most for two degrees whatever the catalogs' size, become a literal of
    a byte a cell."""
    scheme = LatLonCells(step)
    if scheme.across * scheme.up > 200_000:
        raise ValueError("a step this small has too many cells for a literal")

    def near(df: DataFrame, other: DataFrame) -> DataFrame:
        occupied = bytearray(scheme.across * scheme.up)
        for r in scheme.assign(other.select("ra", "dec"), "ra", "dec").select("sid").distinct().collect():
            occupied[r.sid] = 1
        flags, one = F.lit(bytes(occupied)), F.lit(b"\x01")
        return df.where(F.exists(scheme.cells_over(F.col("ra"), F.col("dec"), theta), lambda c: F.substr(flags, (c + 1).cast("int"), F.lit(1)) == one))

    return near(ref, sam), near(sam, ref)


def cross_match_many(pivot: DataFrame, others: dict[str, DataFrame], config: MatchConfig = MatchConfig()) -> DataFrame:
    """Matches of a pivot catalog with several others: pivot_id and an id for each, every combination within theta of the
    pivot's point."""
    out = None
    for name, other in others.items():
        pairs = match_pairs(pivot, other, config).select(F.col("ref_id").alias("pivot_id"), F.col("sam_id").alias(f"{name}_id"))
        out = pairs if out is None else out.join(pairs, "pivot_id")
    return out


def enrich(pairs: DataFrame, payload: DataFrame, side: str, key: str = "obs_id") -> DataFrame:
    """Pairs with the payload of one side, joined by id after the match so that no copy carries it."""
    return pairs.join(payload.withColumnRenamed(key, f"{side}_id"), f"{side}_id")


def explain_match(ref: DataFrame, sam: DataFrame, config: MatchConfig = MatchConfig(), cost: bool = False, bins: int = 8) -> dict:
    """What a match would do: which side it copies, the estimates behind that, and the physical plan.

    cost adds what a job has to count: the average cover, the distance evaluations, and the loads of so many bins."""
    first = choose_reference(ref, sam)
    plan = match_pairs(ref, sam, config)._jdf.queryExecution().simpleString()
    out = {
        "copied": "ref" if first else "sam", "ref_bytes": plan_bytes(ref), "sam_bytes": plan_bytes(sam), "scheme": repr(config.scheme),
        "level": getattr(config.scheme, "level", None), "theta": config.theta, "strategy": config.strategy, "plan": plan,
    }
    if cost:
        from ..plans.workload import cell_histogram, decompose_greedy, match_cost

        copied, kept = (ref, sam) if first else (sam, ref)
        copies = replicate(points(copied, "ref"), config.theta, config.scheme, "ref_ra", "ref_dec")
        hist = cut(cell_histogram(copies, assign_cell(points(kept, "sam"), config.scheme, "sam_ra", "sam_dec")), "histogram")
        made, rows = hist.agg(F.sum("n_ref")).first()[0] or 0, copied.count()
        out |= {"copies": made, "cells_a_disc": made / rows if rows else 0.0, "distance_evals": match_cost(hist).first()[0], "bin_loads": decompose_greedy(hist, bins).loads}
    return out
