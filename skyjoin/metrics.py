"""Cost and accuracy measures of a match."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from contextlib import contextmanager
from typing import TypeVar

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .cells import Cells
from .operators.replicate import replicate
from .plans.workload import costs
from .scratch import cut, temporary

T = TypeVar("T")
#: Bytes of a tuple of two coordinates and a cell number, as the published memory bound counts them.
TUPLE_BYTES = 20


def distance_evals(histogram: DataFrame) -> DataFrame:
    return histogram.agg(F.sum(F.col("n_ref") * F.col("n_sam")).alias("distance_evals"))


def avg_matches(pairs: DataFrame, ref: DataFrame) -> DataFrame:
    """One row: pairs, reference objects, and pairs an object, objects without a partner included."""
    return pairs.agg(F.count("*").alias("pairs")).crossJoin(ref.agg(F.count("*").alias("objects"))).withColumn("avg_matches", F.round(F.col("pairs") / F.col("objects"), 4))


def cover_sizes(ref: DataFrame, theta: float, scheme: Cells) -> DataFrame:
    """(obs_id, ra, dec, cells): how many cells each disc touches."""
    return replicate(ref.select("obs_id", "ra", "dec"), theta, scheme).groupBy("obs_id", "ra", "dec").agg(F.count("*").alias("cells"))


def cover_stats(ref: DataFrame, theta: float, scheme: Cells) -> DataFrame:
    """One row: average, least, largest and median number of cells a disc touches."""
    c = "cells"
    return cover_sizes(ref, theta, scheme).agg(F.round(F.avg(c), 4).alias("avg_cells"), F.min(c).alias("min_cells"), F.max(c).alias("max_cells"), F.percentile(c, 0.5).alias("median_cells"))


def replication_bound(ref: DataFrame, theta: float, scheme: Cells) -> DataFrame:
    """One row: objects, copies, the largest cover, and whether copies <= largest cover * objects."""
    per = cover_sizes(ref, theta, scheme).agg(F.sum("cells").alias("copies"), F.max("cells").alias("largest"))
    return ref.agg(F.count("*").alias("objects")).crossJoin(per).withColumn("bounded", F.col("copies") <= F.col("largest") * F.col("objects"))


def memory_bound(n: Column, m: Column, largest: Column, tuple_bytes: int = TUPLE_BYTES) -> Column:
    """Bytes that copies and sample need at one time."""
    return (largest * n + m) * tuple_bytes


def balance(binned: DataFrame, bins: int) -> DataFrame:
    """One row of a plan's bins (bin, cost): largest and mean load over all bins, and their ratio."""
    loads = binned.groupBy("bin").agg(F.sum("cost").alias("load"))
    return loads.agg(F.max("load").alias("max_load"), F.round(F.sum("load") / bins, 4).alias("mean_load"), F.round(F.max("load") * bins / F.sum("load"), 4).alias("max_over_mean"))


def hot_cells(histogram: DataFrame, k: int = 10) -> DataFrame:
    return costs(histogram).orderBy(F.desc("cost"), "sid").limit(k)


def truth_quality(pairs: DataFrame, ref: DataFrame, sam: DataFrame) -> DataFrame:
    """One row: pairs found, those of one true object, all pairs of one true object, precision and recall."""
    own = lambda df, side: df.select(F.col("obs_id").alias(f"{side}_id"), F.col("obj_id").alias(f"{side}_obj")).dropDuplicates([f"{side}_id"])
    right = pairs.join(own(ref, "ref"), "ref_id").join(own(sam, "sam"), "sam_id")
    found = right.agg(F.count("*").alias("found"), F.count_if(F.col("ref_obj") == F.col("sam_obj")).alias("right"))
    count = lambda df, n: df.groupBy("obj_id").agg(F.count("*").alias(n))
    wanted = count(ref, "a").join(count(sam, "b"), "obj_id").agg(F.sum(F.col("a") * F.col("b")).alias("wanted"))
    return found.crossJoin(wanted).select("found", "right", "wanted", F.round(F.col("right") / F.col("found"), 4).alias("precision"), F.round(F.col("right") / F.col("wanted"), 4).alias("recall"))


def run(df: DataFrame) -> float:
    """Seconds to compute all of a DataFrame, without a sink's cost."""
    start = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - start


def timed(make: Callable[[], DataFrame]) -> float:
    """Seconds to make a DataFrame, with the jobs that making it starts, and to compute all of it."""
    start = time.perf_counter()
    run(make())
    return time.perf_counter() - start


def best_of(make: Callable[[], DataFrame], times: int = 5) -> dict:
    """The best time of several runs and the spread from best to worst, relative to the best."""
    took = [timed(make) for _ in range(times)]
    return {"best": min(took), "spread": (max(took) - min(took)) / min(took), "all": took}


def speedup(slow: float, fast: float) -> float:
    return slow / fast


def seconds(make: Callable[[], T]) -> tuple[T, float]:
    """What a call returns, and its seconds."""
    start = time.perf_counter()
    out = make()
    return out, time.perf_counter() - start


@contextmanager
def shuffles_end(spark: SparkSession) -> Iterator[None]:
    """Inside, shuffle files are deleted when the run that wrote them ends, not when the driver collects its garbage."""
    key = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(key, None)
    spark.conf.set(key, "true")
    try:
        yield
    finally:
        spark.conf.unset(key) if before is None else spark.conf.set(key, before)


def phase_breakdown(ref: DataFrame, sam: DataFrame, theta: float, scheme: Cells, bins: int = 8) -> dict[str, float]:
    """Seconds of each phase of one match; see phase_breakdowns."""
    return phase_breakdowns({"ref": ref, "sam": sam}, [("ref", "sam")], theta, scheme, bins)["ref", "sam"]


def phase_breakdowns(catalogs: dict[str, DataFrame], cases: list[tuple[str, str]], theta: float, scheme: Cells, bins: int = 8) -> dict[tuple[str, str], dict[str, float]]:
    """Seconds of each phase of each match (reference, sample), every phase forced by itself with what comes before it and
    less that: reading, indexing (copies and cells), decomposition, redistribution of either side, local sort, and the join
    with its distance test.

    What depends on one catalog alone is run once and counted in each match that has it: decomposition as well counts the
    cells of either side once, in a table, and then makes each match's plan from two of those."""
    from .operators.match import MatchConfig, match_pairs, points
    from .operators.replicate import assign_cell
    from .plans.workload import cell_counts, decompose_greedy, histogram_of

    spark = next(iter(catalogs.values())).sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    more = lambda later, earlier: max(0.0, later - earlier)

    def steps(df: DataFrame, side: str) -> tuple[DataFrame, dict[str, float]]:
        rows = points(df, side)
        cells = replicate(rows, theta, scheme, "ref_ra", "ref_dec") if side == "ref" else assign_cell(rows, scheme, "sam_ra", "sam_dec")
        dealt = cells.repartition(n, "sid")
        took = {"read": run(rows), "index": run(cells), "deal": run(dealt), "sort": run(dealt.sortWithinPartitions("sid"))}
        counted, took["count"] = seconds(lambda: cut(cell_counts(cells, "n_ref" if side == "ref" else "n_sam"), "cell-counts"))
        return counted, took

    out = {}
    with temporary(), shuffles_end(spark):
        refs = {c: steps(catalogs[c], "ref") for c in dict.fromkeys(r for r, _ in cases)}
        sams = {c: steps(catalogs[c], "sam") for c in dict.fromkeys(s for _, s in cases)}
        for ref, sam in cases:
            (n_ref, a), (n_sam, b) = refs[ref], sams[sam]
            both = {k: a[k] + b[k] for k in a}
            with temporary():
                _, planned = seconds(lambda: decompose_greedy(histogram_of(n_ref, n_sam, "inner"), bins, bits=20))  # noqa: B023
            whole = run(match_pairs(catalogs[ref], catalogs[sam], MatchConfig(theta, scheme, "merge", "first")))
            out[ref, sam] = {
                "read": both["read"],
                "index": more(both["index"], both["read"]),
                "decompose": both["count"] + planned,
                "redistribute_ref": more(a["deal"], a["index"]),
                "redistribute_sam": more(b["deal"], b["index"]),
                "sort": more(both["sort"], both["deal"]),
                "join": more(whole, both["sort"]),
            }
    return out


def iteration_breakdown(ref: DataFrame, sam: DataFrame, theta: float, scheme: Cells, passes: int = 4) -> list[float]:
    """Seconds of each pass of the interval-index baseline for one match; see iteration_breakdowns."""
    return iteration_breakdowns({"ref": ref, "sam": sam}, [("ref", "sam")], theta, scheme, passes)["ref", "sam"]


def iteration_breakdowns(catalogs: dict[str, DataFrame], cases: list[tuple[str, str]], theta: float, scheme: Cells, passes: int = 4) -> dict[tuple[str, str], list[float]]:
    """Seconds of each pass of the interval-index baseline, for each match (reference, sample).

    A sample's index is written once, before the passes, and counts in none of them. The intervals of a part of a reference
    are written once and count in the pass of each match that has them; each pass reads the whole index."""
    from .operators.baselines import interval_blocks, interval_index, interval_pairs

    spark = next(iter(catalogs.values())).sparkSession
    out: dict[tuple[str, str], list[float]] = {case: [] for case in cases}
    with temporary(), shuffles_end(spark):
        index = {c: cut(interval_index(catalogs[c], scheme), "interval-index") for c in dict.fromkeys(s for _, s in cases)}
        for ref in dict.fromkeys(r for r, _ in cases):
            for i in range(passes):
                part = catalogs[ref].where(F.pmod(F.xxhash64("obs_id"), F.lit(passes)) == i)
                with temporary():
                    blocks, made = seconds(lambda: cut(interval_blocks(part, theta, scheme), "intervals"))  # noqa: B023
                    for sam in (s for r, s in cases if r == ref):
                        out[ref, sam].append(made + timed(lambda: interval_pairs(blocks, index[sam], theta)))  # noqa: B023
    return out


def volume_curve(catalog: DataFrame, match: Callable[[DataFrame], DataFrame], steps: int = 4) -> list[tuple[int, float]]:
    """(objects, seconds) of self-matches of growing extracts, drawn by a hash of the id."""
    out = []
    for i in range(1, steps + 1):
        part = catalog.where(F.pmod(F.xxhash64("obs_id"), F.lit(steps)) < i)
        out.append((part.count(), run(match(part))))
    return out


def shuffle_bytes(df: DataFrame) -> int:
    """Bytes that the exchanges of a DataFrame's plan wrote, after running it once."""
    plan = df._jdf.queryExecution()
    plan.toRdd().count()
    return _written(plan.executedPlan())


def _written(node) -> int:
    total = 0
    metrics = node.metrics()
    if metrics.contains("shuffleBytesWritten"):
        total += int(metrics.apply("shuffleBytesWritten").value())
    name = node.getClass().getSimpleName()
    inner = [node.executedPlan()] if name == "AdaptiveSparkPlanExec" else [node.plan()] if name.endswith("QueryStageExec") else []
    children = node.children()
    return total + sum(_written(x) for x in inner) + sum(_written(children.apply(i)) for i in range(children.size()))


def peak_memory(spark: SparkSession) -> dict[str, int]:
    """Peak bytes of the JVM heap that each executor has reported so far."""
    store = spark.sparkContext._jsc.sc().statusStore()
    executors = store.executorList(False)
    out = {}
    for i in range(executors.size()):
        e = executors.apply(i)
        peak = e.peakMemoryMetrics()
        out[e.id()] = int(peak.get().getMetricValue("JVMHeapMemory")) if peak.isDefined() else 0
    return out
