"""Queries of the matching methods, their variants, baselines, measures and workloads."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, IntegerType, LongType, StringType, StructField, StructType

from .. import metrics
from ..cells import Cells, HealpixCells, LatLonCells, TriangleCells, ZoneCells
from ..fixtures import THETA, catalog
from ..operators import baselines, match
from ..operators.match import MatchConfig, points
from ..operators.replicate import assign_cell, replicate
from ..plans import passes, workload
from ..plans.framework import MatchPlan
from ..scratch import temporary
from . import sql

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

ZONES = ZoneCells(sql.ZONE)
BINS = 8
#: Bits of a zone cell's number below a strip of 64 zones.
STRIP = 26


def add(name: str, query: Query, oracle: str | None = None) -> None:
    QUERIES[name] = query
    if oracle is not None:
        ORACLES[name] = oracle


def rounded(pairs: DataFrame) -> DataFrame:
    return pairs.select("ref_id", "sam_id", F.round("sep_deg", 6).alias("sep_deg"))


def of_pairs(name: str, ref: str, sam: str, make: Callable[[DataFrame, DataFrame], DataFrame], oracle: str | None = None) -> None:
    """A query of all pairs of two catalogs; its twin is brute force."""
    add(name, lambda spark, d: rounded(make(catalog(spark, d, ref), catalog(spark, d, sam))), oracle or sql.pairs(ref, sam))


# --- the match and its options

for _name, _config in {
    "m_match_zone": MatchConfig(scheme=ZONES),
    "m_match_healpix": MatchConfig(),
    "m_match_latlon": MatchConfig(scheme=LatLonCells(0.01)),
    "m_match_triangles": MatchConfig(scheme=TriangleCells(10)),
    "m_match_level11": MatchConfig(scheme=HealpixCells(11)),
    "m_match_level12": MatchConfig(scheme=HealpixCells(12)),
    "m_match_level14": MatchConfig(scheme=HealpixCells(14)),
    "m_match_cover_tight": MatchConfig(scheme=HealpixCells(13, "tight")),
    "m_match_cover_inclusive": MatchConfig(scheme=HealpixCells(13, "inclusive")),
    "m_join_merge": MatchConfig(scheme=ZONES, strategy="merge"),
    "m_join_shuffle_hash": MatchConfig(scheme=ZONES, strategy="shuffle_hash"),
    "m_join_broadcast": MatchConfig(scheme=ZONES, strategy="broadcast"),
    "m_sep_haversine": MatchConfig(scheme=ZONES, formula="haversine"),
    "m_sep_chord": MatchConfig(scheme=ZONES, formula="chord"),
    "m_sep_vincenty": MatchConfig(scheme=ZONES, formula="vincenty"),
}.items():
    of_pairs(_name, "E", "O", lambda r, s, c=_config: match.match_pairs(r, s, c))
of_pairs("m_smaller_ref", "O", "E", lambda r, s: match.match_pairs(r, s, MatchConfig(scheme=ZONES)))
of_pairs("m_larger_ref", "O", "E", lambda r, s: baselines.baseline_larger(r, s, MatchConfig(scheme=ZONES)))
for _kind, _also in {"all": "", "no_self": "AND a.obs_id <> b.obs_id", "unordered": "AND a.obs_id < b.obs_id"}.items():
    of_pairs(f"m_self_{_kind}", "O", "O", lambda r, s, k=_kind: match.self_match(r, MatchConfig(scheme=ZONES), k), sql.pairs("O", "O", also=_also))


def _sid(name: str, how: Callable[[DataFrame], DataFrame], oracle: str) -> None:
    add(name, lambda spark, d: how(catalog(spark, d, "E")).select("obs_id", "sid"), f"{sql.with_catalogs('E')} SELECT obs_id, sid FROM ({oracle})")


_sid("m_replicate_zone", lambda e: replicate(e, THETA, ZONES), sql.zone_copies("FROM E"))
_sid("m_replicate_healpix", lambda e: replicate(e, 1.0, HealpixCells(3, "inclusive")), sql.healpix_copies("FROM E", 1.0, 3))
_sid("m_assign_zone", lambda e: assign_cell(e, ZONES), sql.zone_cells("FROM E"))
_sid("m_assign_healpix_nest", lambda e: assign_cell(e, HealpixCells(13)), sql.healpix_cells("FROM E", 13))
_sid("m_assign_healpix_face", lambda e: e.withColumn("sid", HealpixCells(13).face_of(F.col("ra"), F.col("dec"))), f"SELECT obs_id, sid >> 26 AS sid FROM ({sql.healpix_cells('FROM E', 13)})")


def cone_batch(spark: SparkSession, d: str) -> DataFrame:
    """Circles about customers, their radius by nation."""
    centres = catalog(spark, d, "C", payload=True).withColumn("radius", (F.col("c_nationkey") + 1) * 0.0005)
    return rounded(match.cone_search(catalog(spark, d, "O"), centres))


add(
    "m_cone_batch",
    cone_batch,
    f"{sql.with_catalogs('C', 'O', payload=True)} SELECT a.obs_id AS ref_id, b.obs_id AS sam_id, round({sql.sep()}, 6) AS sep_deg FROM C a JOIN O b ON b.dec BETWEEN a.dec - 0.013 AND a.dec + 0.013 WHERE {sql.sep()} <= (a.c_nationkey + 1) * 0.0005::DOUBLE",
)

# --- workload and decomposition


def sides(spark: SparkSession, d: str, ref: str = "E", sam: str = "O", scheme: Cells = ZONES, theta: float = THETA) -> tuple[DataFrame, DataFrame]:
    return replicate(points(catalog(spark, d, ref), "ref"), theta, scheme, "ref_ra", "ref_dec"), assign_cell(points(catalog(spark, d, sam), "sam"), scheme, "sam_ra", "sam_dec")


def hist(spark: SparkSession, d: str, ref: str = "E", sam: str = "O", how: str = "full") -> DataFrame:
    return workload.cell_histogram(*sides(spark, d, ref, sam), how)


def hist_sql(ref: str = "E", sam: str = "O") -> str:
    return sql.histogram(sql.zone_copies(f"FROM {ref}"), sql.zone_cells(f"FROM {sam}"))


EO = sql.with_catalogs("E", "O")
add("m_hist_zone", hist, f"{EO} {hist_sql()}")
add("m_hist_healpix", lambda spark, d: workload.cell_histogram(*sides(spark, d, scheme=HealpixCells(3, "inclusive"), theta=1.0)), f"{EO} {sql.histogram(sql.healpix_copies('FROM E', 1.0, 3), sql.healpix_cells('FROM O', 3))}")
add("m_cost", lambda spark, d: workload.match_cost(hist(spark, d)), f"{EO} SELECT sum(n_ref * n_sam)::BIGINT AS cost FROM ({hist_sql()})")
add("m_default_load", lambda spark, d: workload.default_load(hist(spark, d), BINS), f"{EO} SELECT sum(n_ref * n_sam) / {BINS}.0::DOUBLE AS load FROM ({hist_sql()})")


def buckets(spark: SparkSession, d: str) -> DataFrame:
    found = workload.bucket_pairs(*sides(spark, d))
    return found.select("sid", *(F.array_join(F.col(c).cast("array<string>"), ",").alias(c) for c in ("ref_ids", "sam_ids")))


add(
    "m_buckets",
    buckets,
    f"{EO} SELECT sid, ref_ids, sam_ids FROM (SELECT sid, string_agg(obs_id, ',' ORDER BY obs_id) AS ref_ids FROM ({sql.zone_copies('FROM E')}) GROUP BY sid) JOIN (SELECT sid, string_agg(obs_id, ',' ORDER BY obs_id) AS sam_ids FROM ({sql.zone_cells('FROM O')}) GROUP BY sid) USING (sid)",
)


def greedy_ranges(spark: SparkSession, d: str) -> DataFrame:
    plan = workload.decompose_greedy(hist(spark, d, how="inner"), BINS, STRIP)
    return spark.createDataFrame([(b, lo, hi) for b, lo, hi in plan.ranges], "bin int, sid_lo bigint, sid_hi bigint")


COSTS = f"SELECT sid, n_ref * n_sam AS cost FROM ({hist_sql()}) WHERE n_ref * n_sam > 0"
add(
    "m_decompose_greedy",
    greedy_ranges,
    f"""WITH RECURSIVE {EO.removeprefix('WITH ')}, s AS (SELECT sid >> {STRIP} AS sid, sum(cost)::BIGINT AS cost FROM ({COSTS}) GROUP BY 1),
c AS (SELECT row_number() OVER (ORDER BY sid) AS rn, sid, cost, sum(cost) OVER () / {BINS}.0 AS mean FROM s),
w AS (SELECT rn, sid, cost, 0 AS bin, cost AS load FROM c WHERE rn = 1 UNION ALL
 SELECT c.rn, c.sid, c.cost, CASE WHEN w.load + c.cost <= c.mean THEN w.bin ELSE w.bin + 1 END, CASE WHEN w.load + c.cost <= c.mean THEN w.load + c.cost ELSE c.cost END
 FROM w JOIN c ON c.rn = w.rn + 1 WHERE CASE WHEN w.load + c.cost <= c.mean THEN w.bin ELSE w.bin + 1 END < {BINS})
SELECT bin, min(sid) AS sid_lo, max(sid) AS sid_hi FROM w GROUP BY bin""",
)


def greedy_loads(spark: SparkSession, d: str) -> DataFrame:
    plan = workload.decompose_greedy(hist(spark, d, how="inner"), BINS, STRIP)
    return spark.createDataFrame(list(zip(range(BINS), plan.loads, plan.cells, strict=True)), "bin int, cost bigint, cells int")


# the same walk, then each leftover in turn to the least loaded bin, ties to the lowest
add(
    "m_decompose_leftover",
    greedy_loads,
    f"""WITH RECURSIVE {EO.removeprefix('WITH ')}, s AS (SELECT sid >> {STRIP} AS sid, sum(cost)::BIGINT AS cost FROM ({COSTS}) GROUP BY 1),
c AS (SELECT row_number() OVER (ORDER BY sid) AS rn, cost, sum(cost) OVER () / {BINS}.0 AS mean FROM s),
w AS (SELECT rn, cost, 0 AS bin, cost AS load FROM c WHERE rn = 1 UNION ALL
 SELECT c.rn, c.cost, CASE WHEN w.load + c.cost <= c.mean THEN w.bin ELSE w.bin + 1 END, CASE WHEN w.load + c.cost <= c.mean THEN w.load + c.cost ELSE c.cost END
 FROM w JOIN c ON c.rn = w.rn + 1 WHERE CASE WHEN w.load + c.cost <= c.mean THEN w.bin ELSE w.bin + 1 END < {BINS}),
g AS (SELECT bin, sum(cost)::BIGINT AS load, count(*) AS cells FROM w GROUP BY bin),
f AS (SELECT (SELECT max(rn) FROM w) AS rn, (SELECT list(coalesce(load, 0) ORDER BY b) FROM range({BINS}) AS x(b) LEFT JOIN g ON bin = b) AS loads,
 (SELECT list(coalesce(cells, 0) ORDER BY b) FROM range({BINS}) AS x(b) LEFT JOIN g ON bin = b) AS cells),
l AS (SELECT rn, loads, cells FROM f UNION ALL
 SELECT c.rn, list_transform(l.loads, lambda v, i: v + CASE WHEN i = list_position(l.loads, list_min(l.loads)) THEN c.cost ELSE 0 END),
 list_transform(l.cells, lambda v, i: v + CASE WHEN i = list_position(l.loads, list_min(l.loads)) THEN 1 ELSE 0 END)
 FROM l JOIN c ON c.rn = l.rn + 1),
z AS (SELECT * FROM l ORDER BY rn DESC LIMIT 1)
SELECT b::INT AS bin, loads[b + 1]::BIGINT AS cost, cells[b + 1]::INT AS cells FROM z, range({BINS}) AS x(b)""",
)
PREFIX = f"SELECT sid, cost, CAST(least({BINS - 1}, floor((2 * sum(cost) OVER (ORDER BY sid) - cost) * {BINS} / (2.0::DOUBLE * sum(cost) OVER ()))) AS BIGINT) AS bin FROM ({COSTS})"
add(
    "m_decompose_prefix",
    lambda spark, d: workload.decompose_prefix(hist(spark, d, how="inner"), BINS).groupBy("bin").agg(F.sum("cost").alias("cost"), F.count("*").alias("cells")),
    f"{EO} SELECT bin, sum(cost)::BIGINT AS cost, count(*) AS cells FROM ({PREFIX}) GROUP BY bin",
)


def hot_split(spark: SparkSession, d: str) -> DataFrame:
    """The hot-spot catalog against the true positions of its objects' customers, hot cells salted."""
    r, s = sides(spark, d, "C", "H")
    r, s = workload.split_hot_cells(r, s, workload.cell_histogram(r, s, "inner"), limit=64)
    return rounded(match.join_cells(r, s, THETA, keys=("sid", "salt")))


add("m_hot_split", hot_split, sql.pairs("C", "H"))


def routed(spark: SparkSession, d: str) -> DataFrame:
    return rounded(MatchPlan(catalog(spark, d, "E"), catalog(spark, d, "O"), MatchConfig(scheme=ZONES), BINS, STRIP).join())


add("m_routed", routed, sql.pairs("E", "O"))

# --- orders of work

for _name, _make in {
    "m_one_pass": lambda r, s: passes.one_pass(r, s, MatchConfig(scheme=ZONES)),
    "m_sliced": lambda r, s: passes.sliced(r, s, MatchConfig(scheme=ZONES)),
    "m_overlapped": lambda r, s: passes.overlapped(r, s, MatchConfig(scheme=ZONES)),
    "m_two_level": lambda r, s: passes.two_level(r, s),
    "m_chunked_loop": lambda r, s: passes.chunked(r, s, MatchConfig(scheme=ZONES), chunk=500, probe="loop"),
    "m_chunked_binary": lambda r, s: passes.chunked(r, s, MatchConfig(scheme=ZONES), chunk=500),
    "m_rdd": lambda r, s: passes.match_rdd(r, s),
    "b_interval": lambda r, s: baselines.baseline_interval(r, s),
    "b_zone_band": lambda r, s: baselines.baseline_zone_band(r, s),
}.items():
    of_pairs(_name, "E", "O", _make)
of_pairs("b_nested", "P", "C", lambda r, s: baselines.baseline_nested(r, s, 0.5), sql.pairs("P", "C", 0.5))
add(
    "b_single_cell",
    lambda spark, d: rounded(baselines.baseline_single_cell(catalog(spark, d, "E"), catalog(spark, d, "O"))),
    f"{EO} SELECT a.obs_id AS ref_id, b.obs_id AS sam_id, round({sql.sep()}, 6) AS sep_deg FROM ({sql.zone_cells('FROM E')}) a JOIN ({sql.zone_cells('FROM O')}) b USING (sid) WHERE {sql.sep()} <= {THETA}",
)

# --- measures

add("c_distance_evals", lambda spark, d: metrics.distance_evals(hist(spark, d)), f"{EO} SELECT sum(n_ref * n_sam)::BIGINT AS distance_evals FROM ({hist_sql()})")
add(
    "c_avg_matches",
    lambda spark, d: metrics.avg_matches(match.match_pairs(catalog(spark, d, "E"), catalog(spark, d, "O"), MatchConfig(scheme=ZONES)), catalog(spark, d, "E")),
    f"{EO}, p AS ({sql.pair_rows('E', 'O')}) SELECT (SELECT count(*) FROM p) AS pairs, (SELECT count(*) FROM E) AS objects, round((SELECT count(*) FROM p)::DOUBLE / (SELECT count(*) FROM E), 4) AS avg_matches",
)
_COVER = f"SELECT obs_id, count(*) AS cells FROM ({sql.zone_copies('FROM E')}) GROUP BY obs_id, ra, dec"
add("c_cover_stats", lambda spark, d: metrics.cover_stats(catalog(spark, d, "E"), THETA, ZONES), f"{EO} SELECT round(avg(cells), 4) AS avg_cells, min(cells) AS min_cells, max(cells) AS max_cells, median(cells) AS median_cells FROM ({_COVER})")
add("c_cover_healpix", lambda spark, d: metrics.cover_stats(catalog(spark, d, "E"), THETA, HealpixCells()))
_RINGS = f"SELECT obs_id, count(*) AS cells FROM ({sql.healpix_copies('FROM E', 1.0, 3)}) GROUP BY obs_id, ra, dec"
add(
    "c_cover_rings",
    lambda spark, d: metrics.cover_stats(catalog(spark, d, "E"), 1.0, HealpixCells(3, "inclusive")),
    f"{EO} SELECT round(avg(cells), 4) AS avg_cells, min(cells) AS min_cells, max(cells) AS max_cells, median(cells) AS median_cells FROM ({_RINGS})",
)
add(
    "c_replication_bound",
    lambda spark, d: metrics.replication_bound(catalog(spark, d, "E"), THETA, ZONES),
    f"{EO} SELECT (SELECT count(*) FROM E) AS objects, sum(cells)::BIGINT AS copies, max(cells) AS largest, sum(cells) <= max(cells) * (SELECT count(*) FROM E) AS bounded FROM ({_COVER})",
)


def memory_bound(spark: SparkSession, d: str) -> DataFrame:
    bound = metrics.replication_bound(catalog(spark, d, "E"), THETA, ZONES).crossJoin(catalog(spark, d, "O").agg(F.count("*").alias("m")))
    return bound.select(metrics.memory_bound(F.col("objects"), F.col("m"), F.col("largest")).alias("bytes"))


add("c_memory_bound", memory_bound, f"{EO} SELECT 20 * (max(cells) * (SELECT count(*) FROM E) + (SELECT count(*) FROM O)) AS bytes FROM ({_COVER})")
add(
    "c_balance",
    lambda spark, d: metrics.balance(workload.decompose_prefix(hist(spark, d, how="inner"), BINS), BINS),
    f"{EO} SELECT max(l)::BIGINT AS max_load, round(sum(l) / {BINS}.0::DOUBLE, 4) AS mean_load, round(max(l) * {BINS} / sum(l)::DOUBLE, 4) AS max_over_mean FROM (SELECT bin, sum(cost) AS l FROM ({PREFIX}) GROUP BY bin)",
)


def truth(spark: SparkSession, d: str) -> DataFrame:
    r, s = catalog(spark, d, "E"), catalog(spark, d, "O")
    return metrics.truth_quality(match.match_pairs(r, s, MatchConfig(scheme=ZONES)), r, s)


add(
    "c_truth_quality",
    truth,
    f"""{EO}, p AS ({sql.pair_rows('E', 'O')}), f AS (SELECT count(*) AS found, count(*) FILTER (ref_obj = sam_obj) AS ok FROM p),
t AS (SELECT sum(x.n * y.n)::BIGINT AS wanted FROM (SELECT obj_id, count(*) AS n FROM E GROUP BY 1) x JOIN (SELECT obj_id, count(*) AS n FROM O GROUP BY 1) y USING (obj_id))
SELECT found, ok AS "right", wanted, round(ok::DOUBLE / found, 4) AS precision, round(ok::DOUBLE / wanted, 4) AS recall FROM f, t""",
)

# --- workloads: nine pairs of catalogs, and some of our own


def per_reference(pairs: DataFrame) -> DataFrame:
    s = F.col("sep_deg")
    return pairs.groupBy("ref_id").agg(F.count("*").alias("matches"), F.round(F.min(s), 6).alias("min_sep"), F.round(F.max(s), 6).alias("max_sep"))


def per_reference_sql(ref: str, sam: str, theta: float = THETA) -> str:
    return f"{sql.with_catalogs(ref, sam)} SELECT ref_id, count(*) AS matches, round(min(sep), 6) AS min_sep, round(max(sep), 6) AS max_sep FROM ({sql.pair_rows(ref, sam, theta)}) GROUP BY ref_id"


def run_measures(spark: SparkSession, d: str) -> DataFrame:
    """Measures of a run of E*O, as rows (measure, value): seconds, their spread, bytes redistributed, peak heap, speedups of
    the orders of work, and the growth of a self-match with its volume."""
    e, o = catalog(spark, d, "E"), catalog(spark, d, "O")
    best = {name: metrics.best_of(lambda make=make: make(e, o, PUBLISHED), 3) for name, make in ORDERS_OF_WORK.items()}
    rows = [(f"{name}_seconds", b["best"]) for name, b in best.items()] + [("one_pass_spread", best["one_pass"]["spread"])]
    rows += [("sliced_over_one_pass", metrics.speedup(best["one_pass"]["best"], best["sliced"]["best"])), ("overlapped_over_sliced", metrics.speedup(best["sliced"]["best"], best["overlapped"]["best"]))]
    rows += [("shuffle_bytes", metrics.shuffle_bytes(match.match_pairs(e, o, PUBLISHED.but(strategy="merge")))), ("peak_heap_bytes", max(metrics.peak_memory(spark).values()))]
    rows += [(f"seconds_at_{n}", t) for n, t in metrics.volume_curve(o, lambda part: match.self_match(part, PUBLISHED), 2)]
    return spark.createDataFrame([(k, float(v)) for k, v in rows], "measure string, value double")


add("c_run_measures", run_measures)

#: The published configuration: level 13 of the equal-area cells and a threshold of 0.0056 degrees; and a cheaper variant
#: for comparison, zone cells about twice as wide.
PUBLISHED, ZONED = MatchConfig(), MatchConfig(scheme=ZoneCells(0.0125))
#: The nine workloads.
CASES = {
    "w1_self_small": "EE", "w2_self_mid": "OO", "w3_self_large": "LL", "w4_small_mid": "EO", "w5_mid_small": "OE",
    "w6_small_large": "EL", "w7_large_small": "LE", "w8_mid_large": "OL", "w9_large_mid": "LO",
}


def _workload(name: str, ref: str, sam: str, config: MatchConfig = PUBLISHED) -> None:
    """Pairs of two catalogs; of a catalog with itself, and of the truth with its observations, a row for each reference."""
    make = lambda spark, d: match.match_pairs(catalog(spark, d, ref), catalog(spark, d, sam), config)
    if ref == sam or ref == "P":
        add(name, lambda spark, d: per_reference(make(spark, d)), per_reference_sql(ref, sam))
    else:
        add(name, lambda spark, d: rounded(make(spark, d)), sql.pairs(ref, sam))


for _name, (_r, _s) in CASES.items():
    _workload(_name, _r, _s)
    _workload(f"{_name}_zones", _r, _s, ZONED)
_workload("w10_truth", "P", "L")


def together(sides: dict[str, DataFrame]) -> DataFrame:
    """Catalogs as one, each id with its catalog's letter: one match then serves every pair of them."""
    return reduce(DataFrame.unionByName, [df.select(F.struct(F.lit(c).alias("of"), F.col("obs_id").alias("id")).alias("obs_id"), "ra", "dec") for c, df in sides.items()])


def pairs_of(pairs: DataFrame) -> dict[tuple[str, str], int]:
    """How many pairs a match of such catalogs has for each two of them that have any."""
    with_letters = pairs.groupBy(F.col("ref_id.of").alias("ref"), F.col("sam_id.of").alias("sam"))
    return {(x["ref"], x["sam"]): x["n"] for x in with_letters.agg(F.count("*").alias("n")).collect()}


TYPES = {str: StringType(), float: DoubleType(), int: IntegerType()}


def counts(spark: SparkSession, rows: list[tuple], *labels: str) -> DataFrame:
    """Rows of labels and a number of pairs. Matches are counted one after another: a plan of them all, which adaptive
    execution plans anew after each stage, takes more of the driver's memory than any match."""
    fields = [StructField(k, TYPES[type(v)], False) for k, v in zip(labels, rows[0])]  # noqa: B905  the number comes last
    return spark.createDataFrame(rows, StructType([*fields, StructField("pairs", LongType(), False)]))


def counted_sql(cases: list[str], label: str, values: list, theta: float = THETA) -> str:
    """The same number of pairs for each value of a label."""
    names = dict.fromkeys(c for case in cases for c in case)
    counts = " UNION ALL ".join(f"SELECT '{r}*{s}' AS w, count(*) AS n FROM ({sql.pair_rows(r, s, theta)})" for r, s in cases)
    rows = ", ".join(f"('{v}')" for v in values)
    return f"{sql.with_catalogs(*names)} SELECT w AS workload, o AS {label}, n AS pairs FROM ({counts}), (VALUES {rows}) AS v(o)"


def volume_curve(spark: SparkSession, d: str) -> DataFrame:
    """Pairs of self-matches of growing extracts of the largest catalog (eighths by id)."""
    l = catalog(spark, d, "L")  # noqa: E741
    out = None
    for i in (1, 2, 4, 8):
        part = l.where(F.col("obs_id") % 8 < i)
        row = match.self_match(part, PUBLISHED).agg(F.lit(i).alias("eighths"), F.count("*").alias("pairs"))
        out = row if out is None else out.unionByName(row)
    return out


def _eighths(i: int) -> str:
    return f"(FROM L WHERE obs_id % 8 < {i})"


add("w11_volume_curve", volume_curve, f"{sql.with_catalogs('L')} " + " UNION ALL ".join(f"SELECT {i} AS eighths, count(*) AS pairs FROM ({sql.pair_rows(_eighths(i), _eighths(i))})" for i in (1, 2, 4, 8)))


ORDERS_OF_WORK = {"one_pass": passes.one_pass, "sliced": passes.sliced, "overlapped": passes.overlapped}


def options(spark: SparkSession, d: str) -> DataFrame:
    """Pairs of each order of work on all nine workloads; the orders must agree.

    Catalogs go together, so that an order of work is one match; the overlapped order writes its pairs, and takes one
    reference catalog at a time, whose pairs are deleted once counted."""
    each = [together({c: catalog(spark, d, c)}) for c in "EOL"]
    both = reduce(DataFrame.unionByName, each)
    rows = []
    for name, make in ORDERS_OF_WORK.items():
        found: dict[tuple[str, str], int] = {}
        for ref in each if name == "overlapped" else [both]:
            with temporary():
                found |= pairs_of(make(ref, both, PUBLISHED))
        rows += [(f"{r}*{s}", name, found.get((r, s), 0)) for r, s in CASES.values()]
    return counts(spark, rows, "workload", "option")


add("w12_options", options, counted_sql(list(CASES.values()), "option", list(ORDERS_OF_WORK)))


def breakdown(spark: SparkSession, d: str) -> DataFrame:
    """Shares of the time, as rows (workload, part, share): each phase of a match, in all nine workloads, and each pass of
    the interval baseline."""
    catalogs, cases = {c: catalog(spark, d, c) for c in "EOL"}, [(r, s) for r, s in CASES.values()]
    phases = metrics.phase_breakdowns(catalogs, cases, THETA, PUBLISHED.scheme)
    turns = metrics.iteration_breakdowns(catalogs, cases, THETA, ZONES)
    rows = []
    for case in cases:
        name, took = "*".join(case), phases[case]
        rows += [(name, k, float(v / sum(took.values()))) for k, v in took.items()]
        rows += [(name, f"interval_pass_{i + 1}", float(t / sum(turns[case]))) for i, t in enumerate(turns[case])]
    return spark.createDataFrame(rows, "workload string, part string, share double")


add("w13_breakdown", breakdown)


def orders(spark: SparkSession, d: str) -> DataFrame:
    """Pairs of the workloads of two catalogs, in both orders, with either side copied."""
    both = together({c: catalog(spark, d, c) for c in "EOL"})
    rows = []
    for c in ("first", "second"):
        found = pairs_of(match.match_pairs(both, both, PUBLISHED.but(build_ref=c)).where("ref_id.of <> sam_id.of"))
        rows += [(f"{r}*{s}", c, found.get((r, s), 0)) for r, s in CASES.values() if r != s]
    return counts(spark, rows, "workload", "copied")


add("w14_order", orders, counted_sql([x for x in CASES.values() if x[0] != x[1]], "copied", ["first", "second"]))
LEVELS, THETAS = range(8, 15), (0.001, 0.0056, 0.02)


def levels(spark: SparkSession, d: str) -> DataFrame:
    """Pairs at every cell level from 8 to 14 and three thresholds: the level changes the cost only."""
    p, o = catalog(spark, d, "P"), catalog(spark, d, "O")
    return counts(spark, [(theta, level, match.match_pairs(p, o, MatchConfig(theta, HealpixCells(level))).count()) for theta in THETAS for level in LEVELS], "theta", "level")


_at = " UNION ALL ".join(f"SELECT {t}::DOUBLE AS t, count(*) AS n FROM ({sql.pair_rows('P', 'O', t)})" for t in THETAS)
add("w15_level_theta", levels, f"{sql.with_catalogs('P', 'O')} SELECT t AS theta, l AS level, n AS pairs FROM ({_at}), (VALUES {', '.join(f'({x})' for x in LEVELS)}) AS v(l)")
add(
    "w16_skew",
    lambda spark, d: metrics.hot_cells(workload.cell_histogram(*sides(spark, d, "H", "H"), "inner"), 20),
    f"{sql.with_catalogs('H')} SELECT sid, n_ref * n_sam AS cost FROM ({hist_sql('H', 'H')}) WHERE n_ref * n_sam > 0 ORDER BY cost DESC, sid LIMIT 20",
)


def skewed(spark: SparkSession, d: str) -> DataFrame:
    """The hot-spot catalog with itself, hot cells cut in parts: matches of each true object's observations."""
    h = catalog(spark, d, "H")
    pairs = match.self_match(h, PUBLISHED.but(hot=20_000))
    own = h.select(F.col("obs_id").alias("ref_id"), "obj_id").dropDuplicates(["ref_id"])
    counts = pairs.groupBy("ref_id").agg(F.count("*").alias("n")).join(own, "ref_id")
    return counts.groupBy("obj_id").agg(F.sum("n").alias("pairs"), F.max("n").alias("most"))


_skew = f"SELECT ref_id, any_value(ref_obj) AS obj_id, count(*) AS n FROM ({sql.pair_rows('H', 'H')}) GROUP BY ref_id"
add("w16_skew_match", skewed, f"{sql.with_catalogs('H')} SELECT obj_id, sum(n)::BIGINT AS pairs, max(n) AS most FROM ({_skew}) GROUP BY obj_id")


def cell_union(spark: SparkSession, d: str) -> DataFrame:
    """Pairs found in each cell; together they are the whole result, and a pair is found in its sample point's cell."""
    r, s = sides(spark, d)
    return r.join(s, "sid").where(match.close(THETA)).groupBy("sid").agg(F.count("*").alias("pairs"))


add("m_union_cells", cell_union, f"{EO} SELECT s.sid, count(*) AS pairs FROM ({sql.pair_rows('E', 'O')}) p JOIN ({sql.zone_cells('FROM O')}) s ON s.obs_id = p.sam_id GROUP BY s.sid")


def ring_order(spark: SparkSession, d: str) -> DataFrame:
    """Points by their cells' numbers in RING order, from NESTED numbers and back."""
    h = HealpixCells(3)
    rows = h.with_ring(h.assign(catalog(spark, d, "E").select("obs_id", "ra", "dec"), "ra", "dec"))
    return h.with_nested(rows, "ring_sid", "again").select("obs_id", "ring_sid", (F.col("sid") == F.col("again")).alias("same"))


_rings = f"SELECT sid, row_number() OVER (ORDER BY round(dec, 9) DESC, ra) - 1 AS ring_sid FROM ({sql.healpix_centres(3)})"
add("m_ring_order", ring_order, f"{sql.with_catalogs('E')} SELECT obs_id, ring_sid, true AS same FROM ({sql.healpix_cells('FROM E', 3)}) JOIN ({_rings}) USING (sid)")
add("w17_vectors", lambda spark, d: rounded(match.match_pairs(catalog(spark, d, "V"), catalog(spark, d, "V"), MatchConfig(2.0, HealpixCells(5)))), sql.pairs("V", "V", 2.0))
