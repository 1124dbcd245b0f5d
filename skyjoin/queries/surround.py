"""Queries of the operators around a match: scans, filters, joins, aggregates, windows, sorts, sets, functions."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..cells import HealpixCells
from ..fixtures import THETA, catalog
from ..functions import astro, geometry
from ..operators import match
from ..plans import workload
from ..sources import files
from . import sql
from .methods import BINS, COSTS, EO, PUBLISHED, ZONES, hist, hist_sql, rounded

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def add(name: str, oracle: str | None = None) -> Callable[[Query], Query]:
    def keep(f: Query) -> Query:
        QUERIES[name] = f
        if oracle is not None:
            ORACLES[name] = oracle
        return f

    return keep


E, O, L = (lambda spark, d, n=n: catalog(spark, d, n) for n in "EOL")  # noqa: E741
EP = lambda spark, d: catalog(spark, d, "E", payload=True)
pairs_of = lambda spark, d: match.match_pairs(E(spark, d), O(spark, d), PUBLISHED)
PAIRS = f"{EO}, p AS ({sql.pair_rows('E', 'O')})"
WE, WO, WEP = sql.with_catalogs("E"), sql.with_catalogs("O"), sql.with_catalogs("E", payload=True)
c = F.col

# --- scans and cuts


@add("q_scan_parquet", "SELECT event_id AS obs_id, value AS v FROM events WHERE event_type = 'click' AND value >= 50")
def scan_parquet(spark, d):
    return files.read_catalog(spark, f"{d}/events.parquet", columns=["event_id", "value", "event_type"]).where("event_type = 'click' and value >= 50").select(c("event_id").alias("obs_id"), c("value").alias("v"))


@add("q_region_cut", f"{WO} SELECT obs_id, ra, dec FROM O WHERE dec BETWEEN -20 AND 35.5 AND (ra >= 350 OR ra <= 20)")
def region_cut(spark, d):
    return files.region_cut(O(spark, d), -20, 35.5, 350, 20).select("obs_id", "ra", "dec")


@add("q_extract_n", f"{WO} SELECT obs_id, ra, dec FROM O ORDER BY (obs_id * 2654435761) % 4294967296, obs_id LIMIT 500")
def extract_n(spark, d):
    return files.extract(O(spark, d), 500).select("obs_id", "ra", "dec")


# --- projections, filters, predicates


@add("q_project_catalog", f"{WEP} SELECT obs_id AS id, ra AS alpha, dec AS delta, value * 2 AS twice, event_type FROM E")
def project_catalog(spark, d):
    return EP(spark, d).drop("obj_id", "ts").withColumns({"twice": c("value") * 2}).withColumnsRenamed({"obs_id": "id", "ra": "alpha", "dec": "delta"}).drop("value")


_BAD = "SELECT obs_id, CASE WHEN obs_id % 7 = 0 THEN NULL WHEN obs_id % 11 = 0 THEN ra - 370 ELSE ra + 720 END AS ra, CASE WHEN obs_id % 5 = 0 THEN dec + 100 ELSE dec END AS dec FROM E"


def spoiled(spark, d):
    return E(spark, d).selectExpr("obs_id", "CASE WHEN obs_id % 7 = 0 THEN NULL WHEN obs_id % 11 = 0 THEN ra - 370 ELSE ra + 720 END AS ra", "CASE WHEN obs_id % 5 = 0 THEN dec + 100 ELSE dec END AS dec")


@add("q_valid_positions", f"{WE} SELECT obs_id, ra IS NOT NULL AND dec BETWEEN -90 AND 90 AS valid FROM ({_BAD})")
def valid_positions(spark, d):
    return astro.normalise_catalog(spoiled(spark, d), "flag").select("obs_id", "valid")


@add("q_normalise", f"{WE} SELECT obs_id, round(((ra % 360) + 360) % 360, 6) AS ra, round(dec, 6) AS dec FROM ({_BAD}) WHERE ra IS NOT NULL AND dec BETWEEN -90 AND 90")
def normalise(spark, d):
    return astro.normalise_catalog(spoiled(spark, d)).select("obs_id", F.round("ra", 6).alias("ra"), F.round("dec", 6).alias("dec"))


@add("q_box_wrap", f"{WE} SELECT obs_id FROM E WHERE dec BETWEEN -60 AND 60 AND (ra >= 300 OR ra <= 60)")
def box_wrap(spark, d):
    return files.region_cut(E(spark, d), -60, 60, 300, 60).select("obs_id")


_CENTRE = "(SELECT 10.0::DOUBLE AS ra, 20.0::DOUBLE AS dec)"


@add("q_cone", f"{WO} SELECT b.obs_id FROM O b, {_CENTRE} a WHERE {sql.sep()} <= 25")
def cone(spark, d):
    return O(spark, d).where(geometry.within(F.lit(10.0), F.lit(20.0), c("ra"), c("dec"), 25.0)).select("obs_id")


@add("q_cells_filter", f"{EO} SELECT obs_id FROM (SELECT * FROM ({sql.zone_cells('FROM O', 1.0)})) WHERE sid IN (SELECT sid FROM ({sql.zone_cells('FROM E', 1.0)}))")
def cells_filter(spark, d):
    from ..cells import ZoneCells

    wide = ZoneCells(1.0)
    return wide.assign(O(spark, d), "ra", "dec").join(wide.assign(E(spark, d), "ra", "dec").select("sid").distinct(), "sid", "left_semi").select("obs_id")


@add("q_within", f"{EO} SELECT a.obs_id AS ref_id, b.obs_id AS sam_id, {sql.sep()} <= 60 AS near FROM E a JOIN O b ON a.obs_id = b.obs_id")
def within(spark, d):
    r, s = match.points(E(spark, d), "ref"), match.points(O(spark, d), "sam")
    return r.join(s, c("ref_id") == c("sam_id")).select("ref_id", "sam_id", match.close(60.0).alias("near"))


@add("q_sep_class", f"{PAIRS} SELECT ref_id, sam_id, CASE WHEN sep < 0.002 THEN 'near' WHEN sep < 0.004 THEN 'mid' ELSE 'far' END AS class, ref_obj IS NOT DISTINCT FROM sam_obj AS same FROM p")
def sep_class(spark, d):
    own = lambda df, side: df.select(c("obs_id").alias(f"{side}_id"), c("obj_id").alias(f"{side}_obj"))
    p = pairs_of(spark, d).join(own(E(spark, d), "ref"), "ref_id").join(own(O(spark, d), "sam"), "sam_id")
    kind = F.when(c("sep_deg") < 0.002, "near").when(c("sep_deg") < 0.004, "mid").otherwise("far")
    return p.select("ref_id", "sam_id", kind.alias("class"), c("ref_obj").eqNullSafe(c("sam_obj")).alias("same"))


@add("q_name_filter", "SELECT p_partkey, p_brand FROM part WHERE p_brand LIKE 'Brand#1%' AND regexp_matches(p_type, '^[A-Z]')")
def name_filter(spark, d):
    return spark.read.parquet(f"{d}/part.parquet").where(c("p_brand").like("Brand#1%") & c("p_type").rlike("^[A-Z]")).select("p_partkey", "p_brand")


# --- joins

_LONE = {"ref": "SELECT obs_id AS ref_id, NULL::BIGINT AS sam_id, NULL::DOUBLE AS sep_deg FROM E WHERE obs_id NOT IN (SELECT ref_id FROM p)", "sam": "SELECT NULL::BIGINT, obs_id, NULL::DOUBLE FROM O WHERE obs_id NOT IN (SELECT sam_id FROM p)"}
_OUTER = f"{PAIRS} SELECT ref_id, sam_id, round(sep, 6) AS sep_deg FROM p"


def _form(how: str, oracle: str) -> None:
    add(f"q_match_{how}", oracle)(lambda spark, d: rounded(match.cross_match(E(spark, d), O(spark, d), PUBLISHED, how)))


_form("inner", _OUTER)
_form("left", f"{_OUTER} UNION ALL {_LONE['ref']}")
_form("right", f"{_OUTER} UNION ALL {_LONE['sam']}")
_form("full", f"{_OUTER} UNION ALL {_LONE['ref']} UNION ALL {_LONE['sam']}")


@add("q_match_semi", f"{PAIRS} SELECT obs_id, obj_id FROM O WHERE obs_id IN (SELECT sam_id FROM p)")
def match_semi(spark, d):
    return match.cross_match(O(spark, d), E(spark, d), PUBLISHED, "semi").select("obs_id", "obj_id")


@add("q_match_anti", f"{PAIRS} SELECT obs_id, obj_id FROM O WHERE obs_id NOT IN (SELECT sam_id FROM p)")
def match_anti(spark, d):
    return match.cross_match(O(spark, d), E(spark, d), PUBLISHED, "anti").select("obs_id", "obj_id")


_RANKED = f"{PAIRS}, k AS (SELECT *, row_number() OVER (PARTITION BY ref_id ORDER BY sep, sam_id) AS rank, row_number() OVER (PARTITION BY sam_id ORDER BY sep, ref_id) AS back FROM p)"


@add("q_nearest", f"{_RANKED} SELECT ref_id, sam_id, round(sep, 6) AS sep_deg FROM k WHERE rank = 1")
def nearest(spark, d):
    return rounded(match.nearest(pairs_of(spark, d)))


@add("q_knn", f"{_RANKED} SELECT ref_id, sam_id, rank FROM k WHERE rank <= 3")
def knn(spark, d):
    return match.nearest_k(pairs_of(spark, d), 3).select("ref_id", "sam_id", "rank")


@add("q_mutual", f"{_RANKED} SELECT ref_id, sam_id, round(sep, 6) AS sep_deg FROM k WHERE rank = 1 AND back = 1")
def mutual(spark, d):
    return rounded(match.mutual_nearest(pairs_of(spark, d)))


@add("q_unique_pairs", f"{PAIRS} SELECT ref_id, sam_id, round(sep, 6) AS sep_deg FROM (SELECT *, count(*) OVER (PARTITION BY ref_id) AS x, count(*) OVER (PARTITION BY sam_id) AS y FROM p) WHERE x = 1 AND y = 1")
def unique_pairs(spark, d):
    return rounded(match.unique_pairs(pairs_of(spark, d)))


@add("q_threeway", f"{sql.with_catalogs('E', 'O', 'P')}, x AS ({sql.pair_rows('P', 'E')}), y AS ({sql.pair_rows('P', 'O')}) SELECT x.ref_id AS pivot_id, x.sam_id AS e_id, y.sam_id AS o_id FROM x JOIN y USING (ref_id)")
def threeway(spark, d):
    return match.cross_match_many(catalog(spark, d, "P"), {"e": E(spark, d), "o": O(spark, d)}, PUBLISHED)


@add("q_match_time", f"{WEP} SELECT a.obs_id AS ref_id, b.obs_id AS sam_id, round({sql.sep()}, 6) AS sep_deg FROM E a JOIN E b ON b.dec BETWEEN a.dec - 0.006 AND a.dec + 0.006 WHERE {sql.sep()} <= {THETA} AND a.obs_id < b.obs_id AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 3600000000")
def match_time(spark, d):
    e = EP(spark, d)
    return rounded(match.match_pairs(e, e, PUBLISHED.but(build_ref="first"), time_tol=3600.0).where("ref_id < sam_id"))


@add("q_match_asof", f"{WEP}, p AS (SELECT a.obs_id AS ref_id, b.obs_id AS sam_id, b.ts FROM E a JOIN E b ON b.dec BETWEEN a.dec - 0.006 AND a.dec + 0.006 WHERE {sql.sep()} <= {THETA} AND b.ts < a.ts) SELECT ref_id, sam_id FROM (SELECT *, row_number() OVER (PARTITION BY ref_id ORDER BY ts DESC, sam_id DESC) AS k FROM p) WHERE k = 1")
def match_asof(spark, d):
    """The latest earlier observation within theta."""
    e = EP(spark, d)
    p = match.match_pairs(e, e, PUBLISHED.but(build_ref="first"))
    ts = lambda side: e.select(c("obs_id").alias(f"{side}_id"), c("ts").alias(f"{side}_ts"))
    p = p.join(ts("ref"), "ref_id").join(ts("sam"), "sam_id").where("sam_ts < ref_ts")
    return p.groupBy("ref_id").agg(F.max(F.struct("sam_ts", "sam_id")).alias("best")).select("ref_id", "best.sam_id")


@add("q_match_varradius", f"{EO} SELECT a.obs_id AS ref_id, b.obs_id AS sam_id, round({sql.sep()}, 6) AS sep_deg FROM E a JOIN O b ON b.dec BETWEEN a.dec - 0.007 AND a.dec + 0.007 WHERE {sql.sep()} <= 0.001::DOUBLE * (1 + a.obs_id % 6)")
def match_varradius(spark, d):
    return rounded(match.match_pairs(E(spark, d).withColumn("radius", F.lit(0.001) * (c("obs_id") % 6 + 1)), O(spark, d), PUBLISHED, radius="radius"))


@add("q_lateral", f"{WE} SELECT obs_id, sid FROM ({sql.zone_copies('FROM E')})")
def lateral(spark, d):
    """Replication written as a lateral join with an exploded cover."""
    e = E(spark, d)
    e = e.withColumn("cells", ZONES.cells_over(c("ra"), c("dec"), THETA))
    return e.lateralJoin(spark.tvf.explode(c("cells").outer())).select("obs_id", c("col").alias("sid"))


@add("q_enrich", f"{sql.with_catalogs('E', 'C')} SELECT a.obs_id AS ref_id, b.obs_id AS sam_id, n_name AS nation, r_name AS region FROM C b JOIN E a ON b.dec BETWEEN a.dec - 0.006 AND a.dec + 0.006 JOIN customer ON c_custkey = b.obs_id JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey WHERE {sql.sep()} <= {THETA}")
def enrich(spark, d):
    p = match.match_pairs(E(spark, d), catalog(spark, d, "C"), PUBLISHED)
    t = lambda n: spark.read.parquet(f"{d}/{n}.parquet")
    who = t("customer").select(c("c_custkey").alias("obs_id"), "c_nationkey")
    out = match.enrich(p, who, "sam").join(F.broadcast(t("nation")), c("c_nationkey") == c("n_nationkey")).join(F.broadcast(t("region")), c("n_regionkey") == c("r_regionkey"))
    return out.select("ref_id", "sam_id", c("n_name").alias("nation"), c("r_name").alias("region"))


@add("q_common_sky", f"{sql.with_catalogs('L', 'E')} SELECT a.obs_id AS ref_id, b.obs_id AS sam_id, round({sql.sep()}, 6) AS sep_deg FROM E a JOIN L b ON b.dec BETWEEN a.dec - 0.006 AND a.dec + 0.006 WHERE {sql.sep()} <= {THETA}")
def common_sky(spark, d):
    """The match of an all-sky with a partial-sky catalog, both first cut to the sky that they share."""
    r, s = match.common_sky(E(spark, d), L(spark, d))
    return rounded(match.match_pairs(r, s, PUBLISHED))


# --- aggregates


@add("q_match_stats", f"{PAIRS} SELECT ref_id, count(*) AS n, round(min(sep), 6) AS least, round(avg(sep), 4) AS mean, round(max(sep), 6) AS most FROM p GROUP BY ref_id")
def match_stats(spark, d):
    s = c("sep_deg")
    return pairs_of(spark, d).groupBy("ref_id").agg(F.count("*").alias("n"), F.round(F.min(s), 6).alias("least"), F.round(F.avg(s), 4).alias("mean"), F.round(F.max(s), 6).alias("most"))


@add("q_density_zone", f"{WO} SELECT sid >> 26 AS strip, count(*) AS n FROM ({sql.zone_cells('FROM O')}) GROUP BY 1")
def density_zone(spark, d):
    return ZONES.assign(O(spark, d), "ra", "dec").groupBy(F.shiftright("sid", 26).alias("strip")).agg(F.count("*").alias("n"))


@add("q_density_healpix", f"{WO} SELECT sid, count(*) AS n FROM ({sql.healpix_cells('FROM O', 4)}) GROUP BY 1")
def density_healpix(spark, d):
    return HealpixCells(4).assign(O(spark, d), "ra", "dec").groupBy("sid").agg(F.count("*").alias("n"))


@add("q_cell_hist", f"{EO} SELECT sid, n_ref * n_sam AS cost FROM ({hist_sql()}) WHERE n_ref * n_sam > 0")
def cell_hist(spark, d):
    return workload.costs(hist(spark, d, how="inner"))


@add("q_cost_total", f"{EO} SELECT sum(cost)::BIGINT AS cost FROM ({COSTS})")
def cost_total(spark, d):
    return workload.match_cost(hist(spark, d, how="inner"))


@add("q_distinct_cells", f"{PAIRS}, z AS ({sql.zone_cells('FROM O')}) SELECT (SELECT count(DISTINCT sid) FROM z) AS cells, (SELECT count(DISTINCT sam_id) FROM p) AS matched")
def distinct_cells(spark, d):
    cells = ZONES.assign(O(spark, d), "ra", "dec").agg(F.count_distinct("sid").alias("cells"))
    return cells.crossJoin(pairs_of(spark, d).agg(F.count_distinct("sam_id").alias("matched")))


@add("q_approx_cells")
def approx_cells(spark, d):
    """Distinct cells by sketches made apart and united."""
    z = ZONES.assign(O(spark, d), "ra", "dec")
    parts = z.groupBy(F.shiftright("sid", 30).alias("part")).agg(F.hll_sketch_agg("sid", F.lit(14)).alias("sketch"))
    return parts.agg(F.hll_sketch_estimate(F.hll_union_agg("sketch")).alias("cells")).crossJoin(z.agg(F.approx_count_distinct("sid").alias("by_hll")))


@add("q_bitmap_cells", f"{WO} SELECT count(DISTINCT sid) AS cells FROM ({sql.healpix_cells('FROM O', 4)})")
def bitmap_cells(spark, d):
    """Occupied cells by bitmaps, one for each 32,768 cells."""
    z = HealpixCells(4).assign(O(spark, d), "ra", "dec").select((c("sid") + 1).alias("s"))
    maps = z.groupBy(F.bitmap_bucket_number("s").alias("b")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("s")).alias("m"))
    return maps.groupBy("b").agg(F.bitmap_or_agg("m").alias("m")).agg(F.sum(F.bitmap_count("m")).alias("cells"))


@add("q_sep_median", f"{PAIRS} SELECT round(quantile_cont(sep, 0.5), 6) AS median, round(quantile_cont(sep, 0.9), 6) AS p90 FROM p")
def sep_median(spark, d):
    return pairs_of(spark, d).agg(F.round(F.percentile("sep_deg", 0.5), 6).alias("median"), F.round(F.percentile("sep_deg", 0.9), 6).alias("p90"))


@add("q_sep_quantile_sketch")
def sep_quantile_sketch(spark, d):
    return pairs_of(spark, d).agg(F.round(F.percentile_approx("sep_deg", 0.5, 10_000), 4).alias("median"))


_X, _Y, _Z = "avg(cos(radians(ra)) * cos(radians(dec)))", "avg(sin(radians(ra)) * cos(radians(dec)))", "avg(sin(radians(dec)))"


@add(
    "q_centroid",
    f"{WO} SELECT obj_id, round(degrees(atan2({_Y}, {_X})) + 360, 5) % 360 AS ra, round(degrees(asin({_Z} / sqrt(pow({_Y}, 2) + pow({_X}, 2) + pow({_Z}, 2)))), 5) AS dec FROM O GROUP BY obj_id",
)
def centroid(spark, d):
    """Mean direction of each object's observations; object 0 lies on both sides of right ascension 0, so the angle is
    rounded before it is wrapped."""
    g = geometry.mean_direction(O(spark, d), "obj_id")
    return g.select("obj_id", (F.round(F.when(c("ra") > 180, c("ra")).otherwise(c("ra") + 360), 5) % 360).alias("ra"), F.round("dec", 5).alias("dec"))


@add("q_sep_hist", f"{PAIRS} SELECT CAST(floor(sep / 0.0007) AS BIGINT) AS bin, count(*) AS n FROM p GROUP BY 1")
def sep_hist(spark, d):
    return pairs_of(spark, d).groupBy(F.floor(c("sep_deg") / 0.0007).alias("bin")).agg(F.count("*").alias("n"))


_ZONED = "SELECT event_type AS kind, CAST(floor((dec + 90) / 45) AS BIGINT) AS zone, value FROM E"


def zoned(spark, d):
    return EP(spark, d).select(c("event_type").alias("kind"), F.floor((c("dec") + 90) / 45).alias("zone"), "value")


@add("q_rollup", f"{WEP} SELECT kind, zone, count(*) AS n, grouping(kind) * 2 + grouping(zone) AS level FROM ({_ZONED}) GROUP BY ROLLUP (kind, zone)")
def rollup(spark, d):
    return zoned(spark, d).rollup("kind", "zone").agg(F.count("*").alias("n"), F.grouping_id().alias("level"))


@add("q_cube", f"{WEP} SELECT kind, zone, count(*) AS n FROM ({_ZONED}) GROUP BY CUBE (kind, zone)")
def cube(spark, d):
    return zoned(spark, d).cube("kind", "zone").agg(F.count("*").alias("n"))


@add("q_gsets", f"{WEP} SELECT kind, zone, count(*) AS n FROM ({_ZONED}) GROUP BY GROUPING SETS ((kind), (zone))")
def gsets(spark, d):
    return zoned(spark, d).groupingSets([["kind"], ["zone"]], "kind", "zone").agg(F.count("*").alias("n"))


@add("q_pivot", f"{WEP} SELECT zone, count(*) FILTER (kind = 'click') AS click, count(*) FILTER (kind = 'view') AS view FROM ({_ZONED}) GROUP BY zone")
def pivot(spark, d):
    return zoned(spark, d).groupBy("zone").pivot("kind", ["click", "view"]).agg(F.count(F.lit(1))).na.fill(0, ["click", "view"])


@add("q_minby", f"{PAIRS} SELECT ref_id, arg_min(sam_id, (sep, sam_id)) AS nearest, list_sort(list(sam_id))::VARCHAR AS partners FROM p GROUP BY ref_id")
def minby(spark, d):
    g = pairs_of(spark, d).groupBy("ref_id").agg(F.min_by("sam_id", F.struct("sep_deg", "sam_id")).alias("nearest"), F.sort_array(F.collect_list("sam_id")).alias("ids"))
    return g.select("ref_id", "nearest", F.concat(F.lit("["), F.array_join(c("ids").cast("array<string>"), ", "), F.lit("]")).alias("partners"))


@add("q_cond_agg", f"{WEP} SELECT event_type, count(*) FILTER (dec > 0) AS north, bool_or(ra < 1) AS near_zero, round(stddev(value), 4) AS sd, round(corr(value, dec), 4) AS r, round(covar_samp(value, dec), 4) AS cov, round(regr_slope(value, dec), 4) AS slope FROM E GROUP BY event_type")
def cond_agg(spark, d):
    v, x = c("value"), c("dec")
    return EP(spark, d).groupBy("event_type").agg(F.count_if(x > 0).alias("north"), F.bool_or(c("ra") < 1).alias("near_zero"), F.round(F.stddev(v), 4).alias("sd"), F.round(F.corr(v, x), 4).alias("r"), F.round(F.covar_samp(v, x), 4).alias("cov"), F.round(F.regr_slope(v, x), 4).alias("slope"))


# --- windows


@add("q_rank_matches", f"{PAIRS} SELECT ref_id, sam_id, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr FROM p WINDOW w AS (PARTITION BY ref_id ORDER BY sep, sam_id)")
def rank_matches(spark, d):
    w = Window.partitionBy("ref_id").orderBy("sep_deg", "sam_id")
    return pairs_of(spark, d).select("ref_id", "sam_id", F.row_number().over(w).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"))


@add("q_ambiguity", f"{PAIRS} SELECT ref_id, sam_id, round(gap, 6) AS gap FROM (SELECT *, lead(sep) OVER w - sep AS gap, row_number() OVER w AS k FROM p WINDOW w AS (PARTITION BY ref_id ORDER BY sep, sam_id)) WHERE k = 1")
def ambiguity(spark, d):
    """How much farther the second nearest is."""
    w = Window.partitionBy("ref_id").orderBy("sep_deg", "sam_id")
    p = pairs_of(spark, d).withColumn("gap", F.lead("sep_deg").over(w) - c("sep_deg")).withColumn("k", F.row_number().over(w))
    return p.where("k = 1").select("ref_id", "sam_id", F.round("gap", 6).alias("gap"))


_STRIPS = f"SELECT sid >> 26 AS strip, sum(cost)::BIGINT AS cost FROM ({COSTS}) GROUP BY 1"


def strips(spark, d):
    return workload.coarse_costs(hist(spark, d, how="inner"), 26).withColumnRenamed("sid", "strip")


@add("q_cum_cost", f"{EO} SELECT strip, cost, sum(cost) OVER (ORDER BY strip)::BIGINT AS total FROM ({_STRIPS})")
def cum_cost(spark, d):
    """Running cost over strips, whose number the scheme bounds."""
    return strips(spark, d).withColumn("total", F.sum("cost").over(Window.orderBy("strip").rowsBetween(Window.unboundedPreceding, 0)))


@add("q_zone_smooth", f"{EO} SELECT strip, round(avg(cost) OVER (ORDER BY strip ROWS BETWEEN 1 PRECEDING AND 1 FOLLOWING), 4) AS by_rows, sum(cost) OVER (ORDER BY strip RANGE BETWEEN 2 PRECEDING AND 2 FOLLOWING)::BIGINT AS by_range FROM ({_STRIPS})")
def zone_smooth(spark, d):
    w = Window.orderBy("strip")
    return strips(spark, d).select("strip", F.round(F.avg("cost").over(w.rowsBetween(-1, 1)), 4).alias("by_rows"), F.sum("cost").over(w.rangeBetween(-2, 2)).alias("by_range"))


@add("q_sid_intervals", f"{WE}, z AS (SELECT obs_id, sid, sid - row_number() OVER (PARTITION BY obs_id ORDER BY sid) AS g FROM ({sql.zone_copies('FROM E')})) SELECT obs_id, min(sid) AS sid_lo, max(sid) AS sid_hi FROM z GROUP BY obs_id, g")
def sid_intervals(spark, d):
    from ..operators.baselines import cover_intervals

    return cover_intervals(match.points(E(spark, d), "ref"), THETA, ZONES).select(c("ref_id").alias("obs_id"), "sid_lo", "sid_hi")


@add("q_cell_share", f"{EO} SELECT strip, round(cost / sum(cost) OVER ()::DOUBLE, 8) AS share FROM ({_STRIPS})")
def cell_share(spark, d):
    return strips(spark, d).select("strip", F.round(c("cost") / F.sum("cost").over(Window.partitionBy(F.lit(0))), 8).alias("share"))


@add("q_ntile", f"{EO} SELECT strip, ntile(8) OVER w AS tile, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd, first_value(strip) OVER w AS first, nth_value(strip, 2) OVER (ORDER BY strip ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM ({_STRIPS}) WINDOW w AS (ORDER BY strip)")
def ntile(spark, d):
    w = Window.orderBy("strip")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return strips(spark, d).select("strip", F.ntile(BINS).over(w).alias("tile"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"), F.first_value("strip").over(w).alias("first"), F.nth_value("strip", 2).over(whole).alias("second"))


@add("q_lag_value", f"{WEP} SELECT obs_id, round(value - lag(value) OVER (PARTITION BY obj_id ORDER BY ts, obs_id), 6) AS change FROM E")
def lag_value(spark, d):
    """Light curves: the change since an object's last observation."""
    w = Window.partitionBy("obj_id").orderBy("ts", "obs_id")
    return EP(spark, d).select("obs_id", F.round(c("value") - F.lag("value").over(w), 6).alias("change"))


# --- sorts and limits


@add("q_sort_cells", f"{EO} SELECT sid, cost FROM ({COSTS}) ORDER BY sid")
def sort_cells(spark, d):
    return workload.costs(hist(spark, d, how="inner")).orderBy("sid")


@add("q_hot_cells", f"{EO} SELECT sid, cost FROM ({COSTS}) ORDER BY cost DESC, sid LIMIT 10")
def hot_cells(spark, d):
    return workload.costs(hist(spark, d, how="inner")).orderBy(F.desc("cost"), "sid").limit(10)


@add("q_closest_pairs", f"{PAIRS} SELECT ref_id, sam_id, round(sep, 6) AS sep_deg FROM p ORDER BY sep, ref_id, sam_id LIMIT 20")
def closest_pairs(spark, d):
    return rounded(pairs_of(spark, d).orderBy("sep_deg", "ref_id", "sam_id").limit(20))


@add("q_page", f"{WO} SELECT obs_id, ra FROM O ORDER BY ra, obs_id LIMIT 50 OFFSET 100")
def page(spark, d):
    return O(spark, d).orderBy("ra", "obs_id").offset(100).limit(50).select("obs_id", "ra")


# --- sets


@add("q_union_slices", _OUTER)
def union_slices(spark, d):
    from ..plans.passes import slices

    out = None
    for part in slices(E(spark, d), 3):
        p = match.match_pairs(part, O(spark, d), PUBLISHED.but(build_ref="first"))
        out = p if out is None else out.unionByName(p)
    return rounded(out)


@add("q_lost_pairs", f"{PAIRS} SELECT ref_id, sam_id FROM p EXCEPT SELECT a.obs_id, b.obs_id FROM ({sql.zone_cells('FROM E')}) a JOIN ({sql.zone_cells('FROM O')}) b USING (sid)")
def lost_pairs(spark, d):
    from ..operators.baselines import baseline_single_cell

    return pairs_of(spark, d).select("ref_id", "sam_id").exceptAll(baseline_single_cell(E(spark, d), O(spark, d)).select("ref_id", "sam_id"))


@add("q_common_objects", f"{EO} SELECT obj_id FROM E INTERSECT SELECT obj_id FROM O")
def common_objects(spark, d):
    return E(spark, d).select("obj_id").intersect(O(spark, d).select("obj_id"))


@add("q_common_all", f"{EO} SELECT obj_id FROM E INTERSECT ALL SELECT obj_id FROM O")
def common_all(spark, d):
    return E(spark, d).select("obj_id").intersectAll(O(spark, d).select("obj_id"))


# --- functions


@add("q_separation", f"{EO} SELECT a.obs_id, round({sql.sep()}, 6) AS haversine, round({sql.sep()}, 6) AS chord, round({sql.sep()}, 6) AS vincenty, round({sql.sep()} * 3600, 2) AS arcsec FROM E a JOIN O b ON a.obs_id = b.obs_id")
def separation(spark, d):
    r, s = match.points(E(spark, d), "ref"), match.points(O(spark, d), "sam")
    seps = [F.round(match.separation_of(f), 6).alias(f) for f in geometry.FORMULAS]
    return r.join(s, c("ref_id") == c("sam_id")).select(c("ref_id").alias("obs_id"), *seps, F.round(geometry.arcsec(match.separation_of()), 2).alias("arcsec"))


@add("q_pos_angle", f"{EO} SELECT a.obs_id, round((degrees(atan2(sin(radians(b.ra - a.ra)) * cos(radians(b.dec)), cos(radians(a.dec)) * sin(radians(b.dec)) - sin(radians(a.dec)) * cos(radians(b.dec)) * cos(radians(b.ra - a.ra)))) + 360) % 360, 5) AS angle FROM E a JOIN O b ON a.obs_id = b.obs_id")
def pos_angle(spark, d):
    r, s = match.points(E(spark, d), "ref"), match.points(O(spark, d), "sam")
    return r.join(s, c("ref_id") == c("sam_id")).select(c("ref_id").alias("obs_id"), F.round(geometry.position_angle(c("ref_ra"), c("ref_dec"), c("sam_ra"), c("sam_dec")), 5).alias("angle"))


@add("q_unit_vec", f"{WO} SELECT obs_id, round(cos(radians(dec)) * cos(radians(ra)), 8) AS x, round(cos(radians(dec)) * sin(radians(ra)), 8) AS y, round(sin(radians(dec)), 8) AS z FROM O")
def unit_vec(spark, d):
    return O(spark, d).select("obs_id", *(F.round(v, 8).alias(n) for v, n in zip(geometry.unit_vector(c("ra"), c("dec")), "xyz", strict=True)))


@add("q_parent_cell", f"{WO} SELECT obs_id, sid >> 4 AS up2, sid * 4 + 3 AS last_child, (sid >> 26) AS face FROM ({sql.healpix_cells('FROM O', 13)})")
def parent_cell(spark, d):
    h = HealpixCells(13)
    z = h.assign(O(spark, d), "ra", "dec")
    return z.select("obs_id", h.parent(c("sid"), 2).alias("up2"), h.children(c("sid"))[3].alias("last_child"), F.shiftright("sid", 26).alias("face"))


_HMS = "CAST(floor(ra / 15 * 360000 + 1e-6) AS BIGINT)"
_DMS = "CAST(floor(abs(dec) * 36000 + 1e-6) AS BIGINT)"
_RA = f"lpad(({_HMS} // 360000)::VARCHAR, 2, '0') || ':' || lpad(({_HMS} // 6000 % 60)::VARCHAR, 2, '0') || ':' || lpad(({_HMS} % 6000 // 100)::VARCHAR, 2, '0') || '.' || lpad(({_HMS} % 100)::VARCHAR, 2, '0')"
_DEC = f"CASE WHEN dec < 0 THEN '-' ELSE '+' END || lpad(({_DMS} // 36000)::VARCHAR, 2, '0') || ':' || lpad(({_DMS} // 600 % 60)::VARCHAR, 2, '0') || ':' || lpad(({_DMS} % 600 // 10)::VARCHAR, 2, '0') || '.' || ({_DMS} % 10)::VARCHAR"


@add("q_sexagesimal", f"{WO} SELECT obs_id, {_RA} AS ra_text, {_DEC} AS dec_text, true AS back FROM O")
def sexagesimal(spark, d):
    o = O(spark, d).select("obs_id", "ra", "dec", astro.sexagesimal_ra(c("ra")).alias("ra_text"), astro.sexagesimal_dec(c("dec")).alias("dec_text"))
    near = (F.abs(astro.parse_sexagesimal(c("ra_text"), True) - c("ra")) < 1e-4) & (F.abs(astro.parse_sexagesimal(c("dec_text")) - c("dec")) < 1e-4)
    return o.select("obs_id", "ra_text", "dec_text", near.alias("back"))


@add("q_iau_name", f"{WO} SELECT obs_id, 'J' || replace({_RA}, ':', '') || replace({_DEC}, ':', '') AS name FROM O")
def iau_name(spark, d):
    return O(spark, d).select("obs_id", astro.position_name(c("ra"), c("dec")).alias("name"))


@add("q_julian", f"{WEP} SELECT obs_id, round(epoch_us(ts) / 86400000000.0::DOUBLE + 2440587.5, 4) AS jd, round(epoch_us(ts) / 86400000000.0::DOUBLE + 40587, 4) AS mjd FROM E")
def julian(spark, d):
    return EP(spark, d).select("obs_id", F.round(astro.julian_date(c("ts")), 4).alias("jd"), F.round(astro.modified_julian_date(c("ts")), 4).alias("mjd"))


@add("q_night", f"{WEP} SELECT CAST(ts - INTERVAL 12 HOUR AS DATE)::VARCHAR AS night, count(*) AS n FROM E GROUP BY 1")
def night(spark, d):
    return EP(spark, d).groupBy(astro.night(c("ts")).cast("string").alias("night")).agg(F.count("*").alias("n"))


@add("q_proper_motion", f"{WO} SELECT obs_id, round((ra + (obs_id % 200 - 100) * 12.5::DOUBLE / 3600000 / cos(radians(dec)) + 360) % 360, 8) AS ra, round(greatest(-90, least(90, dec + (obs_id % 50 - 25) * 12.5::DOUBLE / 3600000)), 8) AS dec FROM O")
def proper_motion(spark, d):
    ra, dec = astro.proper_motion(c("ra"), c("dec"), (c("obs_id") % 200 - 100).cast("double"), (c("obs_id") % 50 - 25).cast("double"), F.lit(12.5))
    return O(spark, d).select("obs_id", F.round(ra, 8).alias("ra"), F.round(dec, 8).alias("dec"))


@add("q_cover_arrays", f"{WE} SELECT obs_id, count(*) AS n, min(sid) AS first, max(sid) AS last, count(DISTINCT sid >> 20) AS zones FROM ({sql.zone_copies('FROM E')}) GROUP BY obs_id")
def cover_arrays(spark, d):
    a = c("cells")
    e = E(spark, d).withColumn("cells", F.array_sort(F.array_distinct(ZONES.cells_over(c("ra"), c("dec"), THETA))))
    zones = F.size(F.array_distinct(F.transform(a, lambda s: F.shiftright(s, 20))))
    return e.select("obs_id", F.size(a).cast("bigint").alias("n"), F.element_at(a, 1).alias("first"), F.element_at(a, -1).alias("last"), zones.cast("bigint").alias("zones"))


@add("q_vec_dot", "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 4) AS norm2, len(embedding)::BIGINT AS n FROM embeddings")
def vec_dot(spark, d):
    v = F.aggregate(F.transform("embedding", lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda a, x: a + x)
    return spark.read.parquet(f"{d}/embeddings.parquet").select("vec_id", F.round(v, 4).alias("norm2"), F.size("embedding").cast("bigint").alias("n"))


@add("q_map_counts", f"{WEP} SELECT obj_id, count(*) FILTER (event_type = 'click') AS clicks, count(*) AS n FROM E GROUP BY obj_id")
def map_counts(spark, d):
    """Counts by kind in a map, added up."""
    g = EP(spark, d).groupBy("obj_id", "event_type").agg(F.count("*").alias("n")).groupBy("obj_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    total = F.aggregate(F.map_values("m"), F.lit(0).cast("bigint"), lambda a, x: a + x)
    return g.select("obj_id", F.coalesce(F.try_element_at("m", F.lit("click")), F.lit(0).cast("bigint")).alias("clicks"), total.alias("n"))


@add("q_json_props", "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
def json_props(spark, d):
    return spark.read.parquet(f"{d}/events.parquet").select("event_id", F.from_json("props", "k bigint")["k"].alias("k"))


@add("q_struct_pos", f"{WO} SELECT obs_id, ra, dec, round(ra + dec, 6) AS both FROM O")
def struct_pos(spark, d):
    o = O(spark, d).select("obs_id", F.struct("ra", "dec").alias("pos"))
    return o.select("obs_id", "pos.ra", c("pos")["dec"].alias("dec"), F.round(c("pos.ra") + c("pos.dec"), 6).alias("both"))


@add("q_tangent", f"{WO} SELECT obs_id, round(degrees(cos(radians(dec)) * sin(radians(ra - 120)) / (sin(radians(30)) * sin(radians(dec)) + cos(radians(30)) * cos(radians(dec)) * cos(radians(ra - 120)))), 6) AS east FROM O WHERE ra BETWEEN 110 AND 130 AND dec BETWEEN 20 AND 40")
def tangent(spark, d):
    east, _ = geometry.tangent_offsets(F.lit(120.0), F.lit(30.0), c("ra"), c("dec"))
    return O(spark, d).where("ra between 110 and 130 and dec between 20 and 40").select("obs_id", F.round(east, 6).alias("east"))


# --- SQL front door


@add("q_sql_functions", f"{WO} SELECT obs_id, sid, round({sql.sep('a', 'b')}, 6) AS sep FROM (SELECT a.*, 0.0::DOUBLE AS x, 10.0::DOUBLE AS y FROM ({sql.zone_cells('FROM O')}) a) a, LATERAL (SELECT a.x AS ra, a.y AS dec) b")
def sql_functions(spark, d):
    from ..sql import register

    register(spark)
    O(spark, d).createOrReplaceTempView("sky_o")
    return spark.sql("SELECT obs_id, sky_cell(ra, dec) AS sid, round(sky_sep(ra, dec, 0.0D, 10.0D), 6) AS sep FROM sky_o")


@add("q_sql_match", _OUTER)
def sql_match(spark, d):
    from ..sql import match_sql, register

    register(spark)
    E(spark, d).createOrReplaceTempView("sky_e")
    O(spark, d).createOrReplaceTempView("sky_o")
    return rounded(spark.sql(match_sql("sky_e", "sky_o")))


# --- batch twins of the streaming windows


@add("q_tumble", f"{WEP} SELECT epoch_us(time_bucket(INTERVAL 1 DAY, ts)) AS start_us, CAST(floor((dec + 90) / 30) AS BIGINT) AS zone, count(*) AS n FROM E GROUP BY 1, 2")
def tumble(spark, d):
    from ..streaming import windows

    return windows.cell_counts(windows.zoned(EP(spark, d)), "1 day")


@add("q_slide", f"{WEP}, s AS (SELECT CAST(floor((dec + 90) / 30) AS BIGINT) AS zone, epoch_us(ts) AS t FROM E) SELECT k * 43200000000 AS start_us, zone, count(*) AS n FROM (SELECT zone, unnest(range(t // 43200000000 - 1, t // 43200000000 + 1)) AS k FROM s) GROUP BY 1, 2")
def slide(spark, d):
    from ..streaming import windows

    return windows.cell_counts(windows.zoned(EP(spark, d)), "1 day", "12 hours")


@add("q_session", f"{WEP}, s AS (SELECT obj_id, epoch_us(ts) AS t, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER w < 86400000000 THEN 0 ELSE 1 END AS new FROM E WINDOW w AS (PARTITION BY obj_id ORDER BY ts)), g AS (SELECT *, sum(new) OVER (PARTITION BY obj_id ORDER BY t RANGE UNBOUNDED PRECEDING) AS k FROM s) SELECT obj_id, min(t) AS start_us, count(*) AS n FROM g GROUP BY obj_id, k")
def session(spark, d):
    from ..streaming import windows

    return windows.sessions(EP(spark, d), "1 day")
