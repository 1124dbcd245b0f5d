"""Matches: edge cases, forms, plans and orders of work."""

from __future__ import annotations

import itertools

import pytest
from pyspark.sql import functions as F

from skyjoin import metrics
from skyjoin.cells import HealpixCells, LatLonCells, ZoneCells
from skyjoin.fixtures import THETA, catalog
from skyjoin.functions import astro
from skyjoin.operators import baselines, match
from skyjoin.operators.match import MatchConfig
from skyjoin.plans import passes, routing, workload

from .conftest import SF

SCHEMES = [HealpixCells(), HealpixCells(9), HealpixCells(13, "inclusive"), ZoneCells(), LatLonCells()]
SCHEMA = "obs_id bigint, obj_id bigint, ra double, dec double"


def sky(spark, *points):
    return spark.createDataFrame([(i, i, float(a), float(d)) for i, (a, d) in enumerate(points)], SCHEMA)


def ids(df):
    return sorted((r.ref_id, r.sam_id) for r in df.collect())


@pytest.mark.parametrize("scheme", SCHEMES, ids=str)
def test_edges_equal_brute_force(spark, scheme):
    near = 0.003
    points = [(359.9999, 0), (0, 0), (0.0001, 0), (359.9999, 60), (0.0001, 60), (0, 90), (90, 90), (180, 89.9999), (270, 89.999), (10, -90), (200, -89.9999), (45, 41.8103), (45, 41.8104), (45 + near, 41.8103), (45, 0), (45, 0)]
    df = sky(spark, *points)
    want = ids(baselines.baseline_nested(df, df))
    assert ids(match.match_pairs(df, df, MatchConfig(scheme=scheme))) == want
    assert all((i, i) in want for i in range(len(points)))
    assert ids(match.self_match(df, MatchConfig(scheme=scheme), "unordered")) == [(a, b) for a, b in want if a < b]


def test_threshold_is_inclusive(spark):
    a, b = sky(spark, (10, 20)), sky(spark, (10, 20 + THETA - 1e-7), (10, 20 + THETA + 1e-7), (10, 20))
    assert [s for _, s in ids(match.match_pairs(a, b))] == [0, 2]
    assert [s for _, s in ids(match.match_pairs(a, b, MatchConfig(theta=0.0)))] == [2]


def test_whole_sphere_and_empty(spark):
    a, none = sky(spark, (0, 0), (180, 0)), sky(spark)
    a = a.limit(2)
    assert len(ids(match.match_pairs(a, a, MatchConfig(theta=180.0)))) == 4
    empty = spark.createDataFrame([], SCHEMA)
    for how in ("inner", "left", "right", "full"):
        assert match.cross_match(a, empty, how=how).count() == (2 if how in ("left", "full") else 0)
        assert match.cross_match(empty, a, how=how).count() == (2 if how in ("right", "full") else 0)
    assert match.cross_match(a, empty, how="anti").count() == 2
    del none


def test_monotone_in_theta(spark):
    e, o = catalog(spark, SF, "E"), catalog(spark, SF, "O")
    sets = [set(ids(match.match_pairs(e, o, MatchConfig(theta=t, scheme=ZoneCells())))) for t in (0.001, 0.003, 0.0056)]
    assert sets[0] < sets[1] < sets[2]


def test_orientation_and_strategies(spark):
    e, o = catalog(spark, SF, "E"), catalog(spark, SF, "O")
    want = ids(match.match_pairs(e, o))
    assert sorted((b, a) for a, b in ids(match.match_pairs(o, e))) == want
    for side, strategy in itertools.product(("first", "second", "larger"), ("merge", "shuffle_hash", "broadcast")):
        assert ids(match.match_pairs(e, o, MatchConfig(scheme=ZoneCells(), build_ref=side, strategy=strategy))) == want


def test_estimate_is_the_join_before_the_distance_test(spark):
    e, o = match.points(catalog(spark, SF, "E"), "ref"), match.points(catalog(spark, SF, "O"), "sam")
    z = ZoneCells()
    copies, single = z.explode_over(e, "ref_ra", "ref_dec", THETA), z.assign(o, "sam_ra", "sam_dec")
    hist = workload.cell_histogram(copies, single)
    assert workload.match_cost(hist).first()[0] == copies.join(single, "sid").count()
    r, s = workload.both_sides(copies, single, hist)
    assert ids(match.join_cells(r, s, THETA)) == ids(match.join_cells(copies, single, THETA))


def test_plan_has_two_exchanges_and_no_python(spark):
    e, o = catalog(spark, SF, "E"), catalog(spark, SF, "O")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        for scheme in (ZoneCells(), HealpixCells()):
            plan = match.explain_match(e, o, MatchConfig(scheme=scheme))["plan"]
            assert plan.count("Exchange hashpartitioning") == 2 and "Python" not in plan and "Cartesian" not in plan
            assert "ReadSchema: struct<event_id:bigint,user_id:bigint>" in plan
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


def test_two_level_ships_once(spark):
    e, o = catalog(spark, SF, "E"), catalog(spark, SF, "O")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        with routing.keep_partitioning(spark):
            df = passes.two_level(e, o)
            plan = df._jdf.queryExecution().executedPlan().toString()
            assert plan.count("Exchange hashpartitioning") == 2
            assert df.count() == 7524
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


def test_chunks_with_a_short_last_one(spark):
    e, o = catalog(spark, SF, "E"), catalog(spark, SF, "O")
    for chunk, probe in ((7, "binary"), (64, "loop"), (10_000, "binary")):
        assert passes.chunked(e, o, MatchConfig(scheme=ZoneCells()), chunk, probe, groups=3).count() == 7524


@pytest.mark.parametrize("costs,loads,left", [([4, 3, 5, 2, 6, 1], (7, 7, 7), 0), ([5, 4, 4, 5, 3], (5, 9, 7), 2), ([20, 1, 1, 1, 1], (20, 4, 0), 0)])
def test_greedy_examples(costs, loads, left):
    plan = workload.greedy(list(enumerate(costs)), 3)
    assert plan.loads == loads and len(plan.leftovers) == left
    assert sum(plan.cells) == len(costs) and plan.oversized == ((0,) if costs[0] == 20 else ())


def test_prefix_decomposition(spark):
    costs = [7, 1, 1, 9, 2, 2, 2, 30, 1, 1, 5, 5, 5]
    hist = spark.createDataFrame([(i * 10, c, 1) for i, c in enumerate(costs)], "sid bigint, n_ref bigint, n_sam bigint")
    got = {r.sid // 10: r.bin for r in workload.decompose_prefix(hist, 4, zones=5).collect()}
    total, before = sum(costs), 0
    for i, cost in enumerate(costs):
        assert got[i] == min(3, int((before + cost / 2) * 4 / total))
        before += cost


def test_hot_cells_split(spark):
    c, h = catalog(spark, SF, "C"), catalog(spark, SF, "H")
    z = ZoneCells()
    copies, single = z.explode_over(match.points(c, "ref"), "ref_ra", "ref_dec", THETA), z.assign(match.points(h, "sam"), "sam_ra", "sam_dec")
    hist = workload.cell_histogram(copies, single, "inner")
    r, s = workload.split_hot_cells(copies, single, hist, 20)
    assert s.select("salt").distinct().count() > 1
    want = ids(match.join_cells(copies, single, THETA))
    assert ids(match.join_cells(r, s, THETA, keys=("sid", "salt"))) == want
    assert ids(match.match_pairs(c, h, MatchConfig(hot=30))) == want  # either side cut, or both
    assert ids(match.self_match(h.limit(400), MatchConfig(hot=100))) == ids(match.self_match(h.limit(400)))


def test_large_catalogs_are_split_by_themselves(spark, monkeypatch):
    monkeypatch.setattr(match, "SPLIT_BYTES", 1)
    monkeypatch.setattr(match, "LARGE_CELL", 500)
    e, h = catalog(spark, SF, "E"), catalog(spark, SF, "H")
    pairs = match.match_pairs(e, h)
    assert "salt" in pairs._jdf.queryExecution().simpleString()
    assert ids(pairs) == ids(baselines.baseline_zone_band(e, h))


def test_outer_forms_match_once(spark):
    e, o = catalog(spark, SF, "E").limit(300), catalog(spark, SF, "O")
    e = e.unionByName(e.limit(20)).unionByName(spark.createDataFrame([(None, 0, 12.0, 34.0), (7, 0, None, None)], SCHEMA))
    pairs = match.match_pairs(e, o)
    lone = e.join(pairs.select(F.col("ref_id").alias("obs_id")).distinct(), "obs_id", "left_anti")
    left = match.cross_match(e, o, how="left")
    assert left.count() == pairs.count() + lone.count() and left.where("sep_deg is null").count() == lone.count()
    assert match.cross_match(o, e, how="right").exceptAll(left.select(F.col("sam_id").alias("ref_id"), F.col("ref_id").alias("sam_id"), "sep_deg")).count() == 0
    assert left._jdf.queryExecution().optimizedPlan().toString().count("explode") == match.match_pairs(e, o)._jdf.queryExecution().optimizedPlan().toString().count("explode") + 1


def test_explained_costs(spark):
    found = match.explain_match(catalog(spark, SF, "E"), catalog(spark, SF, "O"), cost=True, bins=4)
    assert found["level"] == 13 and 6 < found["cells_a_disc"] < 7 and sum(found["bin_loads"]) == found["distance_evals"] > 7524



def test_single_assignment_loses_pairs(spark):
    e, o = catalog(spark, SF, "E"), catalog(spark, SF, "O")
    whole, some = set(ids(match.match_pairs(e, o))), set(ids(baselines.baseline_single_cell(e, o)))
    assert some < whole and len(some) < 0.7 * len(whole)


def test_normalise(spark):
    rows = spark.createDataFrame([(1, None, 0.0), (2, float("nan"), 0.0), (3, 10.0, 91.0), (4, -10.0, 5.0), (5, 370.0, 5.0), (6, 1.0, None)], "obs_id int, ra double, dec double")
    assert sorted((r.obs_id, r.ra) for r in astro.normalise_catalog(rows).collect()) == [(4, 350.0), (5, 10.0)]
    assert astro.normalise_catalog(rows, "flag").where("valid").count() == 2
    with pytest.raises(Exception, match="bad position"):
        astro.normalise_catalog(rows, "fail").collect()


def test_measures(spark):
    e, o = catalog(spark, SF, "E"), catalog(spark, SF, "O")
    pairs = match.match_pairs(e, o)
    assert metrics.avg_matches(pairs, e).first().avg_matches == round(7524 / 1000, 4)
    truth = metrics.truth_quality(pairs, e, o).first()
    assert truth.precision == 1.0 and 0.75 < truth.recall < 0.9
    assert metrics.best_of(lambda: e, 2)["best"] > 0 and metrics.speedup(4.0, 2.0) == 2.0
    tight, wide = (metrics.cover_stats(e, THETA, HealpixCells(13, c)).first().avg_cells for c in ("tight", "inclusive"))
    assert 6 < tight < wide < 11
    assert metrics.shuffle_bytes(e.groupBy("obj_id").count()) > 0


def test_choice_of_level_and_coarsening(spark):
    assert 10 <= workload.choose_level(THETA) <= 14
    hist = spark.createDataFrame([(i, 1, 1) for i in range(64)], "sid bigint, n_ref bigint, n_sam bigint")
    assert workload.coarsen(hist, 2).count() == 16
    assert sorted(workload.decompose_greedy(hist, 4, bits=2).loads) == [16, 16, 16, 16]
    cells = hist.drop("n_ref", "n_sam")
    assert {(r.n_ref, r.n_sam) for r in workload.sampled_histogram(cells, cells, 0.5).collect()} == {(2, 2)}


def test_common_sky_drops_points_and_no_pairs(spark):
    e, north = catalog(spark, SF, "E"), catalog(spark, SF, "O").where("dec > 30")
    r, s = match.common_sky(e, north)
    assert r.count() < e.count() and ids(match.match_pairs(r, s)) == ids(match.match_pairs(e, north))


def test_mean_direction_twins(spark):
    from skyjoin.functions import geometry

    o = catalog(spark, SF, "O").where("obj_id between 1 and 20")
    a, b = ({r.obj_id: (round(r.ra, 6), round(r.dec, 6)) for r in f(o, "obj_id").collect()} for f in (geometry.mean_direction, geometry.mean_direction_pandas))
    assert a == b and len(a) == 20


def test_mean_direction_of_every_object_against_sql(spark):
    """Object 0, whose observations lie on both sides of right ascension 0, among them."""
    from skyjoin.functions import geometry
    from skyjoin.queries import sql

    from .oracle import duck

    o = catalog(spark, SF, "O")
    x, y, z = "avg(cos(radians(ra)) * cos(radians(dec)))", "avg(sin(radians(ra)) * cos(radians(dec)))", "avg(sin(radians(dec)))"
    rows = duck(SF).sql(f"{sql.with_catalogs('O')} SELECT obj_id, degrees(atan2({y}, {x})), degrees(atan2({z}, sqrt({x} * {x} + {y} * {y}))), min(ra), max(ra) FROM O GROUP BY obj_id").fetchall()
    want = {k: v for k, *v in rows}
    got = {r.obj_id: r for r in geometry.mean_direction(o, "obj_id").collect()}
    assert set(got) == set(want) and want[0][2] < 1 and want[0][3] > 359
    for k, (ra, dec, _, _) in want.items():
        assert 0 <= got[k].ra < 360 and abs((got[k].ra - ra + 180) % 360 - 180) < 1e-8 and abs(got[k].dec - dec) < 1e-8


def test_phases_and_even_splits(spark):
    from skyjoin.plans.framework import MatchPlan
    from skyjoin.sources.files import split_even

    e, o = catalog(spark, SF, "E"), catalog(spark, SF, "O")
    plan = MatchPlan(split_even(e, 3), split_even(o, 3), MatchConfig(scheme=ZoneCells()), bins=4, bits=26).prepare().decompose()
    assert sum(plan.plan.loads) == workload.match_cost(workload.cell_histogram(plan.copies, plan.single)).first()[0]
    r, s = plan.redistribute()
    assert r.select("bin").distinct().count() == 4 and plan.join().count() == 7524
    own = s.groupBy("sid").agg(F.count_distinct("bin").alias("n"))
    assert own.where("n > 1").count() == 0
    by_cell = [plan.copies.where(f"sid % 3 = {i}").join(plan.single, "sid").where(match.close(THETA)).count() for i in range(3)]
    assert sum(by_cell) == 7524  # the union over cells is the whole


def test_one_door_to_all_orders(spark):
    from skyjoin.plans.orders import ORDERS, match_in_order

    e, o = catalog(spark, SF, "E"), catalog(spark, SF, "O")
    want = ids(match.match_pairs(e, o))
    for order in ORDERS:
        assert ids(match_in_order(e, o, order, level=12, slices=3, bins=4, bits=8)) == want
    with pytest.raises(ValueError, match="no order"):
        match_in_order(e, o, "none")


def test_nested_bands_lose_no_pair(spark):
    """Radii below and above a band's least height, points on bands' borders and poles; not all pairs are tested."""
    rows = [(i, ra, dec) for i, (ra, dec) in enumerate((a, d) for a in (0.0, 0.004, 359.999) for d in (-90.0, -89.995, -0.01, 0.0, 0.01, 0.5, 1.0, 45.0, 90.0))]
    df = spark.createDataFrame(rows, "obs_id bigint, ra double, dec double")
    every = df.toDF("ref_id", "ref_ra", "ref_dec").crossJoin(df.toDF("sam_id", "sam_ra", "sam_dec"))
    for theta in (0.0, 0.005, 0.5, 95.0):
        want = {tuple(r) for r in every.where(match.close(theta)).select("ref_id", "sam_id").collect()}
        assert want == {tuple(r) for r in baselines.baseline_nested(df, df, theta).select("ref_id", "sam_id").collect()}
    assert "band" in baselines.baseline_nested(df, df, 0.5)._jdf.queryExecution().optimizedPlan().toString()


def test_temporary_tables_end_with_their_block(spark):
    from pathlib import Path

    from skyjoin.scratch import cut, temporary

    kept = cut(spark.range(3), "kept")
    with temporary():
        inside = cut(spark.range(3), "inside")
        path = Path(inside.inputFiles()[0].removeprefix("file://")).parent
        assert inside.count() == 3
    assert not path.exists() and kept.count() == 3


@pytest.mark.parametrize("name", ["w12_options", "w14_order", "w15_level_theta"])
def test_counts_are_no_plan_of_many_matches(spark, name):
    from skyjoin import catalogue

    assert "Join" not in catalogue.QUERIES[name](spark, "/root/testdata/sf0.001")._jdf.queryExecution().optimizedPlan().toString()


def test_breakdowns_time_once_what_one_catalog_decides(spark, monkeypatch):
    """All phases and passes of all cases are there, and every pair is found in the runs that are timed."""
    a, b = sky(spark, (10, 20), (10.001, 20), (200, -60)), sky(spark, (10, 20.001), (200, -60), (300, 5))
    catalogs, cases = {"A": a, "B": b}, list(itertools.product("AB", repeat=2))
    ran, run, key = [], metrics.run, "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(key)

    def kept(df):
        ran.append((df.columns, df.count()))
        return run(df)

    monkeypatch.setattr(metrics, "run", kept)
    phases = metrics.phase_breakdowns(catalogs, cases, THETA, HealpixCells())
    assert list(phases) == cases and all(len(p) == 7 and min(p.values()) >= 0 for p in phases.values())
    assert len(ran) == 4 * 4 + len(cases)  # reads, cells, dealt and sorted cells of either side of two catalogs; matches
    pairs = [match.match_pairs(catalogs[r], catalogs[s]).count() for r, s in cases]
    assert [n for columns, n in ran if "sep_deg" in columns] == pairs
    ran.clear()
    turns = metrics.iteration_breakdowns(catalogs, cases, THETA, ZoneCells(), passes=3)
    assert list(turns) == cases and all(len(t) == 3 and min(t) > 0 for t in turns.values())
    found = [n for _, n in ran]
    assert len(found) == 3 * len(cases) and sum(found) == sum(pairs)
    assert spark.conf.get(key) == before
