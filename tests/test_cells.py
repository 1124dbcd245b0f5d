"""Cell schemes: covers hold all of a disc, without repeats; numbers behave."""

from __future__ import annotations

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from skyjoin.cells import HealpixCells, LatLonCells, TriangleCells, ZoneCells
from skyjoin.cells.healpix import gather, spread
from skyjoin.sql import cover_arrow, zone_cover

BELT = math.degrees(math.asin(2 / 3))
SPECIAL_DEC = [90.0, -90.0, 89.9999, -89.9999, BELT, -BELT, BELT - 0.003, BELT + 0.003, -BELT - 0.4, 89.0, -89.7, 0.0]
SPECIAL_RA = [0.0, 90.0, 180.0, 270.0, 359.99999, 1e-5, 89.9, 90.003, 179.997]


def discs(theta: float, n: int = 600, seed: int = 5):
    """(number, centre, a point inside) rows; poles, the belt's edge and ra 0 among the centres."""
    rng = np.random.default_rng(seed)
    out = []
    for i in range(n):
        dec, ra = math.degrees(math.asin(rng.uniform(-1, 1))), rng.uniform(0, 360)
        dec = float(rng.choice(SPECIAL_DEC)) if i % 4 == 0 else dec
        ra = float(rng.choice(SPECIAL_RA)) if i % 3 == 0 else ra
        for _ in range(4):
            r, b, d1 = math.radians(theta) * math.sqrt(rng.uniform(0, 1)) * 0.999999, rng.uniform(0, 2 * math.pi), math.radians(dec)
            d2 = math.asin(max(-1, min(1, math.sin(d1) * math.cos(r) + math.cos(d1) * math.sin(r) * math.cos(b))))
            da = math.atan2(math.sin(b) * math.sin(r) * math.cos(d1), math.cos(r) - math.sin(d1) * math.sin(d2))
            out.append((i, float(ra), float(dec), (ra + math.degrees(da)) % 360, math.degrees(d2)))
    return out


@pytest.mark.parametrize(
    "scheme,theta",
    [(HealpixCells(13), 0.0056), (HealpixCells(6), 1.0), (HealpixCells(3), 5.0), (HealpixCells(4), 4.0), (HealpixCells(2), 1.5), (HealpixCells(9), 0.2), (HealpixCells(20), 0.0001), (HealpixCells(0), 2.0), (HealpixCells(13, "inclusive"), 0.0056), (HealpixCells(5), 40.0), (ZoneCells(), 0.0056), (ZoneCells(3.0), 5.0), (LatLonCells(0.7), 1.0), (TriangleCells(5), 1.0), (TriangleCells(12), 0.0056), (TriangleCells(1), 30.0)],
    ids=str,
)
def test_cover_holds_the_disc(spark, scheme, theta):
    rows = spark.createDataFrame(discs(theta), "i int, ra double, dec double, qra double, qdec double")
    cells = rows.withColumn("c", scheme.cells_over(F.col("ra"), F.col("dec"), theta)).withColumn("q", scheme.cell_of(F.col("qra"), F.col("qdec")))
    missed, repeats = cells.agg(F.sum((~F.array_contains("c", F.col("q"))).cast("int")), F.sum((F.size(F.array_distinct("c")) != F.size("c")).cast("int"))).first()
    assert (missed, repeats) == (0, 0)
    centres = rows.select("i", "ra", "dec").distinct()
    exploded = scheme.explode_over(centres, "ra", "dec", theta).groupBy("i").agg(F.sort_array(F.collect_list("sid")).alias("a"))
    arrays = centres.select("i", F.sort_array(scheme.cells_over(F.col("ra"), F.col("dec"), theta)).alias("b"))
    assert exploded.join(arrays, "i").where("a <> b").count() == 0
    assigned = scheme.assign(rows, "qra", "qdec").where(F.col("sid") != scheme.cell_of(F.col("qra"), F.col("qdec")))
    assert assigned.count() == 0
    held = scheme.explode_over(centres, "ra", "dec", theta).select("i", "sid")
    assert held.count() == held.distinct().count()
    assert rows.withColumn("sid", F.col("i") * 0 + scheme.cell_of(F.col("qra"), F.col("qdec"))).join(held, ["i", "sid"], "left_anti").count() == 0


@pytest.mark.parametrize("level", [0, 1, 3])
def test_centres_are_one_to_one(spark, level):
    h = HealpixCells(level)
    rings = spark.range(1, 4 * h.n).select(F.col("id").alias("r"))
    places = rings.withColumn("j", F.explode(F.sequence(F.lit(1).cast("bigint"), h._ring_size(F.col("r")))))
    ra, dec = h.centre(F.col("r"), F.col("j"))
    cells = places.select(ra.alias("ra"), dec.alias("dec")).select(h.cell_of(F.col("ra"), F.col("dec")).alias("sid"))
    n, distinct, low, high = cells.agg(F.count("*"), F.count_distinct("sid"), F.min("sid"), F.max("sid")).first()
    assert (n, distinct, low, high) == (12 * 4**level, 12 * 4**level, 0, 12 * 4**level - 1)


@pytest.mark.parametrize("level", [0, 1, 2, 4])
def test_ring_order(spark, level):
    """The two orders are one-to-one, and ring numbers run ring by ring in the order of ra."""
    h = HealpixCells(level)
    cells = h.with_ring(h.with_nested(spark.range(12 * 4**level), "id", "nested"), "nested", "back")
    assert cells.where("back <> id").count() == 0 and cells.select("nested").distinct().count() == 12 * 4**level
    rings = spark.range(1, 4 * h.n).select(F.col("id").alias("r"))
    places = rings.withColumn("j", F.explode(F.sequence(F.lit(1).cast("bigint"), h._ring_size(F.col("r")))))
    ra, dec = h.centre(F.col("r"), F.col("j"))
    rows = places.select("r", (ra % 360).alias("ra"), h.cell_of(ra, dec).alias("nested")).orderBy("r", "ra").collect()
    got = {r.nested: r.id for r in cells.collect()}
    assert [got[r.nested] for r in rows] == list(range(12 * 4**level))


def test_ring_order_at_deep_levels(spark):
    for level in (13, 24):
        h = HealpixCells(level)
        n = spark.range(2000).select(F.pmod(F.xxhash64("id"), F.lit(12 * 4**level)).alias("id"))
        assert h.with_ring(h.with_nested(n, "id"), "sid", "back").where("back <> id").count() == 0


def test_worked_picture(spark):
    """One disc inside a cell, one at a corner that touches four."""
    h = HealpixCells(2)
    ra, dec = h.centre(F.lit(8), F.lit(3))
    inside = spark.range(1).select(F.size(h.cells_over(ra, dec, 0.5))).first()[0]
    corner = spark.range(1).select(F.size(h.cells_over(F.lit(45.0), F.lit(0.0), 0.5))).first()[0]
    assert (inside, corner) == (1, 4)


def test_bits_and_parents(spark):
    x = F.col("x")
    rows = spark.createDataFrame([(0,), (1,), (0b1011,), (2**29 - 1,), (123456789,)], "x bigint")
    assert rows.where(gather(spread(x)) != x).count() == 0
    h = HealpixCells(5)
    up = rows.select(h.parent(h.children(x)[2]).alias("p"), "x").where("p <> x")
    assert up.count() == 0


def test_scalar_zone_cover(spark):
    z = ZoneCells()
    rows = spark.createDataFrame([(i, r, d) for i, r, d, _, _ in discs(0.0056, 60)], "i int, ra double, dec double").distinct()
    for r in rows.select("ra", "dec", z.cells_over(F.col("ra"), F.col("dec"), 0.0056).alias("c")).collect():
        assert sorted(r.c) == sorted(zone_cover(r.ra, r.dec, 0.0056))


def test_arrow_twin_of_the_cover(spark):
    z = ZoneCells()
    rows = spark.createDataFrame([(i, r, d) for i, r, d, _, _ in discs(0.0056, 300)], "i int, ra double, dec double").distinct().where("abs(dec) < 89.99")
    both = rows.select(F.sort_array(z.cells_over(F.col("ra"), F.col("dec"), 0.0056)).alias("a"), F.sort_array(cover_arrow(F.col("ra"), F.col("dec"), 0.0056)).alias("b"))
    assert both.where("a <> b").count() == 0 and both.count() > 200


def test_bad_parameters():
    with pytest.raises(ValueError):
        HealpixCells(30)
    with pytest.raises(ValueError):
        ZoneCells(0.0001)
