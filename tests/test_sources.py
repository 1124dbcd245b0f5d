"""Readers, writers, SQL and table functions."""

from __future__ import annotations

from pyspark.sql import functions as F

from skyjoin.cells import ZoneCells
from skyjoin.fixtures import catalog
from skyjoin.operators import match
from skyjoin.operators.match import MatchConfig
from skyjoin.sources import binary, files
from skyjoin.sql import register

from .conftest import SF


def test_formats_round_trip(spark, tmp_path):
    e = catalog(spark, SF, "E").select("obs_id", "ra", "dec")
    for fmt in ("parquet", "orc", "json", "csv"):
        e.write.format(fmt).option("header", "true").save(f"{tmp_path}/{fmt}")
        back = files.read_catalog(spark, f"{tmp_path}/{fmt}", fmt, None if fmt in ("parquet", "orc") else "obs_id bigint, ra double, dec double", header="true")
        assert back.select("obs_id", "ra", "dec").exceptAll(e).count() == 0 and back.count() == e.count()


def test_text_positions(spark, tmp_path):
    (tmp_path / "p.txt").write_text("10.5 -20.25\n 11 21\nnot a line\n12.5 3\n")
    rows = files.read_positions_text(spark, str(tmp_path / "p.txt"))
    assert sorted((r.ra, r.dec) for r in rows.collect()) == [(10.5, -20.25), (11.0, 21.0), (12.5, 3.0)]
    assert rows.select("obs_id").distinct().count() == 3


def test_binary_positions(spark, tmp_path):
    o = catalog(spark, SF, "O").repartition(3)
    path = f"{tmp_path}/bin"
    assert binary.write_positions_binary(o, path) == 1500
    back = binary.read_positions_binary(spark, path)
    assert back.select("ra", "dec").exceptAll(o.select("ra", "dec")).count() == 0
    assert back.agg(F.count_distinct("obs_id"), F.max("obs_id")).first()[:] == (1500, 1499)


def test_indexed_and_bucketed(spark, tmp_path):
    o = catalog(spark, SF, "O")
    assert files.write_indexed(o, f"{tmp_path}/ix", ZoneCells(), 3).count() == 1500
    a = files.save_bucketed(o, "sky_a", ZoneCells(), 4, f"{tmp_path}/a")
    b = files.save_bucketed(o, "sky_b", ZoneCells(), 4, f"{tmp_path}/b")
    plan = a.hint("merge").join(b, "sid")._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan
    spark.sql("drop table sky_a")
    spark.sql("drop table sky_b")


def test_nights_replace_only_their_own(spark, tmp_path):
    path = f"{tmp_path}/nights"
    files.append_night(spark.createDataFrame([(1, "a"), (2, "b")], "x int, night string"), path)
    files.append_night(spark.createDataFrame([(3, "b")], "x int, night string"), path)
    assert sorted((r.x, r.night) for r in spark.read.parquet(path).collect()) == [(1, "a"), (3, "b")]


def test_pairs_as_text(spark, tmp_path):
    pairs = match.match_pairs(catalog(spark, SF, "E"), catalog(spark, SF, "O"), MatchConfig(scheme=ZoneCells()))
    files.write_pairs(pairs, f"{tmp_path}/t", "text")
    assert spark.read.text(f"{tmp_path}/t").count() == 7524


def test_positions_in_free_text(spark):
    rows = spark.createDataFrame([(1, "seen at 10.5 -20.25 and 11.5, +3.5."), (2, "nothing")], "id int, t string")
    assert sorted((r.ra, r.dec) for r in files.extract_positions(rows, "t").collect()) == [(10.5, -20.25), (11.5, 3.5)]


def test_sql_functions(spark):
    register(spark)
    row = spark.sql("SELECT sky_sep(0D, 0D, 90D, 0D) AS s, size(sky_cover(10D, 20D, 0.0056D)) AS n, sky_cell(10D, 20D) AS c").first()
    assert abs(row.s - 90) < 1e-9 and row.n >= 4
    table = [r.sid for r in spark.sql("SELECT * FROM sky_cover_table(10D, 20D, 0.0056D)").collect()]
    assert row.c in table and len(table) == row.n


def test_scratch_is_cleared(spark):
    from skyjoin.scratch import clear, cut

    clear()
    df = cut(spark.range(3), "test")
    assert df.count() == 3 and clear() == 1 and clear() == 0
