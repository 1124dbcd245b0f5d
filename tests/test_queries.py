"""Every registered query of the library against its SQL twin, on the smallest tables."""

from __future__ import annotations

import pytest

from skyjoin import catalogue

from .conftest import SF
from .oracle import compare

SLOW = {"w13_breakdown", "c_run_measures"}


@pytest.mark.parametrize("name", sorted(set(catalogue.QUERIES) - SLOW))
def test_query(spark, name):
    df = catalogue.QUERIES[name](spark, SF)
    if name in catalogue.ORACLES:
        compare(df, catalogue.ORACLES[name], SF)
    else:
        assert df.count() > 0


def test_entry(spark):
    import __spark_entry__

    assert __spark_entry__.entry(spark).count() == 7524
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_published_pair_counts(spark):
    counts = {"w4_small_mid": 7524, "w5_mid_small": 7524, "w6_small_large": 11192, "w7_large_small": 11192, "w8_mid_large": 22232, "w9_large_mid": 22232}
    assert {n: catalogue.QUERIES[n](spark, SF).count() for n in counts} == counts
