"""Queries on formulas read a given table: other rows, other results."""

import pytest
from pyspark.sql import functions as F

from tuplesieve import registry
from tuplesieve.plans import sizing


@pytest.fixture(scope="module")
def tables(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("tables"))
    lines = [("A", 42_500.0, 0.0, "1995-03-01"), ("A", 42_500.0, 0.1, "1995-03-01"), ("A", 10_000.0, 0.0, "1996-03-01"), ("R", 90_000.0, 0.05, "1996-03-01")]
    rows = spark.createDataFrame(lines, "l_returnflag string, l_extendedprice double, l_discount double, day string")
    rows.withColumn("l_shipdate", F.to_timestamp_ntz("day")).drop("day").write.parquet(f"{path}/lineitem.parquet")
    spark.createDataFrame([(-1500.0,), (2000.0,)], "c_acctbal double").write.parquet(f"{path}/customer.parquet")
    return path


@pytest.mark.parametrize("name", ["kl_grid", "gain_grid", "layout_grid", "plain_curve", "sandwich_curve", "breakeven_grid"])
def test_grids_measure_their_rates(spark, tables, name):
    rows = registry.queries()[name](spark, tables).collect()
    # Flag A: one line worth 40 000 net, two not; the cutoff 42 000 finds the one and one of the two.
    assert {r["rate"] for r in rows} <= {0.01, 0.001}
    if name != "plain_curve":
        assert len(rows) == 28 and (1.5 / 2, 1.5 / 3) in {(r["tpr"], r["fpr"]) for r in rows}
    else:
        assert not rows


def test_sizes_and_shifts_follow_the_rows(spark, tables):
    assert sorted((r["n"], r["m"]) for r in registry.queries()["sizing_curve"](spark, tables).collect()) == [(2, sizing.classical(2, 0.01).m)] * 2
    shifts = {(r["z"], r["lam"]): r["shift"] for r in registry.queries()["shift_profile"](spark, tables).collect()}
    assert shifts[-1.5, 0.5] == 1.5 and shifts[2.0, 0.5] == 0 and len(shifts) == 6
