"""Closures and their sizes without a shuffle of keys."""

import pytest
from pyspark.sql import functions as F

from tuplesieve.operators import keys, metrics


@pytest.fixture(scope="module")
def places(spark):
    """city gives country, but for one city in the last rows; shop gives city; day is free. NULL is a country."""
    rows = spark.range(6000).select((F.col("id") % 400).alias("shop"), (F.col("id") % 40).alias("city"), F.when(F.col("id") % 8 != 0, F.col("id") % 8).alias("country"), (F.floor(F.col("id") / 400) % 9).alias("day"))
    return rows, rows.withColumn("country", F.when((F.col("shop") == 33) & (F.col("day") == 8), 77).otherwise(F.col("country")))


def test_counts_without_keys_are_exact(places):
    attrs = ["country", "city", "day", "shop"]
    for df in places:
        expected = {r["mask"]: r["keys"] for r in metrics.closure_size(keys.closure(df, attrs)).collect()}
        assert {r["mask"]: r["keys"] for r in keys.closure_counts(df, attrs).collect()} == expected
    clean, broken = (keys.determined(keys.canonical(df, attrs), attrs) for df in places)
    assert clean == {"shop": {"city", "country"}, "city": {"country"}, "country": set(), "day": set()}
    # The trial rows alone say nothing of the others.
    assert keys.determined(keys.canonical(places[1], attrs), attrs, trial=50)["city"] == set() and broken["shop"] == {"city"}
    assert keys.closure_counts(places[0].limit(0), attrs).count() == 0


def test_anchored_closures_shuffle_rows_only(places):
    attrs = ["country", "city", "day", "shop"]
    df = places[1].withColumn("city", F.when(F.col("city") != 3, F.col("city")))
    whole = sorted(r["key"] for r in keys.closure(df, attrs).select("key").collect())
    assert sorted(r["key"] for r in keys.closure(df, attrs, strategy="anchored").select("key").collect()) == whole
    some = keys.closure(df, attrs, masks=(0, 5, 15), min_spec=0, strategy="anchored")
    assert {r["mask"] for r in some.select("mask").distinct().collect()} == {0, 5, 15}
    rows = keys.canonical(df, attrs).distinct().localCheckpoint()
    plan = keys.anchored(rows, attrs, list(range(15)))._jdf.queryExecution().executedPlan().toString().split("Initial Plan")[-1]
    assert not [line for line in plan.split("\n") if "Exchange hashpartitioning" in line and "mask" in line]


def test_subsets_are_summed_from_counts_alone(spark, monkeypatch):
    from tuplesieve import registry

    monkeypatch.setattr(keys, "closure", lambda *a, **b: pytest.fail("makes the keys"))
    rows = {r["subset"]: r["keys"] for r in registry.queries()["subset_closure_bits"](spark, "/root/testdata/sf0.001").collect()}
    assert len(rows) == 120 and rows[127] == 94_191


def test_few_partial_rows_are_distinct_before_they_are_shuffled(places):
    attrs = ["country", "city", "day"]
    rows = keys.canonical(places[1], attrs).localCheckpoint()
    made = keys.anchored(rows, attrs, list(range(7)))
    plan = made._jdf.queryExecution().executedPlan().toString().split("Initial Plan")[-1].split("\n")
    below = [plan[i + 1] for i, line in enumerate(plan) if "REPARTITION_BY_COL" in line]
    assert below and all("HashAggregate" in line for line in below)
    assert made.count() == keys.closure(rows, attrs, masks=tuple(range(7))).count()
