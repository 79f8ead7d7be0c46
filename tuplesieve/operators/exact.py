"""Exact membership: the ground truth behind every approximate answer."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def member(queries: DataFrame, keys: DataFrame, on: str = "key", name: str = "member") -> DataFrame:
    """queries with a boolean: whether the key is in keys."""
    there = keys.select(F.col(on).alias("_k")).distinct().withColumn(name, F.lit(True))
    return queries.join(there, F.col(on) == F.col("_k"), "left").drop("_k").withColumn(name, F.coalesce(name, F.lit(False)))


def present(queries: DataFrame, keys: DataFrame, on: str = "key") -> DataFrame:
    return queries.join(keys.select(on).distinct(), on, "left_semi")


def absent(queries: DataFrame, keys: DataFrame, on: str = "key") -> DataFrame:
    return queries.join(keys.select(on), on, "left_anti")
