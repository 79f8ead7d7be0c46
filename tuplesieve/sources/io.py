"""Given tables, and indexes as Parquet: filter segments by (index_id, component), parameters, a JSON manifest."""

from __future__ import annotations

import json
from dataclasses import asdict

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def load_log(spark: SparkSession, path: str, attrs, kind: str = "json") -> DataFrame:
    """A query log of CSV or JSON lines with the attributes as string columns."""
    schema = ", ".join(f"`{a}` string" for a in attrs)
    return spark.read.csv(path, schema=schema, header=True) if kind == "csv" else spark.read.json(path, schema=schema)


def save_index(index, path: str, index_id: str = "index") -> None:
    """Overwrites what the folder holds of this index and leaves others."""
    from tuplesieve.operators.score import NetScorer

    spark = index.filter.segments.sparkSession if index.filter.segments is not None else SparkSession.active()
    parts = [("front", index.front), ("filter", index.filter)]
    for name, table in parts:
        if table is not None and table.segments is not None:
            table.segments.write.mode("overwrite").parquet(f"{path}/segments/index_id={index_id}/component={name}")
    manifest = {"attrs": list(index.attrs), "size": asdict(index.size), "n": index.n, "unknown": index.unknown, "plans": {name: asdict(t.plan) for name, t in parts if t is not None}, "scorer": type(index.scorer).__name__}
    if isinstance(index.scorer, NetScorer):
        net = index.scorer.net
        manifest |= {"slots": [asdict(s) for s in net.slots], "dim": net.dim, "hidden": net.hidden, "strict": index.scorer.strict}
        rows = [(k, list(v.shape), np.ravel(v).astype(np.float32).tolist()) for k, v in net.params.items()]
        spark.createDataFrame(rows, "param string, shape array<int>, vals array<float>").write.mode("overwrite").parquet(f"{path}/params/index_id={index_id}")
    elif hasattr(index.scorer, "table"):
        s = index.scorer
        manifest |= {"by": list(s.by), "cells": s.cells}
        s.table.write.mode("overwrite").parquet(f"{path}/cells/index_id={index_id}")
    spark.createDataFrame([(json.dumps(manifest),)], "manifest string").coalesce(1).write.mode("overwrite").text(f"{path}/manifest/index_id={index_id}")


def load_index(spark: SparkSession, path: str, index_id: str = "index"):
    from tuplesieve.operators import score
    from tuplesieve.operators.bloom import BloomPlan, BloomTable
    from tuplesieve.operators.learned import LearnedIndex
    from tuplesieve.operators.network import Slot, TupleNet
    from tuplesieve.plans.sizing import SizePlan

    m = json.loads(spark.read.text(f"{path}/manifest/index_id={index_id}").first()[0])
    tables = {}
    for name, plan in m["plans"].items():
        plan = BloomPlan(**plan)
        tables[name] = BloomTable(plan, spark.read.parquet(f"{path}/segments/index_id={index_id}/component={name}") if plan.h else None)
    attrs = tuple(m["attrs"])
    if m["scorer"] == "NetScorer":
        params = {r["param"]: np.array(r["vals"], np.float64).reshape(r["shape"]) for r in spark.read.parquet(f"{path}/params/index_id={index_id}").collect()}
        scorer = score.NetScorer(attrs, TupleNet([Slot(**s) for s in m["slots"]], m["dim"], m["hidden"], params=params), m["strict"])
    elif m["scorer"] == "TabularScorer":
        scorer = score.TabularScorer(attrs, tuple(m["by"]), m["cells"], spark.read.parquet(f"{path}/cells/index_id={index_id}"))
    else:
        scorer = score.PopcountScorer(attrs)
    return LearnedIndex(attrs, SizePlan(**m["size"]), scorer, m["n"], tables.get("front"), tables["filter"], m["unknown"])


def segment_stats(spark: SparkSession, path: str) -> DataFrame:
    """Set bits by index and component; partition columns prune what is read."""
    return spark.read.parquet(f"{path}/segments").groupBy("index_id", "component").agg(F.count("*").alias("segments"), F.sum(F.bitmap_count("bits")).alias("set_bits"))


def write_with_filters(df: DataFrame, path: str, columns, distinct: int = 1_000_000) -> None:
    """Parquet with the format's own Bloom filter for each row group and column: a system reference beside our indexes."""
    writer = df.write.mode("overwrite")
    for c in columns:
        writer = writer.option(f"parquet.bloom.filter.enabled#{c}", "true").option(f"parquet.bloom.filter.expected.ndv#{c}", str(distinct))
    writer.parquet(path)
