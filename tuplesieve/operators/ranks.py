"""Global ranks without a single-task window."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def shared_folder(spark) -> str:
    """The cluster's shared checkpoint folder. Only a local session, whose driver is its single machine, gets a
    temporary folder where none is set; elsewhere that is an error."""
    context = spark.sparkContext
    if not context.getCheckpointDir():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if not named and not context.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all machines share")
        context.setCheckpointDir(named or tempfile.mkdtemp(prefix="tuplesieve-"))
    return context.getCheckpointDir()


def checkpointed(df: DataFrame) -> DataFrame:
    """df computed once and kept in the shared folder, so a lost executor costs no recomputation of its lineage."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


def stored(df: DataFrame) -> DataFrame:
    """df computed once and kept as Parquet in the shared folder: for large tables, whose columns shrink by encoding."""
    path = f"{shared_folder(df.sparkSession)}/stored-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def ranked(df: DataFrame, *order, name: str = "rank") -> DataFrame:
    """df with its rank from 0 in the given total order: a range partitioning, ranks inside partitions, and the
    partitions' sizes, whose number is bounded by that of the shuffle's partitions."""
    spread = checkpointed(df.repartitionByRange(*[F.col(c) for c in order]).withColumn("_p", F.spark_partition_id()))
    before, offsets = 0, []
    for r in sorted(spread.groupBy("_p").agg(F.count("*").alias("n")).collect()):
        offsets += [F.lit(r["_p"]), F.lit(before)]
        before += r["n"]
    inside = F.row_number().over(Window.partitionBy("_p").orderBy(*order)) - 1
    offset = F.element_at(F.create_map(*offsets), F.col("_p")) if offsets else F.lit(0)
    return spread.withColumn(name, (inside + offset).cast("long")).drop("_p")
