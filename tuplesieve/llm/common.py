"""What the operators share: reading a table, cutting lineage, positions of regex matches."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: What ASCII white space, the word separator of the text contracts, parts; single characters are fastest in Java.
WORD = r"[^\x20\x09\x0A\x0B\x0C\x0D]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The cluster's shared checkpoint folder. Only a local session, whose driver is its single machine, gets a
    temporary folder where none is set; elsewhere that is an error."""
    context = spark.sparkContext
    if not context.getCheckpointDir():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if not named and not context.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all machines share")
        context.setCheckpointDir(named or tempfile.mkdtemp(prefix="tuplesieve-"))
    return context.getCheckpointDir()


def written(df: DataFrame, name: str) -> DataFrame:
    """df as a Parquet table under the shared folder, read again."""
    path = f"{shared_folder(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.parquet(path)


def checkpointed(df: DataFrame) -> DataFrame:
    """df, computed once and kept in the cluster's shared checkpoint folder, which survives lost executors."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


def let(value: Column, body) -> Column:
    """body(value), with value computed once however often body uses it."""
    return F.element_at(F.transform(F.array(value), body), 1)


def running(values: Column, merge=lambda a, b: a + b) -> Column:
    """Inclusive running sums (or another associative merge) of an array, by doubling spans: n log n steps, where a
    fold that appends to an array would copy it n times."""

    def scan(whole: Column) -> Column:
        spans = F.filter(F.array(*[F.lit(1 << k) for k in range(31)]), lambda d: d < F.size(whole))
        return F.aggregate(spans, whole, lambda acc, d: F.concat(F.slice(acc, F.lit(1), d), F.zip_with(F.slice(acc, d + 1, F.size(acc) - d), F.slice(acc, F.lit(1), F.size(acc) - d), lambda x, y: merge(y, x))))

    return let(values, scan)


def spans_between(hits: Column, pieces: Column, measure=F.length) -> Column:
    """array<struct<start,end,hit>> of matches, given with the pieces of text before, between and after them."""
    ends = running(F.zip_with(F.slice(pieces, F.lit(1), F.size(hits)), hits, lambda gap, hit: measure(gap) + measure(hit)))
    return F.zip_with(ends, hits, lambda end, hit: F.struct((end - measure(hit)).alias("start"), end.alias("end"), hit.alias("hit")))


def match_spans(text: Column, pattern: str, keep=None) -> Column:
    """array<struct<start,end,hit>> of the leftmost non-overlapping matches of pattern, in code points, without Python.

    Java's split gives the pieces between matches, so the lengths of pieces and matches add up to offsets.
    keep(hit) may drop matches afterwards; they still take their place."""
    none = F.array().cast("array<struct<start:int,end:int,hit:string>>")
    found = let(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), lambda hits: F.when(F.size(hits) > 0, spans_between(hits, F.split(text, pattern, -1))).otherwise(none))
    return F.filter(found, lambda s: keep(s["hit"])) if keep else found
