"""Indexes and streams: micro-batch inserts, probes, filters by time window, approximate deduplication."""

from __future__ import annotations

from dataclasses import replace

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tuplesieve.functions import hashing
from tuplesieve.operators import bloom
from tuplesieve.operators.bloom import BloomPlan, BloomTable


def insert(stream: DataFrame, key_col: str, plan: BloomPlan, path: str, checkpoint: str, base: BloomTable | None = None):
    """Starts a query that ORs each micro-batch into versions of the filter under `path`. A batch writes the version of
    its own number from the one before, so replaying it changes nothing; setting bits twice is setting them once."""

    def merge(batch: DataFrame, number: int) -> None:
        new = bloom.build(batch, key_col, plan)
        old = latest(batch.sparkSession, path, plan, before=number)
        old = old or base
        out = bloom.union(old, replace_n(new, plan)) if old is not None else new
        out.segments.write.mode("overwrite").parquet(f"{path}/version={number}")

    return stream.writeStream.foreachBatch(merge).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def replace_n(table: BloomTable, plan: BloomPlan) -> BloomTable:
    return BloomTable(replace(plan, n=table.plan.n), table.segments)


def versions(spark, path: str) -> list[int]:
    """Version numbers under path, read through the file system that Spark uses for it."""
    jvm = spark.sparkContext._jvm
    folder = jvm.org.apache.hadoop.fs.Path(path)
    fs = folder.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    return sorted(int(s.getPath().getName().split("=")[1]) for s in fs.listStatus(folder) if s.getPath().getName().startswith("version=")) if fs.exists(folder) else []


def latest(spark, path: str, plan: BloomPlan, before: int | None = None) -> BloomTable | None:
    found = [v for v in versions(spark, path) if before is None or v < before]
    return BloomTable(plan, spark.read.parquet(f"{path}/version={found[-1]}")) if found else None


def refresh_due(table: BloomTable, slack: float = 1.5) -> bool:
    """Whether inserts have pushed the rate beyond slack times the plan's: time to build anew."""
    row = bloom.fill(table).first()
    plan = table.plan
    planned = (1 - np.exp(-plan.h * plan.n / plan.m)) ** plan.h if plan.m else 1.0
    return row["rate"] > slack * max(planned, 1e-12)


def probe(stream: DataFrame, key_col: str, table: BloomTable, name: str = "maybe") -> DataFrame:
    """A stream joined with the static filter."""
    return bloom.probe(stream, key_col, table, name, "broadcast" if table.plan.layout == "blocked" else "auto")


def windowed_filters(df: DataFrame, ts: str, key: str, window: str | None = None, slide: str | None = None, gap: str | None = None, watermark: str | None = None, h: int = 4, family: str = "md5") -> DataFrame:
    """start, end, bits: one segment's filter of the keys of each tumbling or sliding window, or of each session if a
    gap is given. Batch or stream; a stream needs a watermark and closes a window once no row can reach it."""
    rows = df.withColumn("_ts", F.col(ts).cast("timestamp"))
    if watermark:
        rows = rows.withWatermark("_ts", watermark)
    frame = F.session_window("_ts", gap) if gap else F.window("_ts", window, slide) if slide else F.window("_ts", window)
    # The explode multiplies rows before the window is assigned, as a window can't follow it on a stream.
    bits = rows.select("_ts", F.explode(hashing.block_positions(F.col(key).cast("string"), h, family)).alias("pos"))
    return bits.groupBy(frame.alias("w")).agg(F.bitmap_construct_agg("pos").alias("bits")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "bits")


def split_late(stream: DataFrame, ts: str, delay_seconds: int, on_time, late, checkpoint: str):
    """Starts a query that gives each micro-batch's rows to on_time, or to late where they are older than the newest
    timestamp of earlier batches less the delay. Both are functions of (DataFrame, batch number). The newest timestamp
    is kept beside the checkpoint, by batch, so a restarted query goes on with it and a replayed batch is cut alike."""
    folder = f"{checkpoint}/newest"

    def route(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        kept = batch.persist()
        before = [v for v in versions(spark, folder) if v < number]
        edge = spark.read.parquet(f"{folder}/version={before[-1]}").first()["at"] if before else None
        fresh = F.lit(True) if edge is None else F.col(ts).cast("timestamp") >= F.lit(edge) - F.expr(f"interval {delay_seconds} seconds")
        on_time(kept.filter(fresh), number)
        late(kept.filter(~fresh), number)
        newest = kept.agg(F.greatest(F.max(F.col(ts).cast("timestamp")), F.lit(edge).cast("timestamp")).alias("at"))
        newest.coalesce(1).write.mode("overwrite").parquet(f"{folder}/version={number}")
        kept.unpersist()

    return stream.writeStream.foreachBatch(route).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def as_of_version(log: DataFrame, published: DataFrame, ts: str = "ts", at: str = "at", version: str = "version", days: int = 1) -> DataFrame:
    """log with the version last published at or before each row's time (NULL before the first). Up to 100 000
    versions are broadcast; more are joined on spans of `days` days, over which each version's validity is spread."""
    from pyspark.sql import Window

    cuts = published.select(F.col(at).alias("lo"), F.col(version).cast("long").alias("version"), F.lead(at).over(Window.orderBy(at, version)).alias("hi"))
    inside = (F.col(ts) >= F.col("lo")) & (F.col("hi").isNull() | (F.col(ts) < F.col("hi")))
    if published.count() <= 100_000:
        return log.join(F.broadcast(cuts), inside, "left").drop("lo", "hi")
    span = lambda c: F.floor(F.unix_date(F.to_date(c)) / days)
    last = log.agg(F.max(span(F.col(ts)))).first()[0] or 0
    spread = cuts.withColumn("_d", F.explode(F.sequence(span(F.col("lo")), F.greatest(span(F.col("lo")), F.coalesce(span(F.col("hi")), F.lit(last))))))
    return log.withColumn("_l", span(F.col(ts))).join(spread, (F.col("_l") == F.col("_d")) & inside, "left").drop("lo", "hi", "_d", "_l")


def approx_dedupe(stream: DataFrame, key: str, ttl_ms: int = 3_600_000, shards: int = 64, bits: int = 1 << 16, h: int = 4) -> DataFrame:
    """The stream's keys that two bitmaps by shard have not seen, as (key): a subset of the distinct keys, in bounded
    state. Every ttl_ms of processing time the newer bitmap becomes the older one and the older is forgotten, so a
    key is remembered for one to two such spans."""
    import time

    from pyspark.sql.streaming import StatefulProcessor

    class Seen(StatefulProcessor):
        def init(self, handle):
            self.state = handle.getValueState("bits", "older binary, newer binary, span long")

        def handleInputRows(self, shard, rows, timers):
            blank, span = bytes(bits // 8), int(time.time() * 1000) // ttl_ms
            older, newer, last = self.state.get() if self.state.exists() else (blank, blank, span)
            if span != last:
                older, newer = (newer if span == last + 1 else blank), blank
            old, new = np.frombuffer(older, np.uint8), np.frombuffer(newer, np.uint8).copy()
            fresh = []
            for pdf in rows:
                for value, places in zip(pdf["key"], pdf["places"]):
                    p = np.asarray(places)
                    if not (((old[p >> 3] | new[p >> 3]) >> (p & 7).astype(np.uint8)) & 1).all():
                        fresh.append(value)
                    np.bitwise_or.at(new, p >> 3, np.uint8(1) << (p & 7).astype(np.uint8))
            self.state.update((older, new.tobytes(), span))
            yield pd.DataFrame({"key": fresh}, dtype=object)

        def close(self):
            pass

    text = F.col(key).cast("string")
    rows = stream.select(text.alias("key"), hashing.positions(text, bits, h).alias("places"), F.pmod(F.xxhash64(F.lit(5), text), F.lit(shards)).alias("shard"))
    return rows.groupBy("shard").transformWithStateInPandas(Seen(), "key string", "append", "None")
