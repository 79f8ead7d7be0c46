"""Classical Bloom filters as tables of 32 768-bit segments.

flat: positions over all bits, one shuffled row for each key and hash. blocked: all bits of a key in one segment, so
a key is shuffled once and a probe is one join; its rate is a little above the flat one's. Setting bits is idempotent,
so keys need not be distinct, and merging is a bitwise OR."""

from __future__ import annotations

import math
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tuplesieve.functions import hashing
from tuplesieve.functions.hashing import SEGMENT_BITS
from tuplesieve.operators.keys import canonical, expanded, tuple_key
from tuplesieve.operators.ranks import checkpointed
from tuplesieve.plans import sizing
from tuplesieve.plans.spec import mask_list

SEGMENT_BYTES = SEGMENT_BITS // 8
#: A filter up to this size is broadcast to the probing side; a larger one is joined by segment.
BROADCAST_BYTES = 64 << 20


@dataclass(frozen=True)
class BloomPlan:
    n: int
    m: int
    h: int
    layout: str = "blocked"
    family: str = "xxhash64"
    seed: int = 0

    @staticmethod
    def of(n: int, rate: float, layout: str = "blocked", family: str = "xxhash64", seed: int = 0) -> BloomPlan:
        size = sizing.classical(n, rate)
        m = size.m
        if layout == "blocked" and m:
            m = -(-m // SEGMENT_BITS) * SEGMENT_BITS
        # An empty filter answers no; one at rate 1 has no bits and answers yes.
        return BloomPlan(n, m, size.h if rate < 1 else 0, layout, family, seed)

    @property
    def segments(self) -> int:
        return -(-self.m // SEGMENT_BITS)

    def positions(self, key: Column) -> Column:
        """array<struct<bucket,pos>>, bucket from 1, pos inside the segment."""
        if self.layout == "blocked":
            return hashing.block_positions(key, self.h, self.family, self.seed)
        return hashing.positions(key, self.m, self.h, self.family, self.seed)


@dataclass(frozen=True)
class BloomTable:
    plan: BloomPlan
    segments: DataFrame | None  # bucket long, bits binary

    @property
    def answers_all(self) -> bool:
        return self.plan.h == 0 and self.plan.n > 0


def build(keys: DataFrame, key_col: str, plan: BloomPlan) -> BloomTable:
    if not plan.h:
        return BloomTable(plan, None)
    key = F.col(key_col)
    if plan.layout == "blocked":
        # Both hashes of a key in one number meet its segment, whose bits are then set where they are.
        rows = keys.select(hashing.block(key, plan.segments, plan.family, plan.seed).alias("bucket"), hashing.block_code(key, plan.family, plan.seed).alias("code"))
        h = plan.h

        def run(batches):
            place, bits = {}, np.zeros((16, SEGMENT_BYTES), np.uint8)
            for b in batches:
                for v in (seen := pa.compute.unique(b.column("bucket")).to_pylist()):
                    place.setdefault(v, len(place))
                while len(bits) < len(place):
                    bits = np.vstack([bits, np.zeros_like(bits)])
                code, bucket = b.column("code").to_numpy(), b.column("bucket").to_numpy()
                order = np.sort(np.array(seen, np.int64))
                row = np.array([place[v] for v in order.tolist()], np.int64)[np.searchsorted(order, bucket)]
                p = hashing.coded_positions(code, h)
                np.bitwise_or.at(bits.reshape(-1), row[:, None] * SEGMENT_BYTES + (p >> 3), (1 << (p & 7)).astype(np.uint8))
            for v in range(0, len(place), 1024):
                named = list(place)[v : v + 1024]
                yield pa.RecordBatch.from_arrays([pa.array(named, pa.int64()), pa.array([bits[place[x]].tobytes() for x in named], pa.binary())], ["bucket", "bits"])

        return BloomTable(plan, rows.filter("bucket is not null").repartition("bucket").mapInArrow(run, "bucket long, bits binary"))
    if plan.layout == "flat":
        place = keys.select(F.explode(plan.positions(key)).alias("p"))
        bits = place.select(F.bitmap_bucket_number(F.col("p") + 1).alias("bucket"), F.bitmap_bit_position(F.col("p") + 1).alias("pos"))
    else:
        raise ValueError(f"no layout {plan.layout}")
    return BloomTable(plan, bits.groupBy("bucket").agg(F.bitmap_construct_agg("pos").alias("bits")))


def build_from_rows(df: DataFrame, attrs, plan: BloomPlan, masks="all", min_spec: int = 1) -> BloomTable:
    """The filter of df's closure without making the closure distinct: rows, masks, bits."""
    rows = expanded(canonical(df, attrs).distinct(), attrs, mask_list(len(attrs), masks, min_spec))
    return build(rows.select(tuple_key(attrs, F.col("mask")).alias("key")), "key", plan)


def probe(df: DataFrame, key_col: str, table: BloomTable, name: str = "maybe", strategy: str = "auto") -> DataFrame:
    """df with a boolean: whether all bits of the key are set.

    broadcast and shuffle join a blocked filter's segments on the bucket; arrow keeps the bits as one array in each
    Python worker; flat filters beyond the broadcast size are probed by exploded positions."""
    plan = table.plan
    if table.segments is None:
        return df.withColumn(name, F.lit(table.answers_all))
    small = plan.segments * SEGMENT_BYTES <= BROADCAST_BYTES
    if strategy == "auto":
        strategy = "arrow" if small else "shuffle" if plan.layout == "blocked" else "explode"
    if strategy in ("broadcast", "arrow") and not small:
        raise ValueError(f"{plan.segments} segments are too many to broadcast")
    key = F.col(key_col)
    if strategy == "arrow":
        a, b = (hashing.block(key, plan.segments, plan.family, plan.seed), hashing.block_code(key, plan.family, plan.seed)) if plan.layout == "blocked" else hashing.pair(key, plan.family, plan.seed)
        return df.withColumn(name, F.coalesce(_arrow_probe(table, df.sparkSession)(a, b), F.lit(False)))
    if plan.layout == "blocked":
        side = table.segments.select(F.col("bucket").alias("_bucket"), F.col("bits").alias("_bits"))
        side = F.broadcast(side) if strategy == "broadcast" else side
        joined = df.withColumn("_b", hashing.block(key, plan.segments, plan.family, plan.seed)).join(side, F.col("_b") == F.col("_bucket"), "left")
        hit = F.forall(plan.positions(key), lambda p: hashing.bit_of(F.col("_bits"), p) == 1)
        return joined.withColumn(name, F.coalesce(hit, F.lit(False))).drop("_b", "_bucket", "_bits")
    return _exploded_probe(df, key_col, table, name)


def _exploded_probe(df: DataFrame, key_col: str, table: BloomTable, name: str) -> DataFrame:
    distinct = df.select(F.col(key_col).alias("_k")).distinct()
    place = distinct.select("_k", F.explode(table.plan.positions(F.col("_k"))).alias("_p"))
    place = place.select("_k", F.bitmap_bucket_number(F.col("_p") + 1).alias("bucket"), F.bitmap_bit_position(F.col("_p") + 1).alias("_p"))
    seen = place.join(table.segments, "bucket", "left").select("_k", F.coalesce(hashing.bit_of(F.col("bits"), F.col("_p")), F.lit(0)).alias("bit"))
    answers = seen.groupBy("_k").agg((F.min("bit") == 1).alias(name))
    return df.join(answers, F.col(key_col).eqNullSafe(F.col("_k")), "left").drop("_k").withColumn(name, F.coalesce(name, F.lit(False)))


def _arrow_probe(table: BloomTable, spark):
    plan = table.plan
    bits = np.zeros(plan.segments * SEGMENT_BYTES, np.uint8)
    for r in table.segments.collect():  # at most BROADCAST_BYTES
        at = (r["bucket"] - 1) * SEGMENT_BYTES
        part = np.frombuffer(r["bits"], np.uint8)
        bits[at : at + len(part)] = part
    shared = spark.sparkContext.broadcast(bits)

    blocked, m, h = plan.layout == "blocked", plan.m, plan.h

    @F.arrow_udf("boolean")
    def hit(a: pa.Array, b: pa.Array) -> pa.Array:
        """Of bucket and code, or of the two hashes of a flat filter's positions."""
        none = a.is_null().to_numpy(zero_copy_only=False)
        x, y = (v.fill_null(1).to_numpy(zero_copy_only=False) for v in (a, b))
        p = hashing.coded_positions(y, h) + (x[:, None] - 1) * SEGMENT_BITS if blocked else (np.mod(x, m)[:, None] + np.arange(h) * (1 + np.mod(y, max(1, m - 1)))[:, None]) % m
        return pa.array(((shared.value[p >> 3] >> (p & 7).astype(np.uint8)) & 1).all(1), mask=none)

    return hit


def _same(a: BloomTable, b: BloomTable) -> None:
    if replace(a.plan, n=0) != replace(b.plan, n=0):
        raise ValueError("filters of different plans can't be combined")


def union(a: BloomTable, b: BloomTable) -> BloomTable:
    _same(a, b)
    merged = a.segments.unionByName(b.segments).groupBy("bucket").agg(F.bitmap_or_agg("bits").alias("bits"))
    return BloomTable(replace(a.plan, n=a.plan.n + b.plan.n), merged)


def intersect(a: BloomTable, b: BloomTable) -> BloomTable:
    """A segment missing on one side is empty in the result."""
    _same(a, b)
    both = a.segments.unionByName(b.segments).groupBy("bucket").agg(F.bitmap_and_agg("bits").alias("bits"), F.count("*").alias("c"))
    return BloomTable(replace(a.plan, n=min(a.plan.n, b.plan.n)), both.filter("c = 2").select("bucket", "bits"))


def fill(table: BloomTable) -> DataFrame:
    """One row: set bits, all bits, their ratio, the rate it implies and the number of keys it suggests."""
    m, h = table.plan.m, max(1, table.plan.h)
    bits = F.coalesce(F.sum(F.bitmap_count("bits")), F.lit(0))
    row = table.segments.agg(bits.cast("long").alias("set_bits"))
    ratio = F.col("set_bits") / F.lit(m)
    return row.select("set_bits", F.lit(m).cast("long").alias("bits"), ratio.alias("fill"), F.pow(ratio, F.lit(table.plan.h)).alias("rate"), (F.lit(-m / h) * F.log1p(-F.least(ratio, F.lit(1 - 1e-12)))).alias("keys"))


def cardinality(table: BloomTable) -> float:
    return fill(table).first()["keys"]


def build_grouped(pairs: DataFrame, set_col: str, item_col: str, rate: float, family: str = "xxhash64", seed: int = 0) -> DataFrame:
    """One small filter for each set, sized for its own items: set, n, m, h, bucket, bits."""
    c, best = math.log(2) ** 2, max(1, round(-math.log2(rate)))
    sizes = pairs.groupBy(set_col).agg(F.count_distinct(item_col).alias("n")).withColumn("m", F.greatest(F.lit(8), F.ceil(-F.col("n") * math.log(rate) / c)).cast("long")).withColumn("h", F.lit(best))
    a, b = hashing.pair(F.col(item_col), family, seed)
    u, v = F.pmod(a, F.col("m")), F.lit(1) + F.pmod(b, F.col("m") - 1)
    place = pairs.join(sizes, set_col).select(set_col, "n", "m", "h", F.explode(F.transform(F.sequence(F.lit(0), F.lit(best - 1)), lambda i: F.pmod(u + i * v, F.col("m")))).alias("p"))
    return place.groupBy(set_col, "n", "m", "h", F.bitmap_bucket_number(F.col("p") + 1).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(F.col("p") + 1)).alias("bits"))


def probe_grouped(queries: DataFrame, filters: DataFrame, set_col: str, item_col: str, family: str = "xxhash64", seed: int = 0, name: str = "maybe") -> DataFrame:
    """queries (set_col, item_col) against each set's own filter; a set without a filter answers no."""
    a, b = hashing.pair(F.col(item_col), family, seed)
    plans = filters.select(set_col, "m", "h").distinct()
    u, v = F.pmod(a, F.col("m")), F.lit(1) + F.pmod(b, F.col("m") - 1)
    place = queries.select(set_col, item_col).distinct().join(plans, set_col).select(set_col, item_col, F.explode(F.transform(F.sequence(F.lit(0), F.col("h") - 1), lambda i: F.pmod(u + i * v, F.col("m")))).alias("p"))
    place = place.withColumn("bucket", F.bitmap_bucket_number(F.col("p") + 1)).withColumn("p", F.bitmap_bit_position(F.col("p") + 1))
    seen = place.join(filters.select(set_col, "bucket", "bits"), [set_col, "bucket"], "left").select(set_col, item_col, F.coalesce(hashing.bit_of(F.col("bits"), F.col("p")), F.lit(0)).alias("bit"))
    answers = seen.groupBy(set_col, item_col).agg((F.min("bit") == 1).alias(name))
    return queries.join(answers, [set_col, item_col], "left").withColumn(name, F.coalesce(name, F.lit(False)))


def _many(df: DataFrame, plans: dict, set_col: str, item_col: str) -> tuple[DataFrame, Column]:
    """df with the plan of its set and its segment; and its positions there. A filter of m bits has equal segments."""
    spark = df.sparkSession
    rows = [(name, -(-p.m // SEGMENT_BITS), -(-p.m // max(1, -(-p.m // SEGMENT_BITS))), p.h) for name, p in plans.items()]
    table = spark.createDataFrame(rows, "_set string, _segments long, _size long, _h int")
    # A row for each set: as many as were planned on the driver.
    planned = df.join(F.broadcast(table), F.col(set_col) == F.col("_set"), "left").drop("_set")
    key = F.col(item_col)
    a, b = hashing.pair(key)
    bucket = F.when(F.col("_segments") > 0, F.pmod(F.xxhash64(F.lit(7), key), F.col("_segments")) + 1)
    u, v = F.pmod(a, F.col("_size")), F.lit(1) + F.pmod(b, F.greatest(F.col("_size") - 1, F.lit(1)))
    return planned.withColumn("_bucket", bucket), F.transform(F.sequence(F.lit(0), F.col("_h") - 1), lambda i: F.pmod(u + i * v, F.col("_size")).cast("int"))


def build_many(items: DataFrame, plans: dict) -> DataFrame:
    """Filters of many sets in one job: (set_id, item) rows and sizes (sizing.ClassicalSize) by set -> set_id, bucket, bits."""
    rows, places = _many(items, plans, "set_id", "item")
    bits = rows.filter("_h > 0").select("set_id", F.col("_bucket").alias("bucket"), F.explode(places).alias("pos"))
    return checkpointed(bits.groupBy("set_id", "bucket").agg(F.bitmap_construct_agg("pos").alias("bits")))


def probe_many(queries: DataFrame, filters: DataFrame, plans: dict, set_col: str, item_col: str, name: str) -> DataFrame:
    """queries with a boolean from their set's filter: a join on the segment. A set without a filter answers no, one
    whose filter holds keys and has no bits yes."""
    rows, places = _many(queries, plans, set_col, item_col)
    side = filters.select(F.col("set_id").alias("_f"), F.col("bucket").alias("_b"), F.col("bits").alias("_bits"))
    if sum(-(-p.m // SEGMENT_BITS) for p in plans.values()) * SEGMENT_BYTES <= BROADCAST_BYTES:
        side = F.broadcast(side)
    joined = rows.join(side, (F.col(set_col) == F.col("_f")) & (F.col("_bucket") == F.col("_b")), "left")
    open_ = [s for s, p in plans.items() if p.h == 0 and p.n > 0]
    hit = F.when(F.col("_h") > 0, F.forall(places, lambda p: hashing.bit_of(F.col("_bits"), p) == 1)).otherwise(F.col(set_col).isin(open_) if open_ else F.lit(False))
    return joined.withColumn(name, F.coalesce(hit, F.lit(False))).drop("_f", "_b", "_bits", "_bucket", "_segments", "_size", "_h")
