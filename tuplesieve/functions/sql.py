"""Functions for SQL users: tuple_key, bernoulli_kl, might_match, and table functions expand_masks, hash_positions."""

from __future__ import annotations

import hashlib

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from tuplesieve.plans import sizing


def encode(values, mask: int) -> str:
    """The key of a tuple in plain Python: the same text as keys.tuple_key makes natively."""
    k = len(values)
    return "".join("*" if mask >> (k - 1 - i) & 1 else "~" if v is None else f"v{len(v.encode())}:{v}" for i, v in enumerate(values))


@F.udtf(returnType="mask int, slots array<string>, key string")
class ExpandMasks:
    """All partial tuples of one tuple with at least one specified slot."""

    def eval(self, slots):
        k = len(slots)
        for mask in range((1 << k) - 1):
            yield mask, [None if mask >> (k - 1 - i) & 1 else v for i, v in enumerate(slots)], encode(slots, mask)


@F.udtf(returnType="i int, pos long")
class HashPositions:
    """Bit positions of a key by double hashing with md5."""

    def eval(self, key: str, m: int, h: int):
        d = hashlib.md5(("0|" + key).encode()).hexdigest()
        a, b = int(d[:15], 16), int(d[15:30], 16)
        for i in range(h):
            yield i, (a % m + i * (1 + b % max(1, m - 1))) % m


def register(spark: SparkSession, indexes: dict | None = None) -> None:
    """indexes: name -> classical filter small enough to broadcast, for might_match(name, key)."""
    from tuplesieve.operators.bloom import SEGMENT_BYTES, _arrow_probe

    @F.pandas_udf("string")
    def tuple_key(slots: pd.Series, mask: pd.Series) -> pd.Series:
        return pd.Series([encode(list(s), int(m)) for s, m in zip(slots, mask)])

    @F.pandas_udf("double")
    def bernoulli_kl(p: pd.Series, q: pd.Series) -> pd.Series:
        return pd.Series([sizing.kl(a, b) for a, b in zip(p, q)])

    spark.udf.register("tuple_key", tuple_key)
    spark.udf.register("bernoulli_kl", bernoulli_kl)
    spark.udtf.register("expand_masks", ExpandMasks)
    spark.udtf.register("hash_positions", HashPositions)
    bitmaps = {}
    for name, table in (indexes or {}).items():
        if table.plan.family != "md5" or table.plan.layout != "flat":
            raise ValueError("might_match takes flat filters hashed by md5, whose positions Python can repeat")
        bits = np.zeros(table.plan.segments * SEGMENT_BYTES, np.uint8)
        for r in table.segments.collect():
            bits[(r["bucket"] - 1) * SEGMENT_BYTES : r["bucket"] * SEGMENT_BYTES] = np.frombuffer(r["bits"], np.uint8)
        bitmaps[name] = (table.plan.m, table.plan.h, table.plan.seed, bits)
    shared = spark.sparkContext.broadcast(bitmaps)
    assert _arrow_probe

    @F.pandas_udf("boolean")
    def might_match(name: pd.Series, key: pd.Series) -> pd.Series:
        out = []
        for n, k in zip(name, key):
            m, h, seed, bits = shared.value[n]
            d = hashlib.md5(f"{seed}|{k}".encode()).hexdigest()
            a, b = int(d[:15], 16), int(d[15:30], 16)
            places = [(a % m + i * (1 + b % max(1, m - 1))) % m for i in range(h)]
            out.append(all(bits[p >> 3] >> (p & 7) & 1 for p in places))
        return pd.Series(out)

    spark.udf.register("might_match", might_match)
