"""Bit positions by double hashing: native xxhash64, or md5, which any SQL engine can repeat."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

SEGMENT_BITS = 32_768


def _digits(key: Column, seed: int, first: int) -> Column:
    """60 bits of md5 as a long: hexadecimal digits first .. first + 14."""
    return F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}|"), key)), first, 15), 16, 10).cast("long")


def pair(key: Column, family: str = "xxhash64", seed: int = 0) -> tuple[Column, Column]:
    if family == "xxhash64":
        return F.xxhash64(F.lit(seed), key), F.xxhash64(F.lit(seed + 1_000_003), key)
    if family == "md5":
        return _digits(key, seed, 1), _digits(key, seed, 16)
    raise ValueError(f"no hash family {family}")


def positions(key: Column, m: int, h: int, family: str = "xxhash64", seed: int = 0) -> Column:
    """array<long> of h positions in [0, m); both hashes are reduced first, so nothing overflows."""
    a, b = pair(key, family, seed)
    u, v = F.pmod(a, F.lit(m)), F.lit(1) + F.pmod(b, F.lit(max(1, m - 1)))
    return F.transform(F.sequence(F.lit(0), F.lit(h - 1)), lambda i: F.pmod(u + i * v, F.lit(m)).cast("long"))


def block(key: Column, segments: int, family: str = "xxhash64", seed: int = 0) -> Column:
    """The segment, from 1, that holds all bits of a key in the blocked layout."""
    a, _ = pair(key, family, seed + 7)
    return (F.pmod(a, F.lit(segments)) + 1).cast("long")


def block_positions(key: Column, h: int, family: str = "xxhash64", seed: int = 0) -> Column:
    """h distinct positions in a segment: the odd step is coprime with its size."""
    a, b = pair(key, family, seed)
    u, v = F.pmod(a, F.lit(SEGMENT_BITS)), F.lit(1) + 2 * F.pmod(b, F.lit(SEGMENT_BITS // 2))
    return F.transform(F.sequence(F.lit(0), F.lit(h - 1)), lambda i: F.pmod(u + i * v, F.lit(SEGMENT_BITS)).cast("int"))


def block_code(key: Column, family: str = "xxhash64", seed: int = 0) -> Column:
    """What block_positions needs of a key's two hashes, in one int."""
    a, b = pair(key, family, seed)
    return (F.pmod(a, F.lit(SEGMENT_BITS)) + F.pmod(b, F.lit(SEGMENT_BITS // 2)) * SEGMENT_BITS).cast("int")


def coded_positions(code: np.ndarray, h: int) -> np.ndarray:
    """block_positions of keys' codes, as (keys, h)."""
    code = np.asarray(code, np.int64)
    return ((code % SEGMENT_BITS)[:, None] + np.arange(h) * (1 + 2 * (code // SEGMENT_BITS))[:, None]) % SEGMENT_BITS


def bit_of(bits: Column, position: Column) -> Column:
    """Bit `position`, from 0, of a bitmap as bitmap_construct_agg makes it."""
    byte = F.conv(F.hex(F.substring(bits, (F.floor(position / 8) + 1).cast("int"), F.lit(1))), 16, 10).cast("long")
    return F.getbit(byte, (position % 8).cast("int"))


def pick(seed: int, tag: str, i: Column, n: Column | int) -> Column:
    """A repeatable number in [0, n) for a counter: independent of partitioning, repeatable in SQL."""
    text = F.concat(F.lit(f"{seed}:{tag}:"), i.cast("string"))
    return F.pmod(F.conv(F.substring(F.md5(text), 1, 15), 16, 10).cast("long"), n if isinstance(n, Column) else F.lit(n))
