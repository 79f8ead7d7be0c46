"""Synthesised queries that are not in the key set.

All draws are hashes of a counter, so a sample is the same whatever the partitioning. Dictionaries are ranked tables
joined by (attribute, rank), never collected. Every sampler certifies its tuples: pairs by an anti join with observed
pairs (a tuple that holds a pair no row holds is in no closure), whole keys by an anti join with the keys."""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tuplesieve.functions.hashing import pick
from tuplesieve.operators import metrics
from tuplesieve.operators.keys import Folded, canonical, folded_of, rows_of, tuple_key
from tuplesieve.operators.ranks import checkpointed, ranked
from tuplesieve.plans.spec import mask_list, mask_of


#: Draws up to this number are broadcast to the pairs that could rule them out.
FEW_DRAWS = 200_000


class NoNegatives(ValueError):
    """Every pair of observed values co-occurs, so no pairwise negative exists."""


def dictionaries(df: DataFrame, attrs) -> tuple[DataFrame, dict[str, int]]:
    """(attr index, rank in binary order, value), and the number of values of each attribute; NULL is no value."""
    parts = [df.select(F.lit(i).alias("_attr"), F.col(a).alias("_value")).filter("_value is not null").distinct() for i, a in enumerate(attrs)]
    table = ranked(reduce(DataFrame.unionByName, parts), "_attr", "_value", name="_row")
    first = {r["_attr"]: (r["f"], r["n"]) for r in table.groupBy("_attr").agg(F.min("_row").alias("f"), F.count("*").alias("n")).collect()}
    start = F.create_map(*[F.lit(x) for i, (f, _) in first.items() for x in (i, f)]) if first else F.lit(None)
    return table.select("_attr", (F.col("_row") - F.element_at(start, F.col("_attr"))).alias("_rank"), "_value"), {a: first.get(i, (0, 0))[1] for i, a in enumerate(attrs)}


def _lookup(queries: DataFrame, dictionary: DataFrame, attr: Column, rank: Column, name: str) -> DataFrame:
    d = dictionary.select(F.col("_attr").alias("_a"), F.col("_rank").alias("_r"), F.col("_value").alias(name))
    return queries.join(d, (attr == F.col("_a")) & (rank == F.col("_r"))).drop("_a", "_r")


def _sizes(attrs, sizes, index: Column) -> Column:
    return F.element_at(F.array(*[F.lit(max(1, sizes[a])).cast("long") for a in attrs]), (index + 1).cast("int"))


def observed_pairs(rows: DataFrame, attrs, pairs) -> DataFrame:
    """(pair, va, vb) of all value pairs that some row holds."""
    code = {mask_of(attrs, p): i for i, p in enumerate(pairs)}
    sets = rows.groupingSets([[F.col(a) for a in p] for p in pairs], *attrs).agg(F.grouping_id().cast("int").alias("_m"))
    number = F.create_map(*[F.lit(x) for item in code.items() for x in item])
    first = reduce(lambda c, i: c.when(number[F.col("_m")] == i, F.col(pairs[i][0])), range(len(pairs)), F.when(F.lit(False), F.lit("")))
    second = reduce(lambda c, i: c.when(number[F.col("_m")] == i, F.col(pairs[i][1])), range(len(pairs)), F.when(F.lit(False), F.lit("")))
    return sets.select(number[F.col("_m")].alias("_pair"), first.alias("_va"), second.alias("_vb"))


def folded_pairs(folded: Folded, attrs, pairs) -> DataFrame:
    """observed_pairs() of the rows that a closure was made of, whose keys under these pairs' masks they are."""
    code = {mask_of(attrs, p): i for i, p in enumerate(pairs)}
    held = {f: found for f, ms in folded.masks.items() if (found := [code[m] for m in ms if m in code])}
    rows = folded.rows.filter(F.col("_full").isin(list(held))).select(F.explode(Folded.of_row(held)).alias("_pair"), *attrs)
    value = lambda side: F.array(*attrs)[F.array(*[F.lit(list(attrs).index(p[side])) for p in pairs])[F.col("_pair")]]
    return rows.select(F.col("_pair").cast("long").alias("_pair"), value(0).alias("_va"), value(1).alias("_vb"))


def _without(q: DataFrame, n: int, seen: DataFrame) -> DataFrame:
    """The draws, n at most, whose pair is not among those seen. Few draws are sent to the pairs, not pairs to the draws."""
    pair = ["_pair", "_va", "_vb"]
    if n <= FEW_DRAWS:
        q = checkpointed(q)
        seen = seen.join(F.broadcast(q.select(*pair)), pair, "left_semi").distinct()
    return q.join(seen, pair, "left_anti")


def _drawn_pairs(df: DataFrame, attrs, n: int, seed: int, among=None, closed: DataFrame | None = None):
    """Counters with a pair of attributes and two of its values that no row holds together. closed: df's closure, whose
    keys under one and two attributes, if it is folded and has them, tell the pairs."""
    folded = folded_of(closed) if closed is not None else None
    rows = rows_of(df, attrs) if folded else canonical(df, attrs).distinct()
    counts = {r["mask"]: r["keys"] for r in metrics.closure_size(closed).collect()} if folded else {}
    both = [(a, b) for i, a in enumerate(attrs) for b in attrs[i + 1 :]]
    if folded and all(mask_of(attrs, s) in counts for s in [*both, *[[a] for a in attrs]]):
        one = {a: counts[mask_of(attrs, [a])] for a in attrs}
        density = {(a, b): counts[mask_of(attrs, [a, b])] / (one[a] * one[b]) for a, b in both}
    else:
        density = {(r["a"], r["b"]): r["density"] for r in metrics.pair_density(rows, attrs).collect() if r["possible"]}
    pairs = [p for p, d in density.items() if d < 1 and (among is None or p in among)]
    if not pairs:
        raise NoNegatives("all pairs of observed values co-occur")
    dictionary, sizes = dictionaries(rows, attrs)
    index = {a: i for i, a in enumerate(attrs)}
    left = F.array(*[F.lit(index[a]) for a, _ in pairs])
    right = F.array(*[F.lit(index[b]) for _, b in pairs])
    i = F.col("query_id")
    q = df.sparkSession.range(n).withColumnRenamed("id", "query_id").withColumn("_pair", pick(seed, "pair", i, len(pairs)))
    at = lambda side: F.element_at(side, (F.col("_pair") + 1).cast("int"))
    q = q.withColumn("_ia", at(left)).withColumn("_ib", at(right))
    q = q.withColumn("_ra", pick(seed, "left", i, _sizes(attrs, sizes, F.col("_ia")))).withColumn("_rb", pick(seed, "right", i, _sizes(attrs, sizes, F.col("_ib"))))
    q = _lookup(_lookup(q, dictionary, F.col("_ia"), F.col("_ra"), "_va"), dictionary, F.col("_ib"), F.col("_rb"), "_vb")
    told = folded and all(mask_of(attrs, p) in counts for p in pairs)
    seen = folded_pairs(folded, attrs, pairs) if told else observed_pairs(rows, attrs, pairs)
    return _without(q, n, seen), pairs, rows


def pairwise(df: DataFrame, attrs, n: int, seed: int = 1) -> DataFrame:
    """query_id, mask, attrs, key: a pair of attributes at random, a value of each at random, kept if no row holds
    both; all other slots are wildcards. n draws are made; those that co-occur are dropped. Note that each mask
    specifies two slots, so a classifier can tell these from most keys by counting wildcards."""
    q, pairs, _ = _drawn_pairs(df, attrs, n, seed)
    mask = F.element_at(F.array(*[F.lit(mask_of(attrs, p)) for p in pairs]), (F.col("_pair") + 1).cast("int"))
    slots = [F.when(F.col("_ia") == i, F.col("_va")).when(F.col("_ib") == i, F.col("_vb")).alias(a) for i, a in enumerate(attrs)]
    return q.select("query_id", mask.alias("mask"), *slots).withColumn("key", tuple_key(attrs, F.col("mask")))


def mask_matched(df: DataFrame, attrs, n: int, seed: int = 1, masks="all", weights: dict[int, int] | None = None, closed: DataFrame | None = None) -> DataFrame:
    """As pairwise, under masks drawn like those of keys (weights: keys by mask; none: alike): the other specified
    slots come from a random row. Holding a pair that no row holds, the tuple is in no closure."""
    allowed = [m for m in mask_list(len(attrs), masks, 2) if weights is None or weights.get(m)]
    q, pairs, rows = _drawn_pairs(df, attrs, n, seed, closed=closed)
    table = ranked(rows, *attrs, name="_row")
    total_rows = table.count()
    options, bounds = {}, {}
    for p, pair in enumerate(pairs):
        fit = [m for m in allowed if not m & ~mask_of(attrs, pair) & ((1 << len(attrs)) - 1)]
        options[p] = fit or [mask_of(attrs, pair)]
        sums, at = [], 0
        for m in options[p]:
            at += weights.get(m, 0) if weights else 1
            sums.append(at)
        bounds[p] = sums if at else list(range(1, len(options[p]) + 1))
    nth = (F.col("_pair") + 1).cast("int")
    of_pair = lambda values: F.element_at(F.array(*[F.array(*[F.lit(int(v)).cast("long") for v in values[p]]) for p in range(len(pairs))]), nth)
    limits = of_pair(bounds)
    draw = pick(seed, "mask", F.col("query_id"), F.element_at(limits, -1))
    q = q.withColumn("mask", F.element_at(of_pair(options), (F.size(F.filter(limits, lambda x: x <= draw)) + 1).cast("int")).cast("int"))
    q = q.withColumn("_pick", pick(seed, "row", F.col("query_id"), total_rows))
    others = table.select(F.col("_row"), *[F.col(a).alias(f"_o_{a}") for a in attrs])
    q = q.join(others, F.col("_pick") == F.col("_row"))
    k = len(attrs)
    slots = [F.when(F.shiftright("mask", k - 1 - i).bitwiseAND(F.lit(1)) == 1, F.lit(None)).when(F.col("_ia") == i, F.col("_va")).when(F.col("_ib") == i, F.col("_vb")).otherwise(F.col(f"_o_{a}")).alias(a) for i, a in enumerate(attrs)]
    return q.select("query_id", "mask", *slots).withColumn("key", tuple_key(attrs, F.col("mask")))


def for_subsets(rows: DataFrame, attrs, weights: dict[int, dict[int, int]], n: int, seed: int = 1) -> DataFrame:
    """Certified negatives for many subsets of attributes at once: (subset, query_id, mask, attrs, key). weights: for
    each subset, as the mask of what it leaves out, the number of its keys by mask. Of n draws for each subset, one
    picks a never co-occurring pair inside the subset and the mask of a random key, under which the pair is specified
    too; the other slots come from a random row. Subsets without such pairs have no rows."""
    k, spark = len(attrs), rows.sparkSession
    density = {(r["a"], r["b"]): r["density"] for r in metrics.pair_density(rows, attrs).collect() if r["possible"]}
    pairs = [p for p, d in density.items() if d < 1]
    inside = {s: [i for i, p in enumerate(pairs) if not s & ~mask_of(attrs, p)] for s in weights}
    live = [s for s in weights if inside[s]]
    dictionary, sizes = dictionaries(rows, attrs)
    names = ", ".join(f"`{a}` string" for a in attrs)
    if not live:
        return spark.createDataFrame([], f"subset int, query_id long, mask int, {names}, key string")
    # One row for each subset, with at most 2**k masks: broadcast.
    limits = lambda s: np.cumsum(list(weights[s].values())).tolist()
    table = spark.createDataFrame([(i, s, inside[s], list(weights[s]), limits(s)) for i, s in enumerate(live)], "_s long, subset int, _pairs array<int>, _masks array<int>, _limits array<long>")
    i = F.col("query_id")
    q = spark.range(n * len(live)).withColumnRenamed("id", "query_id").withColumn("_s", F.floor(i / n)).join(F.broadcast(table), "_s")
    q = q.withColumn("_pair", F.element_at("_pairs", (pick(seed, "pair", i, F.size("_pairs")) + 1).cast("int")))
    draw = pick(seed, "mask", i, F.element_at("_limits", -1))
    drawn = F.element_at("_masks", F.size(F.filter("_limits", lambda x: x <= draw)) + 1)
    of = lambda values: F.element_at(F.array(*[F.lit(v) for v in values]), F.col("_pair") + 1)
    q = q.withColumn("mask", drawn.bitwiseAND(of([mask_of(attrs, p) for p in pairs]))).drop("_pairs", "_masks", "_limits", "_s")
    q = q.withColumn("_ia", of([attrs.index(a) for a, _ in pairs])).withColumn("_ib", of([attrs.index(b) for _, b in pairs]))
    q = q.withColumn("_ra", pick(seed, "left", i, _sizes(attrs, sizes, F.col("_ia")))).withColumn("_rb", pick(seed, "right", i, _sizes(attrs, sizes, F.col("_ib"))))
    q = _lookup(_lookup(q, dictionary, F.col("_ia"), F.col("_ra"), "_va"), dictionary, F.col("_ib"), F.col("_rb"), "_vb")
    q = q.join(observed_pairs(rows, attrs, pairs), ["_pair", "_va", "_vb"], "left_anti")
    table_of_rows = ranked(rows, *attrs, name="_row")
    others = table_of_rows.select("_row", *[F.col(a).alias(f"_o_{a}") for a in attrs])
    q = q.withColumn("_pick", pick(seed, "row", i, table_of_rows.count())).join(others, F.col("_pick") == F.col("_row"))
    slots = [F.when(F.shiftright("mask", k - 1 - j).bitwiseAND(F.lit(1)) == 1, F.lit(None)).when(F.col("_ia") == j, F.col("_va")).when(F.col("_ib") == j, F.col("_vb")).otherwise(F.col(f"_o_{a}")).alias(a) for j, a in enumerate(attrs)]
    return q.select("subset", "query_id", "mask", *slots).withColumn("key", tuple_key(attrs, F.col("mask")))


def known_random(df: DataFrame, value_col: str, page_col: str, n: int, seed: int = 1) -> DataFrame:
    """Known values with page ids at random among those observed, less the pairs that occur."""
    attrs = [value_col, page_col]
    rows = canonical(df, attrs).distinct()
    dictionary, sizes = dictionaries(rows, attrs)
    if sizes[value_col] * sizes[page_col] <= rows.filter(F.col(value_col).isNotNull() & F.col(page_col).isNotNull()).count():
        raise NoNegatives("every value is on every page")
    i = F.col("query_id")
    q = df.sparkSession.range(n).withColumnRenamed("id", "query_id").withColumn("_ra", pick(seed, "value", i, max(1, sizes[value_col]))).withColumn("_rb", pick(seed, "page", i, max(1, sizes[page_col])))
    q = _lookup(_lookup(q, dictionary, F.lit(0), F.col("_ra"), value_col), dictionary, F.lit(1), F.col("_rb"), page_col)
    return q.join(rows, attrs, "left_anti").select("query_id", F.lit(0).alias("mask"), *attrs).withColumn("key", tuple_key(attrs, F.col("mask")))


def recombine(df: DataFrame, attrs, n: int, keys: DataFrame, seed: int = 1, mask: int = 0) -> DataFrame:
    """Each specified slot from another random row, less the keys: a stress test beside the pairwise query mix."""
    rows = ranked(canonical(df, attrs).distinct(), *attrs, name="_row")
    total = rows.count()
    q = df.sparkSession.range(n).withColumnRenamed("id", "query_id").withColumn("mask", F.lit(mask))
    k = len(attrs)
    for j, a in enumerate(attrs):
        if mask >> (k - 1 - j) & 1:
            q = q.withColumn(a, F.lit(None).cast("string"))
        else:
            q = q.withColumn("_pick", pick(seed, a, F.col("query_id"), max(1, total))).join(rows.select(F.col("_row"), F.col(a)), F.col("_pick") == F.col("_row")).drop("_row", "_pick")
    q = q.withColumn("key", tuple_key(attrs, F.col("mask")))
    return q.join(keys.select("key"), "key", "left_anti").select("query_id", "mask", *attrs, "key")


def from_log(log: DataFrame, attrs, keys: DataFrame, mask: int = 0) -> DataFrame:
    """Logged tuples that are not keys."""
    rows = canonical(log, attrs).distinct().withColumn("mask", F.lit(mask)).withColumn("key", tuple_key(attrs, F.col("mask")))
    missing = rows.join(keys.select("key"), "key", "left_anti")
    return missing.select(F.xxhash64("key").alias("query_id"), "mask", *attrs, "key")


def part_of(key: Column, train: float = 0.5, tune: float = 0.25, seed: int = 9) -> Column:
    """train, tune or test, by a hash of the key."""
    at = F.pmod(F.xxhash64(F.lit(seed), key), F.lit(10_000)) / 10_000
    return F.when(at < train, "train").when(at < train + tune, "tune").otherwise("test")


def split(negatives: DataFrame, train: float = 0.5, tune: float = 0.25, seed: int = 9) -> dict[str, DataFrame]:
    """Disjoint shares by a hash of the key, so equal tuples stay together."""
    marked = checkpointed(negatives.withColumn("_part", part_of(F.col("key"), train, tune, seed)))
    return {p: marked.filter(F.col("_part") == p).drop("_part") for p in ("train", "tune", "test")}
