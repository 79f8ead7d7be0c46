"""Tuples as keys: canonical strings, injective encodings, closures under wildcards."""

from __future__ import annotations

from dataclasses import dataclass, replace
from functools import reduce
from math import prod

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tuplesieve.operators.ranks import checkpointed, stored
from tuplesieve.plans.spec import ANY, mask_list, mask_of, specified

STRATEGIES = ("cube", "sets", "lattice", "expand", "rollup", "anchored")
#: Partial rows that can be no more than this (the product of their attributes' distinct values) fit a task's hash table.
FEW = 1_000_000
#: Folded rows up to this number are dealt evenly: they lie in few files, and some stand for many more keys than others.
FEW_FOLDED = 5_000_000


def canonical(df: DataFrame, attrs) -> DataFrame:
    """df's attributes alone, as strings. Binary floats have no canonical string, so the caller must bucket them."""
    out = []
    for a in attrs:
        kind = df.schema[a].dataType
        if isinstance(kind, (T.FloatType, T.DoubleType)):
            raise TypeError(f"{a}: bucket floating-point attributes before indexing them")
        if isinstance(kind, (T.ArrayType, T.MapType, T.StructType, T.DayTimeIntervalType, T.YearMonthIntervalType)):
            raise TypeError(f"{a}: explode or flatten {kind.simpleString()} before indexing it")
        if isinstance(kind, (T.TimestampType, T.TimestampNTZType)):
            out.append(F.date_format(a, "yyyy-MM-dd HH:mm:ss.SSSSSS").alias(a))
        else:
            out.append(F.col(a).cast("string").alias(a))
    return df.select(*out)


def slot(value: Column, wild: Column) -> Column:
    """One slot's code: '*' for any, '~' for NULL, else the value behind its length in bytes, so codes never collide."""
    return F.when(wild, F.lit("*")).when(value.isNull(), F.lit("~")).otherwise(F.concat(F.lit("v"), F.octet_length(value).cast("string"), F.lit(":"), value))


def wild(mask: Column, attrs, attr: str) -> Column:
    k = len(attrs)
    return F.shiftright(mask, k - 1 - list(attrs).index(attr)).bitwiseAND(F.lit(1)) == 1


def tuple_key(attrs, mask: Column) -> Column:
    return F.concat(*[slot(F.col(a), wild(mask, attrs, a)) for a in attrs])


def with_key(df: DataFrame, attrs) -> DataFrame:
    """(mask, attrs) with key added; slots under a wildcard are NULL."""
    blank = [F.when(~wild(F.col("mask"), attrs, a), F.col(a)).alias(a) for a in attrs]
    return df.select("mask", *blank).withColumn("key", tuple_key(attrs, F.col("mask")))


def rows_of(df: DataFrame, attrs) -> DataFrame:
    """The distinct full tuples of df, computed once; df itself if it is what this gave."""
    if df.__dict__.get("_rows_of") == tuple(attrs):
        return df
    rows = stored(canonical(df, attrs).distinct())
    rows._rows_of = tuple(attrs)
    return rows


def closure(df: DataFrame, attrs, masks="all", min_spec: int = 1, strategy: str = "cube") -> DataFrame:
    """mask, attrs, key: every distinct partial tuple of df's rows under the masks.

    Distinct full tuples come first in every strategy. cube and sets are one Expand and one aggregate; lattice derives
    each mask from its smallest parent, level by level; expand explodes masks and removes repeats; rollup keeps only
    prefixes of the attributes (hierarchies); anchored shuffles rows instead of keys: a key is made where the rows with
    its value of the attribute with most values are; keys that differ only in slots that follow from others share a row
    until they are read (see Folded). One mask of full tuples needs none of these."""
    attrs = list(attrs)
    k = len(attrs)
    wanted = mask_list(k, masks, min_spec)
    if strategy == "anchored" and wanted != [0]:
        return folded(rows_of(df, attrs), attrs, wanted).unfolded()
    rows = canonical(df, attrs).distinct()
    if wanted == [0]:
        out = rows.select(F.lit(0).alias("mask"), *attrs)
    elif strategy == "cube":
        out = rows.cube(*attrs).agg(F.grouping_id().cast("int").alias("mask")).filter(F.col("mask").isin(wanted))
    elif strategy == "rollup":
        out = rows.rollup(*attrs).agg(F.grouping_id().cast("int").alias("mask")).filter(F.col("mask").isin(wanted))
    elif strategy == "sets":
        sets = [[F.col(a) for a in specified(m, attrs)] for m in wanted]
        out = rows.groupingSets(sets, *attrs).agg(F.grouping_id().cast("int").alias("mask"))
    elif strategy == "expand":
        out = with_key(expanded(rows, attrs, wanted), attrs).dropDuplicates(["key"])
    elif strategy == "lattice":
        out = _lattice(rows, attrs, wanted)
    else:
        raise ValueError(f"strategy must be one of {STRATEGIES}")
    return with_key(out, attrs)


def expanded(rows: DataFrame, attrs, masks) -> DataFrame:
    """rows times masks; no shuffle."""
    return rows.select(F.explode(F.array(*[F.lit(m) for m in masks])).alias("mask"), *attrs)


def anchored(rows: DataFrame, attrs, wanted) -> DataFrame:
    """mask, attrs: the distinct partial tuples of rows. Each is anchored at its specified attribute with most values:
    rows meet by the anchor's value, and repeats are removed there, so what is shuffled are rows over ever fewer
    attributes, never keys. Where these can be few, repeats are removed before the shuffle already."""
    attrs = list(attrs)
    counts = rows.agg(*[F.approx_count_distinct(a).alias(a) for a in attrs]).first().asDict()
    order = sorted(attrs, key=lambda a: -counts[a])
    parts, null = [], F.lit(None).cast("string")
    for i, a in enumerate(order):
        later = order[i:]
        masks = [m for m in wanted if (given := specified(m, attrs)) and a in given and not set(given) - set(later)]
        used = [b for b in later if any(b in specified(m, attrs) for m in masks)]
        if masks:
            here = rows.select(*used)
            few = prod(counts[b] + 1 for b in used) <= FEW
            here = here.dropDuplicates(used).repartition(a) if few else here.repartition(a).dropDuplicates(used)
            made = expanded(here, used, masks)
            blank = [F.col(b) if b == a else F.when(~wild(F.col("mask"), attrs, b), F.col(b)).alias(b) for b in used]
            made = made.select("mask", *blank).dropDuplicates(["mask", *used])
            parts.append(made.select("mask", *[F.col(b) if b in used else null.alias(b) for b in attrs]))
    if (1 << len(attrs)) - 1 in wanted:
        parts.append(rows.limit(1).select(F.lit((1 << len(attrs)) - 1).alias("mask"), *[null.alias(b) for b in attrs]))
    return reduce(DataFrame.unionByName, parts)


@dataclass(frozen=True)
class Folded:
    """A closure in fewer rows. Masks whose specified attributes determine the same attributes have as many keys, one for
    each combination of these attributes' values; so a row (_full, attrs) with such a combination stands for a key under
    each of `masks[_full]`. `_s0` and on are the slots' codes, made once and stored, so that the code that Spark
    generates to make keys stays small enough for Java to compile it. scored: rows have `_scores`, one for each of these
    masks in their order."""

    rows: DataFrame
    attrs: tuple[str, ...]
    masks: dict[int, tuple[int, ...]]
    scored: bool = False

    @staticmethod
    def of_row(numbers: dict) -> Column:
        """A row's array, from arrays by _full."""
        return F.element_at(F.create_map(*[x for f, ns in numbers.items() for x in (F.lit(f), F.array(*map(F.lit, ns)))]), F.col("_full"))

    def unfolded(self) -> DataFrame:
        """mask, attrs, key, and score: the keys, made where they are read."""
        codes = [f"_s{i}" for i in range(len(self.attrs))]
        wide = self.rows.select(self.of_row(self.masks).alias("_masks"), *self.attrs, *codes, *["_scores"] * self.scored)
        if self.scored:
            flat = wide.select(F.posexplode("_scores").alias("_at", "score"), "_masks", *self.attrs, *codes)
            flat = flat.withColumn("mask", F.col("_masks")[F.col("_at")])
        else:
            flat = wide.select(F.explode("_masks").alias("mask"), *self.attrs, *codes)
        blank = [F.when(~wild(F.col("mask"), self.attrs, a), F.col(a)).alias(a) for a in self.attrs]
        key = F.concat(*[F.when(wild(F.col("mask"), self.attrs, a), F.lit("*")).otherwise(F.col(f"_s{i}")) for i, a in enumerate(self.attrs)])
        out = flat.select("mask", *blank, key.alias("key"), *["score"] * self.scored)
        out._folded = self
        return out

    def kept(self) -> Folded:
        return replace(self, rows=stored(self.rows))


def folded_of(df: DataFrame) -> Folded | None:
    """What an unfolded closure was made of; None for other tables, those derived from it too."""
    return df.__dict__.get("_folded")


def folded(rows: DataFrame, attrs, wanted) -> Folded:
    """The closure of distinct rows under the masks wanted, one distinct for each class of masks."""
    attrs, masks = list(attrs), {}
    follows = determined(rows, attrs)
    for m in wanted:
        masks.setdefault(mask_of(attrs, implied(follows, specified(m, attrs))), []).append(m)
    made = anchored(rows, attrs, sorted(masks)).withColumnRenamed("mask", "_full")
    made = made.select("_full", *attrs, *[slot(F.col(a), F.lit(False)).alias(f"_s{i}") for i, a in enumerate(attrs)])
    made = stored(made)
    if made.count() <= FEW_FOLDED:
        made = stored(made.repartition(4 * rows.sparkSession.sparkContext.defaultParallelism))
    return Folded(made, tuple(attrs), {f: tuple(ms) for f, ms in masks.items()})


def implied(follows: dict[str, set[str]], given) -> frozenset:
    """The attributes given and all that follow from them."""
    known, todo = set(given), list(given)
    while todo:
        new = follows[todo.pop()] - known
        known |= new
        todo += new
    return frozenset(known)


def determined(rows: DataFrame, attrs, trial: int = 20_000) -> dict[str, set[str]]:
    """For each attribute those that its value determines in all rows. A few rows rule out most; the rest is counted
    over all: b follows from a where (a, b) has as many distinct values as a, NULL being a value."""
    attrs = list(attrs)

    def counted(df: DataFrame, sets: list[list[str]]) -> dict[frozenset, int]:
        sets = list({frozenset(s): s for s in sets}.values())
        names = {mask_of(attrs, s): frozenset(s) for s in sets}
        found = df.groupingSets([[F.col(a) for a in s] for s in sets], *attrs).agg(F.grouping_id().cast("int").alias("_m")).groupBy("_m").agg(F.count("*").alias("n")).collect()
        return {names[r["_m"]]: r["n"] for r in found}

    pairs = [(a, b) for a in attrs for b in attrs if a != b]
    n = counted(rows.limit(trial), [[a] for a in attrs] + [list(p) for p in pairs])
    maybe = {a: [b for b in attrs if b != a and n.get(frozenset((a, b)), 0) == n.get(frozenset((a,)), 0)] for a in attrs}
    maybe = {a: bs for a, bs in maybe.items() if bs}
    if not maybe:
        return {a: set() for a in attrs}
    n = counted(rows, [[a] for a in maybe] + [[a, *bs] for a, bs in maybe.items()])
    out = {a: set() for a in attrs}
    doubtful = {}
    for a, bs in maybe.items():
        if n.get(frozenset((a, *bs)), 0) == n.get(frozenset((a,)), 0):
            out[a] = set(bs)
        else:
            doubtful[a] = bs
    if doubtful:
        more = counted(rows, [[a] for a in doubtful] + [[a, b] for a, bs in doubtful.items() for b in bs])
        for a, bs in doubtful.items():
            out[a] = {b for b in bs if more.get(frozenset((a, b)), 0) == more.get(frozenset((a,)), 0)}
    return out


def closure_counts(df: DataFrame, attrs, masks="all", min_spec: int = 1) -> DataFrame:
    """(mask, keys): the size of the closure by mask, exactly, without its keys. Where some attributes determine others,
    masks that leave out only what follows from the rest have as many keys; one of each such class is counted."""
    attrs = list(attrs)
    k, spark = len(attrs), df.sparkSession
    wanted = mask_list(k, masks, min_spec)
    rows = stored(canonical(df, attrs))
    follows = determined(rows, attrs)

    def core(given) -> list[str]:
        left = list(given)
        for b in sorted(given, key=lambda b: len(follows[b])):
            rest = [x for x in left if x != b]
            left = rest if b in implied(follows, rest) else left
        return left

    of, cores = {m: implied(follows, specified(m, attrs)) for m in wanted}, {}
    for m in wanted:
        cores.setdefault(of[m], mask_of(attrs, core(specified(m, attrs))))
    sizes = {r["mask"]: r["n"] for r in anchored(rows, attrs, sorted(set(cores.values()))).groupBy("mask").agg(F.count("*").alias("n")).collect()}
    # A row for each mask that has keys.
    return spark.createDataFrame([(m, sizes[cores[of[m]]]) for m in wanted if sizes.get(cores[of[m]])], "mask int, keys long")


def _lattice(rows: DataFrame, attrs, wanted) -> DataFrame:
    k = len(attrs)
    rows = checkpointed(rows)
    counts = rows.agg(*[F.approx_count_distinct(a).alias(a) for a in attrs], F.count("*").alias("_n")).first().asDict()
    guess = lambda m: min(counts["_n"], reduce(lambda x, a: x * max(1, counts[a]), specified(m, attrs), 1))
    parent = {m: min((m & ~(1 << b) for b in range(k) if m >> b & 1), key=lambda p: (guess(p), p)) for m in range(1, 1 << k)}
    needed, todo = set(), list(wanted)
    while todo:
        m = todo.pop()
        if m and m not in needed:
            needed.add(m)
            todo.append(parent[m])
    level = {0: rows}
    for m in sorted(needed, key=int.bit_count):
        made = level[parent[m]].select(*specified(m, attrs)).distinct() if m != (1 << k) - 1 else rows.limit(1).select()
        # What is read again as a parent is kept in the shared folder, which outlives executors and needs no freeing.
        level[m] = checkpointed(made) if any(parent[c] == m for c in needed) else made
    null = F.lit(None).cast("string")
    parts = [level[m].select(F.lit(m).alias("mask"), *[F.col(a) if a in specified(m, attrs) else null.alias(a) for a in attrs]) for m in wanted]
    return reduce(DataFrame.unionByName, parts)


def pairs_of_sets(df: DataFrame, set_col: str, item_col: str) -> DataFrame:
    """Many sets as one set of (set_id, item) pairs, both strings; arrays of items are exploded."""
    item = F.explode(item_col) if isinstance(df.schema[item_col].dataType, T.ArrayType) else F.col(item_col)
    return df.select(F.col(set_col).cast("string").alias("set_id"), item.cast("string").alias("item")).distinct()


def queries_of(spark, attrs, tuples) -> DataFrame:
    """Tuples as dicts over attrs (ANY or a missing attribute for a wildcard) as a table with mask and key."""
    rows = []
    for i, t in enumerate(tuples):
        given = {a: v for a, v in t.items() if v is not ANY}
        rows.append((i, mask_of(attrs, given), *[None if given.get(a) is None else str(given[a]) for a in attrs]))
    schema = "query_id long, mask int, " + ", ".join(f"`{a}` string" for a in attrs)
    return spark.createDataFrame(rows, schema).withColumn("key", tuple_key(attrs, F.col("mask")))


def estimate(df: DataFrame, attrs, masks="all", min_spec: int = 1) -> DataFrame:
    """Approximate closure size by mask from one HyperLogLog sketch each: no distinct, one small shuffle."""
    rows = expanded(canonical(df, attrs), attrs, mask_list(len(attrs), masks, min_spec))
    keyed = rows.select("mask", tuple_key(attrs, F.col("mask")).alias("key"))
    return keyed.groupBy("mask").agg(F.hll_sketch_agg("key", 14).alias("s")).select("mask", F.hll_sketch_estimate("s").alias("keys"))
