"""Work saved by an index: joins, anti joins, page scans and filtered searches that ask it first.

Each result is exact: what the index lets through is checked again."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tuplesieve.operators import bloom
from tuplesieve.operators.bloom import BloomTable
from tuplesieve.operators.keys import canonical, queries_of, slot, tuple_key
from tuplesieve.plans.spec import IndexSpec, compile_predicates, mask_of, specified

#: Candidate pages that are listed in a filter; more are joined.
MAX_PAGE_LIST = 10_000


def keyed(df: DataFrame, on, mask: int = 0, name: str = "_key") -> DataFrame:
    """df with the encoded key of its columns `on`."""
    on = list(on)
    canonical(df, on)  # refuses types without a canonical string
    k = len(on)
    texts = df.select("*", *[F.col(a).cast("string").alias(f"_s_{a}") for a in on])
    parts = [slot(F.col(f"_s_{a}"), F.lit(bool(mask >> (k - 1 - i) & 1))) for i, a in enumerate(on)]
    return texts.withColumn(name, F.concat(*parts)).drop(*[f"_s_{a}" for a in on])


def index_of(df: DataFrame, on, rate: float = 0.01, layout: str = "blocked") -> BloomTable:
    """A classical filter over the distinct tuples of columns `on`."""
    keys = keyed(df.select(*on).distinct(), on)
    return bloom.build(keys, "_key", bloom.BloomPlan.of(keys.count(), rate, layout))


def sieve_join(fact: DataFrame, dim: DataFrame, on, index: BloomTable, how: str = "inner") -> DataFrame:
    """fact joined with dim; rows that the index rules out never reach the join's shuffle. how: inner or left_semi."""
    if how not in ("inner", "left_semi"):
        raise ValueError("only joins that drop unmatched fact rows can be sieved")
    return bloom.probe(keyed(fact, on), "_key", index, "_maybe").filter("_maybe").drop("_key", "_maybe").join(dim, list(on), how)


def sieve_anti(fact: DataFrame, dim: DataFrame, on, index: BloomTable) -> DataFrame:
    """Rows of fact without a partner in dim: a no of the index is certain, only the rest is joined."""
    seen = bloom.probe(keyed(fact, on), "_key", index, "_maybe").drop("_key")
    return seen.filter("not _maybe").drop("_maybe").unionByName(seen.filter("_maybe").drop("_maybe").join(dim.select(*on), list(on), "left_anti"))


def asked_against(asked: DataFrame, listed: DataFrame, most: int) -> DataFrame:
    """Each of a few stated values with each row of listed: the values, at most `most` and checked, travel as one array
    in the plan, so listed is read where it lies, without a join or a shuffle. More values are an error, as the product
    is what would be probed: read their candidates by a join with the pairs themselves."""
    name = asked.columns[0]
    values = [r[0] for r in asked.distinct().limit(most + 1).collect()]
    if len(values) > most:
        raise ValueError(f"more than {most} stated values")
    return listed.select("*", F.explode(F.array(*[F.lit(v).cast("string") for v in values]) if values else F.array().cast("array<string>")).alias(name))


def candidate_pages(values: DataFrame, value_col: str, pages: DataFrame, page_col: str, probe, most: int = 10_000) -> DataFrame:
    """(value, page) pairs that the index can't rule out, for up to `most` stated values. pages lists the pages; their
    number times that of the asked values is what is probed. probe: a function from (mask, attrs, key) rows to rows
    with maybe."""
    listed = pages.select(F.col(page_col).cast("string").alias(page_col)).distinct()
    both = asked_against(values.select(F.col(value_col).cast("string").alias(value_col)), listed, most)
    rows = both.withColumn("mask", F.lit(0)).withColumn("key", tuple_key([value_col, page_col], F.col("mask")))
    return probe(rows).filter("maybe").select(value_col, page_col)


def scan(df: DataFrame, value_col: str, page_col: str, values: DataFrame, probe, pages: DataFrame | None = None) -> DataFrame:
    """Rows of df with one of the values: candidate pages first, then their rows, then the exact comparison.

    pages: the pages' ids where they are known without reading df (a page listing or the index's own). Up to
    MAX_PAGE_LIST candidate pages become a literal filter on the page column, which the scan pushes down to partitions
    or row groups; more are a semi join."""
    found = candidate_pages(values, value_col, df.select(page_col) if pages is None else pages, page_col, probe)
    hit = found.select(F.col(page_col).alias("_p")).distinct()
    names = [r["_p"] for r in hit.limit(MAX_PAGE_LIST + 1).collect()]
    if len(names) <= MAX_PAGE_LIST:
        kind = df.schema[page_col].dataType
        read = df.filter(F.col(page_col).isin([F.lit(n).cast(kind) for n in names])) if names else df.limit(0)
    else:
        read = df.withColumn("_p", F.col(page_col).cast("string")).join(hit, "_p", "left_semi").drop("_p")
    return read.join(values.select(value_col).distinct(), value_col, "left_semi")


def pages_for_range(pages: DataFrame, low, high) -> DataFrame:
    """Pages (page, lo, hi) that overlap [low, high]."""
    return pages.filter((F.col("hi") >= F.lit(low)) & (F.col("lo") <= F.lit(high)))


def sets_with_item(pairs: DataFrame, items: DataFrame, probe, most: int = 10_000) -> DataFrame:
    """(set_id, item) of pairs for up to `most` asked items: (any, item) is asked first, then each set, then the
    likely pairs are checked exactly."""
    attrs = ["set_id", "item"]
    gate = items.select("item").distinct().withColumn("mask", F.lit(mask_of(attrs, ["item"]))).withColumn("set_id", F.lit(None).cast("string"))
    passed = probe(gate.withColumn("key", tuple_key(attrs, F.col("mask")))).filter("maybe").select("item")
    asked = asked_against(passed, pairs.select("set_id").distinct(), most).withColumn("mask", F.lit(0))
    likely = probe(asked.withColumn("key", tuple_key(attrs, F.col("mask")))).filter("maybe").select(*attrs)
    return likely.join(pairs.select(*attrs).distinct(), attrs, "left_semi")


def lookup(df: DataFrame, predicates, spec: IndexSpec, probe) -> DataFrame:
    """Rows of df that meet a conjunction of equalities; df is read only if the index lets one of the tuples through."""
    tuples = compile_predicates(predicates, spec)
    if not tuples:
        return df.limit(0)
    queries = queries_of(df.sparkSession, spec.attrs, tuples)
    asked = {m for m in spec.mask_list()}
    alive = [r["query_id"] for r in probe(queries).filter("maybe").select("query_id").collect()] if all(m in asked for m in {r["mask"] for r in queries.select("mask").collect()}) else range(len(tuples))
    condition = F.lit(False)
    for i in alive:
        match = F.lit(True)
        for a in specified(mask_of(spec.attrs, [a for a, v in tuples[i].items() if repr(v) != "ANY"]), spec.attrs):
            v = tuples[i][a]
            match = match & (F.col(a).cast("string").eqNullSafe(F.lit(None if v is None else str(v))))
        condition = condition | match
    return df.filter(condition)
