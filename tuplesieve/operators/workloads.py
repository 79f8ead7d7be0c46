"""The experiment's relations on the given tables, and its sweeps."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tuplesieve.operators import bloom, keys, learned, metrics, negatives, score, train
from tuplesieve.operators.network import TupleNet
from tuplesieve.operators.ranks import checkpointed, ranked, shared_folder, stored
from tuplesieve.plans import sizing
from tuplesieve.sources.io import load

GEO = ["cust_region", "cust_nation", "segment", "cust_name", "supp_region", "supp_nation", "supp_name"]
FLAT = ["priority", "status", "segment", "nation", "brand", "type", "suppkey"]


def customer_geo(spark: SparkSession, sf_dir: str) -> DataFrame:
    c, n, r = (load(spark, sf_dir, t) for t in ("customer", "nation", "region"))
    return c.join(n, F.col("c_nationkey") == F.col("n_nationkey")).join(r, F.col("n_regionkey") == F.col("r_regionkey")).select(F.col("r_name").alias("region"), F.col("n_name").alias("nation"), F.col("c_mktsegment").alias("segment"))


#: Suppliers up to this number, with three names each, are broadcast to the sales; more are joined by key.
FEW = 100_000


def impressions_geo(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seven attributes of a sale: where the customer and the supplier live, who they are, the customer's segment."""
    li, o, c, s, n, r = (load(spark, sf_dir, t) for t in ("lineitem", "orders", "customer", "supplier", "nation", "region"))
    place = n.join(r, F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "n_name", "r_name")
    who = c.join(place, F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", F.col("r_name").alias("cust_region"), F.col("n_name").alias("cust_nation"), F.col("c_mktsegment").alias("segment"), F.col("c_name").alias("cust_name"))
    by = s.join(place, F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", F.col("r_name").alias("supp_region"), F.col("n_name").alias("supp_nation"), F.col("s_name").alias("supp_name"))
    sale = li.select("l_orderkey", "l_suppkey").join(o.select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    by = F.broadcast(by) if s.count() <= FEW else by
    return sale.join(who, F.col("o_custkey") == F.col("c_custkey")).join(by, F.col("l_suppkey") == F.col("s_suppkey")).select(*GEO)


def impressions_flat(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seven independent attributes: a control in which no pair of values is missing."""
    li, o, c, p, n = (load(spark, sf_dir, t) for t in ("lineitem", "orders", "customer", "part", "nation"))
    sale = li.select("l_orderkey", "l_suppkey", "l_partkey").join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(c, F.col("o_custkey") == F.col("c_custkey")).join(n, F.col("c_nationkey") == F.col("n_nationkey")).join(p, F.col("l_partkey") == F.col("p_partkey"))
    return sale.select(F.col("o_orderpriority").alias("priority"), F.col("o_orderstatus").alias("status"), F.col("c_mktsegment").alias("segment"), F.col("n_name").alias("nation"), F.col("p_brand").alias("brand"), F.col("p_type").alias("type"), F.col("l_suppkey").alias("suppkey"))


def page_ids(df: DataFrame, order, rows_per_page: int, name: str = "page", pad: int = 8) -> DataFrame:
    """df with the id of the block of rows_per_page consecutive rows in a total order; zero-padded, so that ids share
    prefixes. Ranks are found in two passes, never by one task."""
    return ranked(df, *order, name="_row").withColumn(name, F.lpad(F.floor(F.col("_row") / rows_per_page).cast("string"), pad, "0")).drop("_row")


def stored_by_page(paged: DataFrame, page_col: str = "page") -> DataFrame:
    """paged as a Parquet table in the order of its pages, so that a filter on the page skips files and row groups."""
    path = f"{shared_folder(paged.sparkSession)}/pages-{uuid.uuid4().hex}"
    paged.repartitionByRange(page_col).sortWithinPartitions(page_col).write.parquet(path)
    return paged.sparkSession.read.parquet(path)


def event_page(spark: SparkSession, sf_dir: str, rows_per_page: int = 100) -> DataFrame:
    paged = page_ids(load(spark, sf_dir, "events").select("event_id", "ts"), ["event_id"], rows_per_page)
    return paged.select(F.date_format("ts", "yyyy-MM-dd").alias("event_date"), "page")


def user_page(spark: SparkSession, sf_dir: str, rows_per_page: int = 100) -> DataFrame:
    return page_ids(load(spark, sf_dir, "events").select("event_id", "user_id"), ["event_id"], rows_per_page).select(F.col("user_id").cast("string").alias("user_id"), "page")


def hour_page(spark: SparkSession, sf_dir: str, rows_per_page: int = 5) -> DataFrame:
    return page_ids(load(spark, sf_dir, "events").select("event_id", "ts"), ["event_id"], rows_per_page).select(F.date_format("ts", "yyyy-MM-dd HH").alias("hour"), "page")


LINE_ORDER = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"]


def supplier_page(spark: SparkSession, sf_dir: str, rows_per_page: int = 50) -> DataFrame:
    return page_ids(load(spark, sf_dir, "lineitem").select(*LINE_ORDER), LINE_ORDER, rows_per_page).select(F.col("l_suppkey").cast("string").alias("suppkey"), "page")


def shipmonth_page(spark: SparkSession, sf_dir: str, rows_per_page: int = 50) -> DataFrame:
    rows = load(spark, sf_dir, "lineitem").select("l_shipdate", *LINE_ORDER)
    return page_ids(rows, ["l_shipdate", *LINE_ORDER], rows_per_page).select(F.date_format("l_shipdate", "yyyy-MM").alias("month"), "page")


def tokens(spark: SparkSession, sf_dir: str, *columns: str) -> DataFrame:
    """Distinct (columns, token): maximal runs of letters, 2 to 12 long, lower-cased."""
    words = F.filter(F.split(F.lower("text"), r"[^\p{L}]+"), lambda t: F.length(t).between(2, 12))
    return load(spark, sf_dir, "documents").select(*[F.col(c).cast("string").alias(c) for c in columns], F.explode(F.array_distinct(words)).alias("token")).distinct()


def order_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    return keys.pairs_of_sets(load(spark, sf_dir, "lineitem"), "l_orderkey", "l_partkey")


def conv_turn(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "conversations").select("role", F.col("turn").cast("string").alias("turn"), F.col("conv_id").cast("string").alias("conv_id"))


def url_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    part = lambda e: F.regexp_extract("url", e, 1)
    return load(spark, sf_dir, "pages").select(part("^(https?)://").alias("scheme"), part("https?://([^/]+)").alias("host"), part("https?://[^/]+/([a-z]+)/").alias("lang"), part(r"\.([a-z]+)(/|$)").alias("tld"), part(r"https?://([a-z]+)\.").alias("subdomain"))


def vector_extremes(spark: SparkSession, sf_dir: str) -> DataFrame:
    at = lambda f: F.array_position("embedding", f("embedding")).cast("string")
    return load(spark, sf_dir, "embeddings").select(F.col("label").cast("string").alias("label"), at(F.array_max).alias("argmax"), at(F.array_min).alias("argmin"))


def label_tuple(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "labels").join(load(spark, sf_dir, "documents").select("doc_id", "lang", "source"), "doc_id").select("lang", "source", F.col("quality").cast("string").alias("quality"), F.col("toxic").cast("string").alias("toxic"))


def with_noise(pairs: DataFrame, share: float, seed: int = 11) -> DataFrame:
    """pairs (two columns) with that share of random combinations of their values added: noise among the keys."""
    a, b = pairs.columns
    n = int(pairs.count() * share)
    return pairs.unionByName(negatives.known_random(pairs, a, b, n, seed).select(a, b)) if n else pairs


def draw_negatives(df: DataFrame, attrs, closed: DataFrame, sampler: str = "matched", n: int = 20_000, seed: int = 1, masks="all") -> dict[str, DataFrame]:
    """Disjoint negatives to train, to tune and to test. sampler: page, pairwise or matched (masks drawn as keys have them)."""
    if sampler == "page":
        return negatives.split(negatives.known_random(df, attrs[0], attrs[1], n, seed))
    if sampler == "pairwise":
        return negatives.split(negatives.pairwise(df, attrs, n, seed))
    weights = {r["mask"]: r["keys"] for r in metrics.closure_size(closed).collect()} if masks == "all" else None
    return negatives.split(negatives.mask_matched(df, attrs, n, seed, masks, weights, closed))


def kept(closed: DataFrame, attrs) -> DataFrame:
    """A closure (mask, attrs, key and more) computed once. Its keys, long and alike, are not stored but made again."""
    if folded := keys.folded_of(closed):
        return folded.kept().unfolded() if folded.scored else closed
    return stored(closed.drop("key")).withColumn("key", keys.tuple_key(attrs, F.col("mask")))


def closed_and_drawn(df: DataFrame, attrs, masks="all", min_spec: int = 1, sampler: str = "matched", n_negatives: int = 20_000, seed: int = 1):
    """What experiments with one closure share: distinct rows, their closure, and negatives, or none if there are none."""
    attrs = list(attrs)
    df = keys.rows_of(df, attrs)
    closed = kept(keys.closure(df, attrs, masks, min_spec, strategy="anchored"), attrs)
    try:
        return df, closed, draw_negatives(df, attrs, closed, sampler, n_negatives, seed, masks)
    except negatives.NoNegatives:
        return df, closed, None


def experiment(df: DataFrame, attrs, names, layouts=(None,), rate: float = 0.01, masks="all", min_spec: int = 1, high_card: float = 500, lam: float | None = None, shifts: str = "profiled", sampler: str = "matched", n_negatives: int = 20_000, most: int = 20_000, epochs: int = 8, dim: int = 8, hidden: int = 32, seed: int = 1, scorer=None, charge_model: bool = True, drawn=None) -> list[dict]:
    """One model, and for each layout an index with it, measured on negatives that neither training nor tuning saw.
    The closure is scored once. drawn: closed_and_drawn() of the same arguments, for several models. Where all values co-occur there are no negatives: the index is classical, its rate null."""
    attrs = list(attrs)
    df, closed, parts = drawn or closed_and_drawn(df, attrs, masks, min_spec, sampler, n_negatives, seed)
    if parts is None:
        n, size = closed.count(), sizing.choose_layout(rate, 0.0, 0.0, force="classical")
        whole = learned.LearnedIndex(tuple(attrs), size, None, n, None, bloom.build(closed, "key", learned.bloom_plan(n, rate, 1)))
        return [learned.report(whole, name, closed.limit(0), closed) for name in names]
    if scorer is None:
        taught = train.examples(closed, parts["train"], attrs, most)
        net = TupleNet(train.slots_of(df, attrs, high_card, taught=taught[:2]), dim, hidden, seed=seed)
        scorer = score.NetScorer(tuple(attrs), train.fit_arrays(net, *taught, epochs, lam=lam, mode=shifts))
    scorer = scorer.prepared(df.withColumn("mask", F.lit(0)))
    scored, tune, test = kept(scorer.score(closed), attrs), parts["tune"], checkpointed(scorer.score(parts["test"]))
    out = []
    for name, layout in zip(names, layouts, strict=True):
        index = learned.build(scored, tune, scorer, rate, attrs, "plain" if layout == "plain" else "clipped", layout, charge_model)
        out.append(learned.report(index, name, test, scored))
    return out


def evaluate(df: DataFrame, attrs, name: str, layout: str | None = None, **how) -> dict:
    """experiment() of one layout."""
    return experiment(df, attrs, [name], [layout], **how)[0]
