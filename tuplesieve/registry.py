"""The engine's queries and, where SQL can express them, their DuckDB oracles."""

from __future__ import annotations

import uuid

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tuplesieve.functions import hashing
from tuplesieve.operators import bloom, exact, keys, learned, metrics, negatives, pruning, robust, score, sweep, train
from tuplesieve.operators import workloads as W
from tuplesieve.operators.bloom import BloomPlan
from tuplesieve.operators.network import TupleNet, columns_of, sigmoid
from tuplesieve.operators.ranks import checkpointed, shared_folder, stored
from tuplesieve.plans import sizing, threshold
from tuplesieve.plans.spec import Eq, In, IndexSpec
from tuplesieve.sources.io import load, write_with_filters
from tuplesieve.streaming import filters as streaming

RATE = 0.01
GEO3 = ["region", "nation", "segment"]
GEO4 = ["cust_region", "cust_nation", "segment", "supp_region"]
_Q: dict = {}
_O: dict = {}


def query(sql: str | None = None):
    def put(f):
        _Q[f.__name__] = f
        if sql:
            _O[f.__name__] = sql
        return f

    return put


def queries() -> dict:
    return _Q


def oracle_sql() -> dict:
    return _O


# --- SQL shared by oracles

CUSTOMER_GEO = "geo AS (SELECT r_name AS region, n_name AS nation, c_mktsegment AS segment FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"
SALES = """sales AS (SELECT cr.r_name AS cust_region, cn.n_name AS cust_nation, c_mktsegment AS segment, c_name AS cust_name, sr.r_name AS supp_region, sn.n_name AS supp_nation, s_name AS supp_name
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation cn ON c_nationkey = cn.n_nationkey JOIN region cr ON cn.n_regionkey = cr.r_regionkey
  JOIN supplier ON l_suppkey = s_suppkey JOIN nation sn ON s_nationkey = sn.n_nationkey JOIN region sr ON sn.n_regionkey = sr.r_regionkey)"""


def code(value: str, attrs: list[str], mask: str = "mask") -> str:
    """SQL of one slot's key part."""
    bit = len(attrs) - 1 - attrs.index(value)
    return f"CASE WHEN ({mask} >> {bit}) & 1 = 1 THEN '*' WHEN {value} IS NULL THEN '~' ELSE 'v' || strlen({value}) || ':' || {value} END"


def closure_sql(table: str, attrs: list[str]) -> str:
    k = len(attrs)
    names = ", ".join(attrs)
    return f"closed AS (SELECT grouping({names})::INT AS mask, {names} FROM {table} GROUP BY CUBE ({names}) HAVING grouping({names}) < {(1 << k) - 1}), keyed AS (SELECT mask, {names}, {' || '.join(code(a, attrs) for a in attrs)} AS key FROM closed)"


def digits(key: str, first: int, seed: int = 0) -> str:
    return f"('0x' || substr(md5('{seed}|' || {key}), {first}, 15))::BIGINT"


def flat_positions(key: str, m: str, h: int, seed: int = 0) -> str:
    return f"unnest(list_transform(range({h}), lambda i: ({digits(key, 1, seed)} % {m} + i * (1 + {digits(key, 16, seed)} % ({m} - 1))) % {m}))"


def picked(seed: int, tag: str, i: str, n: str) -> str:
    return f"(('0x' || substr(md5('{seed}:{tag}:' || {i}), 1, 15))::BIGINT % {n})"


BITS_7 = "ceil(-7 * n / ln(1 - pow(0.01, 1.0 / 7)))::BIGINT"


# --- closures and keys


@query(f"WITH {SALES}, {closure_sql('sales', GEO4)} SELECT mask, count(*)::BIGINT AS keys FROM keyed GROUP BY mask")
def closure_size_by_mask(spark, d):
    return metrics.closure_size(keys.closure(W.impressions_geo(spark, d), GEO4))


_O["closure_lattice_by_mask"] = _O["closure_expand_by_mask"] = _O["closure_size_by_mask"]


@query(_O["closure_size_by_mask"].replace("FROM keyed", "FROM keyed WHERE mask IN (0, 3, 5, 12)"))
def closure_sets_by_mask(spark, d):
    """Only the masks of a registered workload."""
    return metrics.closure_size(keys.closure(W.impressions_geo(spark, d), GEO4, masks=(0, 3, 5, 12), strategy="sets"))


@query(_O["closure_lattice_by_mask"])
def closure_lattice_by_mask(spark, d):
    return metrics.closure_size(keys.closure(W.impressions_geo(spark, d), GEO4, strategy="lattice"))


@query(_O["closure_expand_by_mask"])
def closure_expand_by_mask(spark, d):
    return metrics.closure_size(keys.closure(W.impressions_geo(spark, d), GEO4, strategy="expand"))


@query(f"WITH {CUSTOMER_GEO}, closed AS (SELECT grouping(region, nation, segment)::INT AS mask, region, nation, segment FROM geo GROUP BY ROLLUP (region, nation, segment) HAVING grouping(region, nation, segment) < 7) SELECT mask, {' || '.join(code(a, GEO3) for a in GEO3)} AS key FROM closed")
def closure_rollup_keys(spark, d):
    return keys.closure(W.customer_geo(spark, d), GEO3, strategy="rollup").select("mask", "key")


ORDERS = ["status", "priority", "year"]


@query("WITH o AS (SELECT CASE WHEN o_orderkey % 97 = 0 THEN NULL ELSE o_orderstatus END AS status, o_orderpriority AS priority, year(o_orderdate)::VARCHAR AS year FROM orders), " + closure_sql("o", ORDERS) + " SELECT mask, key FROM keyed")
def closure_keys_orders(spark, d):
    o = load(spark, d, "orders")
    rows = o.select(F.when(F.col("o_orderkey") % 97 != 0, F.col("o_orderstatus")).alias("status"), F.col("o_orderpriority").alias("priority"), F.year("o_orderdate").alias("year"))
    return keys.closure(rows, ORDERS).select("mask", "key")


@query()
def closure_size_estimated(spark, d):
    return keys.estimate(W.impressions_geo(spark, d), GEO4)


@query("WITH p AS (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) SELECT count(*)::BIGINT AS pairs, count(DISTINCT l_orderkey)::BIGINT AS sets, count(DISTINCT l_partkey)::BIGINT AS items FROM p")
def monolithic_pairs(spark, d):
    return W.order_part(spark, d).agg(F.count("*").alias("pairs"), F.count_distinct("set_id").alias("sets"), F.count_distinct("item").alias("items"))


TOKENS = r"list_distinct(list_filter(regexp_split_to_array(lower(text), '[^\p{L}]+'), lambda t: length(t) BETWEEN 2 AND 12))"


@query(f"WITH t AS (SELECT lang, unnest({TOKENS}) AS token FROM documents), d AS (SELECT DISTINCT * FROM t) SELECT lang, count(*)::BIGINT AS tokens, sum(length(token))::BIGINT AS letters FROM d GROUP BY lang")
def lang_token_sizes(spark, d):
    return W.tokens(spark, d, "lang").groupBy("lang").agg(F.count("*").alias("tokens"), F.sum(F.length("token")).cast("long").alias("letters"))


@query(f"WITH {SALES}, {closure_sql('sales', GEO4)} SELECT mask, count(*)::BIGINT AS keys FROM keyed GROUP BY mask ORDER BY keys DESC, mask LIMIT 5")
def top_masks_by_size(spark, d):
    return metrics.top_masks(closure_size_by_mask(spark, d), "keys", 5)


@query(f"WITH {SALES}, {closure_sql('sales', W.GEO)} SELECT mask, count(*)::BIGINT AS keys FROM keyed GROUP BY mask")
def closure_size_all_attributes(spark, d):
    return keys.closure_counts(W.impressions_geo(spark, d), W.GEO)


@query(f"""WITH {SALES}, {closure_sql('sales', W.GEO)}, sizes AS (SELECT mask, count(*) AS keys FROM keyed GROUP BY mask), subsets AS (SELECT s AS subset FROM range(128) t(s) WHERE bit_count(s) >= 2),
counted AS (SELECT subset, sum(keys) AS n FROM subsets JOIN sizes ON (127 - mask) & ~subset = 0 GROUP BY subset)
SELECT subset::INT AS subset, bit_count(subset)::INT AS k, n::BIGINT AS keys, {BITS_7} AS classical_bits FROM counted""")
def subset_closure_bits(spark, d):
    """Keys and classical bits of every subset of two or more of the seven attributes (bit 6 is the first), from one closure."""
    sizes = closure_size_all_attributes(spark, d)
    subsets = spark.range(1 << len(W.GEO)).select(F.col("id").cast("int").alias("subset")).filter(F.bit_count("subset") >= 2)
    rows = subsets.join(F.broadcast(sizes), (F.lit(127) - F.col("mask")).bitwiseAND(F.bitwise_not("subset")) == 0).groupBy("subset").agg(F.sum("keys").alias("keys"))
    # 120 rows: one for each subset.
    return spark.createDataFrame([(r["subset"], r["subset"].bit_count(), r["keys"], sizing.classical(r["keys"], RATE).m) for r in rows.collect()], "subset int, k int, keys long, classical_bits long")


# --- classical filters


@query(f"SELECT n_name AS key, i, ({digits('n_name', 1)} % 9593 + i * (1 + {digits('n_name', 16)} % 9592)) % 9593 AS pos FROM nation, range(7) t(i)")
def hash_positions(spark, d):
    return load(spark, d, "nation").select(F.col("n_name").alias("key"), F.posexplode(hashing.positions(F.col("n_name"), 9593, 7, "md5")).alias("i", "pos")).withColumn("i", F.col("i").cast("long"))


def _geo_filter(spark, d, family="md5", layout="flat"):
    closed = keys.closure(W.customer_geo(spark, d), GEO3)
    return closed, bloom.build(closed, "key", BloomPlan.of(closed.count(), RATE, layout, family))


FILTER = f"{CUSTOMER_GEO}, {closure_sql('geo', GEO3)}, size AS (SELECT {BITS_7} AS m FROM (SELECT count(*) AS n FROM keyed)), bits AS (SELECT DISTINCT {flat_positions('key', 'm', 7)} AS pos FROM keyed, size)"


@query(f"WITH {FILTER} SELECT count(*)::BIGINT AS set_bits, any_value(m) AS bits, round(count(*) / any_value(m)::DOUBLE, 6) AS fill FROM bits, size")
def bloom_fill(spark, d):
    _, table = _geo_filter(spark, d)
    return bloom.fill(table).select("set_bits", "bits", F.round("fill", 6).alias("fill"))


@query(f"WITH {CUSTOMER_GEO}, {closure_sql('geo', GEO3)} SELECT mask, count(*)::BIGINT AS keys, 0::BIGINT AS false_negatives FROM keyed GROUP BY mask")
def bloom_no_false_negatives(spark, d):
    closed, table = _geo_filter(spark, d)
    return metrics.false_negatives(bloom.probe(closed, "key", table), by=("mask",))


@query(_O["bloom_no_false_negatives"])
def blocked_no_false_negatives(spark, d):
    closed = keys.closure(W.customer_geo(spark, d), GEO3)
    table = bloom.build_from_rows(W.customer_geo(spark, d), GEO3, BloomPlan.of(closed.count(), RATE))
    return metrics.false_negatives(bloom.probe(closed, "key", table, strategy="shuffle"), by=("mask",))


NEGATIVES = f"""vals AS (SELECT 0 AS a, region AS v FROM geo UNION SELECT 1, nation FROM geo UNION SELECT 2, segment FROM geo),
dict AS (SELECT a, v, row_number() OVER (PARTITION BY a ORDER BY v) - 1 AS r, count(*) OVER (PARTITION BY a) AS n FROM vals),
seen AS (SELECT DISTINCT 0 AS x, 1 AS y, region AS va, nation AS vb FROM geo UNION ALL SELECT DISTINCT 0, 2, region, segment FROM geo UNION ALL SELECT DISTINCT 1, 2, nation, segment FROM geo),
sizes AS (SELECT a, max(n) AS n FROM dict GROUP BY a),
open AS (SELECT p.x, p.y, row_number() OVER (ORDER BY p.x, p.y) - 1 AS pair FROM (SELECT x, y, count(*) AS c FROM seen GROUP BY x, y) p JOIN sizes s ON s.a = p.x JOIN sizes t ON t.a = p.y WHERE c < s.n * t.n),
drawn AS (SELECT q AS query_id, {picked(1, 'pair', 'q', '(SELECT count(*) FROM open)')} AS pair FROM range(20000) r(q)),
full_draw AS (SELECT query_id, x, y, a.v AS va, b.v AS vb FROM drawn JOIN open USING (pair) JOIN sizes s ON s.a = x JOIN sizes t ON t.a = y
  JOIN dict a ON a.a = x AND a.r = {picked(1, 'left', 'query_id', 's.n')} JOIN dict b ON b.a = y AND b.r = {picked(1, 'right', 'query_id', 't.n')}),
negative AS (SELECT query_id, 7 - (4 >> x) - (4 >> y) AS mask, CASE WHEN x = 0 THEN va END AS region, CASE WHEN x = 1 THEN va WHEN y = 1 THEN vb END AS nation, CASE WHEN y = 2 THEN vb END AS segment
  FROM full_draw f WHERE NOT EXISTS (SELECT 1 FROM seen s WHERE s.x = f.x AND s.y = f.y AND s.va = f.va AND s.vb = f.vb)),
asked AS (SELECT *, {' || '.join(code(a, GEO3) for a in GEO3)} AS key FROM negative)"""


@query(f"WITH {CUSTOMER_GEO}, {NEGATIVES} SELECT query_id, mask::INT AS mask, region, nation, segment, key FROM asked")
def negatives_pairwise(spark, d):
    return negatives.pairwise(W.customer_geo(spark, d), GEO3, 20_000, 1)


@query(f"WITH {FILTER}, {NEGATIVES}, probes AS (SELECT query_id, {flat_positions('key', 'm', 7)} AS pos FROM asked, size), hits AS (SELECT query_id, count(*) = 7 AS maybe FROM (SELECT DISTINCT query_id, pos FROM probes) p JOIN bits USING (pos) GROUP BY query_id), lens AS (SELECT query_id, count(DISTINCT pos) AS k FROM probes GROUP BY query_id), got AS (SELECT query_id, count(*) AS k FROM (SELECT DISTINCT query_id, pos FROM probes) p JOIN bits USING (pos) GROUP BY query_id) SELECT count(*)::BIGINT AS queries, count(*) FILTER (WHERE got.k = lens.k)::BIGINT AS false_positives FROM lens LEFT JOIN got USING (query_id)")
def bloom_probe_fpr(spark, d):
    _, table = _geo_filter(spark, d)
    asked = negatives.pairwise(W.customer_geo(spark, d), GEO3, 20_000, 1)
    return metrics.fpr(bloom.probe(asked, "key", table)).select("queries", "false_positives")


_O["bloom_probe_fpr_exploded"] = _O["bloom_probe_fpr"]


@query(_O["bloom_probe_fpr"])
def bloom_probe_fpr_exploded(spark, d):
    _, table = _geo_filter(spark, d)
    asked = negatives.pairwise(W.customer_geo(spark, d), GEO3, 20_000, 1)
    return metrics.fpr(bloom.probe(asked, "key", table, strategy="explode")).select("queries", "false_positives")


#: Negatives under the masks of keys: every mask that specifies the pair is alike likely; other slots from a row.
MATCHED = f"""{NEGATIVES}, row_ AS (SELECT *, row_number() OVER (ORDER BY region, nation, segment) - 1 AS r, count(*) OVER () AS n FROM (SELECT DISTINCT * FROM geo)),
kept AS (SELECT *, CASE WHEN {picked(1, 'mask', 'query_id', '2')} = 0 THEN 0 ELSE 7 - (4 >> x) - (4 >> y) END AS mask FROM full_draw f
  WHERE NOT EXISTS (SELECT 1 FROM seen s WHERE s.x = f.x AND s.y = f.y AND s.va = f.va AND s.vb = f.vb)),
other AS (SELECT k.*, row_.* EXCLUDE (r, n) FROM kept k JOIN row_ ON row_.r = {picked(1, 'row', 'query_id', '(SELECT any_value(n) FROM row_)')}),
matched AS (SELECT query_id, mask, CASE WHEN (mask >> 2) & 1 = 1 THEN NULL WHEN x = 0 THEN va ELSE region END AS region,
  CASE WHEN (mask >> 1) & 1 = 1 THEN NULL WHEN x = 1 THEN va WHEN y = 1 THEN vb ELSE nation END AS nation, CASE WHEN mask & 1 = 1 THEN NULL WHEN y = 2 THEN vb ELSE segment END AS segment FROM other),
matched_key AS (SELECT *, {' || '.join(code(a, GEO3) for a in GEO3)} AS key FROM matched)"""


@query(f"WITH {FILTER}, {MATCHED}, probes AS (SELECT query_id, mask, {flat_positions('key', 'm', 7)} AS pos FROM matched_key, size), hits AS (SELECT query_id, any_value(mask) AS mask, count(bits.pos) = 7 AS maybe FROM (SELECT DISTINCT query_id, mask, pos FROM probes) p LEFT JOIN bits USING (pos) GROUP BY query_id) SELECT mask::INT AS mask, (3 - bit_count(mask::INT))::INT AS specified, count(*)::BIGINT AS queries, sum(maybe::INT)::BIGINT AS false_positives FROM hits GROUP BY mask")
def fpr_by_mask(spark, d):
    _, table = _geo_filter(spark, d)
    asked = negatives.mask_matched(W.customer_geo(spark, d), GEO3, 20_000, 1)
    return metrics.fpr_by_mask(bloom.probe(asked, "key", table), 3).select("mask", "specified", "queries", "false_positives")


@query("WITH p AS (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem), s AS (SELECT l_orderkey, count(*) AS n FROM p GROUP BY l_orderkey), t AS (SELECT count(*) AS n FROM p) SELECT (SELECT sum(greatest(8, ceil(-n * ln(0.01) / (ln(2) * ln(2)))))::BIGINT FROM s) AS per_set_bits, (SELECT ceil(-7 * n / ln(1 - pow(0.01, 1.0 / 7)))::BIGINT FROM t) AS monolithic_bits")
def per_set_vs_monolithic(spark, d):
    pairs = W.order_part(spark, d)
    grouped = bloom.build_grouped(pairs, "set_id", "item", RATE).select("set_id", "m").distinct().agg(F.sum("m").cast("long").alias("per_set_bits"))
    return grouped.withColumn("monolithic_bits", F.lit(sizing.classical(pairs.count(), RATE).m).cast("long"))


@query("WITH p AS (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) SELECT count(*)::BIGINT AS keys, 0::BIGINT AS false_negatives FROM p")
def per_set_no_false_negatives(spark, d):
    pairs = W.order_part(spark, d)
    return metrics.false_negatives(bloom.probe_grouped(pairs, bloom.build_grouped(pairs, "set_id", "item", RATE), "set_id", "item"))


UNION_SQL = f"""WITH a AS (SELECT DISTINCT {flat_positions('c_name', '30000', 5)} AS pos FROM customer WHERE c_custkey % 3 < 2), b AS (SELECT DISTINCT {flat_positions('c_name', '30000', 5)} AS pos FROM customer WHERE c_custkey % 3 > 0)
SELECT (SELECT count(*) FROM (SELECT pos FROM a UNION SELECT pos FROM b))::BIGINT AS union_bits, (SELECT count(*) FROM (SELECT pos FROM a INTERSECT SELECT pos FROM b))::BIGINT AS intersect_bits"""


@query(UNION_SQL)
def bloom_union_intersect(spark, d):
    plan = BloomPlan(1000, 30_000, 5, "flat", "md5")
    c = load(spark, d, "customer")
    a, b = bloom.build(c.filter("c_custkey % 3 < 2"), "c_name", plan), bloom.build(c.filter("c_custkey % 3 > 0"), "c_name", plan)
    bits = lambda t, name: bloom.fill(t).select(F.col("set_bits").alias(name))
    return bits(bloom.union(a, b), "union_bits").join(bits(bloom.intersect(a, b), "intersect_bits"), F.lit(True))


@query(f"WITH {CUSTOMER_GEO}, {closure_sql('geo', GEO3)}, {NEGATIVES} SELECT query_id, key, key IN (SELECT key FROM keyed) AS member FROM asked UNION ALL SELECT -1, key, true FROM keyed")
def exact_member(spark, d):
    """Negatives and keys, the latter as query -1."""
    geo = W.customer_geo(spark, d)
    closed = keys.closure(geo, GEO3)
    both = negatives.pairwise(geo, GEO3, 20_000, 1).select("query_id", "key").unionByName(closed.select(F.lit(-1).cast("long").alias("query_id"), "key"))
    return exact.member(both, closed).select("query_id", "key", "member")


# --- sizes and cutoffs

#: A classifier measured on a given table: lines worth 40 000 or more net of their discount, guessed from the gross price.
CUTS, GRID_R = [20_000, 40_000, 41_000, 42_000, 43_000, 50_000, 80_000], [0.01, 0.001]
LN_A = "(-(ln(2) * ln(2)))"
GRID = f"""guess AS (SELECT l_returnflag AS flag, l_extendedprice >= c AS yes, l_extendedprice * (1 - l_discount) >= 40000 AS y, c FROM lineitem, (SELECT unnest({CUTS}::DOUBLE[]) AS c)),
measured AS (SELECT (count(*) FILTER (WHERE y AND yes) + 0.5::DOUBLE) / (count(*) FILTER (WHERE y) + 1::DOUBLE) AS t, (count(*) FILTER (WHERE NOT y AND yes) + 0.5::DOUBLE) / (count(*) FILTER (WHERE NOT y) + 1::DOUBLE) AS f FROM guess GROUP BY flag, c),
grid AS (SELECT t AS tpr, f AS fpr, r AS rate FROM measured, (SELECT unnest({GRID_R}::DOUBLE[]) AS r))"""
KL = "(tpr * ln(tpr / fpr) + (1 - tpr) * ln((1 - tpr) / (1 - fpr)))"


def _grid(spark, d, columns, f):
    """f over the smoothed rates of the measured classifier, for each return flag, cutoff and rate asked for."""
    worth = F.col("l_extendedprice") * (1 - F.col("l_discount")) >= 40_000
    yes = [F.count(F.when(y & (F.col("l_extendedprice") >= c), 1)).alias(f"{name}{i}") for i, c in enumerate(CUTS) for name, y in (("tp", worth), ("fp", ~worth))]
    lines = load(spark, d, "lineitem").groupBy("l_returnflag").agg(F.count(F.when(worth, 1)).alias("p"), F.count(F.when(~worth, 1)).alias("n"), *yes)
    # A row for each return flag.
    rates = [((r[f"tp{i}"] + 0.5) / (r["p"] + 1), (r[f"fp{i}"] + 0.5) / (r["n"] + 1)) for r in lines.collect() for i in range(len(CUTS))]
    rows = [tuple(float(x) if isinstance(x, (int, float)) and not isinstance(x, bool) else x for x in (t, p, r, *f(t, p, r))) for t, p in rates for r in GRID_R]
    return spark.createDataFrame(rows, "tpr double, fpr double, rate double, " + columns)


@query(f"SELECT n, h, ceil(-h * n / ln(1 - pow(0.01, 1.0 / h)))::BIGINT AS m, round(ln(0.01) / {LN_A}, 6) AS ideal FROM (SELECT count(*)::INT AS n FROM lineitem GROUP BY year(l_shipdate)), (SELECT 7 AS h)")
def sizing_curve(spark, d):
    """Sizes of one filter for the lines of each ship year."""
    counts = load(spark, d, "lineitem").groupBy(F.year("l_shipdate")).agg(F.count("*").alias("n")).collect()
    sizes = [sizing.classical(r["n"], RATE) for r in counts]
    return spark.createDataFrame([(s.n, s.h, s.m, round(sizing.ideal_bits(RATE), 6)) for s in sizes], "n int, h int, m long, ideal double")


@query(f"WITH {GRID} SELECT tpr, fpr, rate, round({KL}, 6) AS kl FROM grid")
def kl_grid(spark, d):
    return _grid(spark, d, "kl double", lambda t, p, r: (round(sizing.kl(t, p), 6),))


@query(f"""WITH {GRID}, b AS (SELECT *, (1 - tpr) * ln(fpr * (1 - tpr) / ((1 - fpr) * tpr)) / {LN_A} AS b2 FROM grid),
s AS (SELECT *, ln(rate) / {LN_A} + b2 - ln(fpr + (1 - fpr) * exp({LN_A} * b2 / (1 - tpr))) / {LN_A} AS bits FROM b)
SELECT tpr, fpr, rate, round(b2, 6) AS backup_bits, round(bits, 6) AS bits, round(exp({LN_A} * (bits - b2)) * (fpr + (1 - fpr) * exp({LN_A} * b2 / (1 - tpr))), 9) AS overall FROM s""")
def sandwich_curve(spark, d):
    """Backup and total bits of the sandwich, and the rate that they give: the one asked for."""

    def row(t, p, r):
        backup, bits = sizing.sandwich_backup_bits(t, p), sizing.sandwich_bits(r, t, p)
        return round(backup, 6), round(bits, 6), round(sizing.sandwich_rate(bits, backup, t, p), 9)

    return _grid(spark, d, "backup_bits double, bits double, overall double", row)


@query(f"WITH {GRID} SELECT tpr, fpr, rate, round((1 - tpr) * ln((rate - fpr) / (1 - fpr)) / {LN_A}, 6) AS bits, round(fpr + (1 - fpr) * 0.01, 6) AS overall, round(fpr + 0.01, 6) AS approximate FROM grid WHERE fpr < rate")
def plain_curve(spark, d):
    out = _grid(spark, d, "bits double, overall double, approximate double", lambda t, p, r: (round(sizing.plain_bits(r, t, p), 6), round(sizing.plain_rate(p, 0.01), 6), round(sizing.plain_rate_approx(p, 0.01), 6)))
    return out.filter("fpr < rate")


@query(f"WITH {GRID} SELECT tpr, fpr, rate, CASE WHEN tpr <= fpr THEN 'classical' WHEN rate < fpr / tpr THEN 'sandwich' WHEN fpr < rate THEN 'plain' ELSE 'classical' END AS layout FROM grid")
def layout_grid(spark, d):
    return _grid(spark, d, "layout string", lambda t, p, r: (sizing.layout_of(r, t, p),))


@query(f"WITH {GRID} SELECT tpr, fpr, rate, 100000 * {KL} / -{LN_A} > 100000 AS pays FROM grid")
def breakeven_grid(spark, d):
    return _grid(spark, d, "pays boolean", lambda t, p, r: (metrics.breakeven(100_000, sizing.kl(t, p), 100_000),))


@query("WITH z AS (SELECT c_acctbal / 1000::DOUBLE AS z FROM customer), l AS (SELECT unnest([0.1, 0.3, 0.5]::DOUBLE[]) AS lam), s AS (SELECT z::DOUBLE AS z, lam, greatest(0, ln((1 - lam) / lam) - z) AS shift FROM z, l) SELECT z, lam, round(shift, 6) AS shift, round(ln(1 + exp(-(z + shift))) + lam * shift, 6) AS loss FROM s")
def shift_profile(spark, d):
    """Best shifts and losses of positives whose logits are the customers' balances in thousands."""

    def run(parts):
        for pdf in parts:
            z = pdf["z"].to_numpy()
            for lam in (0.1, 0.3, 0.5):
                yield pd.DataFrame({"z": z, "lam": lam, "shift": [round(float(s), 6) for s in robust.best_shift(z, lam)], "loss": [round(float(c), 6) for c in robust.profiled_loss(z, lam)]})

    return load(spark, d, "customer").select((F.col("c_acctbal") / 1000).alias("z")).mapInPandas(run, "z double, lam double, shift double, loss double")


@query(f"""WITH {GRID}, b AS (SELECT tpr, fpr, rate, ln(rate) / {LN_A} AS classical, (ln(rate) + {KL}) / {LN_A} AS sandwich, CASE WHEN fpr < rate THEN (1 - tpr) * ln((rate - fpr) / (1 - fpr)) / {LN_A} END AS plain FROM grid)
SELECT tpr, fpr, rate, round(100000 * classical / 100000, 6) AS classical_per_key, round(1 - sandwich / classical, 6) AS reduction, round(sandwich / plain - 1, 6) AS sandwich_gain FROM b""")
def gain_grid(spark, d):
    """Bits per key, the sandwich's saving over the classical filter, and what its front filter changes (null without a plain layout)."""
    n = 100_000

    def row(t, p, r):
        whole, sandwich, plain = n * sizing.ideal_bits(r), n * sizing.sandwich_bits(r, t, p), n * sizing.plain_bits(r, t, p)
        return round(metrics.bits_per_key(whole, n), 6), round(metrics.space_reduction(sandwich, whole), 6), None if np.isinf(plain) else round(metrics.ablation(sandwich, plain), 6)

    return _grid(spark, d, "classical_per_key double, reduction double, sandwich_gain double", row)


# --- structure and negatives


@query(f"WITH {SALES} " + " UNION ALL ".join(f"SELECT '{a}' AS a, '{b}' AS b, (SELECT count(*) FROM (SELECT DISTINCT {a}, {b} FROM sales))::BIGINT AS observed, (count(DISTINCT {a}) * count(DISTINCT {b}))::BIGINT AS possible, round((SELECT count(*) FROM (SELECT DISTINCT {a}, {b} FROM sales)) / (count(DISTINCT {a}) * count(DISTINCT {b}))::DOUBLE, 6) AS density FROM sales" for i, a in enumerate(W.GEO) for b in W.GEO[i + 1 :]))
def pair_density(spark, d):
    return metrics.pair_density(W.impressions_geo(spark, d), W.GEO).withColumn("density", F.round("density", 6))


@query("WITH e AS (SELECT o_orderpriority AS priority, o_orderstatus AS status, c_mktsegment AS segment FROM orders JOIN customer ON o_custkey = c_custkey) " + " UNION ALL ".join(f"SELECT '{a}' AS a, '{b}' AS b, (SELECT count(*) FROM (SELECT DISTINCT {a}, {b} FROM e))::BIGINT AS observed, (count(DISTINCT {a}) * count(DISTINCT {b}))::BIGINT AS possible FROM e" for a, b in [("priority", "status"), ("priority", "segment"), ("status", "segment")]))
def control_pair_density(spark, d):
    return metrics.pair_density(W.impressions_flat(spark, d).select("priority", "status", "segment"), ["priority", "status", "segment"]).select("a", "b", "observed", "possible")


FLAT = """flat AS (SELECT o_orderpriority AS priority, o_orderstatus AS status, c_mktsegment AS segment, n_name AS nation, p_brand AS brand, p_type AS type, l_suppkey::VARCHAR AS suppkey
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN part ON l_partkey = p_partkey)"""


@query(f"WITH {FLAT} " + " UNION ALL ".join(f"SELECT '{a}' AS a, '{b}' AS b, (SELECT count(*) FROM (SELECT DISTINCT {a}, {b} FROM flat))::BIGINT AS observed, (count(DISTINCT {a}) * count(DISTINCT {b}))::BIGINT AS possible FROM flat" for i, a in enumerate(W.FLAT) for b in W.FLAT[i + 1 :]))
def control_pair_density_all(spark, d):
    return metrics.pair_density(W.impressions_flat(spark, d), W.FLAT).select("a", "b", "observed", "possible")


@query(f"WITH {SALES} " + " UNION ALL ".join(f"SELECT '{a}' AS attr, count(DISTINCT {a})::BIGINT AS n, CASE WHEN count(DISTINCT {a}) > 500 THEN 'gru' ELSE 'lookup' END AS encoder FROM sales" for a in W.GEO))
def encoder_choice(spark, d):
    counts = train.distinct_counts(W.impressions_geo(spark, d), W.GEO)
    kinds = train.choose(counts)
    return spark.createDataFrame([(a, counts[a], kinds[a]) for a in W.GEO], "attr string, n long, encoder string")


_DISTINCT = ", ".join(f"count(DISTINCT {a}) AS n{i}, (SELECT count(*) FROM (SELECT DISTINCT unnest(string_split({a}, '')) AS c FROM sales) WHERE c <> '') AS c{i}" for i, a in enumerate(W.GEO))
#: Parameters of a slot with 8-vectors before 32 hidden units: a row for each value and the wildcard, or the wildcard's row and a recurrent network over 8-vectors of characters (two more for padding and unknown ones).
_LOOKUP, _GRU = "(n{i} + 1) * 8 + 256", "8 + 256 + (c{i} + 2) * 8 + 192 + 192 + 24"
_NETS = {"all lookup": "0 = 0", "all recurrent": "n{i} <= 0", "by cardinality": "n{i} <= 500"}
_PARAMETERS = " UNION ALL ".join(f"SELECT '{name}' AS encoders, ({' + '.join(f'CASE WHEN {rule.format(i=i)} THEN {_LOOKUP.format(i=i)} ELSE {_GRU.format(i=i)} END' for i in range(7))} + 32 + 32 + 1)::BIGINT AS parameters FROM s" for name, rule in _NETS.items())


@query(f"WITH {SALES}, s AS (SELECT {_DISTINCT} FROM sales), p AS ({_PARAMETERS}) SELECT encoders, parameters, 32 * parameters AS model_bits FROM p")
def model_bits_by_encoder(spark, d):
    """Size of the network over the seven sales attributes: direct vectors only, recurrent encoders only, and by cardinality."""
    geo = W.impressions_geo(spark, d)
    counts = train.distinct_counts(geo, W.GEO)
    nets = {name: TupleNet(train.slots_of(geo, W.GEO, cut, counts), 8, 32) for name, cut in (("all lookup", float("inf")), ("all recurrent", 0), ("by cardinality", 500))}
    return spark.createDataFrame([(n, net.parameters, metrics.model_bits(net.parameters)) for n, net in nets.items()], "encoders string, parameters long, model_bits long")


PAGED = "paged AS (SELECT strftime(ts, '%Y-%m-%d') AS event_date, lpad(((row_number() OVER (ORDER BY event_id) - 1) // 100)::VARCHAR, 8, '0') AS page FROM events)"


@query("SELECT event_id, lpad(((row_number() OVER (ORDER BY event_id) - 1) // 100)::VARCHAR, 8, '0') AS page FROM events")
def page_ids(spark, d):
    return W.page_ids(load(spark, d, "events").select("event_id"), ["event_id"], 100)


@query(f"WITH {PAGED} SELECT DISTINCT event_date, page FROM paged")
def value_page_pairs(spark, d):
    return W.event_page(spark, d).distinct()


@query("WITH r AS (SELECT l_shipdate, row_number() OVER (ORDER BY l_shipdate, l_orderkey, l_linenumber, l_partkey, l_suppkey) - 1 AS i FROM lineitem) SELECT DISTINCT strftime(l_shipdate, '%Y-%m') AS month, lpad((i // 50)::VARCHAR, 8, '0') AS page FROM r")
def clustered_pages(spark, d):
    return W.shipmonth_page(spark, d).distinct()


def _paged(name: str, value: str, table: str, order: str, rows: int) -> str:
    return f"SELECT '{name}' AS relation, count(*)::BIGINT AS pairs FROM (SELECT DISTINCT v, i // {rows} AS page FROM (SELECT {value} AS v, row_number() OVER (ORDER BY {order}) - 1 AS i FROM {table}))"


@query(" UNION ALL ".join([_paged("user", "user_id", "events", "event_id", 100), _paged("hour", "strftime(ts, '%Y-%m-%d %H')", "events", "event_id", 5), _paged("supplier", "l_suppkey", "lineitem", ", ".join(W.LINE_ORDER), 50)]))
def page_relation_sizes(spark, d):
    made = {"user": W.user_page, "hour": W.hour_page, "supplier": W.supplier_page}
    sizes = [f(spark, d).distinct().agg(F.count("*").alias("pairs")).select(F.lit(n).alias("relation"), "pairs") for n, f in made.items()]
    return sizes[0].unionByName(sizes[1]).unionByName(sizes[2])


PAGE_NEGATIVES = f"""pos AS (SELECT DISTINCT event_date, page FROM paged),
dv AS (SELECT event_date, row_number() OVER (ORDER BY event_date) - 1 AS r, count(*) OVER () AS n FROM (SELECT DISTINCT event_date FROM pos)),
dp AS (SELECT page, row_number() OVER (ORDER BY page) - 1 AS r, count(*) OVER () AS n FROM (SELECT DISTINCT page FROM pos)),
draw AS (SELECT q AS query_id, {picked(1, 'value', 'q', '(SELECT any_value(n) FROM dv)')} AS a, {picked(1, 'page', 'q', '(SELECT any_value(n) FROM dp)')} AS b FROM range(20000) t(q)),
neg AS (SELECT query_id, event_date, page FROM draw JOIN dv ON dv.r = a JOIN dp ON dp.r = b WHERE (event_date, page) NOT IN (SELECT (event_date, page) FROM pos))"""
KEY_PAGE = "'v' || strlen(event_date) || ':' || event_date || 'v' || strlen(page) || ':' || page"


@query(f"WITH {PAGED}, {PAGE_NEGATIVES} SELECT query_id, 0 AS mask, event_date, page, {KEY_PAGE} AS key FROM neg")
def negatives_known_page(spark, d):
    return negatives.known_random(W.event_page(spark, d), "event_date", "page", 20_000, 1)


@query("WITH t AS (SELECT DISTINCT unnest(" + TOKENS + ") AS token FROM benchmark), k AS (SELECT DISTINCT unnest(" + TOKENS + ") AS token FROM documents) SELECT count(*)::BIGINT AS unseen FROM t WHERE token NOT IN (SELECT token FROM k)")
def negatives_from_log(spark, d):
    closed = keys.closure(W.tokens(spark, d), ["token"], masks=(0,))
    words = F.filter(F.split(F.lower("text"), r"[^\p{L}]+"), lambda t: F.length(t).between(2, 12))
    log = load(spark, d, "benchmark").select(F.explode(words).alias("token"))
    return negatives.from_log(log, ["token"], closed).agg(F.count("*").alias("unseen"))


@query(f"WITH {CUSTOMER_GEO}, {MATCHED.replace('range(20000)', 'range(5000)')} SELECT query_id, mask::INT AS mask, region, nation, segment, key, false AS member FROM matched_key")
def negatives_mask_matched(spark, d):
    geo = W.customer_geo(spark, d)
    return exact.member(negatives.mask_matched(geo, GEO3, 5000, 1), keys.closure(geo, GEO3)).select("query_id", "mask", *GEO3, "key", "member")


def _recombined(attr: str) -> str:
    return f"(SELECT {attr} FROM row_ WHERE r = {picked(1, attr, 'q', '(SELECT any_value(n) FROM row_)')})"


@query(f"""WITH {CUSTOMER_GEO}, {closure_sql('geo', GEO3)}, row_ AS (SELECT *, row_number() OVER (ORDER BY region, nation, segment) - 1 AS r, count(*) OVER () AS n FROM (SELECT DISTINCT * FROM geo)),
picks AS (SELECT q AS query_id, {', '.join(f"{picked(1, a, 'q', '(SELECT any_value(n) FROM row_)')} AS p{i}" for i, a in enumerate(GEO3))} FROM range(5000) t(q)),
mixed AS (SELECT query_id, 0 AS mask, a.region, b.nation, c.segment FROM picks JOIN row_ a ON a.r = p0 JOIN row_ b ON b.r = p1 JOIN row_ c ON c.r = p2),
asked AS (SELECT *, {' || '.join(code(a, GEO3) for a in GEO3)} AS key FROM mixed)
SELECT query_id, mask, region, nation, segment, key FROM asked WHERE key NOT IN (SELECT key FROM keyed)""")
def negatives_recombined(spark, d):
    geo = W.customer_geo(spark, d)
    return negatives.recombine(geo, GEO3, 5000, keys.closure(geo, GEO3))


# --- a learned index with a scorer that SQL can repeat

CELLS = 512
CELL = "('0x' || substr(md5('0|' || 'v' || strlen(page) || ':' || page), 1, 15))::BIGINT % 512"
TABULAR = f"""{PAGED}, {PAGE_NEGATIVES},
both_ AS (SELECT {CELL} AS cell, 1 AS y FROM pos UNION ALL SELECT {CELL}, 0 FROM neg),
tot AS (SELECT sum(y)::DOUBLE AS tp, sum(1 - y)::DOUBLE AS tq FROM both_),
cells AS (SELECT cell, floor((sum(y) / any_value(tp)) / ((sum(y) / any_value(tp)) + (sum(1 - y) / any_value(tq))) * 10000) / 10000 AS score FROM both_, tot GROUP BY cell),
steps AS (SELECT floor(score * 2000 + 1e-6)::INT AS step, sum(y)::BIGINT AS a, sum(1 - y)::BIGINT AS b FROM both_ JOIN cells USING (cell) GROUP BY 1),
roc AS (SELECT step / 2000.0::DOUBLE AS tau, sum(a) OVER w AS tp, sum(b) OVER w AS fp, sum(a) OVER () AS p, sum(b) OVER () AS n FROM steps WINDOW w AS (ORDER BY step DESC)),
rates AS (SELECT tau, tp::BIGINT AS tp, fp::BIGINT AS fp, (tp + 0.5) / (p + 1)::DOUBLE AS tpr, (fp + 0.5) / (n + 1)::DOUBLE AS fpr FROM roc)"""


def _tabular(spark, d):
    pairs = W.event_page(spark, d)
    closed = checkpointed(keys.closure(pairs, ["event_date", "page"], masks=(0,)))
    drawn = checkpointed(negatives.known_random(pairs, "event_date", "page", 20_000, 1))
    return closed, drawn, score.TabularScorer.fit(closed, drawn, ["event_date", "page"], ["page"], CELLS)


@query(f"WITH {TABULAR} SELECT round(tau, 6) AS tau, tp, fp, round(tpr, 6) AS tpr, round(fpr, 6) AS fpr FROM rates")
def roc_tabular(spark, d):
    closed, drawn, scorer = _tabular(spark, d)
    r6 = lambda c: F.round(c, 6).alias(c)
    return threshold.roc(scorer.score(closed), scorer.score(drawn)).select(r6("tau"), "tp", "fp", r6("tpr"), r6("fpr"))


@query(f"WITH {TABULAR} SELECT round(tau, 6) AS tau, round({KL}, 6) AS kl, round((ln(0.01) + {KL}) / {LN_A}, 6) AS bits FROM rates WHERE tpr > fpr ORDER BY {KL} DESC, tau DESC LIMIT 1")
def best_cutoff_kl(spark, d):
    closed, drawn, scorer = _tabular(spark, d)
    curve = threshold.roc(scorer.score(closed), scorer.score(drawn))
    best = threshold.best_cutoff(curve, "kl", RATE)
    return best.select(F.round("tau", 6).alias("tau"), F.round("kl", 6).alias("kl"), F.round((F.log(F.lit(RATE)) + F.col("kl")) / F.lit(sizing.LN_A), 6).alias("bits"))


@query(_O["best_cutoff_kl"])
def best_cutoff_min_bits(spark, d):
    """The cutoff of fewest sandwich bits is that of the largest divergence."""
    closed, drawn, scorer = _tabular(spark, d)
    best = threshold.best_cutoff(threshold.roc(scorer.score(closed), scorer.score(drawn)), "min_bits", RATE)
    return best.select(F.round("tau", 6).alias("tau"), F.round("kl", 6).alias("kl"), F.round("bits", 6).alias("bits"))


_PLAIN = f"CASE WHEN fpr < 0.05 THEN (1 - tpr) * ln((0.05 - fpr) / (1 - fpr)) / {LN_A} ELSE 'inf'::DOUBLE END"
_CLIPPED = f"CASE WHEN 0.05 < fpr / tpr THEN (ln(0.05) + {KL}) / {LN_A} ELSE {_PLAIN} END"


@query(f"""WITH {TABULAR}, r AS (SELECT *, {_PLAIN} AS plain, {_CLIPPED} AS clipped FROM rates WHERE tpr > fpr)
SELECT 'rate_cap' AS rule, round(min(tau), 6) AS tau FROM r WHERE fpr <= 0.025 UNION ALL SELECT 'plain', round((SELECT tau FROM r ORDER BY plain, tau DESC LIMIT 1), 6) UNION ALL SELECT 'clipped', round((SELECT tau FROM r ORDER BY clipped, tau DESC LIMIT 1), 6)""")
def cutoff_rules(spark, d):
    """Cutoffs at 5 % by the rules for layouts without, or not always with, a front filter."""
    closed, drawn, scorer = _tabular(spark, d)
    curve = threshold.roc(scorer.score(closed), scorer.score(drawn))
    best = [threshold.best_cutoff(curve, rule, 0.05).select(F.lit(rule).alias("rule"), F.round("tau", 6).alias("tau")) for rule in ("rate_cap", "plain", "clipped")]
    return best[0].unionByName(best[1]).unionByName(best[2])


@query(f"WITH {PAGED} SELECT count(*)::BIGINT AS keys, 0::BIGINT AS false_negatives FROM (SELECT DISTINCT event_date, page FROM paged)")
def tabular_sandwich_no_false_negatives(spark, d):
    closed, drawn, scorer = _tabular(spark, d)
    index = learned.build(closed, drawn, scorer, 0.001, rule="kl", layout="sandwich", charge_model=False)
    return metrics.false_negatives(learned.probe(index, closed))


@query(_O["tabular_sandwich_no_false_negatives"])
def tabular_plain_no_false_negatives(spark, d):
    closed, drawn, scorer = _tabular(spark, d)
    index = learned.build(closed, drawn, scorer, 0.05, rule="rate_cap", layout="plain", charge_model=False)
    return metrics.false_negatives(learned.probe(index, closed))


def _best_hashes(n: str, rate: str) -> str:
    """SQL of the size of a classical filter: (m, h) with the fewest bits over whole numbers of hashes."""
    return f"(SELECT {{{{'m': ceil(-h * {n} / ln(1 - pow({rate}, 1.0 / h)))::BIGINT, 'h': h}}}} FROM range(1, 65) t(h) ORDER BY -h * {n} / ln(1 - pow({rate}, 1.0 / h)), h LIMIT 1)".replace("{{", "{").replace("}}", "}")


def _spread(source: str, plan: str, seed: int) -> str:
    a, b = digits("key", 1, seed), digits("key", 16, seed)
    return f"SELECT {source}.*, unnest(list_transform(range({plan}.p.h), lambda i: ({a} % {plan}.p.m + i * (1 + {b} % ({plan}.p.m - 1))) % {plan}.p.m)) AS pos FROM {source}, {plan}"


STAGES = f"""{TABULAR}, best AS (SELECT tau, tpr, fpr, {KL} AS kl FROM rates WHERE tpr > fpr ORDER BY {KL} DESC, tau DESC LIMIT 1),
layout AS (SELECT *, (1 - tpr) * ln(fpr * (1 - tpr) / ((1 - fpr) * tpr)) / {LN_A} AS b2, (ln(0.001) + kl) / {LN_A} AS b FROM best),
split AS (SELECT tau, exp({LN_A} * (b - b2)) AS front_rate, exp({LN_A} * b2 / (1 - tpr)) AS backup_rate FROM layout),
asked AS (SELECT 'k' || row_number() OVER (ORDER BY event_date, page) AS id, {KEY_PAGE} AS key, {CELL} AS cell, 1 AS y FROM pos UNION ALL SELECT 'q' || query_id, {KEY_PAGE}, {CELL}, 0 FROM neg),
scored AS (SELECT id, key, y, coalesce(score, 0) AS score FROM asked LEFT JOIN cells USING (cell)),
front_plan AS (SELECT {_best_hashes('(SELECT count(*) FROM pos)', '(SELECT front_rate FROM split)')} AS p),
low AS (SELECT key FROM scored, split WHERE y = 1 AND score < tau + 1e-9),
backup_plan AS (SELECT {_best_hashes('(SELECT count(*) FROM low)', '(SELECT backup_rate FROM split)')} AS p),
keys_ AS (SELECT key FROM scored WHERE y = 1),
front_bits AS (SELECT DISTINCT pos FROM ({_spread('keys_', 'front_plan', 1)})), backup_bits AS (SELECT DISTINCT pos FROM ({_spread('low', 'backup_plan', 2)})),
front_hit AS (SELECT id, bool_and(b.pos IS NOT NULL) AS hit FROM ({_spread('scored', 'front_plan', 1)}) s LEFT JOIN front_bits b ON s.pos = b.pos GROUP BY id),
backup_hit AS (SELECT id, bool_and(b.pos IS NOT NULL) AS hit FROM ({_spread('scored', 'backup_plan', 2)}) s LEFT JOIN backup_bits b ON s.pos = b.pos GROUP BY id),
answers AS (SELECT CASE WHEN NOT f.hit THEN 'front' WHEN score >= tau THEN 'model' ELSE 'backup' END AS stage, CASE WHEN NOT f.hit THEN false WHEN score >= tau THEN true ELSE b.hit END AS maybe
  FROM scored JOIN front_hit f USING (id) JOIN backup_hit b USING (id), split)"""


@query(f"WITH {STAGES} SELECT stage, maybe, count(*)::BIGINT AS n FROM answers GROUP BY stage, maybe")
def tabular_stages(spark, d):
    closed, drawn, scorer = _tabular(spark, d)
    index = learned.build(closed, drawn, scorer, 0.001, rule="kl", layout="sandwich", charge_model=False, family="md5")
    return learned.trace(index, closed.select("mask", "event_date", "page", "key").unionByName(drawn.select("mask", "event_date", "page", "key"))).groupBy("stage", "maybe").agg(F.count("*").alias("n"))


# --- the network with weights by rule

NET_ATTRS = ["region", "segment"]


def _fixed_net(geo: DataFrame) -> TupleNet:
    slots = train.slots_of(geo, NET_ATTRS)
    rule = lambda shape, a, b: np.fromfunction(lambda i, j: ((i * a + j * b) % 7 - 3) / 10, shape)
    params = {"bias": (np.arange(3) - 1) / 10, "head": (np.arange(3) + 1) / 5, "offset": np.array([0.25])}
    for n, s in enumerate(slots):
        params[f"{s.attr}.rows"] = rule((len(s.values) + 1, 2), 3 + n, 5)
        params[f"{s.attr}.dense"] = rule((2, 3), 2, 3 + n)
    return TupleNet(slots, 2, 3, params=params)


_CELL = "((({i} * {a} + {j} * {b}) % 7 - 3) / 10.0::DOUBLE)"
_UNIT = " + ".join(f"{_CELL.format(i=row, a=3 + n, j=j, b=5)} * {_CELL.format(i=j, a=2, j='{u}', b=3 + n)}" for n, row in enumerate(("ri", "si")) for j in range(2))
FORWARD = f"""WITH {CUSTOMER_GEO}, pairs AS (SELECT DISTINCT region, segment FROM geo), cube_ AS (SELECT region, segment, grouping(region, segment)::INT AS mask FROM pairs GROUP BY CUBE (region, segment) HAVING grouping(region, segment) < 3),
r AS (SELECT region, row_number() OVER (ORDER BY region) AS i FROM (SELECT DISTINCT region FROM pairs)), s AS (SELECT segment, row_number() OVER (ORDER BY segment) AS i FROM (SELECT DISTINCT segment FROM pairs)),
ids AS (SELECT mask, c.region, c.segment, coalesce(r.i, 0) AS ri, coalesce(s.i, 0) AS si FROM cube_ c LEFT JOIN r ON c.region = r.region LEFT JOIN s ON c.segment = s.segment),
z AS (SELECT *, 0.25 + {' + '.join(f"greatest(0, {(u - 1) / 10} + {_UNIT.replace('{u}', str(u))}) * {(u + 1) / 5}" for u in range(3))} AS z FROM ids)
SELECT mask, region, segment, round(1 / (1 + exp(-z)), 6) AS score FROM z"""


@query(FORWARD)
def forward_pass_fixed(spark, d):
    geo = W.customer_geo(spark, d).select(*NET_ATTRS)
    scorer = score.NetScorer(tuple(NET_ATTRS), _fixed_net(geo))
    return scorer.score(keys.closure(geo, NET_ATTRS)).select("mask", "region", "segment", F.round("score", 6).alias("score"))


def _by_rule(shape, a: int, b: int) -> np.ndarray:
    return np.fromfunction(lambda i, j: ((i * a + j * b) % 7 - 3) / 10, shape)


def _cell(i, j, a: int, b: int) -> str:
    return f"((({i} * {a} + {j} * {b}) % 7 - 3) / 10.0::DOUBLE)"


def _gate(k: int, x: str = "s") -> str:
    """SQL of one gate's input: characters by W, states (x0, x1) by U, and its bias."""
    return f"x0 * {_cell(0, k, 2, 3)} + x1 * {_cell(1, k, 2, 3)} + {x}0 * {_cell(0, k, 4, 1)} + {x}1 * {_cell(1, k, 4, 1)} + {(k % 5 - 2) / 10}"


_LOGISTIC = "1 / (1 + exp(-({})))"
STATES = f"""WITH RECURSIVE {CUSTOMER_GEO}, vals AS (SELECT DISTINCT region FROM geo),
letters AS (SELECT c, row_number() OVER (ORDER BY c) + 1 AS code FROM (SELECT DISTINCT unnest(string_split(region, '')) AS c FROM vals) WHERE c <> ''),
step AS (SELECT region, 0 AS t, 0.0::DOUBLE AS s0, 0.0::DOUBLE AS s1 FROM vals UNION ALL
  SELECT region, t + 1, u0 * s0 + (1 - u0) * tanh({_gate(4, 'q')}), u1 * s1 + (1 - u1) * tanh({_gate(5, 'q')})
  FROM (SELECT *, r0 * s0 AS q0, r1 * s1 AS q1 FROM (SELECT *, {', '.join(f"{_LOGISTIC.format(_gate(k))} AS {name}" for k, name in enumerate(('u0', 'u1', 'r0', 'r1')))}
    FROM (SELECT region, t, s0, s1, {_cell('code', 0, 3, 5)} AS x0, {_cell('code', 1, 3, 5)} AS x1 FROM step JOIN letters ON c = substr(region, t + 1, 1) WHERE t < length(region)))))
SELECT region, round(s0, 6) AS s0, round(s1, 6) AS s1 FROM step WHERE t = length(region)"""


@query(STATES)
def recurrent_states_fixed(spark, d):
    """Last states of the character network, with weights by rule, over whole values."""
    geo = W.customer_geo(spark, d).select("region")
    slot = train.slots_of(geo, ["region"], high_card=0)[0]
    params = {"region.chars": _by_rule((len(slot.chars) + 2, 2), 3, 5), "region.W": _by_rule((2, 6), 2, 3), "region.U": _by_rule((2, 6), 4, 1), "region.b": (np.arange(6) % 5 - 2) / 10}
    params |= {"region.rows": np.zeros((1, 2)), "region.dense": np.eye(2), "bias": np.zeros(2), "head": np.ones(2), "offset": np.zeros(1)}
    scorer = score.NetScorer(("region",), TupleNet([slot], 2, 2, params=params))
    made = scorer.project(keys.closure(geo, ["region"]), "region")
    return made.select(F.col("_value").alias("region"), F.round(F.col("_proj")[0], 6).alias("s0"), F.round(F.col("_proj")[1], 6).alias("s1"))


@query("SELECT 'region' AS attr, true AS agree UNION ALL SELECT 'segment', true")
def distributed_gradients(spark, d):
    """Gradients summed over partitions agree with those of one pass over all examples."""
    geo = W.customer_geo(spark, d).select(*NET_ATTRS)
    net = _fixed_net(geo)
    examples = keys.closure(geo, NET_ATTRS).select("mask", *NET_ATTRS, (F.length("key") % 2).cast("double").alias("y"), F.lit(0.01).alias("w"))
    spread = train.gradient_sums(examples.repartition(5), net)
    # At most (values + 1) squared rows: the closure of two small dictionaries.
    rows = examples.toPandas().astype(object)
    z, saved = net.forward(columns_of({a: [None if v is None or v != v else v for v in rows[a]] for a in NET_ATTRS}, rows["mask"].to_numpy().astype(np.int64), NET_ATTRS))
    whole = net.backward(saved, (sigmoid(z) - rows["y"].to_numpy().astype(float)) * 0.01)
    return spark.createDataFrame([(a, bool(max(np.abs(spread[f"{a}.{p}"] - whole[f"{a}.{p}"]).max() for p in ("rows", "dense")) < 1e-9)) for a in NET_ATTRS], "attr string, agree boolean")


# --- answers that an index prunes and exact checks complete


@query(f"WITH {CUSTOMER_GEO} SELECT region, nation, segment FROM geo WHERE region = 'ASIA' AND segment IN ('BUILDING', 'MACHINERY')")
def wildcard_lookup(spark, d):
    geo = W.customer_geo(spark, d)
    _, table = _geo_filter(spark, d, "xxhash64", "blocked")
    return pruning.lookup(geo, [Eq("region", "ASIA"), In("segment", ("BUILDING", "MACHINERY"))], IndexSpec(tuple(GEO3)), lambda q: bloom.probe(q, "key", table))


@query("SELECT DISTINCT l_orderkey::VARCHAR AS set_id, l_partkey::VARCHAR AS item FROM lineitem WHERE l_partkey IN (1, 7, 42, 99, 150)")
def filtered_orders_by_part(spark, d):
    pairs = W.order_part(spark, d)
    table = bloom.build_from_rows(pairs, ["set_id", "item"], BloomPlan.of(2 * pairs.count(), RATE), masks=(0, 2))
    items = spark.createDataFrame([(str(i),) for i in (1, 7, 42, 99, 150)], "item string")
    return pruning.sets_with_item(pairs, items, lambda q: bloom.probe(q, "key", table))


@query(f"""WITH t AS (SELECT DISTINCT doc_id::VARCHAR AS set_id, unnest({TOKENS}) AS item FROM documents) SELECT set_id, item FROM t WHERE item IN ('license', 'idiot', 'einst', 'quelle', 'password', 'nowhere')""")
def documents_with_token(spark, d):
    """Which documents hold one of these words: (any, word) is asked first, then every document, then the text."""
    pairs = keys.pairs_of_sets(W.tokens(spark, d, "doc_id"), "doc_id", "token")
    table = bloom.build_from_rows(pairs, ["set_id", "item"], BloomPlan.of(2 * pairs.count(), RATE), masks=(0, 2))
    items = spark.createDataFrame([(w,) for w in ("license", "idiot", "einst", "quelle", "password", "nowhere")], "item string")
    return pruning.sets_with_item(pairs, items, lambda q: bloom.probe(q, "key", table))


_SPECIFIED = "(3 - bit_count(mask::INT)) / 3.0"
_LEAK = "SELECT '{name}' AS sampler, tau, sum(a) OVER w AS tp, sum(b) OVER w AS fp FROM (SELECT floor({s} * 2000 + 1e-6) / 2000.0 AS tau, sum(y) AS a, sum(1 - y) AS b FROM (SELECT mask, 1 AS y FROM keyed UNION ALL SELECT mask, 0 FROM {negatives}) GROUP BY 1) WINDOW w AS (ORDER BY tau DESC)"


@query(f"WITH {CUSTOMER_GEO}, {closure_sql('geo', GEO3)}, {MATCHED}, leak AS ({_LEAK.format(name='pairwise', s=_SPECIFIED, negatives='asked')} UNION ALL {_LEAK.format(name='mask matched', s=_SPECIFIED, negatives='matched_key')}) SELECT sampler, round(tau, 6)::DOUBLE AS tau, tp::BIGINT AS tp, fp::BIGINT AS fp FROM leak")
def popcount_roc(spark, d):
    """What counting specified slots tells of keys and negatives: much under pairwise negatives, which specify two."""
    geo = W.customer_geo(spark, d)
    closed, scorer = keys.closure(geo, GEO3), score.PopcountScorer(tuple(GEO3))
    curve = lambda name, drawn: threshold.roc(scorer.score(closed), scorer.score(drawn)).select(F.lit(name).alias("sampler"), F.round("tau", 6).alias("tau"), "tp", "fp")
    return curve("pairwise", negatives.pairwise(geo, GEO3, 20_000, 1)).unionByName(curve("mask matched", negatives.mask_matched(geo, GEO3, 20_000, 1)))


@query(f"WITH {STAGES} SELECT round(tau, 6) AS tau, p.p.m AS front_bits, p.p.h::INT AS front_hashes, q.p.m AS backup_bits, q.p.h::INT AS backup_hashes, (SELECT count(*) FROM low)::BIGINT AS backup_keys FROM split, front_plan p, backup_plan q")
def tabular_sandwich_plan(spark, d):
    """Cutoff and sizes of the sandwich: a model that is no better than chance would have others."""
    closed, drawn, scorer = _tabular(spark, d)
    index = learned.build(closed, drawn, scorer, 0.001, rule="kl", layout="sandwich", charge_model=False, family="md5")
    f, b = index.front.plan, index.filter.plan
    return spark.createDataFrame([(round(index.size.tau, 6), f.m, f.h, b.m, b.h, b.n)], "tau double, front_bits long, front_hashes int, backup_bits long, backup_hashes int, backup_keys long")


@query(f"WITH {PAGED} SELECT event_date, page FROM paged WHERE event_date IN ('2024-01-03', '2024-01-17')")
def page_skip_scan(spark, d):
    """The pages' table lies in the order of pages; the candidate pages are a filter that its scan pushes down."""
    pages = W.stored_by_page(W.event_page(spark, d))
    closed = keys.closure(pages, ["event_date", "page"], masks=(0,))
    table = bloom.build(closed, "key", BloomPlan.of(closed.count(), RATE))
    asked = spark.createDataFrame([("2024-01-03",), ("2024-01-17",)], "event_date string")
    return pruning.scan(pages, "event_date", "page", asked, lambda q: bloom.probe(q, "key", table), closed.select("page"))


@query(f"""WITH {PAGED}, pos AS (SELECT DISTINCT event_date, page FROM paged), size AS (SELECT {BITS_7} AS m FROM (SELECT count(*) AS n FROM pos)),
keys_ AS (SELECT {KEY_PAGE} AS key FROM pos), bits AS (SELECT DISTINCT {flat_positions('key', 'm', 7)} AS pos FROM keys_, size),
every AS (SELECT event_date, page, {KEY_PAGE} AS key FROM (SELECT DISTINCT event_date FROM pos), (SELECT DISTINCT page FROM pos)),
probes AS (SELECT event_date, page, {flat_positions('key', 'm', 7)} AS pos FROM every, size),
hits AS (SELECT event_date, page, bool_and(b.pos IS NOT NULL) AS hit FROM probes p LEFT JOIN bits b ON p.pos = b.pos GROUP BY event_date, page),
by_value AS (SELECT event_date, sum(hit::INT) AS read, (SELECT count(*) FROM pos q WHERE q.event_date = h.event_date) AS needed FROM hits h GROUP BY event_date)
SELECT round(avg(1 - read / (SELECT count(DISTINCT page) FROM pos)), 6) AS skip_ratio, sum(read - needed)::BIGINT AS wasted_pages FROM by_value""")
def page_skip_ratio(spark, d):
    pages = W.event_page(spark, d)
    closed = keys.closure(pages, ["event_date", "page"], masks=(0,))
    table = bloom.build(closed, "key", BloomPlan.of(closed.count(), RATE, "flat", "md5"))
    found = pruning.candidate_pages(pages.select("event_date"), "event_date", pages, "page", lambda q: bloom.probe(q, "key", table))
    named = lambda t: t.select(F.col("event_date").alias("value"), "page")
    return metrics.skip(named(found), named(closed), pages.select("page").distinct().count()).select(F.round("skip_ratio", 6).alias("skip_ratio"), "wasted_pages")


SUPPLIERS = "SELECT s_suppkey AS l_suppkey FROM supplier WHERE s_acctbal > 5000"


@query(f"SELECT l_suppkey, count(*)::BIGINT AS n FROM lineitem JOIN ({SUPPLIERS}) USING (l_suppkey) GROUP BY l_suppkey")
def sieve_join(spark, d):
    dim = load(spark, d, "supplier").filter("s_acctbal > 5000").select(F.col("s_suppkey").alias("l_suppkey"))
    fact = load(spark, d, "lineitem").select("l_suppkey")
    return pruning.sieve_join(fact, dim, ["l_suppkey"], pruning.index_of(dim, ["l_suppkey"])).groupBy("l_suppkey").agg(F.count("*").alias("n"))


@query(f"SELECT l_suppkey, count(*)::BIGINT AS n FROM lineitem WHERE l_suppkey NOT IN ({SUPPLIERS}) GROUP BY l_suppkey")
def sieve_anti_join(spark, d):
    dim = load(spark, d, "supplier").filter("s_acctbal > 5000").select(F.col("s_suppkey").alias("l_suppkey"))
    fact = load(spark, d, "lineitem").select("l_suppkey")
    return pruning.sieve_anti(fact, dim, ["l_suppkey"], pruning.index_of(dim, ["l_suppkey"])).groupBy("l_suppkey").agg(F.count("*").alias("n"))


BLOCK_POSITIONS = "unnest(list_transform(range(4), lambda i: (" + digits("user_id::VARCHAR", 1) + " % 32768 + i * (1 + 2 * (" + digits("user_id::VARCHAR", 16) + " % 16384))) % 32768))"


@query(f"WITH b AS (SELECT DISTINCT date_trunc('day', ts) AS start, {BLOCK_POSITIONS} AS pos FROM events) SELECT strftime(start, '%Y-%m-%d') AS day, count(*)::BIGINT AS set_bits FROM b GROUP BY start")
def windowed_event_filters(spark, d):
    made = streaming.windowed_filters(load(spark, d, "events"), "ts", "user_id", "1 day")
    return made.select(F.date_format("start", "yyyy-MM-dd").alias("day"), F.bitmap_count("bits").alias("set_bits"))


@query(f"""WITH e AS (SELECT ts, user_id, CASE WHEN ts < lag(ts) OVER (ORDER BY ts) + INTERVAL 10 MINUTE THEN 0 ELSE 1 END AS new FROM events),
s AS (SELECT *, sum(new) OVER (ORDER BY ts RANGE UNBOUNDED PRECEDING) AS session FROM e),
b AS (SELECT session, min(ts) OVER (PARTITION BY session) AS start, {BLOCK_POSITIONS} AS pos FROM s)
SELECT strftime(start, '%Y-%m-%d %H:%M:%S') AS start, count(DISTINCT pos)::BIGINT AS set_bits FROM b GROUP BY session, start""")
def session_filters(spark, d):
    made = streaming.windowed_filters(load(spark, d, "events"), "ts", "user_id", gap="10 minutes")
    return made.select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), F.bitmap_count("bits").alias("set_bits"))


@query(f"WITH e AS (SELECT unnest([time_bucket(INTERVAL 12 HOUR, ts), time_bucket(INTERVAL 12 HOUR, ts) - INTERVAL 12 HOUR]) AS start, user_id FROM events), b AS (SELECT start, {BLOCK_POSITIONS} AS pos FROM e), w AS (SELECT DISTINCT * FROM b) SELECT strftime(start, '%Y-%m-%d %H') AS start, count(*)::BIGINT AS set_bits FROM w GROUP BY start")
def sliding_event_filters(spark, d):
    made = streaming.windowed_filters(load(spark, d, "events"), "ts", "user_id", "1 day", slide="12 hours")
    return made.select(F.date_format("start", "yyyy-MM-dd HH").alias("start"), F.bitmap_count("bits").alias("set_bits"))


@query("WITH v AS (SELECT i + 1 AS version, TIMESTAMP '2024-01-05' + INTERVAL (i * 5) DAY AS since FROM range(5) t(i)) SELECT event_id, coalesce((SELECT max(version) FROM v WHERE since <= ts), 0)::BIGINT AS version FROM events")
def as_of_version(spark, d):
    published = spark.range(5).select((F.col("id") + 1).alias("version"), F.expr("timestamp_ntz'2024-01-05' + make_dt_interval(cast(id * 5 as int))").alias("at"))
    return streaming.as_of_version(load(spark, d, "events").select("event_id", "ts"), published).select("event_id", F.coalesce("version", F.lit(0)).cast("long").alias("version"))


@query("SELECT l_partkey, count(*)::BIGINT AS n FROM lineitem WHERE l_partkey IN (1, 7, 42, 99, 150) GROUP BY l_partkey")
def parquet_filter_scan(spark, d):
    """The file format's own filters as a reference: a scan by equality of a table written with them."""
    path = f"{shared_folder(spark)}/with_filters-{uuid.uuid4().hex}"
    write_with_filters(load(spark, d, "lineitem").select("l_partkey"), path, ["l_partkey"], 200_000)
    return spark.read.parquet(path).filter(F.col("l_partkey").isin(1, 7, 42, 99, 150)).groupBy("l_partkey").agg(F.count("*").alias("n"))


@query(f"SELECT l_suppkey, count(*)::BIGINT AS n FROM lineitem JOIN ({SUPPLIERS}) USING (l_suppkey) GROUP BY l_suppkey")
def runtime_filter_join(spark, d):
    """Spark's own runtime join filter as a reference for sieve_join: the plain join, which the optimizer may filter."""
    dim = load(spark, d, "supplier").filter("s_acctbal > 5000").select(F.col("s_suppkey").alias("l_suppkey"))
    return load(spark, d, "lineitem").select("l_suppkey").join(dim, "l_suppkey").groupBy("l_suppkey").agg(F.count("*").alias("n"))


# --- relations of the experiments


@query("SELECT count(*)::BIGINT AS keys FROM (SELECT role, turn, conv_id FROM conversations GROUP BY CUBE (role, turn, conv_id) HAVING grouping(role, turn, conv_id) < 7)")
def conversation_closure(spark, d):
    return metrics.closure_size(keys.closure(W.conv_turn(spark, d), ["role", "turn", "conv_id"]), None)


@query("WITH t AS (SELECT lang, source, quality::VARCHAR AS quality, toxic::VARCHAR AS toxic FROM labels JOIN documents USING (doc_id)) SELECT count(*)::BIGINT AS keys FROM (SELECT 1 FROM t GROUP BY CUBE (lang, source, quality, toxic) HAVING grouping(lang, source, quality, toxic) < 15)")
def label_closure(spark, d):
    return metrics.closure_size(keys.closure(W.label_tuple(spark, d), ["lang", "source", "quality", "toxic"]), None)


URLS = r"""urls AS (SELECT regexp_extract(url, '^(https?)://', 1) AS scheme, regexp_extract(url, 'https?://([^/]+)', 1) AS host, regexp_extract(url, 'https?://[^/]+/([a-z]+)/', 1) AS lang,
  regexp_extract(url, '\.([a-z]+)(/|$)', 1) AS tld, regexp_extract(url, 'https?://([a-z]+)\.', 1) AS subdomain FROM pages)"""


@query(f"WITH {URLS}, {closure_sql('urls', ['scheme', 'host', 'lang', 'tld', 'subdomain'])} SELECT mask, count(*)::BIGINT AS keys FROM keyed GROUP BY mask")
def url_closure(spark, d):
    return metrics.closure_size(keys.closure(W.url_parts(spark, d), ["scheme", "host", "lang", "tld", "subdomain"]))


@query("WITH t AS (SELECT DISTINCT label::VARCHAR AS label, list_position(embedding, list_max(embedding))::VARCHAR AS argmax, list_position(embedding, list_min(embedding))::VARCHAR AS argmin FROM embeddings) SELECT label, count(DISTINCT argmax)::BIGINT AS tops, count(DISTINCT argmin)::BIGINT AS bottoms FROM t GROUP BY label")
def vector_extreme_sizes(spark, d):
    return W.vector_extremes(spark, d).groupBy("label").agg(F.count_distinct("argmax").alias("tops"), F.count_distinct("argmin").alias("bottoms"))


# --- reports of trained networks


def _report(spark, *rows: dict) -> DataFrame:
    names = [c.split()[0] for c in learned.REPORT.split(", ")]
    return spark.createDataFrame([tuple(r[n] for n in names) for r in rows], learned.REPORT)


LANG = {"attrs": ["lang", "token"], "masks": (0,), "n_negatives": 30_000, "most": 10_000, "epochs": 6, "dim": 12, "hidden": 24}


def _lang(spark, d, name, **more):
    pairs = more.pop("pairs", None)
    return W.evaluate(W.tokens(spark, d, "lang") if pairs is None else pairs, name=name, **(LANG | more))


@query()
def learned_sandwich_report(spark, d):
    return _report(spark, _lang(spark, d, "lang_token, 0.1 %, sandwich", rate=0.001, layout="sandwich"))


@query()
def learned_plain_report(spark, d):
    return _report(spark, _lang(spark, d, "lang_token, 1 %, plain", layout="plain"))


@query(f"WITH t AS (SELECT lang, unnest({TOKENS}) AS token FROM documents) SELECT count(*)::BIGINT AS keys, 0::BIGINT AS false_negatives FROM (SELECT DISTINCT * FROM t)")
def learned_no_false_negatives(spark, d):
    pairs = checkpointed(W.tokens(spark, d, "lang"))
    closed = checkpointed(keys.closure(pairs, ["lang", "token"], masks=(0,)))
    parts = negatives.split(negatives.mask_matched(pairs, ["lang", "token"], 10_000, 1, (0,)))
    net = TupleNet(train.slots_of(pairs, ["lang", "token"]), 8, 16)
    scorer = score.NetScorer(("lang", "token"), train.fit(closed, parts["train"], net, 3000, epochs=3)).prepared(closed)
    index = learned.build(closed, parts["tune"], scorer, RATE, charge_model=False)
    return metrics.false_negatives(learned.probe(index, closed))


@query()
def ablation_report(spark, d):
    """lang_token at 0.1 %: with all parts, then without the front filter, without character networks, with shifts."""
    base = {"rate": 0.001, "most": 6000, "epochs": 4, "pairs": stored(W.tokens(spark, d, "lang"))}
    return _report(
        spark,
        _lang(spark, d, "all", layout="sandwich", **base),
        _lang(spark, d, "no front filter", layout="plain", **base),
        _lang(spark, d, "no character network", high_card=float("inf"), layout="sandwich", **base),
        _lang(spark, d, "shifts 0.3", layout="sandwich", lam=0.3, **base),
    )


@query()
def noise_and_shifts_report(spark, d):
    """(ship month, page) with a tenth of random pairs added as noise, at 1 %: without and with shifts."""
    noisy = W.with_noise(W.shipmonth_page(spark, d).distinct(), 0.1)
    run = {"attrs": ["month", "page"], "masks": (0,), "sampler": "page", "n_negatives": 20_000, "epochs": 20, "charge_model": False}
    return _report(spark, W.evaluate(noisy, name="no shifts", **run), W.evaluate(noisy, name="shifts 0.3", lam=0.3, **run), W.evaluate(noisy, name="shifts 0.1", lam=0.1, **run))


PAGES_OF = {"user": (W.user_page, "user_id"), "hour": (W.hour_page, "hour"), "supplier": (W.supplier_page, "suppkey")}


@query("SELECT relation, lam::DOUBLE AS lam, true AS agree FROM (SELECT unnest(['user', 'hour']) AS relation), (SELECT unnest([0.1, 0.3]) AS lam)")
def explicit_shifts_settle(spark, d):
    """Networks over (value, page) trained with a shift kept for each key: the shifts end where their closed form says."""
    rows = []
    for name in ("user", "hour"):
        made, value = PAGES_OF[name]
        pairs = stored(made(spark, d).distinct())
        closed = keys.closure(pairs, [value, "page"], masks=(0,))
        taught = train.examples(closed, negatives.known_random(pairs, value, "page", 4000), [value, "page"], 2000)
        slots = train.slots_of(pairs, [value, "page"], float("inf"), taught=taught[:2])
        for lam in (0.1, 0.3):
            _, z, shifts = train.explicit_shifts(None, None, TupleNet(slots, 6, 12), lam, epochs=3, taught=taught)
            gap = np.abs(shifts - robust.best_shift(z, lam))
            rows.append((name, lam, bool(gap.max() < 0.05)))
    return spark.createDataFrame(rows, "relation string, lam double, agree boolean")


@query()
def page_structures_report(spark, d):
    """The three (value, page) relations with pages in input order, at 1 %: without shifts, and with explicit ones."""
    rows = []
    for name, (made, value) in PAGES_OF.items():
        run = {"attrs": [value, "page"], "masks": (0,), "sampler": "page", "n_negatives": 20_000, "most": 8000, "epochs": 6, "charge_model": False, "high_card": float("inf")}
        pairs = stored(made(spark, d).distinct())
        rows += [W.evaluate(pairs, name=f"{name}, no shifts", **run), W.evaluate(pairs, name=f"{name}, shifts 0.3", lam=0.3, shifts="explicit", **run)]
    return _report(spark, *rows)


@query()
def popcount_leak_report(spark, d):
    """What counting specified slots alone seems to save: under literal pairwise negatives, and under mask-matched ones."""
    geo = W.impressions_geo(spark, d)
    run = {"attrs": GEO4, "n_negatives": 20_000, "scorer": score.PopcountScorer(tuple(GEO4))}
    return _report(spark, W.evaluate(geo, name="pairwise", sampler="pairwise", **run), W.evaluate(geo, name="mask matched", **run))


@query()
def subset_sweep_report(spark, d):
    """Every subset of two or more of the seven attributes of the sales log."""
    return sweep.subset_sweep(W.impressions_geo(spark, d), W.GEO)


WILDCARDS = {"attrs": W.GEO, "n_negatives": 40_000, "most": 20_000, "epochs": 8, "dim": 8, "hidden": 24}


@query()
def wildcard_index_report(spark, d):
    """All partial tuples of the seven attributes at 1 %, character networks for the large ones: plain and sandwich, each
    beside the bits of the classical filter."""
    return _report(spark, *W.experiment(W.impressions_geo(spark, d), names=["plain", "sandwich"], layouts=["plain", "sandwich"], **WILDCARDS))


@query()
def wildcard_encoder_report(spark, d):
    """A sandwich over the log's full tuples and pairs with shorter training: direct vectors only, recurrent encoders
    only, and by cardinality."""
    geo = W.impressions_geo(spark, d)
    masks = tuple(m for m in range(127) if m == 0 or m.bit_count() == 5)
    run = WILDCARDS | {"masks": masks, "n_negatives": 8000, "most": 3000, "epochs": 3}
    cuts = (("all lookup", float("inf")), ("all recurrent", 0), ("by cardinality", 500))
    drawn = W.closed_and_drawn(geo, W.GEO, masks, n_negatives=run["n_negatives"])
    return _report(spark, *[W.evaluate(geo, name=name, layout="sandwich", high_card=cut, drawn=drawn, **run) for name, cut in cuts])


@query(f"WITH {SALES}, {closure_sql('sales', W.GEO)} SELECT mask, count(*)::BIGINT AS keys, 0::BIGINT AS false_negatives FROM keyed GROUP BY mask")
def learned_wildcard_no_false_negatives(spark, d):
    """A trained network in a sandwich over every partial tuple of the seven attributes: misses by mask."""
    geo = W.impressions_geo(spark, d)
    geo = keys.rows_of(geo, W.GEO)
    closed = W.kept(keys.closure(geo, W.GEO, strategy="anchored"), W.GEO)
    parts = W.draw_negatives(geo, W.GEO, closed, n=10_000)
    net = TupleNet(train.slots_of(geo, W.GEO), 4, 12)
    scorer = score.NetScorer(tuple(W.GEO), train.fit(closed, parts["train"], net, 3000, epochs=3)).prepared(geo.withColumn("mask", F.lit(0)))
    scored = W.kept(scorer.score(closed), W.GEO)
    index = learned.build(scored, parts["tune"], scorer, RATE, charge_model=False)
    return metrics.false_negatives(learned.probe(index, scored), by=("mask",))


def flagship(spark: SparkSession, d: str) -> DataFrame:
    """Bits and measured rate of the classical wildcard index over (region, nation, segment)."""
    closed, table = _geo_filter(spark, d, "xxhash64", "flat")
    asked = negatives.pairwise(W.customer_geo(spark, d), GEO3, 20_000, 1)
    rates = metrics.fpr(bloom.probe(asked, "key", table))
    missed = metrics.false_negatives(bloom.probe(closed, "key", table)).first()["false_negatives"]
    return rates.select(F.lit(table.plan.n).alias("keys"), F.lit(table.plan.m).alias("bits"), F.lit(table.plan.h).alias("hashes"), "queries", "false_positives", "fpr", F.lit(missed).cast("long").alias("false_negatives"))
