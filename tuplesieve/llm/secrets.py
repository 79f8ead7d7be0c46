"""Secret scans with DataFrame functions only: fixed expressions, and two character Markov models.

One model is of random strings, one of ordinary identifiers, both first-order over the characters of keys and
tokens. A run of such characters is a secret if its mean log-likelihood ratio exceeds a threshold. The models are
counted from labelled samples by an aggregate; only the ratio table, at most 68 squared numbers, reaches the driver.

Defined cases: a null text is an empty text and has no spans; repeated rows are scanned alike; an empty table
gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tuplesieve.llm.common import LOWER, UPPER, match_spans

KINDS = ("assign", "access", "hex", "markov")
KEY_WORDS = "password|passwd|secret|token|api_?key"
ASSIGN = rf"(?i:{KEY_WORDS})[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)"
ACCESS = "AKIA[A-Z0-9]+"
HEX = "[0-9a-f]+"
ALPHABET = LOWER + UPPER + "0123456789+/_=-."
RUN = "A-Za-z0-9+/_=-"

#: Parts of ordinary identifiers for the default samples.
PARTS = "get set user name list item file path data load save index count value table row column key map node tree parse format string number config option default update delete create insert select filter merge split join order group window stream batch cache buffer queue thread task worker client server request response message error status result version release build test check render layout color image video audio network socket address license general public information international environment government development".split()


def default_samples(spark: SparkSession, n: int = 4000) -> DataFrame:
    """(token, secret): random strings from digests and identifiers put together from parts, by a fixed rule."""
    row = spark.range(n, numPartitions=1)
    digest = lambda salt: F.sha2(F.concat(F.lit(salt), F.col("id").cast("string")), 512)
    encoded = F.base64(F.unhex(digest("b")))
    length = (20 + F.col("id") % 40).cast("int")
    text = F.when(F.col("id") % 4 == 0, F.substring(digest("h"), F.lit(1), length)).when(F.col("id") % 4 == 1, F.translate(F.substring(encoded, F.lit(1), length), "+/", "_-")).when(F.col("id") % 4 == 2, F.regexp_replace(F.substring(encoded, F.lit(1), length), "[+/]", "")).otherwise(F.upper(F.substring(F.regexp_replace(encoded, "[+/=]", ""), F.lit(1), length)))
    parts = F.array(*[F.lit(p) for p in PARTS])
    pick = lambda salt: F.element_at(parts, (F.pmod(F.xxhash64(F.lit(salt), "id"), F.lit(len(PARTS))) + 1).cast("int"))
    words = F.array(pick(1), pick(2), pick(3), pick(4))
    names = F.when(F.col("id") % 6 == 0, F.array_join(words, "_")).when(F.col("id") % 6 == 1, F.array_join(F.transform(words, F.initcap), "")).when(F.col("id") % 6 == 2, F.array_join(words, "-")).when(F.col("id") % 6 == 3, F.array_join(words, "/")).when(F.col("id") % 6 == 4, F.upper(F.array_join(words, "_"))).otherwise(F.concat(F.array_join(words, ""), F.lit("_"), (F.col("id") % 100).cast("string")))
    return row.select(text.alias("token"), F.lit(1).alias("secret")).unionByName(row.select(names.alias("token"), F.lit(0).alias("secret")))


def train(samples: DataFrame, smoothing: float = 0.3) -> list[float]:
    """Log-likelihood ratios, random over identifier, of each character after each other, row by row of ALPHABET."""
    size = len(ALPHABET)
    code = lambda c: F.instr(F.lit(ALPHABET), c) - 1
    codes = F.filter(F.transform(F.split("token", ""), code), lambda c: c >= 0)
    pairs = samples.select("secret", codes.alias("c")).filter(F.size("c") > 1).select("secret", F.explode(F.zip_with(F.slice("c", 1, F.size("c") - 1), F.slice("c", 2, F.size("c") - 1), lambda a, b: a * size + b)).alias("pair"))
    counts = [[smoothing] * (size * size) for _ in range(2)]
    for r in pairs.groupBy("secret", "pair").agg(F.count("*").alias("n")).collect():
        counts[r["secret"]][r["pair"]] += r["n"]
    totals = [[sum(c[a * size : (a + 1) * size]) for a in range(size)] for c in counts]
    return [math.log(counts[1][k] / totals[1][k // size]) - math.log(counts[0][k] / totals[0][k // size]) for k in range(size * size)]


def ratio(token: Column, table: list[float]) -> Column:
    """Mean log-likelihood ratio of a token's characters; one pass over its characters."""
    size = len(ALPHABET)
    llr = F.from_json(F.lit(str(table)), "array<double>")
    codes = F.transform(F.split(token, ""), lambda c: F.instr(F.lit(ALPHABET), c) - 1)
    pairs = F.zip_with(F.slice(codes, F.lit(1), F.length(token) - 1), F.slice(codes, F.lit(2), F.length(token) - 1), lambda a, b: a * size + b + 1)
    return F.aggregate(pairs, F.lit(0.0), lambda acc, k: acc + F.element_at(llr, k)) / (F.length(token) - 1)


def spans(text: Column, table: list[float], shortest: int = 20, threshold: float = 0.6) -> Column:
    """array<struct<start,rank,end>> of all kinds by start, then kind; rank is the kind's place in KINDS."""
    none = F.array().cast("array<struct<start:int,end:int,hit:string>>")
    run = rf"(?<![{RUN}])[{RUN}]{{{shortest},}}"
    long_run = text.rlike(run)
    value = lambda hit: F.length(F.regexp_extract(hit, ASSIGN, 1)) >= 8
    found = (
        F.when(text.rlike(f"(?i){KEY_WORDS}"), match_spans(text, ASSIGN, value)).otherwise(none),
        F.when(F.contains(text, F.lit("AKIA")), match_spans(text, ACCESS, lambda hit: F.length(hit) >= 16)).otherwise(none),
        # Runs of 32 and more are whole runs, so asking for the length finds the same as dropping short runs.
        F.when(long_run, match_spans(text, f"{HEX[:-1]}{{32,}}")).otherwise(none),
        F.when(long_run, match_spans(text, run, lambda hit: ratio(hit, table) >= threshold)).otherwise(none),
    )
    ranked = [F.transform(s, _with_rank(k)) for k, s in enumerate(found)]
    return F.array_sort(F.concat(*ranked))


def _with_rank(k: int):
    return lambda s: F.struct(s["start"].alias("start"), F.lit(k).alias("rank"), s["end"].alias("end"))


def joined(found: Column) -> Column:
    kinds = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(found, lambda s: F.concat_ws(":", F.element_at(kinds, s["rank"] + 1), s["start"].cast("string"), s["end"].cast("string"))), ",")


def scan(docs: DataFrame, table: list[float] | None = None, shortest: int = 20, threshold: float = 0.6) -> DataFrame:
    """doc_id and found (see spans), one row per row of docs."""
    table = table or train(default_samples(docs.sparkSession))
    return docs.select("doc_id", spans(F.coalesce(F.col("text"), F.lit("")), table, shortest, threshold).alias("found"))


def digest(docs: DataFrame) -> DataFrame:
    count = lambda k: F.size(F.filter("found", lambda s: s["rank"] == k)).cast("long").alias(f"n_{KINDS[k]}")
    base = F.filter("found", lambda s: s["rank"] < 3)
    return scan(docs).select("doc_id", count(0), count(1), count(2), F.sha2(joined(base).cast("binary"), 256).alias("base_sha256"), joined(F.col("found")).alias("spans"))
