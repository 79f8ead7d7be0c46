"""Costs and accuracies of indexes."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tuplesieve.operators.keys import folded_of
from tuplesieve.plans import sizing

bernoulli_kl, bernoulli_kl_expr = sizing.kl, sizing.kl_expr
breakeven = sizing.breakeven


def closure_size(keys: DataFrame, by: str | None = "mask") -> DataFrame:
    """Distinct keys of a closure, whole or by mask."""
    if by == "mask" and (folded := folded_of(keys)):
        return folded.rows.groupBy("_full").agg(F.count("*").alias("keys")).select(F.explode(folded.of_row(folded.masks)).alias("mask"), "keys")
    return keys.groupBy(*([by] if by else [])).agg(F.count("*").alias("keys"))


def wilson(hits: Column, n: Column, z: float = 3.29) -> tuple[Column, Column]:
    """Bounds of a rate; z = 3.29 covers 99.9 %."""
    p, z2 = hits / n, z * z
    middle, half = p + z2 / (2 * n), z * F.sqrt(p * (1 - p) / n + z2 / (4 * n * n))
    return (middle - half) / (1 + z2 / n), (middle + half) / (1 + z2 / n)


def fpr(answers: DataFrame, name: str = "maybe", by: tuple[str, ...] = ()) -> DataFrame:
    """Share of negative queries answered yes, with its interval."""
    row = answers.groupBy(*by).agg(F.count("*").alias("queries"), F.sum(F.col(name).cast("int")).cast("long").alias("false_positives"))
    low, high = wilson(F.col("false_positives"), F.col("queries"))
    return row.select(*by, "queries", "false_positives", (F.col("false_positives") / F.col("queries")).alias("fpr"), low.alias("low"), high.alias("high"))


def fpr_by_mask(answers: DataFrame, k: int, name: str = "maybe") -> DataFrame:
    """False-positive rate by mask, with the number of specified slots."""
    return fpr(answers, name, ("mask",)).withColumn("specified", F.lit(k) - F.bit_count("mask"))


def fpr_by_specified(answers: DataFrame, k: int, name: str = "maybe") -> DataFrame:
    return fpr(answers.withColumn("specified", F.lit(k) - F.bit_count("mask")), name, ("specified",))


def top_masks(table: DataFrame, measure: str, k: int = 10) -> DataFrame:
    return table.orderBy(F.desc(measure), "mask").limit(k)


def false_negatives(answers: DataFrame, name: str = "maybe", by: tuple[str, ...] = ()) -> DataFrame:
    """Keys of the index answered no; anything but zero is an error."""
    return answers.groupBy(*by).agg(F.count("*").alias("keys"), F.sum((~F.col(name)).cast("int")).cast("long").alias("false_negatives"))


def model_rates(positives: DataFrame, negatives: DataFrame, tau: float, score: str = "score") -> tuple[float, float]:
    """(tpr, fpr) of a classifier at a cutoff."""
    share = lambda df: df.agg(F.avg((F.col(score) >= tau).cast("double"))).first()[0] or 0.0
    return share(positives), share(negatives)


def model_bits(parameters: int, bits: int = 32, dictionary_bytes: int = 0, strict: bool = False) -> int:
    """Parameters only, or with the vocabularies' strings if strict."""
    return parameters * bits + (8 * dictionary_bytes if strict else 0)


def bits_per_key(total_bits: float, n: int) -> float:
    return total_bits / n if n else 0.0


def space_reduction(learned_bits: float, classical_bits: float) -> float:
    return 1 - learned_bits / classical_bits if classical_bits else 0.0


def ablation(with_bits: float, without_bits: float) -> float:
    """Change of total bits by one optimisation; negative is a saving."""
    return with_bits / without_bits - 1 if without_bits else math.nan


def pair_density(df: DataFrame, attrs) -> DataFrame:
    """For each pair of attributes: observed value pairs over all combinations. 1 means no negatives exist."""
    attrs = list(attrs)
    pairs = [(a, b) for i, a in enumerate(attrs) for b in attrs[i + 1 :]]
    sets = [[a] for a in attrs] + [list(p) for p in pairs]
    k = len(attrs)
    counts = df.groupingSets([[F.col(a) for a in s] for s in sets], *attrs).agg(F.grouping_id().cast("int").alias("mask")).groupBy("mask").agg(F.count("*").alias("n"))
    code = lambda s: sum(1 << (k - 1 - attrs.index(a)) for a in attrs if a not in s)
    table = {r["mask"]: r["n"] for r in counts.collect()}  # k + k(k-1)/2 rows
    rows = [(a, b, table.get(code([a, b]), 0), table.get(code([a]), 0) * table.get(code([b]), 0)) for a, b in pairs]
    return df.sparkSession.createDataFrame(rows, "a string, b string, observed long, possible long").withColumn("density", F.col("observed") / F.col("possible"))


def skip(candidates: DataFrame, truth: DataFrame, pages: int) -> DataFrame:
    """candidates and truth (value, page): the share of pages not read, and pages read in vain."""
    asked = candidates.groupBy("value").agg(F.count("*").alias("read")).join(truth.groupBy("value").agg(F.count("*").alias("needed")), "value", "left").fillna(0, ["needed"])
    return asked.agg(F.avg(1 - F.col("read") / F.lit(pages)).alias("skip_ratio"), F.sum(F.col("read") - F.col("needed")).cast("long").alias("wasted_pages"))
