"""Cutoffs of a classifier from its curve of rates.

Scores are first counted in a fixed number of steps, so the cumulative window runs over so many rows at most,
whatever the data."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tuplesieve.plans import sizing

RULES = ("kl", "min_bits", "clipped", "plain", "rate_cap")


def roc(positives: DataFrame, negatives: DataFrame, steps: int = 2000, score: str = "score") -> DataFrame:
    """tau, tp, fp, p, n, tpr, fpr for each cutoff step with a score; yes is score >= tau. Rates are smoothed by half
    a case, so that no rate seen as zero makes a divergence infinite. NULL scores count as below every cutoff."""
    # A step's lower edge is its cutoff; the small addition keeps a score written as k / steps in step k.
    step = F.floor(F.coalesce(F.col(score), F.lit(0.0)) * steps + 1e-6).cast("int")
    both = positives.select(step.alias("step"), F.lit(1).alias("y")).unionByName(negatives.select(step.alias("step"), F.lit(0).alias("y")))
    counts = both.groupBy("step").agg(F.sum("y").alias("a"), F.sum(1 - F.col("y")).alias("b"))
    above = Window.orderBy(F.desc("step")).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    everything = Window.orderBy(F.desc("step")).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    out = counts.select((F.col("step") / F.lit(float(steps))).alias("tau"), F.sum("a").over(above).alias("tp"), F.sum("b").over(above).alias("fp"), F.sum("a").over(everything).alias("p"), F.sum("b").over(everything).alias("n"))
    smooth = lambda x, n: (F.col(x) + 0.5) / (F.col(n) + 1)
    return out.withColumn("tpr", smooth("tp", "p")).withColumn("fpr", smooth("fp", "n"))


def bits_expr(rate: float, tpr: Column, fpr: Column, rule: str) -> Column:
    """Bits per key at a cutoff, infinite where the rule's layout does not exist."""
    ln_a, inf = F.lit(sizing.LN_A), F.lit(float("inf"))
    sandwich = (F.log(F.lit(rate)) + sizing.kl_expr(tpr, fpr)) / ln_a
    plain = F.when(fpr < rate, (1 - tpr) * F.log((F.lit(rate) - fpr) / (1 - fpr)) / ln_a).otherwise(inf)
    if rule == "min_bits":
        return F.when(tpr > fpr, sandwich).otherwise(inf)
    if rule == "plain":
        return F.when(tpr > fpr, plain).otherwise(inf)
    return F.when((tpr > fpr) & (F.lit(rate) < fpr / tpr), sandwich).when(tpr > fpr, plain).otherwise(inf)


def best_cutoff(curve: DataFrame, rule: str = "clipped", rate: float = 0.01) -> DataFrame:
    """The curve's best row (none if no cutoff separates): kl maximises the divergence; min_bits minimises the
    sandwich's bits over all cutoffs; clipped minimises the bits of whichever layout exists; plain those without a front filter; rate_cap takes the least
    cutoff whose false-positive rate is at most half the target. Ties go to the higher cutoff, then are unique."""
    tpr, fpr = F.col("tpr"), F.col("fpr")
    rows = curve.withColumn("kl", sizing.kl_expr(tpr, fpr)).withColumn("bits", bits_expr(rate, tpr, fpr, rule)).filter("tpr > fpr")
    if rule == "kl":
        order = [F.desc("kl"), F.desc("tau")]
    elif rule in ("min_bits", "clipped", "plain"):
        order = ["bits", F.desc("tau")]
    elif rule == "rate_cap":
        rows, order = rows.filter(fpr <= rate / 2), ["tau"]
    else:
        raise ValueError(f"rule must be one of {RULES}")
    return rows.orderBy(*order).limit(1)
