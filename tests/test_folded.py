"""Closures whose masks share rows: the same keys, scores and negatives from fewer rows."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from tuplesieve.operators import keys, metrics, negatives, score, train, workloads
from tuplesieve.operators.network import TupleNet

ATTRS = ["country", "city", "day", "shop"]


@pytest.fixture(scope="module")
def rows(spark):
    """shop gives city, city gives country, NULL being a country; days differ by shop."""
    i = F.col("id")
    return keys.rows_of(spark.range(3000).select(F.when(i % 8 != 0, i % 8).alias("country"), (i % 40).alias("city"), (i % 9 + i % 40).alias("day"), F.format_string("shop %03d", i % 600).alias("shop")), ATTRS)


def test_masks_of_a_class_share_rows(rows):
    closed = keys.closure(rows, ATTRS, strategy="anchored")
    got = closed.select("mask", *ATTRS, "key").collect()
    assert sorted(got, key=lambda r: r["key"]) == sorted(keys.closure(rows, ATTRS).collect(), key=lambda r: r["key"])
    folded = keys.folded_of(closed)
    assert folded.rows.count() < len(got) / 3 and sorted(m for ms in folded.masks.values() for m in ms) == list(range(15))
    sizes = lambda df: {r["mask"]: r["keys"] for r in df.collect()}
    assert sizes(metrics.closure_size(closed)) == sizes(metrics.closure_size(closed.select("mask")))


@pytest.mark.parametrize("fill", [False, True])
def test_folded_rows_are_scored_as_their_keys(rows, fill):
    closed = keys.closure(rows, ATTRS, strategy="anchored")
    slots = train.slots_of(rows.filter("city <> '7'"), ATTRS, high_card=100)
    scorer = score.NetScorer(tuple(ATTRS), TupleNet(slots, 3, 5, seed=4))
    assert {s.kind for s in slots} == {"lookup", "gru"}
    once = workloads.kept(scorer.score(closed, fill), ATTRS)
    assert keys.folded_of(once).scored and once.columns == ["mask", *ATTRS, "key", "score"]
    got, each = ({r["key"]: r["score"] for r in df.collect()} for df in (once, scorer.score(closed.select("*"), fill)))
    assert got.keys() == each.keys() and any(x is None for x in each.values()) != fill
    assert all(got[k] is None if x is None else np.isclose(got[k], x, atol=1e-12) for k, x in each.items())


def test_the_closure_tells_pairs(rows, monkeypatch):
    closed = keys.closure(rows, ATTRS, strategy="anchored")
    weights = {r["mask"]: r["keys"] for r in metrics.closure_size(closed).collect()}
    draw = lambda **how: sorted(tuple(r) for r in negatives.mask_matched(rows, ATTRS, 500, 1, weights=weights, **how).collect())
    whole = draw()
    monkeypatch.setattr(metrics, "pair_density", None)
    monkeypatch.setattr(negatives, "observed_pairs", None)
    assert whole and draw(closed=closed) == [tuple(x) for x in whole]
