"""What must hold for large dictionaries and filters: nothing whole on the driver."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from tuplesieve.functions import hashing
from tuplesieve.operators import bloom, keys, learned, negatives, score, train, workloads
from tuplesieve.operators.bloom import BloomPlan
from tuplesieve.operators.network import TupleNet, columns_of, first_vectors, sigmoid


@pytest.fixture(scope="module")
def pages(spark):
    """Values and pages that co-occur in the same half; NULL is a value too."""
    rows = spark.range(3000).select(F.when(F.col("id") % 60 != 7, F.concat(F.lit("v"), F.col("id") % 60)).alias("value"), F.lpad((F.floor(F.col("id") / 60) * 2 + F.col("id") % 2).cast("string"), 8, "0").alias("page"))
    return rows.distinct()


@pytest.fixture
def small_limits(monkeypatch):
    monkeypatch.setattr(train, "MAX_WHOLE", 10)
    monkeypatch.setattr(train, "MAX_DICTIONARY", 20)


def test_a_large_dictionary_stays_on_the_executors(pages, small_limits):
    closed = keys.closure(pages, ["value", "page"], masks=(0,))
    parts = negatives.split(negatives.known_random(pages, "value", "page", 3000))
    with pytest.raises(ValueError, match="distinct values"):
        train.slots_of(pages, ["value", "page"], float("inf"))
    taught = train.examples(closed, parts["train"], ["value", "page"], 25)
    slots = train.slots_of(pages, ["value", "page"], float("inf"), taught=taught[:2])
    assert [s.drawn for s in slots] == [True, True] and all(len(s.values) + s.rest == n for s, n in zip(slots, (60, 100))) and slots[1].rest > 0
    net = train.fit_arrays(TupleNet(slots, 4, 8), *taught, epochs=2)
    assert net.parameters == TupleNet(slots, 4, 8).parameters == (61 + 101) * 4 + 2 * 4 * 8 + 8 + 8 + 1
    scorer = score.NetScorer(("value", "page"), net)
    with pytest.raises(ValueError, match="prepared"):
        scorer.score(closed)
    scorer = scorer.prepared(closed)
    rows = scorer.score(closed).toPandas()
    clean = {a: [None if v is None or v != v else v for v in rows[a]] for a in ("value", "page")}
    z, _ = net.forward(columns_of(clean, np.zeros(len(rows), int), ["value", "page"]))
    assert np.abs(sigmoid(z) - rows["score"].to_numpy()).max() < 1e-12
    # A value of no key has no vector, though one could be drawn for it.
    stranger = closed.limit(1).withColumn("page", F.lit("99999999"))
    assert scorer.score(stranger).first()["score"] is None and scorer.score(stranger, fill=True).first()["score"] is not None
    index = learned.build(closed, parts["tune"], scorer, charge_model=False)
    assert learned.verify(index, closed) == 0 and learned.probe(index, stranger.withColumn("key", keys.tuple_key(["value", "page"], F.col("mask")))).count() == 1


def test_shifts_and_reports_need_no_whole_dictionary(pages, small_limits):
    taught = train.examples(keys.closure(pages, ["value", "page"], masks=(0,)), negatives.known_random(pages, "value", "page", 2000), ["value", "page"], 300)
    net = TupleNet(train.slots_of(pages, ["value", "page"], float("inf"), taught=taught[:2]), 4, 8)
    _, z, shifts = train.explicit_shifts(None, None, net, 0.3, epochs=2, taught=taught)
    assert len(z) == len(shifts) == 300
    row = workloads.evaluate(pages, ["value", "page"], "all", masks=(0,), sampler="page", n_negatives=3000, most=300, epochs=2, high_card=float("inf"), charge_model=False)
    assert row["n_keys"] == pages.count() and row["false_negatives"] == 0 and row["layout"] != "" and 0 <= row["fpr"] < 0.1


def test_drawn_vectors_depend_on_the_value_alone():
    many = first_vectors([f"x{i}" for i in range(5000)] + [None, ""], 6)
    assert (first_vectors(["x17"], 6)[0] == many[17]).all() and (many[-1] != many[-2]).any()
    assert abs(many.mean()) < 0.01 and many.std() == pytest.approx(0.3, abs=0.01)


def test_blocked_filters_set_the_bits_of_their_positions(spark):
    asked = spark.range(3000).select(F.col("id").cast("string").alias("key"))
    for family in ("xxhash64", "md5"):
        plan = BloomPlan.of(3000, 1e-30, "blocked", family)
        made = {r["bucket"]: np.unpackbits(np.frombuffer(r["bits"], np.uint8), bitorder="little") for r in bloom.build(asked, "key", plan).segments.collect()}
        for r in asked.limit(50).select(hashing.block(F.col("key"), plan.segments, family).alias("b"), plan.positions(F.col("key")).alias("p")).collect():
            assert made[r["b"]][r["p"]].all()
        assert len(made) == plan.segments > 10
        answers = [{(r["key"], r["maybe"]) for r in bloom.probe(asked.unionByName(spark.createDataFrame([("no",), (None,)], "key string")), "key", bloom.build(asked, "key", plan), strategy=s).collect()} for s in ("arrow", "broadcast", "shuffle")]
        assert answers[0] == answers[1] == answers[2] and sum(m for _, m in answers[0]) == 3000
