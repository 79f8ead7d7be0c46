import itertools

import numpy as np
import pytest
from pyspark.sql import functions as F

from tuplesieve.functions import sql
from tuplesieve.operators import bloom, exact, keys, learned, metrics, negatives, pruning, score, train
from tuplesieve.operators.bloom import BloomPlan
from tuplesieve.operators.network import Slot, TupleNet, columns_of, sigmoid
from tuplesieve.operators.ranks import ranked
from tuplesieve.plans import threshold
from tuplesieve.plans.spec import ANY, mask_of
from tuplesieve.sources.io import load_index, save_index

NASTY = ["", "*", "?", "~", "v1:a", "a|b", "é", "x" * 200, None]


@pytest.fixture(scope="module")
def nasty(spark):
    return spark.createDataFrame([(a, b) for a, b in itertools.product(NASTY, NASTY[:4])] + [("1", None), ("1", "2")], "a string, b string")


@pytest.fixture(scope="module")
def structured(spark):
    """Values of a and b co-occur only in the same half; c is free."""
    return spark.range(4000).select(F.concat(F.lit("a"), F.col("id") % 20).alias("a"), F.concat(F.lit("b"), F.col("id") % 2 * 10 + F.floor(F.col("id") / 40) % 10).alias("b"), F.concat(F.lit("c"), F.floor(F.col("id") / 7) % 5).alias("c"))


def test_strategies_agree(nasty, structured):
    for df, attrs in ((nasty, ["a", "b"]), (structured, ["a", "b", "c"])):
        expected = sorted(r["key"] for r in keys.closure(df, attrs).select("key").collect())
        assert len(set(expected)) == len(expected)
        masks = tuple(range((1 << len(attrs)) - 1))
        for strategy, m in (("sets", masks), ("lattice", "all"), ("expand", "all")):
            assert sorted(r["key"] for r in keys.closure(df, attrs, m, strategy=strategy).select("key").collect()) == expected, strategy


def test_null_is_not_a_wildcard(spark):
    got = {r["key"] for r in keys.closure(spark.createDataFrame([("1", None), ("1", "2")], "a string, b string"), ["a", "b"]).collect()}
    assert got == {"v1:1~", "v1:1v1:2", "v1:1*", "*~", "*v1:2"}


def test_floats_are_refused(spark):
    with pytest.raises(TypeError):
        keys.closure(spark.createDataFrame([(1.5,)], "a double"), ["a"])


@pytest.mark.parametrize("layout,family,strategy", [("flat", "md5", "arrow"), ("flat", "xxhash64", "explode"), ("blocked", "xxhash64", "broadcast"), ("blocked", "xxhash64", "shuffle"), ("blocked", "md5", "arrow")])
def test_filters_miss_nothing(nasty, layout, family, strategy):
    closed = keys.closure(nasty, ["a", "b"])
    plan = BloomPlan.of(closed.count(), 0.01, layout, family)
    table = bloom.build(closed, "key", plan)
    assert metrics.false_negatives(bloom.probe(closed, "key", table, strategy=strategy)).first()["false_negatives"] == 0
    other = closed.select(F.concat(F.lit("no"), "key").alias("key"))
    assert bloom.probe(other, "key", table, strategy=strategy).filter("maybe").count() <= 8


def test_building_from_rows_sets_the_same_bits(structured):
    attrs = ["a", "b", "c"]
    closed = keys.closure(structured, attrs)
    plan = BloomPlan.of(closed.count(), 0.01)
    bits = lambda t: {r["bucket"]: bytes(r["bits"]) for r in t.segments.collect()}
    assert bits(bloom.build(closed, "key", plan)) == bits(bloom.build_from_rows(structured.repartition(7), attrs, plan))


def test_merging(spark):
    plan = BloomPlan(500, 20_000, 5, "flat", "md5")
    all_keys = spark.range(600).select(F.col("id").cast("string").alias("key"))
    low, high = bloom.build(all_keys.filter("key < '5'"), "key", plan), bloom.build(all_keys.filter("key >= '3'"), "key", plan)
    both = bloom.union(low, high)
    assert bloom.probe(all_keys, "key", both).filter("not maybe").count() == 0
    assert bloom.cardinality(both) == pytest.approx(600, rel=0.05)
    with pytest.raises(ValueError):
        bloom.union(low, bloom.build(all_keys, "key", BloomPlan(500, 30_000, 5, "flat", "md5")))


def test_empty_set_answers_no(spark, structured):
    none = keys.closure(structured, ["a"]).limit(0)
    table = bloom.build(none, "key", BloomPlan.of(0, 0.01))
    assert bloom.probe(keys.closure(structured, ["a"]), "key", table).filter("maybe").count() == 0


def test_negatives_are_negative_and_repeatable(structured):
    attrs = ["a", "b", "c"]
    closed = keys.closure(structured, attrs)
    for make in (lambda df: negatives.pairwise(df, attrs, 500), lambda df: negatives.mask_matched(df, attrs, 500)):
        one, two = make(structured), make(structured.repartition(5))
        assert one.count() > 100
        assert exact.present(one, closed).count() == 0
        assert {r["key"] for r in one.collect()} == {r["key"] for r in two.collect()}
    parts = negatives.split(negatives.pairwise(structured, attrs, 500))
    assert parts["train"].join(parts["test"], "key").count() == 0
    with pytest.raises(negatives.NoNegatives):
        negatives.pairwise(structured.select("a", "c"), ["a", "c"], 10)


def test_ranks_are_global(spark):
    df = spark.range(1000).select((F.col("id") * 7919 % 1000).alias("v")).repartition(6)
    assert [r["rank"] for r in ranked(df, "v").orderBy("v").collect()] == list(range(1000))


@pytest.fixture(scope="module")
def trained(structured):
    attrs = ["a", "b", "c"]
    closed = keys.closure(structured, attrs).cache()
    parts = negatives.split(negatives.mask_matched(structured, attrs, 6000))
    net = TupleNet(train.slots_of(structured, attrs, high_card=15), 6, 12)
    return closed, parts, score.NetScorer(tuple(attrs), train.fit(closed, parts["train"], net, 4000, epochs=12, rate=0.03))


def test_encoders_follow_cardinality(trained):
    assert {s.attr: s.kind for s in trained[2].net.slots} == {"a": "gru", "b": "gru", "c": "lookup"}


def test_expression_scores_equal_the_network(trained):
    closed, _, scorer = trained
    rows = scorer.score(closed).toPandas()
    clean = {a: [None if v is None or v != v else v for v in rows[a]] for a in scorer.attrs}
    z, _ = scorer.net.forward(columns_of(clean, rows["mask"].to_numpy().astype(np.int64), list(scorer.attrs)))
    assert np.abs(sigmoid(z) - rows["score"].to_numpy()).max() < 1e-12


@pytest.mark.parametrize("layout", [None, "classical", "plain", "sandwich"])
def test_learned_indexes_miss_nothing(trained, layout, tmp_path, spark):
    closed, parts, scorer = trained
    index = learned.build(closed, parts["tune"], scorer, 0.01, layout=layout, rule="plain" if layout == "plain" else "clipped", charge_model=False)
    assert learned.verify(index, closed) == 0
    save_index(index, str(tmp_path / "i"), "one")
    again = load_index(spark, str(tmp_path / "i"), "one")
    assert learned.verify(again, closed) == 0
    answers = lambda i: {(r["query_id"], r["maybe"]) for r in learned.probe(i, parts["test"]).select("query_id", "maybe").collect()}
    got = answers(index)
    assert got == answers(again)
    assert sum(m for _, m in got) / len(got) < 0.05
    staged = learned.trace(index, closed).groupBy("stage").count().collect()
    assert sum(r["count"] for r in staged) == closed.count()


def test_unknown_values_and_wildcards(trained, spark):
    closed, parts, scorer = trained
    index = learned.build(closed, parts["tune"], scorer, 0.01, charge_model=False)
    assert learned.query(index, spark, {"a": "a1", "b": ANY}, {"c": "c3"}) == [True, True]
    assert learned.query(index, spark, {"c": "nowhere"}) == [False]


def test_learning_saves_bits_where_there_is_structure(trained):
    closed, parts, scorer = trained
    index = learned.build(closed, parts["tune"], scorer, 0.01, charge_model=False)
    assert index.front_bits + index.filter.plan.m < 0.8 * index.classical_bits
    leak = learned.build(closed, parts["tune"], score.PopcountScorer(scorer.attrs), 0.01)
    assert leak.total_bits > 0.9 * leak.classical_bits


def test_cutoff_rules(trained):
    closed, parts, scorer = trained
    curve = threshold.roc(scorer.score(closed), scorer.score(parts["tune"])).cache()
    best = {rule: threshold.best_cutoff(curve, rule, 0.001).first() for rule in threshold.RULES}
    assert best["kl"]["tau"] == best["min_bits"]["tau"]
    assert best["clipped"]["bits"] >= best["min_bits"]["bits"] - 1e-9


def test_allreduce_learns(structured):
    attrs = ["a", "b"]
    closed = keys.closure(structured, attrs, masks=(0,))
    drawn = negatives.pairwise(structured, attrs, 400)
    net = TupleNet(train.slots_of(structured, attrs), 4, 8)
    fitted = train.fit(closed, drawn, net, mode="allreduce", steps=12, rate=0.1)
    scorer = score.NetScorer(tuple(attrs), fitted)
    mean = lambda df: scorer.score(df).agg(F.avg("score")).first()[0]
    assert mean(closed) > mean(drawn) + 0.3


def test_groups_learn(structured):
    closed = keys.closure(structured, ["a", "b"], masks=(0,)).withColumn("y", F.lit(1.0))
    drawn = negatives.pairwise(structured, ["a", "b"], 300).withColumn("y", F.lit(0.0))
    both = closed.select("mask", "a", "b", "y").unionByName(drawn.select("mask", "a", "b", "y"))
    examples = both.withColumn("g", F.lit("one")).unionByName(both.withColumn("g", F.lit("two")))
    nets = train.nets_of(train.fit_groups(examples, "g", ["a", "b"]), "g")
    assert set(nets) == {"one", "two"} and nets["one"].parameters == nets["two"].parameters


def test_pruned_joins_are_exact(spark):
    fact = spark.range(3000).select((F.col("id") % 300).alias("k"), "id")
    dim = spark.range(0, 300, 7).select(F.col("id").alias("k"))
    index = pruning.index_of(dim, ["k"])
    assert pruning.sieve_join(fact, dim, ["k"], index).count() == fact.join(dim, "k").count()
    assert pruning.sieve_anti(fact, dim, ["k"], index).count() == fact.join(dim, "k", "left_anti").count()
    with pytest.raises(ValueError):
        pruning.sieve_join(fact, dim, ["k"], index, "left")


def test_grouped_filters(spark):
    pairs = spark.range(2000).select((F.col("id") % 37).cast("string").alias("set_id"), F.col("id").cast("string").alias("item"))
    made = bloom.build_grouped(pairs, "set_id", "item", 0.01)
    assert bloom.probe_grouped(pairs, made, "set_id", "item").filter("not maybe").count() == 0
    wrong = pairs.select("set_id", F.concat(F.lit("x"), "item").alias("item"))
    assert bloom.probe_grouped(wrong, made, "set_id", "item").filter("maybe").count() < 80


def test_sql_functions(spark, nasty):
    closed = keys.closure(nasty, ["a", "b"])
    table = bloom.build(closed, "key", BloomPlan.of(closed.count(), 0.01, "flat", "md5"))
    sql.register(spark, {"nasty": table})
    closed.createOrReplaceTempView("closed_keys")
    assert spark.sql("SELECT count(*) FROM closed_keys WHERE NOT might_match('nasty', key)").first()[0] == 0
    assert spark.sql("SELECT tuple_key(array('é', NULL, 'x'), 1)").first()[0] == "v2:é~*"
    assert spark.sql("SELECT bernoulli_kl(0.9D, 0.05D)").first()[0] == pytest.approx(2.376205, abs=1e-6)
    assert spark.sql("SELECT count(*) FROM expand_masks(array('a', 'b', 'c'))").first()[0] == 7
    native = [r["p"] for r in spark.sql("SELECT 'k' AS key").select(F.explode(BloomPlan(1, 1000, 4, "flat", "md5").positions(F.col("key"))).alias("p")).collect()]
    assert [r["pos"] for r in spark.sql("SELECT * FROM hash_positions('k', 1000, 4)").collect()] == native


def test_estimate(structured):
    exactly = {r["mask"]: r["keys"] for r in metrics.closure_size(keys.closure(structured, ["a", "b", "c"])).collect()}
    for r in keys.estimate(structured, ["a", "b", "c"]).collect():
        assert r["keys"] == pytest.approx(exactly[r["mask"]], rel=0.05, abs=1)


def test_a_dictionary_is_never_cut(structured, monkeypatch):
    counts = train.distinct_counts(structured, ["a"])
    monkeypatch.setattr(train, "MAX_DICTIONARY", counts["a"])
    assert len(train.slots_of(structured, ["a"], float("inf"))[0].values) >= counts["a"]
    monkeypatch.setattr(train, "MAX_DICTIONARY", counts["a"] - 1)
    with pytest.raises(ValueError, match="distinct values"):
        train.slots_of(structured, ["a"], float("inf"))


def test_the_sweep_builds_and_measures_each_index(structured):
    from tuplesieve.operators import sweep

    rows = {r["attrs"]: r for r in sweep.subset_sweep(structured, ["a", "b", "c"], n_negatives=2000, most=200, epochs=2, high_card=15, subsets=[("a", "b"), ("a", "c")]).collect()}
    assert set(rows) == {"a,b", "a,c"}
    for name, r in rows.items():
        attrs = name.split(",")
        assert r["n_keys"] == keys.closure(structured.select(*attrs), attrs).count() and r["false_negatives"] == 0
        assert r["total_bits"] == r["model_bits"] + r["front_bits"] + r["backup_bits"]
    # a and c have no negatives: no rate is made up.
    assert rows["a,c"]["fpr"] is None and rows["a,c"]["layout"] == "classical" and 0 <= rows["a,b"]["fpr"] < 0.1


def test_the_sweep_counts_each_subsets_closure_and_draws_certified_negatives(structured):
    from tuplesieve.operators import sweep

    attrs = ["a", "b", "c"]
    rows = keys.canonical(structured, attrs).distinct()
    closed = keys.closure(rows, attrs)
    subsets = {mask_of(attrs, s): list(s) for n in (2, 3) for s in itertools.combinations(attrs, n)}
    counted = {r["subset"]: r["count"] for r in sweep.exploded(closed, list(subsets), 3).groupBy("subset").count().collect()}
    assert counted == {s: keys.closure(rows.select(*used), used).count() for s, used in subsets.items()}
    sizes = {r["mask"]: r["keys"] for r in metrics.closure_size(closed).collect()}
    drawn = negatives.for_subsets(rows, attrs, {s: {m: c for m, c in sizes.items() if not s & ~m} for s in subsets}, 400)
    assert {r["subset"] for r in drawn.select("subset").distinct().collect()} == {mask_of(attrs, ["a", "b"]), 0}
    assert exact.present(drawn, closed).count() == 0 and drawn.filter("subset & ~mask <> 0").count() == 0


def test_filters_of_many_sets(spark):
    from tuplesieve.plans import sizing

    items = spark.range(30_000).select(F.when(F.col("id") < 29_000, "large").otherwise("small").alias("set_id"), F.col("id").cast("string").alias("item"))
    plans = {"large": sizing.classical(29_000, 0.01), "small": sizing.classical(1000, 0.01), "empty": sizing.classical(0, 0.01), "open": sizing.classical(5, 1.0)}
    made = bloom.build_many(items, plans)
    ask = lambda df: bloom.probe_many(df, made, plans, "set_id", "item", "maybe")
    assert ask(items).filter("not maybe").count() == 0
    other = items.select("set_id", F.concat(F.lit("x"), "item").alias("item"))
    assert ask(other).filter("maybe").count() < 600
    assert {r["maybe"] for r in ask(other.withColumn("set_id", F.lit("empty"))).collect()} == {False}
    assert {r["maybe"] for r in ask(other.withColumn("set_id", F.lit("open"))).collect()} == {True}


def test_the_main_experiment_is_registered_on_all_attributes(monkeypatch):
    from tuplesieve import registry
    from tuplesieve.operators import sweep, workloads

    asked = []
    monkeypatch.setattr(workloads, "impressions_geo", lambda spark, d: None)
    monkeypatch.setattr(sweep, "subset_sweep", lambda df, attrs, **more: asked.append(list(attrs)))
    monkeypatch.setattr(workloads, "experiment", lambda df, attrs, layouts, **more: asked.append([*attrs, more.get("masks", "all"), *layouts]) or [])
    monkeypatch.setattr(registry, "_report", lambda *rows: None)
    registry.queries()["subset_sweep_report"](None, "")
    registry.queries()["wildcard_index_report"](None, "")
    assert asked == [workloads.GEO, [*workloads.GEO, "all", "plain", "sandwich"]]


def test_no_key_is_ever_rejected(structured, monkeypatch):
    attrs = ["a", "b"]
    closed = keys.closure(structured, attrs, masks=(0,))
    drawn = negatives.pairwise(structured, attrs, 400)
    slots = train.slots_of(structured, attrs)
    cut = [Slot(s.attr, s.kind, values=s.values[: len(s.values) // 2]) for s in slots]
    scorer = score.NetScorer(tuple(attrs), train.fit(closed, drawn, TupleNet(cut, 4, 8), 400, epochs=2))
    with pytest.raises(ValueError, match="without vectors"):
        learned.build(closed, drawn, scorer, charge_model=False)
    for unknown in ("backup", "score"):
        for layout in ("plain", "sandwich"):
            index = learned.build(closed, drawn, scorer, rule="plain" if layout == "plain" else "clipped", layout=layout, charge_model=False, unknown=unknown)
            assert learned.verify(index, closed) == 0, (unknown, layout)


def test_unknown_values_do_not_train_known_ones():
    slot = Slot("a", "lookup", values=["x", "y"])
    net = TupleNet([slot], 3, 4, seed=2)
    z, saved = net.forward(columns_of({"a": ["new"]}, np.array([0]), ["a"]))
    grads = net.backward(saved, np.ones(1))
    assert not grads["a.rows"].any()
    one, two = (TupleNet([Slot("a", "gru", chars="ab", max_chars=most)], 3, 4, seed=3) for most in (None, 30))
    long = ["a" * 40 + "b", "a" * 40 + "a"]
    assert len(set(one.forward(columns_of({"a": long}, np.zeros(2, int), ["a"]))[0])) == 2 and len(set(two.forward(columns_of({"a": long}, np.zeros(2, int), ["a"]))[0])) == 1


def test_prepared_scores_are_the_same(trained):
    closed, parts, scorer = trained
    ready = scorer.prepared(closed.filter("a <> 'a1' or a is null"))
    a, b = ({r["key"]: r["score"] for r in s.score(closed).select("key", "score").collect()} for s in (scorer, ready))
    # Batches of other rows may round differently, far inside the guard that builds leave around a cutoff.
    assert a.keys() == b.keys() and max(abs(a[k] - b[k]) for k in a) < 1e-12


def test_scans_ask_pages_without_joining_on_a_constant(spark, tmp_path):
    from tuplesieve.operators import workloads

    rows = spark.range(4000).select(F.format_string("v%03d", F.floor(F.col("id") / 40)).alias("value"), F.lpad(F.floor(F.col("id") / 100).cast("string"), 8, "0").alias("page"))
    stored = workloads.stored_by_page(rows)
    closed = keys.closure(rows, ["value", "page"], masks=(0,))
    table = bloom.build(closed, "key", BloomPlan.of(closed.count(), 0.001))
    probe = lambda q: bloom.probe(q, "key", table)
    asked = spark.createDataFrame([("v007",), ("v042",)], "value string")
    found = pruning.scan(stored, "value", "page", asked, probe, closed.select("page"))
    assert found.count() == rows.join(asked, "value", "left_semi").count() == 80
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "In(page" in plan and "Cartesian" not in plan and "NestedLoop" not in plan
    pages = pruning.candidate_pages(asked, "value", rows, "page", probe)
    assert "Cartesian" not in (plan := pages._jdf.queryExecution().executedPlan().toString()) and "NestedLoop" not in plan and "_one" not in plan
    with pytest.raises(ValueError, match="stated values"):
        pruning.candidate_pages(rows, "value", rows, "page", probe, most=5)


def test_the_system_runtime_filter_fires(spark):
    """The reference beside sieve_join: where Spark does not broadcast, it filters the fact by the dimension's keys."""
    settings = {"spark.sql.autoBroadcastJoinThreshold": "-1", "spark.sql.optimizer.runtime.bloomFilter.applicationSideScanSizeThreshold": "0", "spark.sql.optimizer.runtime.bloomFilter.enabled": "true"}
    before = {k: spark.conf.get(k) for k in settings}
    try:
        for k, v in settings.items():
            spark.conf.set(k, v)
        from tuplesieve import registry

        plan = registry.queries()["runtime_filter_join"](spark, "/root/testdata/sf0.01")._jdf.queryExecution().optimizedPlan().toString()
        assert "might_contain" in plan
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)
