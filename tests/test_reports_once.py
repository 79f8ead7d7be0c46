"""Reports make their inputs once; experiments on all partial tuples shuffle rows, not keys."""

from tuplesieve import registry
from tuplesieve.operators import keys, workloads


def test_the_ablation_reads_documents_once(monkeypatch):
    made, used = [], []
    monkeypatch.setattr(workloads, "tokens", lambda *a: made.append(a) or "tokens")
    monkeypatch.setattr(registry, "stored", lambda df: f"stored {df}", raising=False)
    monkeypatch.setattr(workloads, "evaluate", lambda df, **how: used.append(df))
    monkeypatch.setattr(registry, "_report", lambda *rows: None)
    registry.queries()["ablation_report"](None, "")
    assert len(made) == 1 and used == ["stored tokens"] * 4


def test_experiments_anchor_their_closures(spark, monkeypatch):
    asked, whole = [], keys.closure
    monkeypatch.setattr(keys, "closure", lambda *a, **b: asked.append(b.get("strategy")) or whole(*a, **b))
    df = spark.range(400).selectExpr("cast(id % 20 as string) a", "cast(id % 20 % 4 as string) b")
    row = workloads.evaluate(df, ["a", "b"], "all", n_negatives=400, most=100, epochs=1, charge_model=False)
    assert asked == ["anchored"] and row["n_keys"] == 44 and row["false_negatives"] == 0


def test_encoders_share_a_closure_and_its_negatives(spark, monkeypatch):
    asked, drew, whole, draw = [], [], keys.closure, workloads.draw_negatives
    monkeypatch.setattr(keys, "closure", lambda *a, **b: asked.append(a) or whole(*a, **b))
    monkeypatch.setattr(workloads, "draw_negatives", lambda *a, **b: drew.append(a) or draw(*a, **b))
    df = spark.range(400).selectExpr("cast(id % 20 as string) a", "cast(id % 20 % 4 as string) b")
    monkeypatch.setattr(workloads, "impressions_geo", lambda *_: df)
    monkeypatch.setattr(workloads, "GEO", ["a", "b"])
    monkeypatch.setattr(registry, "WILDCARDS", {"attrs": ["a", "b"], "dim": 2, "hidden": 3})
    got = registry.queries()["wildcard_encoder_report"](spark, "").collect()
    assert len(got) == 3 and len(asked) == len(drew) == 1 and all(r["false_negatives"] == 0 for r in got)
