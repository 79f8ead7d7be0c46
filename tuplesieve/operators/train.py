"""Fitting the network: choice of encoders, Adam, and three places to run it.

driver: a bounded sample, chosen by hash, is collected. allreduce: each step's gradient is summed over partitions.
per_group: one model for each group of a DataFrame, fitted where the group is."""

from __future__ import annotations

import json

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tuplesieve.operators.keys import canonical
from tuplesieve.operators.network import Slot, TupleNet, columns_of
from tuplesieve.operators.robust import ShiftedLoss

#: Rows collected at most for training on the driver, and values of a lookup dictionary; more values are an error.
MAX_SAMPLE, MAX_DICTIONARY = 2_000_000, 1_000_000
#: Dictionaries up to this size are held whole where the examples are known; of larger ones the network holds the values
#: that training moves.
MAX_WHOLE = 50_000


def distinct_counts(df: DataFrame, attrs, approximate: bool = False) -> dict[str, int]:
    count = F.approx_count_distinct if approximate else F.count_distinct
    return canonical(df, attrs).agg(*[count(a).alias(a) for a in attrs]).first().asDict()


def choose(counts: dict[str, int], high_card: float = 500) -> dict[str, str]:
    """Direct vectors up to high_card distinct values, characters beyond."""
    return {a: "gru" if n > high_card else "lookup" for a, n in counts.items()}


def slots_of(df: DataFrame, attrs, high_card: float = 500, counts: dict[str, int] | None = None, max_chars: int | None = None, taught: tuple[dict, np.ndarray] | None = None) -> list[Slot]:
    """Encoders by cardinality. taught: values by attribute and masks of all examples of the training to come; a large
    dictionary then stays on the executors, but for the values among them."""
    counts = counts or distinct_counts(df, attrs)
    rows = canonical(df, attrs)
    out = []
    for a, kind in choose({a: counts[a] for a in attrs}, high_card).items():
        if kind == "lookup" and taught is not None and counts[a] > MAX_WHOLE:
            clean, masks = taught
            wild = (masks >> (len(attrs) - 1 - list(attrs).index(a))) & 1
            seen = {v for v, w in zip(clean[a], wild.tolist()) if not w}
            values = sorted(seen, key=lambda v: (v is not None, v or ""))
            n, whole = rows.select(a).distinct().agg(F.count("*"), F.coalesce(F.sum(F.octet_length(a)), F.lit(0))).first()
            out.append(Slot(a, kind, values=values, drawn=True, rest=n - len(values), rest_bytes=whole - sum(len((v or "").encode()) for v in values)))
        elif kind == "lookup":
            # A dictionary cut short would make false negatives: values outside it are taken for values of no key.
            values = [r[0] for r in rows.select(a).distinct().orderBy(F.col(a).asc_nulls_first()).limit(MAX_DICTIONARY + 1).collect()]
            if len(values) > MAX_DICTIONARY:
                raise ValueError(f"{a} has more than {MAX_DICTIONARY} distinct values, too many for a lookup dictionary: lower high_card, so that it gets a character network")
            out.append(Slot(a, kind, values=values))
        else:
            chars = rows.select(F.explode(F.array_distinct(F.split(a, ""))).alias("c")).filter("c <> ''").distinct().orderBy("c").collect()  # bounded by Unicode
            out.append(Slot(a, kind, chars="".join(r["c"] for r in chars), max_chars=max_chars))
    return out


class Adam:
    def __init__(self, rate: float = 0.01, first: float = 0.9, second: float = 0.999):
        self.rate, self.first, self.second, self.t, self.m, self.v = rate, first, second, 0, {}, {}

    def step(self, params: dict, grads: dict) -> None:
        self.t += 1
        for k, g in grads.items():
            self.m[k] = self.first * self.m.get(k, 0.0) + (1 - self.first) * g
            self.v[k] = self.second * self.v.get(k, 0.0) + (1 - self.second) * g * g
            params[k] = params[k] - self.rate * (self.m[k] / (1 - self.first**self.t)) / (np.sqrt(self.v[k] / (1 - self.second**self.t)) + 1e-8)


def fit_arrays(net: TupleNet, batch: dict[str, list], masks: np.ndarray, labels: np.ndarray, epochs: int = 8, rate: float = 0.01, batch_rows: int = 1024, seed: int = 0, lam: float | None = None, mode: str = "profiled", weights: tuple[float, float] | None = None, loss: ShiftedLoss | None = None) -> TupleNet:
    """Minibatch Adam on arrays; the classes count alike unless weights are given. A loss that is given keeps its shifts."""
    attrs = [s.attr for s in net.slots]
    rng, adam, loss = np.random.default_rng(seed), Adam(rate), loss or ShiftedLoss(lam, mode)
    n, pos = len(labels), max(1, int(labels.sum()))
    weights = weights or (n / (2 * pos), n / (2 * max(1, n - pos)))
    columns = {a: np.array(batch[a], object) for a in attrs}
    for epoch in range(epochs):
        adam.rate = rate * (1 - epoch / epochs) ** 0.5
        order = rng.permutation(n)
        for at in range(0, n, batch_rows):
            rows = order[at : at + batch_rows]
            part = columns_of({a: columns[a][rows].tolist() for a in attrs}, masks[rows], attrs)
            z, saved = net.forward(part)
            grad = loss.gradient(z, labels[rows], rows) * np.where(labels[rows], *weights) / len(rows)
            adam.step(net.params, net.backward(saved, grad))
    return net.rounded()


def sample(keys: DataFrame, attrs, most: int, seed: int = 3) -> pd.DataFrame:
    """At most `most` rows, those of least hash: the same rows whatever the partitioning."""
    chosen = keys.select("mask", *attrs, F.xxhash64(F.lit(seed), "key").alias("_h")).orderBy("_h").limit(min(most, MAX_SAMPLE))
    return chosen.drop("_h").toPandas().astype(object)


def examples(positives: DataFrame, negatives: DataFrame, attrs, most: int) -> tuple[dict[str, list], np.ndarray, np.ndarray]:
    """Bounded samples of both as arrays: values by attribute, masks, labels."""
    pos, neg = sample(positives, attrs, most), sample(negatives, attrs, most)
    both = pd.concat([pos, neg])
    clean = {a: [None if pd.isna(v) else v for v in both[a]] for a in attrs}
    return clean, both["mask"].to_numpy().astype(np.int64), np.array([1.0] * len(pos) + [0.0] * len(neg))


def explicit_shifts(positives: DataFrame, negatives: DataFrame, net: TupleNet, lam: float, most: int = 20_000, epochs: int = 8, rate: float = 0.01, settle: int = 400, taught=None) -> tuple[TupleNet, np.ndarray, np.ndarray]:
    """(network, logits, shifts) of the sampled positives: trained with a shift kept for each positive. The last
    `settle` steps move the shifts alone, so that they belong to the network returned. taught: examples() already drawn."""
    attrs = [s.attr for s in net.slots]
    clean, masks, labels = taught or examples(positives, negatives, attrs, most)
    loss = ShiftedLoss(lam, "explicit")
    fitted = fit_arrays(net, clean, masks, labels, epochs, rate, loss=loss)
    z, _ = fitted.forward(columns_of(clean, masks, attrs))
    ids, positive = np.flatnonzero(labels), labels > 0
    for _ in range(settle):
        loss.gradient(z[positive], labels[positive], ids)
    return fitted, z[positive], np.array([loss.shifts[i] for i in ids.tolist()])


def fit(positives: DataFrame, negatives: DataFrame, net: TupleNet, most: int = 50_000, mode: str = "driver", epochs: int = 8, rate: float = 0.01, seed: int = 0, lam: float | None = None, shifts: str = "profiled", steps: int = 60) -> TupleNet:
    attrs = [s.attr for s in net.slots]
    if mode == "driver":
        return fit_arrays(net, *examples(positives, negatives, attrs, most), epochs, rate, seed=seed, lam=lam, mode=shifts)
    if mode == "allreduce":
        return fit_allreduce(positives, negatives, net, steps, rate, lam)
    raise ValueError(f"no training mode {mode}")


def gradient_sums(examples: DataFrame, net: TupleNet, lam: float | None = None) -> dict[str, np.ndarray]:
    """Gradient of the summed loss over a distributed table (mask, attrs, y): one row from each partition."""
    attrs = [s.attr for s in net.slots]
    shared = examples.sparkSession.sparkContext.broadcast(net)

    def run(parts):
        total: dict = {}
        for pdf in parts:
            if len(pdf):
                clean = {a: [None if pd.isna(v) else v for v in pdf[a]] for a in attrs}
                z, saved = shared.value.forward(columns_of(clean, pdf["mask"].to_numpy().astype(np.int64), attrs))
                g = shared.value.backward(saved, ShiftedLoss(lam).gradient(z, pdf["y"].to_numpy()) * pdf["w"].to_numpy())
                total = {k: total.get(k, 0) + v for k, v in g.items()}
        if total:
            yield pd.DataFrame({"param": list(total), "vals": [np.ravel(v).tolist() for v in total.values()]})

    parts = examples.mapInPandas(run, "param string, vals array<double>")
    # Summed element by element on the executors: one row for each parameter comes back.
    places = parts.select("param", F.posexplode("vals")).groupBy("param", "pos").agg(F.sum("col").alias("v"))
    rows = places.groupBy("param").agg(F.array_sort(F.collect_list(F.struct("pos", "v"))).alias("vs")).collect()
    return {r["param"]: np.array([x["v"] for x in r["vs"]]).reshape(net.params[r["param"]].shape) for r in rows}


def fit_allreduce(positives: DataFrame, negatives: DataFrame, net: TupleNet, steps: int = 60, rate: float = 0.05, lam: float | None = None) -> TupleNet:
    """Full-batch Adam over all examples: one job for each step, parameters on the driver, no lineage growth."""
    attrs = [s.attr for s in net.slots]
    n_pos, n_neg = positives.count(), negatives.count()
    weigh = lambda df, y, n: df.select("mask", *attrs, F.lit(y).alias("y"), F.lit(0.5 / max(1, n)).alias("w"))
    examples = weigh(positives, 1.0, n_pos).unionByName(weigh(negatives, 0.0, n_neg)).persist()
    adam = Adam(rate)
    for _ in range(steps):
        adam.step(net.params, gradient_sums(examples, net, lam))
    examples.unpersist()
    return net.rounded()


def fit_groups(examples: DataFrame, group: str, attrs, dim: int = 8, hidden: int = 16, high_card: float = 500, epochs: int = 8, rate: float = 0.02, most: int = 20_000) -> DataFrame:
    """One model for each group of (group, mask, attrs, y), as rows (group, param, vals). `most` bounds the examples
    of a group, by hash, before the groups are gathered."""
    from pyspark.sql import Window

    order = F.row_number().over(Window.partitionBy(group, "y").orderBy(F.xxhash64(*attrs, "mask")))
    bounded = examples.withColumn("_k", order).filter(F.col("_k") <= most).drop("_k")

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        clean = {a: [None if pd.isna(v) else v for v in pdf[a]] for a in attrs}
        slots = []
        for a in attrs:
            values = sorted({v for v in clean[a] if v is not None})
            slots.append(Slot(a, "lookup", values=[None, *values]) if len(values) <= high_card else Slot(a, "gru", chars="".join(sorted(set("".join(values))))))
        net = fit_arrays(TupleNet(slots, dim, hidden), clean, pdf["mask"].to_numpy().astype(np.int64), pdf["y"].to_numpy().astype(float), epochs, rate)
        shapes = json.dumps([{"attr": s.attr, "kind": s.kind, "values": s.values, "chars": s.chars} for s in slots])
        rows = [(pdf[group].iloc[0], k, list(v.shape), np.ravel(v).tolist()) for k, v in net.params.items()]
        return pd.DataFrame([(g, shapes, k, s, v) for g, k, s, v in rows], columns=[group, "slots", "param", "shape", "vals"])

    kind = dict(examples.dtypes)[group]
    return bounded.groupBy(group).applyInPandas(run, f"{group} {kind}, slots string, param string, shape array<int>, vals array<double>")


def nets_of(rows: DataFrame, group: str) -> dict:
    """Models of fit_groups, by group: bounded by groups times parameters."""
    out: dict = {}
    for r in rows.collect():
        out.setdefault(r[group], (json.loads(r["slots"]), {}))[1][r["param"]] = np.array(r["vals"]).reshape(r["shape"])
    return {g: TupleNet([Slot(**s) for s in slots], p[f"{slots[0]['attr']}.rows"].shape[1], p["head"].shape[0], params=p) for g, (slots, p) in out.items()}
