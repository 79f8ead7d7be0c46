"""Scorers over (mask, attrs): each adds a double `score`, NULL where a slot's value is in no dictionary.

The same code scores keys when filters are filled and queries when they are probed. Sums run in the order of slots, row
by row; recurrent states may round differently in other batches, far inside the guard that builds leave at a cutoff."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tuplesieve.operators.keys import Folded, folded_of, slot, wild
from tuplesieve.operators.network import WILD, TupleNet, sigmoid
from tuplesieve.operators.ranks import stored

#: Projected vectors of character-coded values up to this number are kept; each has 8 bytes for each hidden unit.
MAX_TABLE = 50_000


@dataclass
class PopcountScorer:
    """Counts specified slots: shows what a classifier gains from the shape of queries alone."""

    attrs: tuple[str, ...]
    bits: int = 0

    def score(self, df: DataFrame, fill: bool = False) -> DataFrame:
        k = len(self.attrs)
        return df.withColumn("score", (F.lit(k) - F.bit_count("mask")) / F.lit(float(k)))

    def prepared(self, keys: DataFrame) -> PopcountScorer:
        return self


@dataclass
class TabularScorer:
    """Share of positive mass in a cell, the cell being a hash of the mask and some slots: no network, exact in SQL."""

    attrs: tuple[str, ...]
    by: tuple[str, ...]
    cells: int
    table: DataFrame
    entry_bits: int = 16

    @property
    def bits(self) -> int:
        return self.cells * self.entry_bits

    @staticmethod
    def cell(attrs, by, cells: int) -> Column:
        text = F.concat(F.col("mask").cast("string"), *[F.concat(F.lit("|"), slot(F.col(a), wild(F.col("mask"), attrs, a))) for a in by])
        return F.pmod(F.conv(F.substring(F.md5(text), 1, 15), 16, 10).cast("long"), F.lit(cells))

    @staticmethod
    def fit(positives: DataFrame, negatives: DataFrame, attrs, by, cells: int = 1024) -> TabularScorer:
        cell = TabularScorer.cell(attrs, by, cells)
        both = positives.select(cell.alias("cell"), F.lit(1).alias("y")).unionByName(negatives.select(cell.alias("cell"), F.lit(0).alias("y")))
        counts = both.groupBy("cell").agg(F.sum("y").alias("p"), F.sum(1 - F.col("y")).alias("q"))
        totals = both.agg(F.sum("y").alias("tp"), F.sum(1 - F.col("y")).alias("tq")).first()
        p, q = F.col("p") / F.lit(float(max(1, totals["tp"] or 0))), F.col("q") / F.lit(float(max(1, totals["tq"] or 0)))
        return TabularScorer(tuple(attrs), tuple(by), cells, counts.select("cell", (F.floor(p / (p + q) * 10000) / 10000).alias("score")))

    def prepared(self, keys: DataFrame) -> TabularScorer:
        return self

    def score(self, df: DataFrame, fill: bool = False) -> DataFrame:
        table = F.broadcast(self.table.withColumnRenamed("cell", "_cell"))  # at most `cells` rows
        return df.withColumn("_c", self.cell(self.attrs, self.by, self.cells)).join(table, F.col("_c") == F.col("_cell"), "left").drop("_c", "_cell").fillna(0.0, ["score"])


class _Tables:
    """What a worker needs to score: for each slot the projected vectors of its known values, or the network."""

    def __init__(self, net: TupleNet, made: dict, fill: bool):
        self.net, self.fill, self.kept = net, fill, {}
        for s in net.slots:
            dense = net.params[f"{s.attr}.dense"]
            if s.kind == "lookup" and not s.drawn:
                self.kept[s.attr] = (s.values, net.params[f"{s.attr}.rows"][1:] @ dense)
            elif s.attr in made:
                self.kept[s.attr] = made[s.attr]
        self.places: dict = {}

    def coded(self, rows: pa.StructArray):
        """For each slot: its projected vectors in these rows, the rows' places among them, and which rows have one."""
        for i, s in enumerate(self.net.slots):
            coded = rows.field(f"v{i}").dictionary_encode("encode")
            table, known = self.projected(s, coded.dictionary.to_pylist())
            codes = coded.indices.to_numpy(zero_copy_only=False)
            here = known[codes] if len(known) else np.zeros(len(rows), bool)
            if s.drawn:
                here = here & rows.field(f"k{i}").to_numpy(zero_copy_only=False)
            yield s, table, codes, here

    def projected(self, s, values: list) -> tuple[np.ndarray, np.ndarray]:
        """Projected vectors of distinct values, and which of them have one."""
        dense, out = self.net.params[f"{s.attr}.dense"], np.zeros((len(values), self.net.hidden))
        kept = self.kept.get(s.attr)
        if kept is None:
            place = {}
        elif (place := self.places.get(s.attr)) is None:
            place = self.places[s.attr] = {v: i for i, v in enumerate(kept[0])}
        at = np.array([place.get(v, -1) for v in values], np.int64)
        known = at >= 0
        if known.any():
            out[known] = kept[1][at[known]]
        if (s.kind == "gru" or s.drawn) and not known.all():
            # In batches of values of like length.
            new = sorted(np.flatnonzero(~known).tolist(), key=lambda i: len(values[i] or ""))
            for first in range(0, len(new), 1024):
                out[new[first : first + 1024]] = self.net.vectors(s, [values[i] for i in new[first : first + 1024]])[0] @ dense
            known[:] = True
        return out, known

    def score(self, rows: pa.StructArray) -> pa.Array:
        """rows: mask, values in the order of slots, and for drawn slots whether their dictionary holds the value."""
        mask, k, p = rows.field("mask").to_numpy(zero_copy_only=False), len(self.net.slots), self.net.params
        total, ok = np.broadcast_to(p["bias"], (len(rows), self.net.hidden)), np.ones(len(rows), bool)
        for i, (s, table, codes, here) in enumerate(self.coded(rows)):
            wild = (mask >> (k - 1 - i)) & 1 == 1
            table = np.vstack([table, p[f"{s.attr}.rows"][WILD] @ p[f"{s.attr}.dense"], np.zeros(self.net.hidden)])
            total = total + table[np.where(wild, len(table) - 2, np.where(here, codes, len(table) - 1))]
            ok &= wild | here
        return pa.array(self.head(total), mask=None if self.fill else ~ok)

    def head(self, total: np.ndarray) -> np.ndarray:
        return sigmoid((np.maximum(total, 0) * self.net.params["head"]).sum(1) + self.net.params["offset"][0])

    def score_masks(self, rows: pa.StructArray, masks: dict[int, tuple[int, ...]]) -> pa.ListArray:
        """Of folded rows the scores under all their masks. Masks alike in their first slots share the sums over these."""
        full, k, p = rows.field("full").to_numpy(zero_copy_only=False), len(self.net.slots), self.net.params
        many = {f: len(ms) for f, ms in masks.items()}
        ends = np.r_[0, np.cumsum([many[f] for f in full.tolist()])].astype(np.int32)
        out, ok, slots = np.empty(ends[-1]), np.ones(ends[-1], bool), []
        for s, table, codes, here in self.coded(rows):
            wild = p[f"{s.attr}.rows"][WILD] @ p[f"{s.attr}.dense"]
            slots.append((np.vstack([table, np.zeros(self.net.hidden)]), np.where(here, codes, len(table)), here, wild))

        def walk(i: int, at: np.ndarray, total: np.ndarray, fine: np.ndarray, left: list) -> None:
            if i == k:
                place = ends[at] + left[0][0]
                out[place], ok[place] = self.head(total), fine
                return
            table, codes, here, wild = slots[i]
            bit = 1 << (k - 1 - i)
            if some := [x for x in left if not x[1] & bit]:
                walk(i + 1, at, total + table[codes[at]], fine & here[at], some)
            if some := [x for x in left if x[1] & bit]:
                walk(i + 1, at, total + wild, fine, some)

        for f in np.unique(full).tolist():
            at = np.flatnonzero(full == f)
            for first in range(0, len(at), 4096):  # sums that stay in the cache
                part = at[first : first + 4096]
                walk(0, part, np.broadcast_to(p["bias"], (len(part), self.net.hidden)), np.ones(len(part), bool), list(enumerate(masks[f])))
        return pa.ListArray.from_arrays(pa.array(ends), pa.array(out, mask=None if self.fill else ~ok))


@dataclass
class NetScorer:
    """The network, factorised: the dense layer over concatenated slots is a sum of one projected vector for each
    slot's value, so recurrent networks run once for each distinct value of a batch, or once in all where the values'
    vectors are kept, and tuples need only sums of vectors."""

    attrs: tuple[str, ...]
    net: TupleNet
    strict: bool = False
    value_bits: int = 32
    tables: dict = field(default_factory=dict)  # attr -> (values, projected vectors)
    known: dict = field(default_factory=dict)  # attr of a drawn slot -> its dictionary, a table of values

    @property
    def bits(self) -> int:
        return self.net.parameters * self.value_bits + (8 * self.net.dictionary_bytes if self.strict else 0)

    def prepared(self, keys: DataFrame) -> NetScorer:
        """This scorer with the keys' dictionaries: projected vectors of character-coded values, if they are at most
        MAX_TABLE, so that later scores run the recurrent network only on values that no key has; and the values of
        drawn lookups, which stay on the executors."""
        made, known = {}, {}
        for s in self.net.slots:
            if s.kind == "gru":
                values = [r[0] for r in self._values(keys, s.attr).limit(MAX_TABLE + 1).collect()]
                if len(values) <= MAX_TABLE:
                    made[s.attr] = (values, _Tables(self.net, {}, False).projected(s, values)[0])
            elif s.drawn:
                known[s.attr] = stored(self._values(keys, s.attr))
        return replace(self, tables=made, known=known)

    def _values(self, df: DataFrame, attr: str) -> DataFrame:
        return df.filter(~wild(F.col("mask"), self.attrs, attr)).select(F.col(attr).alias("_value")).distinct()

    def project(self, df: DataFrame, attr: str) -> DataFrame:
        """(value, proj array<double>) of an attribute's values in df, by the network."""
        s, shared = next(s for s in self.net.slots if s.attr == attr), df.sparkSession.sparkContext.broadcast(_Tables(self.net, {}, False))

        def run(parts):
            for pdf in parts:
                whole = [None if pd.isna(v) else v for v in pdf["_value"]]
                vectors, known = shared.value.projected(s, whole)
                yield pd.DataFrame({"_value": whole, "_proj": [r.tolist() if k else None for r, k in zip(vectors, known)]})

        return self._values(df, attr).mapInPandas(run, "_value string, _proj array<double>")

    def score(self, df: DataFrame, fill: bool = False) -> DataFrame:
        """df with score; fill: a value without a vector counts as zeros instead of making the score NULL. A folded
        closure is scored as it is, a row for all its masks."""
        if [s.attr for s in self.net.slots] != list(self.attrs):
            raise ValueError("the network's slots are not the attributes in their order")
        shared = df.sparkSession.sparkContext.broadcast(_Tables(self.net, self.tables, fill))
        if (folded := folded_of(df)) and not folded.scored:
            out, given = self._known(folded.rows, F.col("_full").alias("full"))
            masks = folded.masks

            @F.arrow_udf("array<double>")
            def run_masks(rows: pa.Array) -> pa.Array:
                return shared.value.score_masks(rows, masks)

            return Folded(out.select(*folded.rows.columns, run_masks(F.struct(*given)).alias("_scores")), folded.attrs, masks, True).unfolded()

        @F.arrow_udf("double")
        def run(rows: pa.Array) -> pa.Array:
            return shared.value.score(rows)

        out, given = self._known(df, F.col("mask").alias("mask"))
        return out.withColumn("score", run(F.struct(*given))).drop(*[f"_k{i}" for i in range(len(self.attrs))])

    def _known(self, df: DataFrame, *first: Column) -> tuple[DataFrame, list[Column]]:
        """df with a mark for each drawn slot whose dictionary holds the value, and what scores are made of."""
        out, given = df, [*first, *[F.col(a).alias(f"v{i}") for i, a in enumerate(self.attrs)]]
        for i, s in enumerate(self.net.slots):
            if s.drawn:
                if s.attr not in self.known:
                    raise ValueError(f"{s.attr} has a dictionary on the executors: use prepared() with the keys")
                side = self.known[s.attr].select(F.col("_value").alias(f"_v{i}"), F.lit(True).alias(f"_k{i}"))
                out = out.join(side, F.col(s.attr).eqNullSafe(F.col(f"_v{i}")), "left").drop(f"_v{i}")
                given.append(F.coalesce(F.col(f"_k{i}"), F.lit(False)).alias(f"k{i}"))
        return out, given
