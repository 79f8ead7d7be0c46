"""SimHash near-duplicates: 64-bit fingerprints of word shingles, compared exactly in tiles.

A fingerprint's four 16-bit slices have a vector of population counts; two fingerprints within the radius have
vectors within the radius in the sum of differences. Distinct fingerprints are sorted into cells by that vector
and cut into tiles. A pair of tiles, and inside it a pair of cells, is skipped if its counts differ beyond the
radius; what is left is compared by numpy exclusive-or and bit counts. Each tile pair returns a spanning forest
of its links, never the pairs, so no link is lost and no group of copies is expanded. The comparison of distinct
fingerprints is quadratic in their number by nature of the method, divided by what the counts rule out.

Defined cases: a null text has no words; a text without words has fingerprint zero, which links like any
other; fewer words than a shingle make one shingle; repeated rows get one result row each; an empty table gives
an empty result; rows with a null doc_id get their fingerprint and take no part in linking; other columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tuplesieve.llm.common import checkpointed
from tuplesieve.llm.components import Forest, components

SLICES, SLICE_BITS = 4, 16


def fingerprint(text: str | None, width: int = 4, seed: int = 42) -> int:
    """The fingerprint as an unsigned integer."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return 0
    if len(words) <= width:
        return _majority(np.array([xxhash.xxh64_intdigest(b" ".join(words), seed)], np.uint64))
    joined = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    digest = xxhash.xxh64_intdigest
    return _majority(np.fromiter((digest(joined[a:b], seed) for a, b in zip(starts[: len(words) - width + 1].tolist(), ends[width - 1 :].tolist())), np.uint64, len(words) - width + 1))


def _majority(hashes: np.ndarray) -> int:
    counts = np.zeros(64, np.int64)
    for k in range(0, len(hashes), 1 << 16):
        part = hashes[k : k + (1 << 16)]
        counts += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits((counts * 2 > len(hashes)).astype(np.uint8), bitorder="little").view(np.uint64)[0])


def fingerprints(docs: DataFrame, width: int = 4, seed: int = 42, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, fp): fp holds the 64 bits as a signed long."""

    def run(batches):
        for batch in batches:
            found = np.array([fingerprint(t, width, seed) for t in batch.column(1).to_pylist()], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found, pa.int64())], ["doc_id", "fp"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, "doc_id long, fp long")


def slice_counts(fp: np.ndarray) -> np.ndarray:
    """(n, SLICES) population counts."""
    return np.bitwise_count(np.ascontiguousarray(fp).view(np.uint16).reshape(-1, SLICES)).astype(np.int8)


def tile_links(left: np.ndarray, right: np.ndarray | None, radius: int, most: int = 1 << 22):
    """Yields arrays (i, j) of positions whose fingerprints differ in at most radius bits. right None: within left.
    Positions of right count from len(left)."""
    other = left if right is None else right
    ca, cb = slice_counts(left), slice_counts(other)
    oa, ob = np.lexsort(ca.T), np.lexsort(cb.T)

    def cells(counts, order):
        s = counts[order]
        cut = np.flatnonzero(np.concatenate([[True], (s[1:] != s[:-1]).any(1)])) if len(s) else np.zeros(0, int)
        return s[cut].astype(np.int16), np.append(cut, len(s))

    ka, sa = cells(ca, oa)
    kb, sb = cells(cb, ob)
    fa, fb = left.view(np.uint64)[oa], other.view(np.uint64)[ob]
    for x in range(len(ka)):
        near = np.flatnonzero(np.abs(kb - ka[x]).sum(1) <= radius)
        if right is None:
            near = near[near >= x]
        if not len(near):
            continue
        at = np.concatenate([np.arange(sb[k], sb[k + 1]) for k in near])
        there = fb[at]
        rows = max(1, most // len(at))
        for k in range(sa[x], sa[x + 1], rows):
            here = fa[k : min(k + rows, sa[x + 1])]
            i, j = np.nonzero(np.bitwise_count(here[:, None] ^ there[None, :]) <= radius)
            i, j = oa[i + k], ob[at[j]]
            if right is None:
                apart = i != j
                i, j = i[apart], j[apart]
            if len(i):
                yield i, j + (0 if right is None else len(left))


def _pack(table: pa.Table) -> pa.Table:
    """A tile as one row, so that its comparisons multiply rows by tiles, not by fingerprints."""
    fp, rep = (table.column(c).to_numpy().astype("<i8").tobytes() for c in ("fp", "rep"))
    return pa.table({"tile": table.column("tile").slice(0, 1), "fp": pa.array([fp], pa.binary()), "rep": pa.array([rep], pa.binary())})


def _compare(radius: int):
    def run(table: pa.Table) -> pa.Table:
        tiles = sorted(zip(table.column("side").to_pylist(), table.column("fp").to_pylist(), table.column("rep").to_pylist()))
        fps = [np.frombuffer(t[1], "<i8") for t in tiles]
        rep = np.concatenate([np.frombuffer(t[2], "<i8") for t in tiles])
        forest = Forest(len(rep))
        for i, j in tile_links(fps[0], fps[1] if len(fps) > 1 else None, radius):
            forest.link(i, j)
        a, b = forest.edges(rep)
        return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})

    return run


@dataclass
class Boxes:
    """Runs of neighbouring cells: bounds of their population counts, and the tiles (first, first + parts) of each."""

    low: np.ndarray
    high: np.ndarray
    first: np.ndarray
    parts: np.ndarray

    def near(self, box: int, radius: int) -> np.ndarray:
        """Boxes from this one on whose counts come within the radius."""
        gap = np.maximum(0, np.maximum(self.low[box:] - self.high[box], self.low[box] - self.high[box:])).sum(1)
        return box + np.flatnonzero(gap <= radius)

    def pairs(self, box: int, radius: int):
        """Yields (tile, tile) arrays, the lesser box first, of the tiles to compare: one for each tile of the box."""
        near = self.near(box, radius)
        others = np.repeat(self.first[near] - np.cumsum(self.parts[near]) + self.parts[near], self.parts[near]) + np.arange(self.parts[near].sum())
        for own in range(self.first[box], self.first[box] + self.parts[box]):
            right = others[others >= own]
            yield np.full(len(right), own), right


def plan_tiles(histogram: dict[tuple[int, ...], int], rows: int) -> tuple[dict, Boxes]:
    """Cells (population count vectors with their sizes) to boxes of about `rows` fingerprints, or of one cell dealt to
    several tiles: {cell: (first tile, parts)} and the boxes. There are at most 17**4 cells, whatever the data."""
    where, boxes, filled, tiles = {}, [], rows + 1, 0
    for cell in sorted(histogram):
        n = histogram[cell]
        parts = -(-n // rows)
        if parts > 1 or filled + n > rows:
            boxes.append([cell, cell, tiles, parts])
            tiles += parts
            filled = rows + 1 if parts > 1 else 0
        box = boxes[-1]
        box[0], box[1] = tuple(map(min, box[0], cell)), tuple(map(max, box[1], cell))
        where[cell] = (box[2], box[3])
        filled += n
    column = lambda k: np.array([b[k] for b in boxes], np.int64)
    return where, Boxes(column(0).reshape(-1, SLICES), column(1).reshape(-1, SLICES), column(2), column(3))


def links(distinct: DataFrame, radius: int = 4, tile_rows: int = 1 << 15, least_rows: int = 1 << 11) -> DataFrame:
    """distinct (fp, rep), one row per fingerprint -> edges (a, b) between reps whose components are those of all links.

    Tiles hold up to tile_rows fingerprints, fewer where there would be less than 16 of them. Which tiles meet is found
    on the executors; the driver holds only the boxes of cells, whose number the method bounds."""
    spark = distinct.sparkSession
    counts = [F.bit_count(F.shiftrightunsigned("fp", SLICE_BITS * k).bitwiseAND(F.lit((1 << SLICE_BITS) - 1))).cast("int").alias(f"p{k}") for k in range(SLICES)]
    celled = distinct.select("fp", "rep", *counts)
    keys = [f"p{k}" for k in range(SLICES)]
    histogram = {tuple(r[k] for k in keys): r["n"] for r in celled.groupBy(*keys).agg(F.count("*").alias("n")).collect()}
    total = sum(histogram.values())
    where, boxes = plan_tiles(histogram, min(tile_rows, max(least_rows, total // 16)))
    tiles = int(boxes.parts.sum())
    place = spark.createDataFrame([(*c, *map(int, w)) for c, w in where.items()], ", ".join(f"{k} int" for k in keys) + ", first long, parts long")

    def meet(batches):
        for batch in batches:
            for box in batch.column(0).to_pylist():
                for left, right in boxes.pairs(box, radius):
                    pair, apart = left * tiles + right, left != right
                    # A tile meets itself in one row.
                    tile = np.concatenate([left, right[apart]])
                    side = np.repeat([0, 1], [len(left), int(apart.sum())])
                    yield pa.RecordBatch.from_arrays([pa.array(tile, pa.int64()), pa.array(np.concatenate([pair, pair[apart]]), pa.int64()), pa.array(side, pa.int32())], ["tile", "pair", "side"])

    partners = spark.range(0, len(boxes.first), 1, min(max(1, len(boxes.first)), 256)).mapInArrow(meet, "tile long, pair long, side int")
    tiled = celled.join(F.broadcast(place), keys).select("fp", "rep", (F.col("first") + F.pmod(F.xxhash64("fp"), F.col("parts"))).alias("tile"))
    packed = tiled.groupBy("tile").applyInArrow(_pack, "tile long, fp binary, rep binary")
    return packed.join(partners, "tile").select("pair", "side", "fp", "rep").groupBy("pair").applyInArrow(_compare(radius), "a long, b long")


def classes(docs: DataFrame, radius: int = 4, width: int = 4, seed: int = 42, tile_rows: int = 1 << 15) -> DataFrame:
    """One row per row of docs: doc_id, fp, component_id (the least doc_id reachable by links, itself included)."""
    marked = checkpointed(fingerprints(docs, width, seed))
    distinct = checkpointed(marked.filter("doc_id is not null").groupBy("fp").agg(F.min("doc_id").alias("rep")))
    linked = components(links(distinct, radius, tile_rows))
    merged = distinct.join(linked, F.col("rep") == F.col("id"), "left").select("fp", F.coalesce("component_id", "rep").alias("component_id"))
    return marked.join(merged, "fp", "left").select("doc_id", "fp", F.when(F.col("doc_id").isNotNull(), F.col("component_id")).alias("component_id"))


def digest(docs: DataFrame) -> DataFrame:
    return classes(docs).select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def keep_one(docs: DataFrame, radius: int = 4, width: int = 4, seed: int = 42) -> DataFrame:
    """docs without the later documents of each group: one row of the least doc_id of a group stays. Groups are of
    fingerprints, so rows that share a doc_id and are no near copies are apart. Rows with a null doc_id stay."""
    marked = fingerprints(docs, width, seed).filter("doc_id is not null")
    distinct = checkpointed(marked.groupBy("fp").agg(F.min("doc_id").alias("least")))
    linked = components(links(distinct.select("fp", F.col("fp").alias("rep")), radius))
    grouped = distinct.join(linked, F.col("fp") == F.col("id"), "left").groupBy(F.coalesce("component_id", "fp").alias("group"))
    kept = checkpointed(grouped.agg(F.min(F.struct("least", "fp")).alias("k")).select(F.col("k.least").alias("_kept"), F.col("k.fp").alias("_kept_fp")))
    # Columns travel under names that clash with none of these.
    aside = {c: f"_c{k}" for k, c in enumerate(docs.columns)}
    renamed = docs.select(*[F.col(c).alias(n) for c, n in aside.items()])
    own, names = F.col(aside["doc_id"]).cast("long"), list(aside.values())
    text_at = names.index(aside["text"])

    def run(batches):
        for batch in batches:
            found = np.array([fingerprint(t, width, seed) for t in batch.column(text_at).to_pylist()], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(found, pa.int64())], [*names, "_fp"])

    # Only rows whose doc_id stays are marked again.
    candidates = renamed.join(kept.select("_kept").distinct(), own == F.col("_kept"), "left_semi")
    again = candidates.mapInArrow(run, candidates.select("*").schema.add("_fp", "long"))
    named = again.join(kept, (own == F.col("_kept")) & (F.col("_fp") == F.col("_kept_fp")), "left_semi").dropDuplicates([aside["doc_id"], "_fp"])
    both = named.select(*names).unionByName(renamed.filter(own.isNull()))
    return both.select(*[F.col(n).alias(c) for c, n in aside.items()])
