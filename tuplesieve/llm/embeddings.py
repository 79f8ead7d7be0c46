"""Embedding near-duplicates by randomised-rotation binary codes.

Each distinct vector is scaled to length one and rotated by a seeded random orthogonal matrix; kept are the signs
and, as correction factor, the inner product of the rotated vector with its own sign vector. The inner product of
that sign vector with another rotated vector, divided by the factor, estimates the cosine without bias, within a
bound that the factor gives. Short vectors are rotated several times, and their estimates averaged. Only pairs whose bound reaches the threshold are computed again, exactly, in double
precision; a pair at the threshold escapes with the chance that a normal variable exceeds `deviations`.

Vectors are dealt to cells by the nearest of some pivots and cells are cut into tiles. Angles obey the triangle
inequality, so cells whose pivots lie farther apart than both radii and the threshold's angle have no links, and their
tiles never meet. Tiles that meet exchange packed rows: half-precision unit vectors from one side, codes and factors
from the other. Only for rows with a pair left are vectors fetched and compared exactly; a tile pair returns link
counts and a spanning forest, never pairs. Copies are merged first. Where pivots tell nothing apart (as on directions
spread evenly) all tiles meet, and work is quadratic in the distinct vectors.

Defined cases: vectors that take no part (see vectors.usable) have no links and are their own component; vectors of
different lengths don't link; exact copies and repeated rows link with each other and count each; a row with a null id
keeps nulls; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import functools
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tuplesieve.llm.common import checkpointed
from tuplesieve.llm.components import Forest, components
from tuplesieve.llm.vectors import matrix, usable


#: Signs kept of a vector at least: short vectors are rotated several times, which narrows their bounds.
LEAST_BITS = 256


@functools.lru_cache(maxsize=8)
def rotation(d: int, seed: int = 7) -> np.ndarray:
    """Random orthogonal matrices side by side, as many as give LEAST_BITS columns."""
    gen, made = np.random.default_rng(seed), []
    for _ in range(-(-LEAST_BITS // d)):
        q, r = np.linalg.qr(gen.standard_normal((d, d)))
        made.append(q * np.sign(np.diag(r)))
    return np.hstack(made)


def unit(vectors: np.ndarray) -> np.ndarray:
    return vectors / np.linalg.norm(vectors, axis=1, keepdims=True)


def encode(vectors: np.ndarray, seed: int = 7) -> tuple[np.ndarray, np.ndarray]:
    """(packed signs, correction factors: one for each rotation) of rows."""
    n, d = vectors.shape
    rotated = unit(vectors) @ rotation(d, seed)
    return np.packbits(rotated > 0, axis=1), np.abs(rotated).reshape(n, -1, d).sum(2) / np.sqrt(d)


def decoded(codes: np.ndarray, factors: np.ndarray, d: int) -> tuple[np.ndarray, np.ndarray]:
    """Rows whose inner product with a rotated unit vector estimates the cosine, and one standard deviation of it: the
    mean of one estimate for each rotation."""
    n, m = factors.shape
    signs = np.unpackbits(codes, axis=1, count=m * d).reshape(n, m, d).astype(np.float32) * 2 - 1
    spread = np.sqrt((np.maximum(0, 1 - factors**2) / factors**2).sum(1) / max(1, d - 1)) / m
    return (signs / (m * np.sqrt(d) * factors).astype(np.float32)[:, :, None]).reshape(n, m * d), spread


def estimates(codes: np.ndarray, factors: np.ndarray, queries: np.ndarray, seed: int = 7) -> tuple[np.ndarray, np.ndarray]:
    """Estimated cosines (queries, codes) and, for each code, one standard deviation of the estimate."""
    d = queries.shape[1]
    signs, spread = decoded(codes, factors, d)
    return (unit(queries) @ rotation(d, seed)).astype(np.float32) @ signs.T, spread


def tile_links(left, right, threshold: float, deviations: float, rows: int = 512):
    """Yields (i, j) of linked rows of left and right, each (vectors, codes, factors); right None: i < j within left."""
    a, _, _ = left
    b, codes, factors = left if right is None else right
    na, nb = np.linalg.norm(a, axis=1), np.linalg.norm(b, axis=1)
    for k in range(0, len(a), rows):
        guess, spread = estimates(codes, factors, a[k : k + rows])
        i, j = np.nonzero(guess + (deviations * spread + 1e-5).astype(np.float32) >= threshold)
        i += k
        if right is None:
            i, j = i[i < j], j[i < j]
        for at in range(0, len(i), 1 << 18):
            x, y = i[at : at + (1 << 18)], j[at : at + (1 << 18)]
            exact = np.einsum("nd,nd->n", a[x], b[y]) / (na[x] * nb[y])
            hit = exact >= threshold
            if hit.any():
                yield x[hit], y[hit]


PACKED = "tile long, d int, rep binary, half binary, code binary, factor binary"
_PACK_KINDS = [pa.int64(), pa.int32(), pa.binary(), pa.binary(), pa.binary(), pa.binary()]


def _pack(table: pa.Table) -> pa.Table:
    """A tile as one row: ids, unit vectors in half precision, codes and factors."""
    joined = lambda c: b"".join(table.column(c).to_pylist())
    row = [table.column("tile")[0].as_py(), table.column("d")[0].as_py(), table.column("rep").to_numpy().astype("<i8").tobytes(), joined("half"), joined("code"), joined("factor")]
    return pa.table([pa.array([x], k) for x, k in zip(row, _PACK_KINDS)], [f.split()[0] for f in PACKED.split(", ")])


def survivors(half: np.ndarray, codes: np.ndarray, factors: np.ndarray, threshold: float, deviations: float, same: bool, seed: int = 7, rows: int = 512) -> tuple[np.ndarray, np.ndarray]:
    """Which rows of the left (unit vectors in half precision) and of the right (codes) are in a pair whose bound
    reaches the threshold. Rounding to half precision moves an estimate by at most 2**-11 over the least factor. same:
    one tile, i < j."""
    d = half.shape[1]
    signs, spread = decoded(codes, factors, d)
    least = (threshold - deviations * spread - 2.0**-11 / factors.min(1) - 1e-5).astype(np.float32)
    turn, signs = rotation(d, seed).astype(np.float32), signs.T
    left, right = np.zeros(len(half), bool), np.zeros(len(codes), bool)
    for k in range(0, len(half), rows):
        near = half[k : k + rows].astype(np.float32) @ turn @ signs >= least
        if same:
            near &= np.arange(len(codes)) > np.arange(k, k + len(near))[:, None]
        left[k : k + rows] = near.any(1)
        right |= near.any(0)
    return left, right


def _sift(threshold: float, deviations: float, seed: int):
    def run(table: pa.Table) -> pa.Table:
        rows = sorted(table.to_pylist(), key=lambda r: r["side"])
        d, rep = rows[0]["d"], [np.frombuffer(r["rep"], "<i8") for r in rows]
        half = np.frombuffer(rows[0]["half"], "<f2").reshape(-1, d)
        codes = np.frombuffer(rows[-1]["code"], np.uint8).reshape(len(rep[-1]), -1)
        factors = np.frombuffer(rows[-1]["factor"], "<f4").reshape(len(codes), -1).astype(float)
        left, right = survivors(half, codes, factors, threshold, deviations, len(rows) == 1, seed)
        found = [rep[0][left | right]] if len(rows) == 1 else [rep[0][left], rep[1][right]]
        side = np.repeat(np.arange(len(found)), [len(f) for f in found])
        return pa.table({"pair": pa.array([rows[0]["pair"]] * len(side), pa.int64()), "side": pa.array(side, pa.int32()), "own": pa.array([len(rows) == 1] * len(side), pa.bool_()), "rep": pa.array(np.concatenate(found), pa.int64())})

    return run


def _compare(threshold: float, deviations: float, seed: int):
    def run(table: pa.Table) -> pa.Table:
        side, rep, copies = (table.column(c).to_numpy() for c in ("side", "rep", "n"))
        order = np.lexsort((rep, side))
        cut = int((side == 0).sum())
        rep, copies, v = rep[order], copies[order], matrix(table.column("v"))[order]
        codes, factors = encode(v, seed)
        parts = [(v[s], codes[s], factors[s]) for s in (slice(0, cut), slice(cut, None))]
        forest, links = Forest(len(v)), np.zeros(len(v))
        one = table.column("own")[0].as_py()
        for i, j in tile_links(parts[0], None if one else parts[1], threshold, deviations):
            j = j if one else j + cut
            forest.link(i, j)
            links += np.bincount(i, copies[j], len(v)) + np.bincount(j, copies[i], len(v))
        label = forest.labels()
        least = np.full(len(v), np.iinfo(np.int64).max)
        np.minimum.at(least, label, rep)
        hit = links > 0
        return pa.table({"a": pa.array(rep[hit], pa.int64()), "b": pa.array(least[label][hit], pa.int64()), "links": pa.array(links[hit].astype(np.int64), pa.int64())})

    return run


@dataclass
class Cells:
    """The cells of one vector length: pivots as unit rows, the largest angle and the number of vectors of each, and
    its tiles (first, first + parts)."""

    pivots: np.ndarray
    radius: np.ndarray | None = None
    first: np.ndarray | None = None
    parts: np.ndarray | None = None

    def angles(self, v: np.ndarray) -> np.ndarray:
        return np.arccos(np.clip(unit(v) @ self.pivots.T, -1, 1))

    def near(self, cell: int, limit: float) -> np.ndarray:
        """Cells from this one on that can hold links at most `limit` wide."""
        apart = np.arccos(np.clip(self.pivots[cell:] @ self.pivots[cell], -1, 1))
        return cell + np.flatnonzero((apart - self.radius[cell:] - self.radius[cell] <= limit + 1e-6) & (self.parts[cell:] > 0) & (self.parts[cell] > 0))

    def pairs(self, cell: int, limit: float):
        """Yields (tile, tile) arrays of a tile of the cell and those that it meets."""
        near = self.near(cell, limit)
        others = np.repeat(self.first[near] - np.cumsum(self.parts[near]) + self.parts[near], self.parts[near]) + np.arange(self.parts[near].sum())
        for own in range(self.first[cell], self.first[cell] + self.parts[cell]):
            right = others[others >= own]
            yield np.full(len(right), own), right


def tile_rows_for(n: int, tile_rows: int) -> int:
    """Rows of a tile: up to tile_rows, fewer where there would be less than 16 tiles."""
    return min(tile_rows, max(256, n // 16))


def pick_pivots(distinct: DataFrame, sizes: dict[int, int], tile_rows: int, most: int = 512) -> dict[int, Cells]:
    """For each length one pivot for each tile's worth of vectors, at most `most`: those of least hash among shares."""
    wanted = {d: min(most, -(-n // tile_rows_for(n, tile_rows))) for d, n in sizes.items()}
    share = F.element_at(F.create_map(*[F.lit(x) for item in wanted.items() for x in item]), F.col("d"))
    h = F.xxhash64(F.lit(3), "rep")
    chosen = distinct.groupBy("d", F.pmod(F.xxhash64("rep"), share).alias("s")).agg(F.min_by("v", F.struct(h, "rep")).alias("v"))
    out: dict[int, list] = {}
    for r in chosen.select("d", "s", "v").collect():
        out.setdefault(r["d"], []).append((r["s"], r["v"]))
    return {d: Cells(unit(np.array([v for _, v in sorted(rows)], float))) for d, rows in out.items()}


CODED = "v array<double>, rep long, n long, d int, cell int, angle double, half binary, code binary, factor binary"


def classes(vectors: DataFrame, threshold: float = 0.9, deviations: float = 5.0, tile_rows: int = 8192, seed: int = 7) -> DataFrame:
    """One row per row of vectors (vec_id, embedding): vec_id, n_links, component_id, kept."""
    spark = vectors.sparkSession
    distinct = checkpointed(usable(vectors).groupBy("v").agg(F.min("vec_id").alias("rep"), F.count("*").alias("n"), F.first("d").alias("d")))
    sizes = {r["d"]: r["n"] for r in distinct.groupBy("d").agg(F.count("*").alias("n")).collect()}
    cells = pick_pivots(distinct, sizes, tile_rows) if sizes else {}

    def code(batches):
        for batch in batches:
            lengths = batch.column(3).to_numpy()
            for d in np.unique(lengths).tolist():
                part = batch.filter(pa.array(lengths == d))
                v = matrix(part.column(0))
                angles = cells[d].angles(v)
                cell = angles.argmin(1)
                codes, factors = encode(v, seed)
                half, factors = unit(v).astype("<f2"), factors.astype("<f4")
                made = [pa.array(cell, pa.int32()), pa.array(angles[np.arange(len(v)), cell]), pa.array([h.tobytes() for h in half], pa.binary()), pa.array([c.tobytes() for c in codes], pa.binary()), pa.array([f.tobytes() for f in factors], pa.binary())]
                yield pa.RecordBatch.from_arrays([*part.columns, *made], [f.split()[0] for f in CODED.split(", ")])

    coded = checkpointed(distinct.select("v", "rep", "n", "d").mapInArrow(code, CODED))
    for c in cells.values():
        c.radius, c.first, c.parts = np.zeros(len(c.pivots)), np.zeros(len(c.pivots), np.int64), np.zeros(len(c.pivots), np.int64)
    tiles = 0
    # At most 512 rows for each length of vectors.
    for r in sorted(coded.groupBy("d", "cell").agg(F.count("*").alias("n"), F.max("angle").alias("r")).collect()):
        c = cells[r["d"]]
        c.radius[r["cell"]], c.first[r["cell"]], c.parts[r["cell"]] = r["r"], tiles, -(-r["n"] // tile_rows_for(sizes[r["d"]], tile_rows))
        tiles += int(c.parts[r["cell"]])
    limit = float(np.arccos(np.clip(threshold, -1, 1)))
    starts = [(d, k, int(c.first[k]), int(c.parts[k])) for d, c in cells.items() for k in range(len(c.pivots))]
    place = F.broadcast(spark.createDataFrame(starts, "d int, cell int, first long, parts long"))

    def meet(batches):
        for batch in batches:
            for d, cell in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                for left, right in cells[d].pairs(cell, limit):
                    pair, apart = left * tiles + right, left != right
                    side = np.repeat([0, 1], [len(left), int(apart.sum())])
                    # A tile meets itself in one row, which then needs both its vectors and its codes.
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([left, right[apart]]), pa.int64()), pa.array(np.concatenate([pair, pair[apart]]), pa.int64()), pa.array(side, pa.int32()), pa.array(np.concatenate([~apart, np.zeros(apart.sum(), bool)]))], ["tile", "pair", "side", "own"])

    partners = spark.createDataFrame(starts, "d int, cell int, first long, parts long").select("d", "cell").repartition(min(256, max(1, len(starts)))).mapInArrow(meet, "tile long, pair long, side int, own boolean")
    tiled = coded.join(place, ["d", "cell"]).select("rep", "d", "half", "code", "factor", (F.col("first") + F.pmod(F.xxhash64("rep"), F.col("parts"))).alias("tile"))
    packed = tiled.groupBy("tile").applyInArrow(_pack, PACKED)
    left, right = F.col("side") == 0, (F.col("side") == 1) | F.col("own")
    dealt = packed.join(partners, "tile").select("pair", "side", "d", "rep", F.when(left, F.col("half")).alias("half"), F.when(right, F.col("code")).alias("code"), F.when(right, F.col("factor")).alias("factor"))
    sifted = dealt.groupBy("pair").applyInArrow(_sift(threshold, deviations, seed), "pair long, side int, own boolean, rep long")
    fetched = sifted.join(coded.select("rep", "n", "v"), "rep")
    found = checkpointed(fetched.groupBy("pair").applyInArrow(_compare(threshold, deviations, seed), "a long, b long, links long"))
    linked = components(found.select("a", "b"))
    sums = found.groupBy(F.col("a").alias("rep")).agg(F.sum("links").alias("links"))
    groups = coded.select("v", "rep", "n").join(sums, "rep", "left").join(linked, F.col("rep") == F.col("id"), "left")
    groups = groups.select("v", (F.col("n") - 1 + F.coalesce("links", F.lit(0))).alias("_links"), F.coalesce("component_id", "rep").alias("_component"))
    rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("v"))
    # Vectors without an id match no group: the key is null for them.
    key = F.when(F.col("vec_id").isNotNull(), F.col("v"))
    joined = rows.withColumn("v", key).join(groups, "v", "left")
    component = F.coalesce("_component", "vec_id")
    return joined.select("vec_id", F.coalesce("_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), (F.col("vec_id") == component).alias("kept"))


def digest(vectors: DataFrame) -> DataFrame:
    return classes(vectors)


ORACLE = """
WITH RECURSIVE good AS (
  SELECT vec_id, embedding::DOUBLE[] AS v FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
links AS (SELECT a.vec_id AS x, b.vec_id AS y FROM good a JOIN good b ON a.vec_id <> b.vec_id AND list_cosine_similarity(a.v, b.v) >= 0.9),
reach AS (SELECT vec_id AS x, vec_id AS y FROM embeddings UNION SELECT r.x, l.y FROM reach r JOIN links l ON r.y = l.x),
component AS (SELECT x AS vec_id, min(y) AS component_id FROM reach GROUP BY x)
SELECT vec_id, (SELECT count(*) FROM links WHERE x = vec_id)::BIGINT AS n_links, component_id, vec_id = component_id AS kept FROM component
"""
