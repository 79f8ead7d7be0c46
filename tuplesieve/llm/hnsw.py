"""Nearest neighbours by hierarchical navigable small-world graphs, one for each shard of the vectors.

A shard's graph is one row: ids, vectors and, for each layer, a flat array of neighbours. Insertion and search
run in lockstep over batches: each step expands the best open nodes of every query at once. Queries go to every
shard in blocks; the shards' results are merged by rank. Found vectors are scored again by cosine in double precision.
Nodes are directions, so copies and multiples of a vector share one.

Defined cases: vectors that take no part (see vectors.usable) are neither queries nor candidates; candidates have the
query's length; cosines that agree in twelve digits are ties, which go to the smaller id; repeated ids are one
candidate for each row; fewer candidates than k give fewer rows; no candidates or an empty table give none; other
columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tuplesieve.llm.vectors import matrix, usable

LINKS, UPPER_LINKS, BUILD_WIDTH, SEARCH_WIDTH = 32, 12, 96, 96


def beam(x: np.ndarray, links: np.ndarray, queries: np.ndarray, entries: np.ndarray, width: int, expand: int = 4) -> tuple[np.ndarray, np.ndarray, int]:
    """The best `width` nodes met by each query (ids -1 where fewer), their inner products, best first, and how many
    inner products were taken. The last row of x is no node: it stands where a neighbour is missing."""
    nq, pad = len(queries), len(x) - 1
    seen = np.zeros((nq, pad + 1), bool)
    seen[:, pad] = True
    ids = np.full((nq, width), pad)
    scores = np.full((nq, width), -np.inf, np.float32)
    opened = np.ones((nq, width), bool)
    k = min(entries.shape[1], width)
    ids[:, :k] = entries[:, :k]
    np.put_along_axis(seen, ids[:, :k], True, 1)
    scores[:, :k] = np.einsum("qkd,qd->qk", x[ids[:, :k]], queries)
    opened[:, :k] = False
    active, taken = np.arange(nq), nq * k
    while len(active):
        open_scores = np.where(opened[active], -np.inf, scores[active])
        pick = np.argpartition(-open_scores, min(expand, width) - 1, axis=1)[:, :expand]
        good = np.take_along_axis(open_scores, pick, 1) > -np.inf
        alive = good.any(1)
        active, pick, good = active[alive], pick[alive], good[alive]
        if not len(active):
            break
        rows = active[:, None]
        opened[rows, pick] = True
        near = np.where(good[:, :, None], links[np.where(good, ids[rows, pick], 0)], pad).reshape(len(active), -1)
        near = np.where(seen[rows, near], pad, near)
        near.sort(axis=1)
        near[:, 1:][near[:, 1:] == near[:, :-1]] = pad
        # Missing ones sort last, so columns that hold nothing else are cut.
        near.sort(axis=1)
        near = near[:, : max(1, int((near != pad).sum(1).max()))]
        seen[rows, near] = True
        taken += int((near != pad).sum())
        fresh = np.matmul(x[near], queries[active][:, :, None])[:, :, 0]
        fresh = np.where(near == pad, -np.inf, fresh)
        all_scores = np.hstack([scores[active], fresh])
        all_ids = np.hstack([ids[active], near])
        all_open = np.hstack([opened[active], np.zeros(near.shape, bool)])
        top = np.argpartition(-all_scores, width - 1, axis=1)[:, :width]
        scores[active] = np.take_along_axis(all_scores, top, 1)
        ids[active] = np.take_along_axis(all_ids, top, 1)
        opened[active] = np.take_along_axis(all_open, top, 1) | (scores[active] == -np.inf)
    order = np.argsort(-scores, axis=1, kind="stable")
    ids, scores = np.take_along_axis(ids, order, 1), np.take_along_axis(scores, order, 1)
    return np.where(np.isfinite(scores), ids, -1), scores, taken


def diverse(x: np.ndarray, base: np.ndarray, candidates: np.ndarray, keep: int) -> np.ndarray:
    """For each base vector, up to `keep` candidates (ids, -1 for none): in order of nearness those that are nearer
    to it than to any chosen before, then the nearest others."""
    rows, width = candidates.shape
    valid = candidates >= 0
    vectors = x[np.maximum(candidates, 0)]
    to_base = np.where(valid, np.einsum("rcd,rd->rc", vectors, base), -np.inf)
    order = np.argsort(-to_base, axis=1, kind="stable")
    candidates, to_base, vectors = np.take_along_axis(candidates, order, 1), np.take_along_axis(to_base, order, 1), np.take_along_axis(vectors, order[:, :, None], 1)
    between = np.matmul(vectors, vectors.transpose(0, 2, 1))
    chosen = np.zeros((rows, width), bool)
    count = np.zeros(rows, int)
    for c in range(width):
        free = np.isfinite(to_base[:, c]) & (count < keep)
        clash = (chosen & (between[:, c, :] > to_base[:, c, None])).any(1)
        chosen[:, c] = free & ~clash
        count += chosen[:, c]
    rank = np.where(chosen, 0, 1) * width + np.arange(width)
    rank[~np.isfinite(to_base)] = 4 * width
    pick = np.argsort(rank, axis=1)[:, :keep]
    return np.where(np.take_along_axis(rank, pick, 1) < 4 * width, np.take_along_axis(candidates, pick, 1), -1)


def build_layer(x: np.ndarray, n: int, entry_of, keep: int, width: int) -> np.ndarray:
    """Flat neighbour table (n, keep) over the first n rows of x (the last is no node; it marks missing neighbours),
    inserted in growing batches. entry_of(first, last): nodes below first from which the search for these rows starts."""
    pad = len(x) - 1
    links = np.full((n, keep), pad)
    missing = lambda t: np.where(t < 0, pad, t)
    done = min(n, 2 * keep)
    if done > 1:
        others = np.array([[j for j in range(done) if j != i] for i in range(done)])
        links[:done] = missing(_fit(diverse(x, x[:done], others, keep), keep))
    while done < n:
        last = min(n, done + min(256, done))
        found, _, _ = beam(x, links, x[done:last], entry_of(done, last), min(width, done))
        batch = x[done:last]
        inner = batch @ batch.T
        np.fill_diagonal(inner, -np.inf)
        k = min(12, last - done - 1)
        mates = done + np.argsort(-inner, axis=1)[:, :k] if k else np.zeros((last - done, 0), int)
        chosen = _fit(diverse(x, batch, np.hstack([found, mates]), keep), keep)
        links[done:last] = missing(chosen)
        # Links back: each target chooses again among its own neighbours and the new ones.
        source, slot = np.nonzero(chosen >= 0)
        target, source = chosen[source, slot], source + done
        order = np.argsort(target, kind="stable")
        target, source = target[order], source[order]
        cut = np.append(np.flatnonzero(np.concatenate([[True], target[1:] != target[:-1]])), len(target)) if len(target) else np.zeros(1, int)
        sizes = np.diff(cut)
        lower = 0
        for upper in (4, 12, 48, 1 << 30):
            group = np.flatnonzero((sizes > lower) & (sizes <= upper))
            lower = upper
            for at in range(0, len(group), 512 if upper < 1000 else 8):
                g = group[at : at + (512 if upper < 1000 else 8)]
                most = sizes[g].max()
                place = cut[g][:, None] + np.arange(most)[None]
                new = np.where(np.arange(most)[None] < sizes[g][:, None], source[np.minimum(place, len(source) - 1)], -1)
                who = target[cut[g]]
                old = np.where(links[who] == pad, -1, links[who])
                new = np.where((new[:, :, None] == old[:, None, :]).any(2), -1, new)
                links[who] = missing(_fit(diverse(x, x[who], np.hstack([old, new]), keep), keep))
        done = last
    return links


def _fit(links: np.ndarray, keep: int) -> np.ndarray:
    return np.pad(links, ((0, 0), (0, keep - links.shape[1])), constant_values=-1) if links.shape[1] < keep else links


class Graph:
    """layers[0] covers all nodes; layers[l] the first sizes[l] nodes, so a node's row is the same in every layer. x has
    a row for each node and a last one of zeros. scored counts the inner products that searches have taken."""

    def __init__(self, x: np.ndarray, layers: list[np.ndarray]):
        self.x, self.layers, self.scored = x, layers, 0

    @staticmethod
    def build(nodes: np.ndarray, links: int = LINKS, upper: int = UPPER_LINKS, width: int = BUILD_WIDTH) -> Graph:
        """nodes: unit rows in random order; layer l has every upper-th row of the layer below, here its first rows."""
        x = np.vstack([nodes, np.zeros((1, nodes.shape[1]))]).astype(np.float32)
        sizes = [len(nodes)]
        while sizes[-1] > 4 * upper:
            sizes.append(max(1, sizes[-1] // upper))
        layers: list[np.ndarray] = []
        for level in range(len(sizes) - 1, -1, -1):
            above = Graph(x, layers) if layers else None

            def entry_of(first, last, above=above):
                if above is None:
                    return np.zeros((last - first, 1), int)
                ids, _ = above.search(x[first:last], 4, 16)
                return _unique_rows(np.where((ids >= 0) & (ids < first), ids, 0))

            layers = [build_layer(x, sizes[level], entry_of, links if level == 0 else upper, width), *layers]
        return Graph(x, layers)

    def search(self, queries: np.ndarray, k: int, width: int) -> tuple[np.ndarray, np.ndarray]:
        """Descends the layers, then searches the lowest with `width` open nodes: (ids, inner products), -1 for none."""
        entries = np.zeros((len(queries), 1), int)
        for level in range(len(self.layers) - 1, -1, -1):
            links = self.layers[level]
            ids, scores, taken = beam(self.x, links, queries, entries, min(width if level == 0 else 16, len(links)))
            self.scored += taken
            entries = _unique_rows(np.where(ids[:, :4] >= 0, ids[:, :4], ids[:, :1]))
        return ids[:, :k], scores[:, :k]


def _unique_rows(entries: np.ndarray) -> np.ndarray:
    """Only the first entry if some row repeats one."""
    s = np.sort(entries, axis=1)
    return entries[:, :1] if (s[:, 1:] == s[:, :-1]).any() else entries


@dataclass
class Shard:
    """A graph over the directions of a shard's vectors, and its rows in order of node and id (the rows of node k are
    bounds[k] to bounds[k + 1]): vectors that are copies or multiples of each other share a node."""

    graph: Graph
    bounds: np.ndarray
    ids: np.ndarray
    place: np.ndarray
    vectors: np.ndarray

    @staticmethod
    def of(v: np.ndarray, ids: np.ndarray, seed: int) -> Shard:
        distinct, place = np.unique(v, axis=0, return_inverse=True)
        # Lengths are first scaled by powers of two, so that extreme ones neither overflow nor vanish.
        distinct_unit = _unit(distinct)
        # Multiples of a vector have the same direction but for the last digits.
        directions, node = np.unique(np.round(distinct_unit, 12) + 0.0, axis=0, return_inverse=True)
        shuffle = np.random.default_rng(seed).permutation(len(directions))
        new = np.empty(len(directions), np.int64)
        new[shuffle] = np.arange(len(directions))
        node = new[node.ravel()][place.ravel()]
        order = np.lexsort((ids, node))
        return Shard(Graph.build(directions[shuffle]), np.searchsorted(node[order], np.arange(len(directions) + 1)), ids[order], place.ravel()[order], distinct)

    def nearest(self, q: np.ndarray, who: np.ndarray, k: int, width: int) -> list[tuple[int, int, float]]:
        """(query id, id, cosine) of the k nearest rows found for each query but its own, nearest first."""
        unit, out = _unit(q), []
        found, _ = self.graph.search(unit.astype(np.float32), width, width)
        units = _unit(self.vectors)
        for query, u, nodes in zip(who.tolist(), unit, found):
            nodes = nodes[nodes >= 0]
            # Of a node the rows of least id are enough: all its cosines are the same.
            rows = np.concatenate([np.arange(self.bounds[n], min(self.bounds[n + 1], self.bounds[n] + k + 1)) for n in nodes.tolist()])
            rows = rows[self.ids[rows] != query]
            scores = units[self.place[rows]] @ u
            best = np.lexsort((self.ids[rows], -np.round(scores, 12)))[:k]
            out += [(query, int(self.ids[rows[i]]), float(scores[i])) for i in best]
        return out

    def row(self, key: tuple) -> dict:
        return dict(zip(FIELDS, (*key, self.vectors.shape[1], self.bounds.astype("<i8").tobytes(), self.ids.astype("<i8").tobytes(), self.place.astype("<i4").tobytes(), self.vectors.astype("<f8").tobytes(), self.graph.x.tobytes(), [len(t) for t in self.graph.layers], b"".join(t.astype("<i4").tobytes() for t in self.graph.layers))))

    @staticmethod
    def load(row: dict) -> Shard:
        flat, layers, at, d = np.frombuffer(row["links"], "<i4"), [], 0, row["d"]
        for level, n in enumerate(row["sizes"]):
            keep = LINKS if level == 0 else UPPER_LINKS
            layers.append(flat[at : at + n * keep].reshape(n, keep).astype(np.int64))
            at += n * keep
        graph = Graph(np.frombuffer(row["nodes"], np.float32).reshape(-1, d), layers)
        return Shard(graph, np.frombuffer(row["bounds"], "<i8"), np.frombuffer(row["ids"], "<i8"), np.frombuffer(row["place"], "<i4"), np.frombuffer(row["vectors"], "<f8").reshape(-1, d))


def _unit(v: np.ndarray) -> np.ndarray:
    scaled = v / np.abs(v).max(axis=1, keepdims=True)
    return scaled / np.linalg.norm(scaled, axis=1, keepdims=True)


INDEX = "shard long, d int, bounds binary, ids binary, place binary, vectors binary, nodes binary, sizes array<int>, links binary"
FIELDS = [f.split()[0] for f in INDEX.split(", ")]
_KINDS = [pa.int64(), pa.int32(), *[pa.binary()] * 5, pa.list_(pa.int32()), pa.binary()]


def _build(seed: int):
    def run(table: pa.Table) -> pa.Table:
        v, ids = matrix(table.column("v")), table.column("vec_id").to_numpy()
        order = np.lexsort((ids,))
        row = Shard.of(v[order], ids[order], seed).row((table.column("shard")[0].as_py(),))
        return pa.table([pa.array([row[f]], k) for f, k in zip(FIELDS, _KINDS)], FIELDS)

    return run


FOUND = "query_id long, vec_id long, score double"


def _search(k: int, width: int):
    def run(index: pa.Table, queries: pa.Table) -> pa.Table:
        out: list[tuple[int, int, float]] = []
        if index.num_rows and queries.num_rows:
            shard = Shard.load(index.to_pylist()[0])
            asked = queries.to_pylist()[0]
            who, q = np.frombuffer(asked["who"], "<i8"), np.frombuffer(asked["q"], "<f8").reshape(-1, asked["d"])
            for at in range(0, len(q), 256):
                out += shard.nearest(q[at : at + 256], who[at : at + 256], k, width)
        return pa.table([pa.array(c, t) for c, t in zip(zip(*out) if out else [()] * 3, (pa.int64(), pa.int64(), pa.float64()))], ["query_id", "vec_id", "score"])

    return run


def _block(table: pa.Table) -> pa.Table:
    who, q = table.column("vec_id").to_numpy().astype("<i8").tobytes(), matrix(table.column("v")).astype("<f8").tobytes()
    return pa.table({"d": table.column("d").slice(0, 1), "block": table.column("block").slice(0, 1), "who": pa.array([who], pa.binary()), "q": pa.array([q], pa.binary())})


def shards_of(n: int, shard_rows: int, least_rows: int) -> int:
    """Shards for n vectors: of up to shard_rows, but up to eight of at least least_rows, so that cores share the work."""
    return max(-(-n // shard_rows), min(8, n // least_rows), 1)


def per_length(vectors: DataFrame, number) -> dict[int, int]:
    """number(count) for each length of vectors."""
    return {r["d"]: number(r["n"]) for r in vectors.groupBy("d").agg(F.count("*").alias("n")).collect()}


def _of_length(numbers: dict[int, int]):
    return F.element_at(F.create_map(*[F.lit(x) for item in numbers.items() for x in item]), F.col("d")) if numbers else F.lit(1)


def index(vectors: DataFrame, shards: dict[int, int], seed: int = 5) -> DataFrame:
    """One row for each shard; vectors as from vectors.usable, shards by their length. A shard's number holds its
    vectors' length above 32 bits."""
    shard = F.shiftleft(F.col("d").cast("long"), 32) + F.pmod(F.xxhash64("vec_id"), _of_length(shards))
    return vectors.withColumn("shard", shard).groupBy("shard").applyInArrow(_build(seed), INDEX)


def nearest(vectors: DataFrame, queries: DataFrame, k: int = 5, width: int = SEARCH_WIDTH, shard_rows: int = 1 << 16, least_rows: int = 1 << 10, query_rows: int = 1 << 16) -> DataFrame:
    """query_id, rank, vec_id, score: the k nearest found for each query other than itself; both tables as from
    vectors.usable. Blocks of queries, one row each, meet each shard of their length."""
    shards = per_length(vectors, lambda n: shards_of(n, shard_rows, least_rows))
    blocks = per_length(queries, lambda n: -(-n // query_rows))
    packed = queries.withColumn("block", F.pmod(F.xxhash64(F.lit(1), "vec_id"), _of_length(blocks)).cast("int")).groupBy("d", "block").applyInArrow(_block, "d int, block int, who binary, q binary")
    every = F.transform(F.sequence(F.lit(0), _of_length(shards) - 1), lambda s: F.shiftleft(F.col("d").cast("long"), 32) + s)
    asked = packed.withColumn("shard", F.explode(every))
    offered = index(vectors, shards).withColumn("block", F.explode(F.sequence(F.lit(0), F.coalesce(_of_length(blocks), F.lit(1)) - 1)))
    found = offered.groupBy("shard", "block").cogroup(asked.groupBy("shard", "block")).applyInArrow(_search(k, width), FOUND)
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc(F.round("score", 12)), "vec_id"))
    return found.withColumn("rank", rank).filter(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def digest(embeddings: DataFrame) -> DataFrame:
    whole = usable(embeddings)
    return nearest(whole, whole.filter(F.col("vec_id") % 50 == 0))
