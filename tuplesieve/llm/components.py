"""Connected components of a distributed edge list by alternating star contractions.

Nothing is collected but counts. Vertices of very many edges are handled by a broadcast join: at most
2 * HOT_SHARE vertices can hold more than a HOT_SHARE-th of the edges each, so that side is bounded.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tuplesieve.llm.common import checkpointed

HOT_SHARE = 1000


def _with_least(pairs: DataFrame, total: int) -> DataFrame:
    """pairs (u, v) with m, the least of u and all v of u."""
    least = pairs.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"), F.count("*").alias("n"))
    least = checkpointed(least)
    hot = F.broadcast(least.filter(F.col("n") > max(50, 2 * total // HOT_SHARE)).select("u", "m"))
    calm = least.filter(F.col("n") <= max(50, 2 * total // HOT_SHARE)).select("u", "m")
    return pairs.join(hot, "u").unionByName(pairs.join(hot, "u", "left_anti").join(calm, "u"))


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """edges (a, b) of longs -> (id, component_id) for each vertex with an edge to another; the id is the least
    reachable one. Self-loops, repeated edges and either direction are fine; no edges give no rows."""
    star = checkpointed(edges.filter(F.col("a") != F.col("b")).select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct())
    last = None
    for _ in range(max_rounds):
        state = star.agg(F.count("*").alias("n"), F.sum((F.xxhash64("u", "v") % 1_000_003)).alias("h"), F.max(F.struct("u", "v"))).first()
        if state == last or not state["n"]:
            return star.select(F.col("u").alias("id"), F.col("v").alias("component_id")).unionByName(star.select(F.col("v").alias("id"), F.col("v").alias("component_id")).distinct())
        last = state
        both = star.unionByName(star.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = _with_least(both, state["n"]).filter(F.col("v") > F.col("u")).select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        large = checkpointed(large)
        small = _with_least(large, state["n"])
        star = checkpointed(small.select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e")).select("e.u", "e.v").filter("u != v").distinct())
    raise RuntimeError("components did not settle")


class Forest:
    """Union-find over positions 0..n-1 inside one task, fed with arrays of pairs."""

    def __init__(self, n: int):
        self.parent = np.arange(n)

    def labels(self) -> np.ndarray:
        while True:
            up = self.parent[self.parent]
            if (up == self.parent).all():
                return up
            self.parent = up

    def link(self, i: np.ndarray, j: np.ndarray) -> None:
        label = self.labels()
        x, y = label[i], label[j]
        pairs = np.unique(np.stack([np.minimum(x, y), np.maximum(x, y)], 1)[x != y], axis=0)
        parent = self.parent
        for a, b in pairs.tolist():
            while parent[a] != a:
                a = parent[a]
            while parent[b] != b:
                b = parent[b]
            if a != b:
                parent[max(a, b)] = min(a, b)

    def edges(self, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(id, least id of its tree) of all positions that are linked."""
        label = self.labels()
        order = np.argsort(ids, kind="stable")
        least = np.full(len(ids), np.iinfo(np.int64).max)
        np.minimum.at(least, label[order], ids[order])
        top = least[label]
        moved = top != ids
        return ids[moved], top[moved]
