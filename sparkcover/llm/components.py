"""Connected components: a vectorised forest for one task, and star contraction for DataFrames."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sparkcover.runtime import drop_scratch, materialize


class Forest:
    """Union of index pairs given as arrays; the root of a set is its smallest index."""

    def __init__(self, n: int):
        self.root = np.arange(n)

    def link(self, i: np.ndarray, j: np.ndarray) -> None:
        root = self.root
        while len(i):
            a, b = root[i], root[j]
            apart = a != b
            if not apart.any():
                break
            i, j, a, b = i[apart], j[apart], a[apart], b[apart]
            np.minimum.at(root, np.maximum(a, b), np.minimum(a, b))
            while True:
                up = root[root]
                if (up == root).all():
                    break
                root[:] = up

    def edges(self) -> tuple[np.ndarray, np.ndarray]:
        """A pair (index, root) for each index that isn't a root."""
        kids = np.flatnonzero(self.root != np.arange(len(self.root)))
        return kids, self.root[kids]


def _stars(links: DataFrame) -> bool:
    """Has each node one smaller neighbour, which has none itself? Then that is the smallest of its component."""
    seen = links.agg(F.count(F.lit(1)).alias("n"), F.count_distinct("hi").alias("hi")).first()
    roots = links.select(F.col("lo").alias("k")).distinct()
    return seen["n"] == seen["hi"] and links.join(roots, F.col("hi") == F.col("k"), "left_semi").isEmpty()


def components(edges: DataFrame, u: str = "u", v: str = "v", limit: int = 60, most_rounds: int | None = None) -> DataFrame:
    """(node, component) for each node of ``edges``; component is the smallest node reachable.

    Alternates large-star and small-star steps, which keep connectivity and end in stars around the
    smallest node. Minima are taken with map-side combine and written before they are joined, so that a node with very many
    neighbours is a join key that adaptive execution can split. Every step writes a table: lineage stays short.
    With ``most_rounds`` it may stop early: then ``component`` is some smaller node of the same component.
    """
    now = edges.select(F.greatest(u, v).alias("hi"), F.least(u, v).alias("lo")).where("hi <> lo").distinct()
    now = materialize(now, "links")
    for done in range(limit):
        if done == most_rounds or _stars(now):
            best = now.groupBy(F.col("hi").alias("node")).agg(F.min("lo").alias("component"))
            roots = now.select(F.col("lo").alias("node")).distinct().join(now.select(F.col("hi").alias("k")), F.col("node") == F.col("k"), "left_anti")
            return best.unionByName(roots.select("node", F.col("node").alias("component")))
        both = now.unionByName(now.select(F.col("lo").alias("hi"), F.col("hi").alias("lo")))
        low = materialize(both.groupBy(F.col("hi").alias("k")).agg(F.min("lo").alias("m")).select("k", F.least("k", "m").alias("m")), "links-low")
        # every larger neighbour of k now hangs on the minimum around k
        large = both.join(low, F.col("hi") == F.col("k")).where("lo > hi").select(F.col("lo").alias("hi"), F.col("m").alias("lo")).where("hi <> lo").distinct()
        large = materialize(large, "links-large")
        least = materialize(large.groupBy(F.col("hi").alias("k")).agg(F.min("lo").alias("m")), "links-least")
        met = large.join(least, F.col("hi") == F.col("k")).select(F.explode(F.array(F.struct("hi", F.col("m").alias("lo")), F.struct(F.col("lo").alias("hi"), F.col("m").alias("lo")))).alias("e"))
        small = materialize(met.select("e.hi", "e.lo").where("hi <> lo").distinct(), "links")
        drop_scratch(now, low, large, least)
        now = small
    raise RuntimeError(f"components did not settle in {limit} rounds")
