"""Connected components: distributed star contraction, and a local union for one task."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from textrel.scratch import Scratch


class LocalUnion:
    """Least-label components of rows 0..n-1 within one task."""

    def __init__(self, n: int):
        self.label = np.arange(n)
        self._breaks = np.zeros(n, np.int64)
        self._renew()

    def _renew(self) -> None:
        np.cumsum(np.diff(self.label, prepend=self.label[:1]) != 0, out=self._breaks)

    def link(self, i: np.ndarray, j: np.ndarray) -> None:
        changed = False
        while True:
            a, b = self.label[i], self.label[j]
            apart = a != b
            if not apart.any():
                break
            i, j, a, b = i[apart], j[apart], a[apart], b[apart]
            parent = np.arange(len(self.label))
            np.minimum.at(parent, np.maximum(a, b), np.minimum(a, b))
            while (parent[parent] != parent).any():
                parent = parent[parent]
            self.label, changed = parent[self.label], True
        if changed:
            self._renew()

    def joined(self, a_low, a_high, b_low, b_high) -> np.ndarray:
        """Tell which pairs of row ranges lie wholly in one component."""
        at = self._breaks
        return (at[a_low] == at[a_high - 1]) & (at[b_low] == at[b_high - 1]) & (self.label[a_low] == self.label[b_low])

    def edges(self) -> tuple[np.ndarray, np.ndarray]:
        """One edge from each row to its component's least row."""
        rows = np.flatnonzero(self.label != np.arange(len(self.label)))
        return rows, self.label[rows]


def connected_components(edges: DataFrame, scratch: Scratch, name: str = "components") -> DataFrame:
    """Return (node, root) for every node of ``edges`` (a, b); the root is the component's least node.

    Large-star and small-star steps alternate, each round written to the shared
    folder, until the edges no longer change: all nodes then point at their root.
    A node's neighbours are reduced by a minimum, never gathered.
    """
    now = scratch.table(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), f"{name}-0")
    mark, turn = None, 0
    while True:
        count, total = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if (count, total) == mark:
            return now.select(F.col("a").alias("node"), F.col("b").alias("root"))
        mark, turn = (count, total), turn + 1
        both = now.unionByName(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
        large = both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        nearest = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(nearest, "a").select(F.explode(F.array(F.struct(F.col("b").alias("a"), F.col("m").alias("b")), F.struct(F.col("a"), F.col("m").alias("b")))).alias("e")).select("e.*").where("a <> b").distinct()
        now = scratch.table(small, f"{name}-{turn}")
        scratch.drop(f"{name}-{turn - 1}")
