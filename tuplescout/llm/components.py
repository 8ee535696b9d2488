"""Connected components: local spanning forests, then alternating large-star and small-star steps."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tuplescout.llm.arrays import trimmed
from tuplescout.llm.common import cut

#: Edges that one task thins to a spanning forest.
LOCAL_EDGES = 1 << 20


class Forest:
    """Union-find over arrays; roots are the smallest members."""

    def __init__(self, n: int):
        self.up = np.arange(n)

    def root(self, i: int) -> int:
        up = self.up
        while up[i] != i:
            up[i] = up[up[i]]
            i = up[i]
        return int(i)

    def join(self, a: int, b: int) -> None:
        a, b = self.root(a), self.root(b)
        if a != b:
            self.up[max(a, b)] = min(a, b)

    def roots(self) -> np.ndarray:
        up = self.up
        while (up[up] != up).any():
            up = up[up]
        self.up = up
        return up


def roots_of_pairs(a: np.ndarray, b: np.ndarray, n: int) -> np.ndarray:
    """The smallest node of each node's component, by repeated minimum over edges and pointer jumps."""
    label = np.arange(n)
    while a.size:
        # only roots are hooked, each to the smallest root that an open edge offers
        la, lb = label[a], label[b]
        np.minimum.at(label, np.maximum(la, lb), np.minimum(la, lb))
        while ((up := label[label]) != label).any():
            label = up
        open_ = label[a] != label[b]
        a, b = a[open_], b[open_]
    return label


def forest_of(a: np.ndarray, b: np.ndarray) -> Iterator[pa.RecordBatch]:
    """A spanning forest of the pairs, as edges to the smallest node."""
    if a.size:
        ids, where = np.unique(np.concatenate([a, b]), return_inverse=True)
        root = roots_of_pairs(where[: a.size], where[a.size :], ids.size)
        k = np.flatnonzero(root != np.arange(ids.size))
        yield pa.RecordBatch.from_arrays([pa.array(ids[k]), pa.array(ids[root[k]])], names=["a", "b"])


def _thinned(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held = [(b.column("a").to_numpy(), b.column("b").to_numpy()) for b in batches if b.num_rows]
    if held:
        a, b = map(np.concatenate, zip(*held))
        yield from forest_of(a, b)


def connected(edges: DataFrame) -> DataFrame:
    """edges (a, b) of longs -> (node, root): each node of an edge with the smallest node it reaches, itself included.

    A hub's edges stay spread: its minimum is a partial aggregate and is joined back to them, never gathered."""
    pairs = cut(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct())
    tasks = -(-max(1, pairs.count()) // LOCAL_EDGES)
    pairs = cut(pairs.coalesce(tasks).mapInArrow(trimmed(_thinned), "a long, b long"))
    seen = None
    while tasks > 1:  # one task's forest is the answer already
        # large-star: a node's larger neighbours go to the smallest of its neighbours and itself
        both = pairs.unionByName(pairs.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        pairs = both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        # small-star: a node and its smaller neighbours go to the smallest of them
        least = pairs.groupBy("a").agg(F.min("b").alias("m"))
        pairs = pairs.join(least, "a").select(F.explode(F.array("a", "b")).alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        pairs = cut(pairs)
        state = pairs.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if state == seen:
            break
        seen = state
    rooted = pairs.select(F.col("a").alias("node"), F.col("b").alias("root"))
    return rooted.unionByName(rooted.select(F.col("root").alias("node"), "root").distinct())
