"""Connected components: one task joins few edges, alternating star contractions over a shared edge table join many."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, drop_cut, trim

#: Edges that one task joins by itself (some 100 MB); it steers the number of jobs alone, as both ways are exact.
ALONE = 1_000_000


def _both(edges: DataFrame) -> DataFrame:
    return edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))


def _large(edges: DataFrame) -> DataFrame:
    """Every larger neighbour of a node is tied to the node's least neighbour (or itself)."""
    near = _both(edges)
    least = near.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("m"))
    return near.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()


def _small(edges: DataFrame) -> DataFrame:
    """A node and its smaller neighbours are all tied to the least of them."""
    down = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    least = down.groupBy("a").agg(F.min("b").alias("m"))
    tied = down.join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return tied.unionByName(least.select("a", F.col("m").alias("b"))).where("a <> b").distinct()


def _stars(edges: DataFrame) -> bool:
    """Whether every node that is tied to another one stands in that edge alone, so that the centres are the roots."""
    end = lambda c, tied: F.struct(F.col(c).alias("node"), F.lit(tied).alias("tied"))
    ends = edges.select(F.explode(F.array(end("a", 1), end("b", 0))).alias("e")).select("e.*")
    seen = ends.groupBy("node").agg(F.sum("tied").alias("tied"), F.count(F.lit(1)).alias("n"))
    return seen.where("tied > 0 AND n > 1").agg(F.count(F.lit(1))).first()[0] == 0


def _least(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Every node of the edges with its component's least one."""
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    i, j = at[: len(a)], at[len(a) :]
    root = np.arange(len(nodes))
    while len(i):
        low = np.minimum(root[i], root[j])
        np.minimum.at(root, root[i], low)
        np.minimum.at(root, root[j], low)
        while (root[root] != root).any():
            root = root[root]
        apart = root[i] != root[j]
        i, j = i[apart], j[apart]
    return nodes, nodes[root]


def _alone(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    parts = [[x.column(c).to_numpy(zero_copy_only=False) for c in (0, 1)] for x in batches]
    nodes, roots = _least(*(np.concatenate([np.zeros(0, np.int64), *(p[c] for p in parts)]) for c in (0, 1)))
    del parts
    for at in range(0, len(nodes), 1 << 16):
        yield pa.RecordBatch.from_arrays([pa.array(nodes[at : at + (1 << 16)]), pa.array(roots[at : at + (1 << 16)])], names=["node", "root"])
    trim()


def components(edges: DataFrame) -> DataFrame:
    """node, root (the component's least node) for every node of an edge (a, b); bigint nodes, loops ignored."""
    now = cut(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())
    if now.count() <= ALONE:
        found = cut(now.coalesce(1).mapInArrow(_alone, "node bigint, root bigint"))
        drop_cut(now)
        return found
    while not _stars(now):
        new = cut(_small(_large(now)))
        drop_cut(now)
        now = new
    return now.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(now.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())
