"""Connected components of an edge table, without collecting links anywhere.

Each partition first replaces its edges by a spanning forest (union-find on what one task reads).
Then nodes hand their neighbours to their least neighbour in alternating wide and narrow steps until nothing changes; the
rounds grow with the logarithm of the longest chain. Every round is written to the shared folder.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gapfill.llm.common import join_hot_safe, map_in_arrow, staged

#: Distinct nodes of the edges that one forest is built from, before it is handed on.
FOREST_NODES = 1_000_000
#: A node with at least this share of all edge ends is joined by broadcast, so there can be no more than so many of them.
MOST_HOT_NODES = 200


def forest(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(node, least node of its component) for every node that is not the least itself."""
    nodes, flat = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = flat[: len(u)], flat[len(u) :]
    label = np.arange(len(nodes))
    while True:
        low = np.minimum(label[a], label[b])
        new = label.copy()
        np.minimum.at(new, label[a], low)
        np.minimum.at(new, label[b], low)
        new = np.minimum(new, new[new])
        while True:
            jumped = new[new]
            if np.array_equal(jumped, new):
                break
            new = jumped
        if np.array_equal(new, label):
            break
        label = new
    moved = np.flatnonzero(label != np.arange(len(nodes)))
    return nodes[moved], nodes[label[moved]]


def _forests(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    u, v = np.empty(0, np.int64), np.empty(0, np.int64)

    def out():
        return pa.record_batch([pa.array(u), pa.array(v)], names=["u", "v"])

    for batch in batches:
        u = np.concatenate([u, batch.column(0).to_numpy()])
        v = np.concatenate([v, batch.column(1).to_numpy()])
        if len(u) > FOREST_NODES:
            u, v = forest(u, v)
            if len(u) > FOREST_NODES // 2:
                yield out()
                u, v = u[:0], v[:0]
    if len(u):
        u, v = forest(u, v)
        yield out()


def _state(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())


def _star(edges: DataFrame, wide: bool, n_edges: int) -> DataFrame:
    """Wide: neighbours above a node go to its least neighbour. Narrow: those below it, and itself."""
    turned = edges.select(F.col("v").alias("u"), F.col("u").alias("v"))
    around = edges.unionByName(turned) if wide else edges  # edges point from the larger to the smaller node
    least = staged(around.groupBy("u").agg(F.min("v").alias("least"), F.count("*").alias("degree")), "star-least")
    least = least.withColumn("least", F.least("u", "least"))
    joined = join_hot_safe(around, least, "u", "degree", 2 * n_edges // MOST_HOT_NODES + 1, "inner")
    if wide:
        moved = joined.filter(F.col("v") > F.col("u")).select(F.col("v").alias("u"), F.col("least").alias("v"))
    else:
        moved = joined.select(F.col("v").alias("u"), F.col("least").alias("v"))
        moved = moved.unionByName(least.select("u", F.col("least").alias("v")))
    return staged(moved.filter(F.col("u") != F.col("v")).distinct(), "star-edges")


def components(edges: DataFrame) -> DataFrame:
    """(a, b) long pairs -> node, root: every node that has an edge, with the least node of its component."""
    edges = edges.select(F.col("a").cast("long").alias("u"), F.col("b").cast("long").alias("v")).filter("u <> v")
    edges = staged(map_in_arrow(edges, _forests, "u long, v long").distinct(), "star-edges")
    state = _state(edges)
    while True:
        edges = _star(_star(edges, True, state[0]), False, state[0])
        now = _state(edges)
        if now == state:
            break
        state = now
    roots = edges.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct()
    return edges.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(roots)
