"""Connected components of a graph given as a table of edges, without collecting any of it.

1. Contraction.  Edges (u, v) with u > v are dealt by u.  A task replaces the edges of a chunk by stars with the same
   components: every node points at the smallest of its chunk.  A node that occurs in several chunks or tasks meets
   itself by the next deal, where what it points at is joined up.  In the end every node points at one smaller node.
   Only the larger end of an edge is dealt by, and a node is that end once for each chunk at most, so a node with very
   many neighbours makes no large task.
2. Shortening.  Nodes that point at a node which points on are moved up, until all point at a root.  Many
   may point at the same one, so this join is a `spread_join`.

A round's table is removed when the next one is written.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import runtime
from .words import lean

CHUNK = 1 << 20  # edges joined up at a time
PAIRS = "u long, v long"


def stars(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Every node of some edges but the smallest of its component, and that smallest one."""
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = at[: len(a)], at[len(a) :]
    parent = np.arange(len(nodes))
    while True:
        i, j = parent[x], parent[y]
        apart = i != j
        if not apart.any():
            break
        np.minimum.at(parent, np.maximum(i, j)[apart], np.minimum(i, j)[apart])
        while not np.array_equal(up := parent[parent], parent):
            parent = up
    away = parent != np.arange(len(nodes))
    return nodes[away], nodes[parent[away]]


def _contract(batches):
    """Stars of each chunk.  Rows that come sorted by u are cut between two values of u only."""
    lean()

    def row(u, v):
        return pa.RecordBatch.from_arrays([pa.array(x) for x in stars(u, v)], names=["u", "v"])

    held, size = [], 0
    for batch in batches:
        held.append((batch.column(0).to_numpy(), batch.column(1).to_numpy()))
        size += batch.num_rows
        if size >= CHUNK:
            a, b = (np.concatenate(x) for x in zip(*held, strict=True))
            last = len(a) - int(np.r_[a[::-1] != a[-1], True].argmax())  # where the run of the last u begins
            if last:
                yield row(a[:last], b[:last])
            held, size = [(a[last:], b[last:])], len(a) - last
    if size:
        yield row(*(np.concatenate(x) for x in zip(*held, strict=True)))


def components(edges: DataFrame, left: str = "a", right: str = "b") -> DataFrame:
    """(node, root) for every node with an edge to another: root is the smallest node reachable.

    Nulls and loops are dropped.  No edges: no rows.  The table it reads from stays until the driver ends.
    """
    pairs = edges.select(F.greatest(left, right).cast("long").alias("u"), F.least(left, right).cast("long").alias("v"))
    now = runtime.cut(pairs.where("u <> v").mapInArrow(_contract, PAIRS))
    while not now.groupBy("u").agg(F.count(F.lit(1)).alias("n")).where("n > 1").isEmpty():
        after = runtime.cut(now.repartition("u").sortWithinPartitions("u").mapInArrow(_contract, PAIRS))
        runtime.drop(now)
        now = after
    while True:  # each node points at one smaller node
        points = now.select(F.col("u").alias("v"), F.col("v").alias("w"))
        children = now.groupBy("v").agg(F.count(F.lit(1)).alias("n")).join(points, "v", "left")
        children = runtime.cut(children.select("v", "n", F.coalesce("w", "v").alias("w")))
        if children.where("v <> w").isEmpty():
            runtime.drop(children)
            break
        after = runtime.cut(runtime.spread_join(now, children, ["v"], "n", now.count()).select("u", F.col("w").alias("v")))
        runtime.drop(now, children)
        now = after
    roots = now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct()
    return now.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(roots)
