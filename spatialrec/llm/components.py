"""Connected components of an edge table: in one task up to `FEW` edges, by alternating star contractions beyond.

The contractions take some ten exchanges a round, which for few edges is nothing but small files: a file and
its index for each task of each exchange. In the contractions a node with very many neighbours is dealt over `SALTS` tasks: the least neighbour is found for each
(node, salt) first, then over the few salts of a node, and goes back to the edges by (node, salt).
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.store import materialize as checkpointed

SALTS = 64
FEW = 1 << 19  # edges that one task solves: some 8 MB, and a few arrays of that size


def least_members(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(node, root) of edges in memory: roots hook onto lesser ones next to them, so their number halves a round."""
    node, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    a, b, root = at[: len(a)], at[len(a) :], np.arange(len(node))
    while len(a):
        x, y = root[a], root[b]
        open_ = x != y
        a, b, x, y = a[open_], b[open_], x[open_], y[open_]
        np.minimum.at(root, np.maximum(x, y), np.minimum(x, y))
        while (root[root] != root).any():
            root = root[root]
    return node, node[root]


def _solve(batches):
    ends = [(b.column(0).to_numpy(), b.column(1).to_numpy()) for b in batches]
    if ends:
        node, root = least_members(*map(np.concatenate, zip(*ends)))
        yield pa.RecordBatch.from_arrays([pa.array(node), pa.array(root)], ["node", "root"])


def _both(edges: DataFrame) -> DataFrame:
    return edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))


def _star(edges: DataFrame, large: bool) -> DataFrame:
    """Large star: link each node's larger neighbours to its least; small star: the smaller ones and itself."""
    if large:
        near = _both(edges)
    else:  # each edge once, from its larger end
        near = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    near = near.withColumn("salt", F.pmod(F.xxhash64("b"), F.lit(SALTS)).cast("int"))
    parts = near.groupBy("a", "salt").agg(F.min("b").alias("m"))
    least = parts.select(F.col("a").alias("u"), F.col("salt").alias("s"), F.least("a", F.min("m").over(Window.partitionBy("a"))).alias("m"))
    out = near.join(least, (near["a"] == least["u"]) & (near["salt"] == least["s"]))
    if large:
        out = out.where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b"))
    else:
        out = out.select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(least.select(F.col("u").alias("a"), F.col("m").alias("b")))
    return out.where("a <> b").distinct()


def components(edges: DataFrame, rounds: int = 200, few: int = FEW) -> DataFrame:
    """(node, root): root is the least node of the component; only nodes with an edge.

    The rounds needed grow with the logarithm of the longest path; without an end by `rounds` this raises.
    """
    now = checkpointed(edges.select(F.least("a", "b").alias("b"), F.greatest("a", "b").alias("a")).where("a <> b").distinct())
    if now.count() <= few:
        return now.coalesce(1).mapInArrow(_solve, "node long, root long")
    mark = None
    for _ in range(rounds):
        now = checkpointed(_star(_star(now, True), False))
        state = now.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if tuple(state) == mark:
            break
        mark = tuple(state)
    else:
        raise RuntimeError("components did not settle; raise rounds")
    nodes = now.select(F.col("a").alias("node"), F.col("b").alias("root"))
    return nodes.unionByName(now.select(F.col("b").alias("node"), F.col("b").alias("root"))).groupBy("node").agg(F.min("root").alias("root"))
