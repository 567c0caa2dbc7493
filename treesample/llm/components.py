"""Connected components of a large graph given as a table of edges.

Each round, every node moves to its smallest neighbour, chains of such moves are shortened by pointer jumping,
and the edges are contracted to what still joins different nodes. When few edges are left (a fixed bound),
one task finishes them with union-find; until then everything is joins and aggregates whose rows are combined
before they are shuffled. Tables of each round are written to the shared folder, which ends the lineage.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

#: Edges that a single task may finish.
SMALL = 50_000


class UnionFind:
    """Disjoint sets over 0..n-1; the root of a set is its smallest member."""

    def __init__(self, n: int):
        self.up = list(range(n))

    def find(self, x: int) -> int:
        up = self.up
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    def join(self, a: int, b: int) -> bool:
        a, b = self.find(a), self.find(b)
        if a == b:
            return False
        if a > b:
            a, b = b, a
        self.up[b] = a
        return True


def _finish(batches):
    got = [(b.column(0).to_numpy(zero_copy_only=False), b.column(1).to_numpy(zero_copy_only=False)) for b in batches]
    if not got:
        return
    u, v = (np.concatenate([x[i] for x in got]) for i in range(2))
    nodes, flat = np.unique(np.concatenate([u, v]), return_inverse=True)
    sets = UnionFind(len(nodes))
    for a, b in zip(flat[: len(u)].tolist(), flat[len(u) :].tolist()):
        sets.join(a, b)
    root = nodes[np.array([sets.find(i) for i in range(len(nodes))])] if len(nodes) else nodes
    yield pa.RecordBatch.from_arrays([pa.array(nodes, pa.int64()), pa.array(root, pa.int64())], names=["node", "component"])


def connected_components(edges: DataFrame, small: int = SMALL) -> DataFrame:
    """edges: two long columns, without nulls. Returns (node, component) for all nodes of edges; a component
    is named by its smallest node."""
    u, v = edges.columns
    edges = common.stored(edges.select(F.least(u, v).alias("u"), F.greatest(u, v).alias("v")).where("u <> v").distinct(), "edges")
    labels = None
    while True:
        n = edges.count()
        if n <= small:
            last = common.map_arrow(edges.repartition(1), _finish, "node long, component long")
            if labels is None:
                return common.stored(last, "labels")
            final = last.withColumnRenamed("node", "was").withColumnRenamed("component", "now")
            labels = labels.join(final, F.col("component") == F.col("was"), "left").select("node", F.coalesce("now", "component").alias("component"))
            return common.stored(labels, "labels")
        both = edges.select("u", "v").unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        up = common.stored(both.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("node"), F.least("u", "m").alias("parent")), "parents")
        for _ in range(2):
            over = up.select(F.col("node").alias("parent"), F.col("parent").alias("above"))
            up = common.stored(up.join(over, "parent", "left").select("node", F.coalesce("above", "parent").alias("parent")), "parents")
        a, b = up.select(F.col("node").alias("u"), F.col("parent").alias("pu")), up.select(F.col("node").alias("v"), F.col("parent").alias("pv"))
        moved = edges.join(a, "u").join(b, "v").select(F.least("pu", "pv").alias("u"), F.greatest("pu", "pv").alias("v"))
        edges = common.stored(moved.where("u <> v").distinct(), "edges")
        step = up.withColumnRenamed("node", "was").withColumnRenamed("parent", "now")
        if labels is None:
            labels = up.withColumnRenamed("parent", "component")
        else:
            labels = common.stored(labels.join(step, F.col("component") == F.col("was"), "left").select("node", F.coalesce("now", "component").alias("component")), "labels")
