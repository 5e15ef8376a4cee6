"""Connected components by union-find in bounded tasks, level by level.

Each task unites the edges it holds and keeps one (node, root) row per node. Nodes that several
tasks gave different roots yield edges between those roots, a far smaller graph, which the next
level treats alike. When few edges are left, one task ends the work. Labels then flow back level
by level through joins. No edge, node or label passes through the driver.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .spark_util import stage

#: Edges that one task unites at the last level.
LAST_LEVEL_EDGES = 16_000
#: Edges of one task at the other levels.
TASK_EDGES = 200_000


def unite(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Nodes of the edges and each one's root, the least node of its component."""
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    parent = list(range(len(nodes)))
    half = len(a)

    def find(x: int) -> int:
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for x, y in zip(at[:half].tolist(), at[half:].tolist(), strict=True):
        x, y = find(x), find(y)
        if x < y:
            parent[y] = x
        elif y < x:
            parent[x] = y
    return nodes, nodes[[find(x) for x in range(len(nodes))]]


def _local(edges: DataFrame) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        nodes = roots = np.zeros(0, np.int64)
        for batch in batches:  # united batch by batch: a forest of the nodes seen is all that stays
            nodes, roots = unite(np.concatenate([nodes, batch.column(0).to_numpy()]), np.concatenate([roots, batch.column(1).to_numpy()]))
        if len(nodes):
            yield pa.RecordBatch.from_arrays([pa.array(nodes, pa.int64()), pa.array(roots, pa.int64())], names=["node", "root"])

    return edges.mapInArrow(run, "node long, root long")


def components(edges: DataFrame, last_level: int = LAST_LEVEL_EDGES, task_edges: int = TASK_EDGES) -> DataFrame:
    """(node, root) for every node of edges (a, b): root is the least node reachable. Repeated edges, loops and no edges at all are fine."""
    edges = stage(edges.select(F.col("a").cast("long"), F.col("b").cast("long")).where("a <> b").distinct())
    count = edges.count()
    if count <= last_level:
        return stage(_local(edges.coalesce(1)))
    parts = max(2, -(-count // task_edges))
    forest = stage(_local(edges.repartition(parts, F.least("a", "b"))))
    least = forest.groupBy("node").agg(F.min("root").alias("low"), F.max("root").alias("high"))
    above = components(forest.join(least.where("low < high").select("node", "low"), "node").select(F.col("root").alias("a"), F.col("low").alias("b")), last_level, task_edges)
    return stage(least.join(above.select(F.col("node").alias("low"), F.col("root").alias("top")), "low", "left").select("node", F.coalesce("top", "low").alias("root")))
