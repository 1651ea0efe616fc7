"""Connected components of an edge table, without bringing edges or labels to the driver.

Edges that fit a task are solved in one; more are drawn together by alternating stars until they fit, or are settled.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import checkpoint


EDGES_A_TASK = 50_000
#: Edges that are solved in one task, in some 50 MB.
LOCAL_EDGES = 500_000


def smallest_reachable(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """All nodes of the edges (a, b), ascending, and the smallest node that each can reach."""
    nodes, place = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = place[: len(a)], place[len(a) :]
    label = np.arange(len(nodes))
    while True:
        p, q = label[x], label[y]
        open_ = p != q
        if not open_.any():
            return nodes, nodes[label]
        x, y, p, q = x[open_], y[open_], p[open_], q[open_]
        np.minimum.at(label, np.maximum(p, q), np.minimum(p, q))
        while (label[label] != label).any():
            label = label[label]


def _solved(edges: DataFrame) -> DataFrame:
    """(node, component) of edges that fit a task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [np.stack([batch.column(c).to_numpy() for c in ("a", "b")]) for batch in batches]
        if held:
            node, component = smallest_reachable(*np.concatenate(held, axis=1))
            yield pa.RecordBatch.from_pydict({"node": pa.array(node), "component": pa.array(component)})

    return checkpoint(edges.coalesce(1).mapInArrow(run, "node long, component long"))


def _star(edges: DataFrame, larger: bool, tasks: int) -> DataFrame:
    """Join each node's neighbours to the smallest node around it.

    larger: the neighbours above the node; else those below and the node itself. Map sides use as many tasks as the edges
    need, as each exchange writes files for each of its map tasks.
    """
    edges = edges.coalesce(tasks)
    if larger:
        around = edges.union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    else:
        around = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    least = around.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
    out = around.join(least, "a")
    moved = out.where(F.col("b") > F.col("a")).select(F.col("b").alias("a"), F.col("m").alias("b")) if larger else out.select("b", "m").union(least).toDF("a", "b")
    return moved.where(F.col("a") != F.col("b")).coalesce(tasks).distinct()


def components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """(node, component) of all nodes of edges (a, b); the component is its smallest node."""
    edges = checkpoint(edges.select("a", "b").where(F.col("a") != F.col("b")).distinct())
    n = edges.count()
    state, tasks = None, 1 + n // EDGES_A_TASK
    for _ in range(rounds):
        if n <= LOCAL_EDGES:
            return _solved(edges)
        edges = checkpoint(_star(_star(edges, True, tasks), False, tasks).coalesce(tasks))
        now = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if now == state:
            break
        state, n = now, now[0]
    else:
        raise RuntimeError(f"components did not settle in {rounds} rounds")
    labels = edges.groupBy("a").agg(F.min("b").alias("component")).withColumnRenamed("a", "node")
    return labels.union(edges.select("b", "b")).groupBy("node").agg(F.min("component").alias("component"))
