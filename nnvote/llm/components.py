"""Connected components by alternating star contraction over written tables."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nnvote.plans.broadcasts import bounded
from nnvote.sources.storage import discard, materialize


def _roots(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Nodes and the smallest node reachable within these edges, by pointer jumping."""
    nodes, where = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = where[: len(u)], where[len(u) :]
    parent = np.arange(len(nodes))
    while True:
        low = np.minimum(parent[a], parent[b])
        new = parent.copy()
        np.minimum.at(new, parent[a], low)
        np.minimum.at(new, parent[b], low)
        np.minimum.at(new, a, low)
        np.minimum.at(new, b, low)
        while True:
            jumped = new[new]
            if np.array_equal(jumped, new):
                break
            new = jumped
        if np.array_equal(new, parent):
            return nodes, nodes[parent]
        parent = new


def _contract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Replace the edges of each batch by stars: at most one edge per node of the batch."""
    for batch in batches:
        u, v = batch.column("u").to_numpy(), batch.column("v").to_numpy()
        nodes, roots = _roots(u, v)
        far = nodes != roots
        yield pa.RecordBatch.from_arrays([pa.array(nodes[far]), pa.array(roots[far])], names=["u", "v"])


def _with_minimum(directed: DataFrame) -> DataFrame:
    """Rows (u, v, m) with m the smallest of u and its v. The minima are written and counted: they are
    broadcast if they fit, else both join sides are plain shuffles, whose hot keys AQE can split."""
    low = materialize(directed.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m")), "star")
    side, _ = bounded(low, low.count(), 48)
    return directed.join(side, "u")


def connected_components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, component) for every node of the edges (u, v); component is the smallest node reachable.

    Edges are contracted to stars inside each batch first; then large-star and
    small-star rounds alternate until every node hangs on its component's smallest.
    """
    now = materialize(edges.filter("u <> v").select("u", "v").mapInArrow(_contract, "u long, v long").distinct(), "edges")
    state = None
    for _ in range(max_rounds):
        if now.isEmpty():
            break
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = _with_minimum(both).filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        large = materialize(large, "large")
        down = large.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
        small = _with_minimum(down).select(F.explode(F.array("u", "v")).alias("u"), F.col("m").alias("v")).filter("u <> v").distinct()
        small = materialize(small, "small")
        discard(now, large)
        now = small
        seen = now.agg(F.count("*"), F.count_distinct("u"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        centres = now.join(now.select(F.col("v").alias("u")).distinct(), "u", "left_semi")
        if tuple(seen) == state or (seen[0] == seen[1] and centres.isEmpty()):
            break
        state = tuple(seen)
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    ends = now.select("u", "v")
    return ends.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(
        ends.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct()
    )
