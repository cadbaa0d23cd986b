"""Linear scan: exact k nearest by Euclidean distance, the ground truth."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from nnvote.functions.hashing import dist2, matrix
from nnvote.plans.broadcasts import stated

RESULT = "query_id long, vec_id long, dist2 long"


def top_k(pairs: DataFrame, k: int) -> DataFrame:
    """query_id, rank, vec_id, dist2, dist: ties to the smaller id. Spark keeps k rows per query and task before the shuffle."""
    order = Window.partitionBy("query_id").orderBy("dist2", "vec_id")
    ranked = pairs.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k)
    return ranked.select("query_id", "rank", "vec_id", "dist2", F.sqrt(F.col("dist2").cast("double")).alias("dist"))


def knn_exact(vecs: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """Declarative form: the queries, a stated set, are the broadcast side of a nested-loop join."""
    queries, _ = stated(queries)
    pairs = vecs.crossJoin(F.broadcast(queries.select("query_id", F.col("coords").alias("q"))))
    return top_k(pairs.select("query_id", "vec_id", dist2(F.col("coords"), F.col("q")).alias("dist2")), k)


def collect_queries(queries: DataFrame, limit: int = 100_000) -> tuple[np.ndarray, np.ndarray]:
    """Ids and coordinates of a query set of checked size."""
    queries, n = stated(queries, limit)
    t = queries.select("query_id", "coords").toArrow()
    return t.column(0).to_numpy(), matrix(t.column(1).combine_chunks()) if n else np.zeros((0, 1), np.int64)


def squared(x: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Exact squared distances (queries, rows) of integer vectors: every partial sum stays below 2^53."""
    x, q = x.astype(np.float64), q.astype(np.float64)
    return np.rint((q * q).sum(1)[:, None] - 2 * (q @ x.T) + (x * x).sum(1)[None]).astype(np.int64)


def best_rows(ids: np.ndarray, d2: np.ndarray, k: int) -> np.ndarray:
    """Indexes of the k smallest (d2, id)."""
    if len(ids) > 4 * k:
        edge = np.partition(d2, k - 1)[k - 1]
        near = np.flatnonzero(d2 <= edge)
        return near[np.lexsort((ids[near], d2[near]))[:k]]
    return np.lexsort((ids, d2))[:k]


def knn_exact_scan(vecs: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """Arrow form for large bases: one pass, k rows per query and task leave it."""
    query_ids, q = collect_queries(queries)
    shared = vecs.sparkSession.sparkContext.broadcast((query_ids, q))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        query_ids, q = shared.value
        best = [(np.zeros(0, np.int64), np.zeros(0, np.int64))] * len(query_ids)
        for batch in batches:
            if not batch.num_rows or not len(query_ids):
                continue
            ids, d2 = batch.column("vec_id").to_numpy(), squared(matrix(batch.column("coords")), q)
            for i in range(len(query_ids)):
                at = best_rows(ids, d2[i], k)
                all_ids, all_d = np.concatenate([best[i][0], ids[at]]), np.concatenate([best[i][1], d2[i][at]])
                at = best_rows(all_ids, all_d, k)
                best[i] = (all_ids[at], all_d[at])
        sizes = [len(b[0]) for b in best]
        yield pa.RecordBatch.from_arrays(
            [pa.array(np.repeat(query_ids, sizes).astype(np.int64)), *(pa.array(np.concatenate([b[j] for b in best] or [np.zeros(0, np.int64)])) for j in (0, 1))],
            names=["query_id", "vec_id", "dist2"],
        )

    return top_k(vecs.select("vec_id", "coords").mapInArrow(run, RESULT), k)
