"""Approximate nearest neighbours by score-aware anisotropic product quantisation.

Vectors are scaled to unit length, cut into subspaces of two dimensions, and each
subspace is coded with 16 centroids: four bits. For maximum inner product an error
along the vector itself changes high scores most, so the quantiser weighs the
residual's parallel part eta times its orthogonal part, eta = (d-1) T^2 / (1-T^2) for
a score threshold T. Codes come from coordinate descent over subspaces (the parallel
part couples them), codebooks from coordinate descent too: given the rest, a codeword solves a
system of its subspace's width.

Index: every row is coded, once; codes of two subspaces share a byte and are written beside
their vectors, with the codebook (CodedVectors). The codebook is fitted on the `sample` vectors
of smallest id hash, the documented bound (default 8,192). Search: a task scans the stored codes
(a byte, two four-bit codes, a lookup) for all queries of a block, and reranks exactly, in double
precision, the `rerank` best of the batch and whatever ties with the last of them; tasks keep k
rows per query. Equal vectors of a batch are scanned once with their k+1 smallest ids, which
loses nothing. Queries come in blocks of at most `block` rows, the only thing sent to every task.
There is no coarse partition: on vectors without clusters, as the given ones, a partition that
keeps nine tenths of the neighbours keeps most of the rows.

Defined results: vectors that are null, zero, hold null or non-finite components or
have another length than the most usual one of the sample take no part, neither do null ids. A query never
finds a row of its own id. Fewer candidates than k give that many rows. Further columns
are ignored; an empty table gives no rows.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from nnvote.sources.storage import materialize

FOUND = "query_id long, vec_id long, score double"
CENTROIDS = 16


class Codebook(NamedTuple):
    """centres (subspaces, 16, width) over vectors padded to subspaces * width."""

    centres: np.ndarray
    eta: float
    d: int


def anisotropy(d: int, threshold: float) -> float:
    """Weight of the parallel residual over the orthogonal one."""
    return max(1.0, (d - 1) * threshold**2 / (1 - threshold**2))


def _split(x: np.ndarray, width: int) -> np.ndarray:
    n, d = x.shape
    m = -(-d // width)
    padded = np.zeros((n, m * width), x.dtype)
    padded[:, :d] = x
    return padded.reshape(n, m, width)


#: Bytes of cost tables that coding holds at once.
CODING = 64 << 20


def encode(book: Codebook, x: np.ndarray, passes: int = 2) -> np.ndarray:
    """Codes (n, subspaces) of unit vectors, in slices that bound the memory at any dimension."""
    m = book.centres.shape[0]
    step = max(16, CODING // (m * CENTROIDS * 8))
    return np.concatenate([_encode(book, x[i : i + step], passes) for i in range(0, max(1, len(x)), step)])


def _encode(book: Codebook, x: np.ndarray, passes: int) -> np.ndarray:
    parts = _split(x, book.centres.shape[2])
    n, m, _ = parts.shape
    costs = np.empty((m, n, CENTROIDS), np.float32)
    along = np.empty((m, n, CENTROIDS), np.float32)
    for j in range(m):
        rest = parts[:, j, None, :] - book.centres[j][None]
        costs[j] = (rest * rest).sum(-1)
        along[j] = (rest * parts[:, j, None, :]).sum(-1)
    codes = costs.argmin(-1).T.copy()
    rows = np.arange(n)
    total = sum(along[j][rows, codes[:, j]] for j in range(m))
    for _ in range(passes if book.eta > 1 else 0):
        for j in range(m):
            others = total - along[j][rows, codes[:, j]]
            loss = costs[j] + (book.eta - 1) * (others[:, None] + along[j]) ** 2
            codes[:, j] = loss.argmin(-1)
            total = others + along[j][rows, codes[:, j]]
    return codes.astype(np.uint8)


def fit_codebook(x: np.ndarray, threshold: float = 0.2, width: int = 2, rounds: int = 6, seed: int = 5) -> Codebook:
    """Alternate coding and the least-squares update on a sample of unit vectors."""
    rng = np.random.default_rng(seed)
    x = x.astype(np.float32)
    parts = _split(x, width)
    n, m, _ = parts.shape
    eta = anisotropy(x.shape[1], threshold)
    picks = rng.choice(n, CENTROIDS, replace=n < CENTROIDS)
    centres = parts[picks].transpose(1, 0, 2).copy()
    centres += rng.normal(0, 1e-4, centres.shape).astype(np.float32)
    for step in range(rounds):
        book = Codebook(centres, 1.0 if step < 2 else eta, x.shape[1])
        codes = encode(book, x, passes=1)
        if step < 2:
            for j in range(m):
                for c in range(CENTROIDS):
                    own = parts[codes[:, j] == c, j]
                    if len(own):
                        centres[j, c] = own.mean(0)
        else:
            centres = _solve(parts, codes, eta, centres)
    return Codebook(centres, eta, x.shape[1])


def _solve(parts: np.ndarray, codes: np.ndarray, eta: float, old: np.ndarray, sweeps: int = 2) -> np.ndarray:
    """Codewords that lower the anisotropic loss for given codes, a subspace at a time.

    With the other subspaces' parallel error r fixed, a codeword c of the rows x solves
    sum(I + (eta-1) x x') c = sum(x + (eta-1) x (r + x.x)): a system of the subspace's width, whatever the dimension.
    """
    n, m, width = parts.shape
    new = old.astype(np.float64).copy()
    x = parts.astype(np.float64)
    square = (x * x).sum(-1)
    along = np.stack([square[:, j] - (x[:, j] * new[j][codes[:, j]]).sum(-1) for j in range(m)], 1)
    total = along.sum(1)
    for _ in range(sweeps):
        for j in range(m):
            own, rest = codes[:, j], total - along[:, j]
            outer = (eta - 1) * x[:, j, :, None] * x[:, j, None, :] + np.eye(width)
            right = x[:, j] * (1 + (eta - 1) * (rest + square[:, j]))[:, None]
            left, sums = np.zeros((CENTROIDS, width, width)), np.zeros((CENTROIDS, width))
            np.add.at(left, own, outer)
            np.add.at(sums, own, right)
            used = np.bincount(own, minlength=CENTROIDS) > 0
            new[j][used] = np.linalg.solve(left[used] + 1e-6 * np.eye(width), (sums[used] + 1e-6 * new[j][used])[..., None])[..., 0]
            along[:, j] = square[:, j] - (x[:, j] * new[j][own]).sum(-1)
            total = rest + along[:, j]
    return new.astype(np.float32)


def paired(codes: np.ndarray) -> np.ndarray:
    """Two four-bit codes a byte."""
    m = codes.shape[1]
    wide = np.concatenate([codes, np.zeros((len(codes), m % 2), np.uint8)], 1)
    return wide[:, 0::2] << 4 | wide[:, 1::2]


def scan(book: Codebook, pairs: np.ndarray, queries: np.ndarray) -> np.ndarray:
    """Approximate inner products (queries, rows) from the code tables alone, a byte of two codes a lookup."""
    q = _split(queries.astype(np.float32), book.centres.shape[2])
    tables = np.einsum("qmw,mcw->mqc", q, book.centres)
    if len(tables) % 2:
        tables = np.concatenate([tables, np.zeros((1, *tables.shape[1:]), np.float32)])
    scores = np.zeros((len(queries), len(pairs)), np.float32)
    for j in range(0, len(tables), 2):
        pair = (tables[j][:, :, None] + tables[j + 1][:, None, :]).reshape(len(queries), -1)
        scores += pair[:, pairs[:, j // 2]]
    return scores


def vectors_of(column: pa.Array, d: int | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Indexes of the usable vectors and their rows in double precision."""
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    sizes = np.array([-1 if s is None else s for s in pc.list_value_length(column).to_pylist()])
    if d is None:
        usual = Counter(sizes[sizes > 0].tolist()).most_common(1)
        d = usual[0][0] if usual else 1
    at = np.flatnonzero(sizes == d)
    flat = column.take(pa.array(at)).flatten() if len(at) else pa.array([], pa.float64())
    values = np.asarray(flat.cast(pa.float64()).fill_null(np.nan).to_numpy(zero_copy_only=False), np.float64).reshape(len(at), d)
    good = np.isfinite(values).all(1) & (values != 0).any(1)
    return at[good], values[good]


def cosine(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Cosines of rows of a with rows of b, in double precision."""
    return (a * b).sum(-1) / (np.sqrt((a * a).sum(-1)) * np.sqrt((b * b).sum(-1)))


def unit(x: np.ndarray) -> np.ndarray:
    x = x / np.abs(x).max(axis=1, keepdims=True)
    return x / np.sqrt((x * x).sum(1, keepdims=True))


def _distinct(ids: np.ndarray, x: np.ndarray, copies: int) -> np.ndarray:
    """Rows, in id order, with at most `copies` rows, those of smallest ids, of each distinct vector."""
    order = np.argsort(ids, kind="stable")
    _, group = np.unique(np.ascontiguousarray(x[order]).view(np.dtype((np.void, x.shape[1] * 8))).ravel(), return_inverse=True)
    by = np.argsort(group, kind="stable")
    start = np.concatenate([[0], np.flatnonzero(np.diff(group[by])) + 1])
    rank = np.arange(len(by)) - np.repeat(start, np.diff(np.append(start, len(by))))
    return order[np.sort(by[rank < copies])]


def _search(shared, k: int, rerank: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        book, query_ids, queries = shared.value
        units = unit(queries)
        best: list[list[np.ndarray]] = [[] for _ in query_ids]
        for batch in batches:
            if not batch.num_rows:
                continue
            ids, x = batch.column("vec_id").to_numpy(), batch.column("v").flatten().to_numpy().reshape(batch.num_rows, -1)
            pairs = np.frombuffer(b"".join(batch.column("codes").to_pylist()), np.uint8).reshape(len(ids), -1)
            some = _distinct(ids, x, k + 1)
            ids, x, pairs = ids[some], x[some], pairs[some]
            for lo in range(0, len(query_ids), 256):
                scores = scan(book, pairs, units[lo : lo + 256])
                top = min(rerank + k + 1, len(ids))
                edges = np.partition(scores, len(ids) - top, axis=1)[:, len(ids) - top]
                for i in range(len(scores)):
                    q = lo + i
                    near = np.flatnonzero(scores[i] >= edges[i])
                    near = near[ids[near] != query_ids[q]]
                    exact = cosine(x[near], queries[q])
                    best[q].append(_top(exact, ids[near], k))
                    if len(best[q]) > 8:
                        best[q] = [_merged(best[q], k)]
        for lo in range(0, len(query_ids), 512):
            rows = [(query_ids[q], found) for q in range(lo, min(lo + 512, len(query_ids))) for found in [_merged(best[q], k)] if len(found)]
            if rows:
                q = np.repeat([r[0] for r in rows], [len(r[1]) for r in rows])
                found = np.concatenate([r[1] for r in rows])
                yield pa.RecordBatch.from_arrays([pa.array(q, pa.int64()), pa.array(found["id"]), pa.array(found["score"])], names=["query_id", "vec_id", "score"])

    return run


HIT = np.dtype([("score", np.float64), ("id", np.int64)])


def _top(scores: np.ndarray, ids: np.ndarray, k: int) -> np.ndarray:
    order = np.lexsort((ids, -scores))[:k]
    out = np.empty(len(order), HIT)
    out["score"], out["id"] = scores[order], ids[order]
    return out


def _merged(parts: list[np.ndarray], k: int) -> np.ndarray:
    if not parts:
        return np.empty(0, HIT)
    all_of = np.concatenate(parts)
    return _top(all_of["score"], all_of["id"], k)


class CodedVectors(NamedTuple):
    """A codebook and the written rows (vec_id, v, codes) of all usable vectors."""

    book: Codebook
    rows: DataFrame


def build(vectors: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", sample: int = 8_192, threshold: float = 0.2) -> CodedVectors | None:
    """Fit the codebook and write every vector with its codes, once for any number of searches; None without usable vectors."""
    rows = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vector_col).alias("v")).filter("vec_id is not null and v is not null")
    _, fitted = vectors_of(rows.orderBy(F.xxhash64("vec_id"), "vec_id").limit(sample).select("v").toArrow().column(0))
    if not len(fitted):
        return None
    book = fit_codebook(unit(fitted), threshold)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at, x = vectors_of(batch.column("v"), book.d)
            if len(at):
                codes = paired(encode(book, unit(x).astype(np.float32)))
                lists = pa.ListArray.from_arrays(pa.array(np.arange(0, x.size + 1, book.d), pa.int32()), pa.array(x.ravel()))
                ids = batch.column("vec_id").to_numpy(zero_copy_only=False)[at]
                yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), lists, pa.array([c.tobytes() for c in codes], pa.binary())], names=["vec_id", "v", "codes"])

    return CodedVectors(book, materialize(rows.mapInArrow(run, "vec_id long, v array<double>, codes binary"), "ann-codes"))


def search(index: CodedVectors, is_query: Column, k: int = 5, rerank: int = 96, block: int = 8_192) -> DataFrame:
    """query_id, rank, vec_id, score: the k nearest by cosine of the index's query rows among all its other rows."""
    book, rows = index
    spark = rows.sparkSession
    asked = rows.filter(is_query).select("vec_id", "v")
    blocks = max(1, -(-asked.count() // block))
    found = spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    for b in range(blocks):
        part = asked if blocks == 1 else asked.filter(F.pmod(F.xxhash64("vec_id"), F.lit(blocks)) == b)
        table = part.toArrow()
        if not table.num_rows:
            continue
        query_ids, first = np.unique(table.column(0).to_numpy(), return_index=True)
        queries = table.column(1).combine_chunks().flatten().to_numpy().reshape(table.num_rows, -1)[first]
        shared = spark.sparkContext.broadcast((book, query_ids, queries))
        hits = _ranked(rows.mapInArrow(_search(shared, k, rerank), FOUND), k)
        found = found.unionByName(materialize(hits, "ann") if blocks > 1 else hits)
    return found


def nearest(
    vectors: DataFrame,
    is_query: Column | None = None,
    id_col: str = "vec_id",
    vector_col: str = "embedding",
    k: int = 5,
    rerank: int = 96,
    sample: int = 8_192,
    threshold: float = 0.2,
    block: int = 8_192,
) -> DataFrame:
    """build and search at once; is_query is a condition on vec_id."""
    index = build(vectors, id_col, vector_col, sample, threshold)
    if index is None:
        return vectors.sparkSession.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    return search(index, is_query if is_query is not None else F.col("vec_id") % 50 == 0, k, rerank, block)


def _ranked(hits: DataFrame, k: int) -> DataFrame:
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return hits.dropDuplicates(["query_id", "vec_id", "score"]).withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def nearest_exact(vectors: DataFrame, is_query: Column | None = None, id_col: str = "vec_id", vector_col: str = "embedding", k: int = 5) -> DataFrame:
    """Brute force for tests and recall: every query against every row, by SQL expressions."""
    rows = vectors.select(F.col(id_col).alias("vec_id"), F.col(vector_col).cast("array<double>").alias("v"))
    q = rows.filter(is_query if is_query is not None else F.col("vec_id") % 50 == 0).select(F.col("vec_id").alias("query_id"), F.col("v").alias("w"))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    pairs = rows.join(F.broadcast(q), F.col("vec_id") != F.col("query_id"))
    score = dot(F.col("v"), F.col("w")) / (F.sqrt(dot(F.col("v"), F.col("v"))) * F.sqrt(dot(F.col("w"), F.col("w"))))
    return _ranked(pairs.select("query_id", "vec_id", score.alias("score")), k)
