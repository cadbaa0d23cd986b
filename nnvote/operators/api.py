"""The search as DataFrame transform, as SQL views and as a table function."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nnvote.functions.hashing import matrix, register_functions
from nnvote.operators.baselines import StaticTables, ZForest
from nnvote.operators.exact import knn_exact_scan, top_k
from nnvote.operators.index import VoteIndex
from nnvote.operators.search import QuerySet, Rules, count_batch, knn, plan_layout, query_bids
from nnvote.plans.broadcasts import stated


def knn_join(index: VoteIndex | DataFrame | StaticTables | ZForest, k: int, method: str = "vote", **how) -> Callable[[DataFrame], DataFrame]:
    """A transform of a query frame (query_id, coords): queries.transform(knn_join(index, 10)).

    method: vote (an index; criterion, layout), exact (a frame of vectors), static (tables) or z (a forest; budget)."""

    def run(queries: DataFrame) -> DataFrame:
        if method == "vote":
            return knn(index, queries, Rules(k, how.get("criterion", "lookahead")), how.get("layout", "auto"))
        if method == "exact":
            return knn_exact_scan(index, queries, k)
        if method == "static":
            return index.knn(queries, k, how.get("probes", 0))
        if method == "z":
            return index.knn(queries, k, how.get("budget", 64))
        raise ValueError(f"method {method!r}: vote, exact, static or z")

    return run


def knn_complete(index: VoteIndex, queries: DataFrame, rules: Rules) -> DataFrame:
    """knn, and for queries that ran out of buckets with fewer than k answers a linear scan instead."""
    first = knn(index, queries, rules)
    counts = first.groupBy("query_id").agg(F.count("*").alias("n"))
    short = queries.join(counts, "query_id", "left").filter(F.coalesce("n", F.lit(0)) < rules.k).select("query_id", "coords")
    rest = knn_exact_scan(index.vectors, short, rules.k)
    return top_k(first.unionByName(rest).select("query_id", "vec_id", "dist2").distinct(), rules.k)


def register_views(index: VoteIndex, queries: DataFrame | None = None) -> None:
    """vote_vectors, vote_signatures, vote_postings, vote_directory, vote_meta and, with queries, vote_queries (query_id, fn,
    h); and the SQL functions, so that counting, the frequency filter and distances can be written as plain SQL. Few pairs
    can be counted by joining vote_postings with vote_queries, many by votes_of (register_votes_function)."""
    spark = index.spark
    register_functions(spark)
    index.vectors.createOrReplaceTempView("vote_vectors")
    index.signatures.createOrReplaceTempView("vote_signatures")
    index.postings.createOrReplaceTempView("vote_postings")
    index.directory.createOrReplaceTempView("vote_directory")
    p = index.params
    spark.createDataFrame([(p.n, p.c, p.w, p.m, p.strict, p.lookahead, p.n_extra, index.base.levels, index.base.seed)], "n long, c int, w double, m int, strict_votes int, lookahead_votes int, n_extra int, levels int, seed int").createOrReplaceTempView("vote_meta")
    if queries is not None:
        query_bids(index, queries).createOrReplaceTempView("vote_queries")


def register_votes_function(index: VoteIndex, queries: DataFrame, name: str = "votes_of") -> None:
    """A table function name(TABLE(vote_signatures), radius, least) of a stated query set: query_id, vec_id and votes of all
    pairs with `least` votes. It maps batches of signatures, which have all functions side by side; nothing is shuffled."""
    from pyspark.sql.functions import arrow_udtf

    asked = QuerySet.of(index, queries)
    shared = index.spark.sparkContext.broadcast((asked.ids, asked.bids))

    class Votes:
        def eval(self, rows: pa.RecordBatch, radius: pa.Array, least: pa.Array):
            ids, bids = shared.value
            r = radius[0].as_py()
            for part in count_batch(rows, ids, np.floor_divide(bids, r), r, least[0].as_py()):
                yield pa.Table.from_batches([part])

    index.spark.udtf.register(name, arrow_udtf(Votes, returnType="query_id bigint, vec_id bigint, votes bigint"))


def register_knn_function(index: VoteIndex, name: str = "knn", limit: int = 100_000) -> None:
    """A table function name(coords, k) over an index of checked size: votes by level over signatures, level order,
    lookahead threshold. For literals and small lateral joins; query frames go through knn()."""
    from pyspark.sql.functions import udtf

    rows, n = stated(index.objects, limit)
    table = rows.select("vec_id", "bids", "coords").toArrow().combine_chunks()
    ids = table.column(0).to_numpy()
    bids, coords = (matrix(table.column(i).combine_chunks()) for i in (1, 2))
    base, c, need, extra = index.base, index.params.c, index.params.lookahead, index.params.n_extra

    class Nearest:
        def eval(self, query: list[int], k: int):
            q = np.array([query], np.int64)
            mine, other = base.bids(q)[0], bids
            d2 = ((coords - q) ** 2).sum(1)
            kept = np.zeros(len(ids), bool)
            for level in range(base.levels + 1):
                if level and (kept & (d2 <= float(c ** (level + 1)) ** 2)).sum() >= k:
                    break
                kept |= (np.floor_divide(other, c**level) == np.floor_divide(mine, c**level)).sum(1) >= need
                if kept.sum() >= k + extra:
                    break
            at = np.flatnonzero(kept)
            for rank, i in enumerate(at[np.lexsort((ids[at], d2[at]))][:k]):
                yield rank + 1, int(ids[i]), int(d2[i])

    index.spark.udtf.register(name, udtf(Nearest, returnType="rank int, vec_id bigint, dist2 bigint"))


def explain_plan(index: VoteIndex, queries: int, touched_share: float = 0.02) -> str:
    """One line: sizes, parameters and the layout that the byte model picks."""
    p = index.params
    layout = plan_layout(p.n, index.base.d, p.m, touched_share, queries)
    return f"n={p.n} d={index.base.d} c={p.c} m={p.m} votes={p.strict}/{p.lookahead} levels={index.base.levels} layout={layout}"
