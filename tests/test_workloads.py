"""The grids against plain Python on small sets."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from nnvote.functions.params import forest_size
from nnvote.operators.search import Rules, knn_scan
from nnvote.plans import workloads
from nnvote.sources import vectors

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def work(spark):
    return workloads.workload("embeddings", vectors.embeddings(spark, SF).filter("vec_id < 260"), 20)


def test_every_row_is_in_the_base_or_a_query(work):
    base, asked = {r.vec_id for r in work.base.collect()}, {r.query_id for r in work.queries.collect()}
    assert base | asked == set(range(260)) and not base & asked and asked == set(range(0, 260, 20)) and work.n == 247


def test_methods_against_plain_averages(spark, work):
    """Ratios and recalls of all methods; pages in every row; the vote rows are those of the other executions."""
    ks = (1, 5)
    answers, pages, truth = workloads.methods_of(work, ks)
    x = {r.vec_id: np.array(r.coords) for r in work.base.collect()}
    exact = {}
    for q in work.queries.collect():
        d = sorted((int(((v - np.array(q.coords)) ** 2).sum()), i) for i, v in x.items())
        exact[q.query_id] = [(np.sqrt(a), i) for a, i in d[:5]]
    got = {}
    for r in answers.collect():
        got.setdefault((r.method, r.k, r.query_id), {})[r["rank"]] = (r.dist, r.vec_id)
    rows = {(r[4], r[3]): r for r in workloads.compare_methods(work, ks)}
    assert set(rows) == {(m, k) for m in ("vote", "ztree", "zforest") for k in ks}
    for (method, k), row in rows.items():
        ratios, recalls = [], []
        for q, true in exact.items():
            own = got.get((method, k, q), {})
            ratios.append(np.mean([own[n][0] / true[n - 1][0] for n in own]))
            recalls.append(len({i for _, i in own.values()} & {i for _, i in true[:k]}) / k)
        assert row[6] == pytest.approx(np.mean(ratios)) and row[7] == pytest.approx(np.mean(recalls)) and row[8] > 0
    assert rows["zforest", 5][5] == forest_size(work.n, 64, 4096) and rows["vote", 5][6] <= rows["ztree", 5][6]
    other = knn_scan(workloads.index_for(work, 3), work.queries, Rules(5)).select("query_id", "rank", "vec_id")
    mine = answers.filter("method = 'vote' and k = 5").select("query_id", "rank", "vec_id")
    assert mine.exceptAll(other).isEmpty() and other.exceptAll(mine).isEmpty()


def test_first_neighbour_grid_has_the_order_of_costs(work):
    rows = {(r[3], r[4]): r for r in workloads.first_neighbour_grid([work])}
    buckets = [rows[x][9] for x in ((2, "strict"), (3, "strict"), (2, "lookahead"), (3, "lookahead"))]
    assert buckets == sorted(buckets, reverse=True) and all(r[8] > 0 and r[7] >= 1 for r in rows.values())
    assert rows[2, "strict"][8] > rows[3, "strict"][8] and rows[2, "lookahead"][8] > rows[3, "lookahead"][8]


def test_separate_query_sets_are_used_whole(spark):
    held = spark.range(1, 8).select((-F.col("id")).alias("vec_id"))
    w = workloads.workload("u", vectors.uniform_int(spark.range(40).select(F.col("id").alias("vec_id")), 6), held=vectors.uniform_int(held, 6).withColumnRenamed("vec_id", "query_id"), t=10_000)
    assert (w.n, w.d, w.t, w.queries.count()) == (40, 6, 10_000, 7)
