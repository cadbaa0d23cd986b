import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from nnvote.functions import hashing as H
from nnvote.functions.params import collision_prob
from nnvote.sources import vectors

SF = "/root/testdata/sf0.001"


def test_levels_nest_and_hold_r_buckets():
    rng = random.Random(1)
    for _ in range(500):
        h, c, j = rng.randint(-10**9, 10**9), rng.choice([2, 3, 5]), rng.randint(0, 6)
        r = c**j
        lo, hi = h // r * r, h // r * r + r - 1
        assert hi - lo + 1 == r and lo <= h <= hi
        big = (h // (r * c) * (r * c), h // (r * c) * (r * c) + r * c - 1)
        assert big[0] <= lo and hi <= big[1]
        x, v = h / 7, rng.randint(1, 50)
        assert math.floor(math.floor(x) / v) == math.floor(x / v)


def test_expressions_equal_python_floors(spark):
    pairs = [(a, b) for a in (-28, -4, -1, 0, 4, 13, 10**12) for b in (-27, -5, 0, 3, 14, 10**12 + 5)]
    df = spark.createDataFrame(pairs, "a long, b long")
    lo, hi = H.level_range(F.col("a"), 9)
    for r in df.select("a", "b", H.level_bid(F.col("a"), 9).alias("bid"), lo.alias("lo"), hi.alias("hi"), H.meet_level(F.col("a"), F.col("b"), 3, 4).alias("meet"), H.delta_ranges(F.col("a"), 3, 3).alias("delta")).collect():
        assert r.bid == r.a // 9 and r.lo == r.a // 9 * 9 and r.hi == r.lo + 8
        assert r.meet == next((j for j in range(5) if r.a // 3**j == r.b // 3**j), None)
        covered = {x for run in r.delta for x in range(run.lo, run.hi + 1)}
        inner = set(range(r.a // 3 * 3, r.a // 3 * 3 + 3))
        assert covered == set(range(r.lo, r.hi + 1)) - inner


def test_worked_example():
    base = 4
    assert [(base // r * r, base // r * r + r - 1) for r in (1, 3, 9)] == [(4, 4), (3, 5), (0, 8)]


def test_two_executions_agree_under_any_partitioning(spark):
    vecs = vectors.embeddings(spark, SF)
    base = H.make_base(64, 37, 3, 1000, seed=5)
    a = H.sign(vecs.repartition(7), base).select("vec_id", F.posexplode("bids").alias("fn", "bid"))
    b = H.sign_sql(vecs, base).select("vec_id", "fn", "bid")
    assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def test_headroom_is_guarded():
    with pytest.raises(ValueError):
        H.make_base(2000, 10, 2, 10**9)


@pytest.mark.parametrize("c", [2, 3])
def test_collision_rates_at_several_levels(c):
    """Pairs at distance s meet at level r with the chance of distance s / r, within four deviations."""
    rng = np.random.default_rng(3)
    m, d = 4000, 16
    base = H.make_base(d, m, c, 1000, seed=9)
    for s in (1, c, 4 * c):
        x = rng.integers(-400, 400, d)
        y = x.copy()
        y[0] += s
        a, b = base.bids(x[None])[0], base.bids(y[None])[0]
        for r in (1, c, c * c):
            p = collision_prob(s / r)
            rate = (np.floor_divide(a, r) == np.floor_divide(b, r)).mean()
            assert abs(rate - p) <= 4 * math.sqrt(p * (1 - p) / m)


def test_basic_functions_keep_the_rate():
    base = H.basic_base(16, 4000, 4.0, 2)
    x = np.arange(16)
    y = x.copy()
    y[3] += 6
    p = collision_prob(6, 4.0)
    assert abs((base.bids(x[None]) == base.bids(y[None])).mean() - p) <= 4 * math.sqrt(p * (1 - p) / 4000)


def test_sql_functions(spark):
    H.register_functions(spark)
    row = spark.sql("SELECT vec_dot(array(1L, 2L), array(3L, 4L)) AS d, vec_dist2(array(1L, 2L), array(4L, 6L)) AS e, level_bid(-4L, 3L) AS b, range_lo(-4L, 3L) AS lo, range_hi(-4L, 3L) AS hi").first()
    assert tuple(row) == (11, 25, -2, -6, -4)


def test_vectors_are_checked(spark):
    nan, inf = float("nan"), float("inf")
    df = spark.createDataFrame([(1, [1.0, 2.0]), (2, [1.0]), (3, None), (4, [1.0, None]), (None, [1.0, 2.0]), (5, [nan, 0.0]), (6, [inf, 0.0])], "vec_id long, coords array<double>")
    ok, bad = vectors.check_vectors(df, 2)
    assert [r.vec_id for r in ok.collect()] == [1] and bad.count() == 6


def test_scale_brings_neighbours_apart(spark):
    from nnvote.sources.tables import table

    e = table(spark, SF, "embeddings").select("vec_id", F.col("embedding").alias("v"))
    assert vectors.choose_scale(e) == 100
