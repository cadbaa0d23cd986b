import numpy as np
import pytest
from pyspark.sql import functions as F

from nnvote.functions import hashing as H
from nnvote.operators import baselines, exact, metrics
from nnvote.sources import vectors

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def sets(spark):
    return vectors.hold_out(vectors.embeddings(spark, SF).filter("vec_id < 150"), 0, 6)


def test_static_tables_check_at_most_three_per_table(spark, sets):
    t = baselines.StaticTables.build(sets[0], 64, 4, 6, 1000, radii=(600,), seed=1)
    checked = t.checked(sets[1]).groupBy("query_id").count().collect()
    assert checked and all(r["count"] <= 18 for r in checked)
    for r in t.decide(sets[1]).collect():
        assert (r.answer == "YES") == (r.dist2 is not None) and (r.dist2 is None or r.dist2 <= (2 * 600) ** 2)


def test_static_properties_hold_more_often_than_not(spark):
    rng = np.random.default_rng(3)
    d, R = 16, 32
    near = np.zeros(d, np.int64)
    near[2] = R // 2
    far = rng.integers(-20 * R, 20 * R, (300, d))
    both = 0
    for seed in range(30):
        base = baselines.compound_base(d, 10, 12, 20 * R, 4.0, R, seed)
        key = lambda x: base.bids(np.atleast_2d(x)).reshape(-1, 12, 10)
        q = key(np.zeros(d, np.int64))[0]
        p1 = (key(near)[0] == q).all(1).any()
        p2 = (key(far) == q).all(2).any(1).sum() < 36
        both += p1 and p2
    assert both >= 15


def test_ladder_stops_at_the_first_rung_that_answers(spark, sets):
    radii = (1, 512, 2048)
    tables = baselines.StaticTables.build(sets[0], 64, 4, 4, 1000, radii=radii, seed=2).written()
    got = tables.ladder(sets[1], 3).collect()
    checked = {(i, q): [] for i in range(3) for q in range(6)}
    for r in tables.checked(sets[1], 3 * 4 + 2).collect():
        checked[r.rung, r.query_id].append((r.dist2, r.vec_id))
    for q in range(6):
        at = next((i for i, radius in enumerate(radii) if sum(d <= (2 * radius) ** 2 for d, _ in checked[i, q]) >= 3), 2)
        assert [(r.dist2, r.vec_id) for r in sorted((r for r in got if r.query_id == q), key=lambda r: r["rank"])] == sorted(checked[at, q])[:3]


def test_keys_of_every_rung_by_the_definition(spark, sets):
    tables = baselines.StaticTables.build(sets[0], 64, 3, 2, 1000, radii=(100, 400), seed=8)
    x = {r.vec_id: np.array(r.coords) for r in sets[0].limit(20).collect()}
    for r in tables.keys_of(sets[0]).collect():
        if r.vec_id in x:
            own = slice(3 * r.tab, 3 * r.tab + 3)
            want = np.floor((tables.a[own] @ x[r.vec_id] + np.floor(tables.u[own] * tables.widths[r.rung])) / tables.widths[r.rung])
            assert np.frombuffer(r.key, np.int64).tolist() == want.astype(int).tolist()


def test_probing_only_adds_collisions(spark, sets):
    t = baselines.StaticTables.build(sets[0], 64, 5, 4, 1000, radii=(400,), seed=4)
    plain, probed = t.colliding(sets[1]), t.colliding(sets[1], 1)
    assert plain.exceptAll(probed).isEmpty() and probed.count() >= plain.count()


def test_keys_order_like_numbers_and_prefixes_like_strings(spark, sets):
    f = baselines.ZForest.build(sets[0], 64, 5, 2, 1000, seed=3)
    rows = f.points(sets[0]).select("vec_id", "tree", "g", f.zvalue(F.col("g")).alias("z")).collect()
    by = {(r.vec_id, r.tree): r for r in rows}
    for r in rows[:60]:
        bits = "".join(str((x >> b) & 1) for b in reversed(range(f.bits)) for x in r.g)
        assert r.z == bits and len(r.z) == f.bits * 5
    seen = f.visited(sets[1], 3, 10**6, distance_rule=False).collect()
    zq = {(r.vec_id, r.tree): r.z for r in f.points(sets[1].withColumnRenamed("query_id", "vec_id")).select("vec_id", "tree", f.zvalue(F.col("g")).alias("z")).collect()}
    for r in seen[:200]:
        a, b = by[r.vec_id, r.tree].z, zq[r.query_id, r.tree]
        assert r.llcp == next((i for i, (x, y) in enumerate(zip(a, b)) if x != y), len(a))
    for q in range(6):
        order = [r.llcp for r in sorted((r for r in seen if r.query_id == q), key=lambda r: r.place)]
        assert order == sorted(order, reverse=True)


def test_stored_forest_reads_few_zones_and_answers_the_same(spark, sets, tmp_path):
    f = baselines.ZForest.build(sets[0], 64, 4, 3, 1000, seed=3)
    stored = f.save(str(tmp_path / "z"), 24)
    for budget in (5, 40):
        a, b = (sorted(map(tuple, x.visited(sets[1], 3, budget, distance_rule=False).select("query_id", "vec_id", "tree", "llcp", "place").collect())) for x in (f, stored))
        assert a == b
    one = sets[1].limit(1)
    plan = stored._found(one, 5)._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters" in plan and "zone" in plan
    asked = list(f.tree_keys(np.array([one.first().coords])))
    zones = stored._stored(spark, asked, 5).select("zone").distinct().count()
    assert 3 <= zones < 24


def test_stored_trees_are_whole_in_their_zones_and_hold_every_entry(spark, sets, tmp_path):
    f = baselines.ZForest.build(sets[0].repartition(3), 64, 4, 7, 1000, seed=3)
    rows = f.save(str(tmp_path / "w"), 3)
    stored = spark.read.parquet(f"{rows.path}/entries").collect()
    base = sets[0].collect()
    keys = list(f.tree_keys(np.array([r.coords for r in base])))
    want = sorted((t.to_bytes(4, "big") + k.tobytes(), r.vec_id) for t, own in enumerate(keys) for k, r in zip(own, base, strict=True))
    assert sorted((bytes(r.key), r.vec_id) for r in stored) == want
    assert [sorted({int.from_bytes(r.key[:4], "big") for r in stored if r.zone == z}) for z in range(3)] == [[0, 1, 2], [3, 4], [5, 6]]
    a, b = (sorted(map(tuple, x.visited(sets[1], 3, 40, distance_rule=False).select("query_id", "vec_id", "tree", "llcp", "place").collect())) for x in (f, rows))
    assert a == b


def test_tasks_send_only_what_may_be_read(spark, sets, monkeypatch):
    """What shares a shorter prefix than the budget's last entry stays in its task; blocks of queries change nothing."""
    f = baselines.ZForest.build(sets[0].repartition(8), 64, 4, 3, 1000, seed=3)
    ids, x = exact.collect_queries(sets[1])
    base = sets[0].collect()
    own, asked = list(f.tree_keys(np.array([r.coords for r in base]))), list(f.tree_keys(x))
    want = []
    for i, q in enumerate(ids.tolist()):
        rows = [(int(n), tree, r.vec_id) for tree in range(3) for r, n in zip(base, baselines.common_prefix(own[tree], asked[tree][i], f.bits * 4), strict=True)]
        least = sorted((n for n, _, _ in rows), reverse=True)[20 - 1]
        want += [(q, v, tree, n) for n, tree, v in rows if n >= least]
    assert sorted(map(tuple, f._found(sets[1], 20).collect())) == sorted(want)
    one = sorted(map(tuple, f.knn(sets[1], 3, 20).collect()))
    monkeypatch.setattr(baselines, "BLOCK_ENTRIES", 40)
    assert sorted(map(tuple, f.knn(sets[1], 3, 20).collect())) == one != []


def test_whole_budget_is_the_exact_answer_and_forests_beat_trees(spark, sets):
    truth = exact.knn_exact(*sets, 5)
    f = baselines.ZForest.build(sets[0], 64, 6, 4, 1000, seed=5)
    everything = f.knn(sets[1], 5, 10**6, distance_rule=False)
    assert everything.select("query_id", "rank", "vec_id").exceptAll(truth.select("query_id", "rank", "vec_id")).isEmpty()
    tree = baselines.ZForest.build(sets[0], 64, 6, 1, 1000, seed=5)
    ratio = lambda r: metrics.average_ratio(r, truth).first().ratio
    assert ratio(f.knn(sets[1], 5, 60)) <= ratio(tree.knn(sets[1], 5, 15)) + 0.02


def test_median_rank(spark, sets):
    from nnvote.functions.hashing import make_base

    base = make_base(64, 9, 3, 1000, seed=6)
    got = {}
    for r in baselines.median_rank_knn(*sets, base, 4).collect():
        got.setdefault(r.query_id, []).append((r["rank"], r.median_rank, r.vec_id))
    objects = {r.vec_id: np.array(r.coords) for r in sets[0].collect()}
    for q in sets[1].collect():
        ranks = {i: [] for i in objects}
        for f in range(9):
            gaps = sorted((abs(int(base.a[f] @ (x - np.array(q.coords)))), i) for i, x in objects.items())
            for n, (_, i) in enumerate(gaps):
                ranks[i].append(n + 1)
        best = sorted((sorted(r)[4], i) for i, r in ranks.items())[:4]
        assert sorted(got[q.query_id]) == [(n + 1, m, i) for n, (m, i) in enumerate(best)]


def test_median_ranks_without_pairs_of_all(spark):
    """Copies, ties of gaps and fewer objects than answers included."""
    rng = np.random.default_rng(5)
    base = H.make_base(3, 16, 3, 50, seed=2)
    for n in (4, 90):
        rows = [(i, [int(v) for v in rng.integers(-3, 4, 3)]) for i in range(n)]
        vecs = spark.createDataFrame(rows, "vec_id long, coords array<long>")
        queries = spark.createDataFrame([(1000 + i, x) for i, x in rows[:4]], "query_id long, coords array<long>")
        got, want = baselines.median_rank_knn(vecs, queries, base, 6), baselines.median_rank_windows(vecs, queries, base, 6)
        assert "Window" not in got._jdf.queryExecution().executedPlan().toString()
        assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_ladder_shuffles_no_collisions(spark, sets, monkeypatch):
    """Rungs are searched for open queries alone, and no more rows than the budget are written a query and rung."""
    written, write = [], baselines.materialize
    monkeypatch.setattr(baselines, "materialize", lambda df, name: written.append(write(df, name)) or written[-1])
    tables = baselines.StaticTables.build(sets[0], 64, 4, 4, 1000, radii=(100.0, 400.0, 1600.0), seed=2)
    tables.ladder(sets[1], 3).collect()
    assert written and all(r["count"] <= 3 * 4 + 3 - 1 for t in written for r in t.groupBy("query_id").count().collect())
