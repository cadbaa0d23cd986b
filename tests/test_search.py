"""Vote search against a literal walk over sorted buckets, and its invariants."""

import math
from itertools import combinations

import numpy as np
import pyarrow.parquet as pq
import pytest
from pyspark.sql import functions as F

from nnvote.functions import hashing as H
from nnvote.functions.params import derive_params
from nnvote.operators import api, arrays, exact, listed, metrics, search, walks
from nnvote.operators import index as indexes
from nnvote.operators.index import VoteIndex, Zones, bucket_key, range_predicate
from nnvote.plans import votes
from nnvote.sources import vectors
from nnvote.streaming.pipelines import drift

SF = "/root/testdata/sf0.001"


def walk(base, need, extra, c, objects, query, k, criterion_c1="start"):
    """One query, bucket by bucket: (ids kept, stop, level, buckets read)."""
    bids = {i: base.bids(np.array([x]))[0] for i, x in objects}
    h = base.bids(np.array([query]))[0]
    dist2 = {i: int(((np.array(x) - np.array(query)) ** 2).sum()) for i, x in objects}
    tables = []
    for f in range(base.m):
        t = {}
        for i, b in bids.items():
            t.setdefault(int(b[f]), []).append(i)
        tables.append(t)
    votes, kept, read = dict.fromkeys(bids, 0), [], 0
    for j in range(base.levels + 1):
        r = c**j
        if criterion_c1 == "start" and j and sum(dist2[i] <= (c * r) ** 2 for i in kept) >= k:
            return kept, "C1", j, read
        queues = []
        for f in range(base.m):
            lo = int(h[f]) // r * r
            ring = [b for b in tables[f] if lo <= b < lo + r]
            if j:
                inner = int(h[f]) // (r // c) * (r // c)
                ring = [b for b in ring if not inner <= b < inner + r // c]
            left = sorted((b for b in ring if b < h[f]), reverse=True)
            right = sorted(b for b in ring if b > h[f])
            order = [int(h[f])] if j == 0 and int(h[f]) in ring else []
            while left or right:
                if left:
                    order.append(left.pop(0))
                if right:
                    order.append(right.pop(0))
            queues.append(order)
        step = 0
        while any(step < len(q) for q in queues):
            for f, q in enumerate(queues):
                if step >= len(q):
                    continue
                read += 1
                for i in tables[f][q[step]]:
                    votes[i] += 1
                    if votes[i] == need:
                        kept.append(i)
                if len(kept) >= k + extra:
                    return kept, "C2", j, read
            step += 1
        if criterion_c1 == "end" and sum(dist2[i] <= (c * r) ** 2 for i in kept) >= k:
            return kept, "C1", j, read
    return kept, "exhausted", base.levels, read


def make(spark, c, n=90, v=8, scale=1000, d=64):
    vecs, queries = vectors.hold_out(vectors.embeddings(spark, SF, scale).filter(f"vec_id < {n}"), 0, 4)
    p = derive_params(n, c, v=v)
    return VoteIndex.over(vecs, p, scale, d, 3), queries


def answers(df):
    return sorted((r.query_id, r["rank"], r.vec_id, r.dist2) for r in df.collect())


@pytest.mark.parametrize(("c", "criterion", "c1"), [(2, "strict", "start"), (2, "lookahead", "end"), (3, "strict", "end"), (3, "lookahead", "start")])
def test_windows_and_scan_equal_the_literal_walk(spark, c, criterion, c1):
    index, queries = make(spark, c)
    rules = search.Rules(5, criterion, "step", c1)
    objects = [(r.vec_id, r.coords) for r in index.vectors.collect()]
    result, trace = search.knn_windows(index, queries, rules)
    got, traced = answers(result), {r.query_id: r for r in trace.collect()}
    want = []
    for q in queries.collect():
        kept, stop, level, read = walk(index.base, index.params.threshold(criterion), index.params.n_extra, c, objects, q.coords, 5, c1)
        best = sorted((int(((np.array(x) - np.array(q.coords)) ** 2).sum()), i) for i, x in objects if i in set(kept))[:5]
        want += [(q.query_id, n + 1, i, d) for n, (d, i) in enumerate(best)]
        t = traced[q.query_id]
        assert (t.stop, t.n_candidates) == (stop, len(kept))
        assert t.level == level
        if stop != "C1":
            assert t.buckets_read == read
    assert got == sorted(want)
    assert answers(search.knn_scan(index, queries, rules)) == got
    if c == 3:
        result, stops = search.knn_levels(index, queries, rules)
        assert answers(result) == got
        assert {r.query_id: (r.stop, r.level) for r in stops.collect()} == {i: (r.stop, r.level) for i, r in traced.items()}
    walks = arrays.walk_all(index, queries, [search.Rules(1, criterion), rules]).filter("rule = 1")
    assert answers(arrays.answers_of(walks)) == got
    for r in walks.collect():
        assert tuple(r[c] for c in ("stop", "level", "n_candidates", "buckets_read", "postings_read", "postings_recounted")) == tuple(traced[r.query_id][c] for c in ("stop", "level", "n_candidates", "buckets_read", "postings_read", "postings_recounted"))
    if c == 2:
        return
    cost = {r.query_id: (r.pages_find, r.pages_dist) for r in metrics.io_cost(index, queries, rules, 256).collect()}
    assert cost == {r.query_id: (r.pages_find, r.pages_dist) for r in arrays.walk_all(index, queries, [rules], 256).collect()}


@pytest.mark.parametrize("c1", ["start", "end"])
def test_level_order_in_three_executions(spark, c1):
    index, queries = make(spark, 3)
    rules = search.Rules(5, "strict", "level", c1)
    windows = answers(search.knn_windows(index, queries, rules)[0])
    assert windows == answers(search.knn_scan(index, queries, rules)) == answers(search.knn_levels(index, queries, rules)[0])
    assert windows == answers(arrays.answers_of(arrays.walk_all(index, queries, [rules])))


def test_saved_index_gives_the_same_answers_and_appends(spark, tmp_path):
    index, queries = make(spark, 3)
    rules = search.Rules(5)
    want = answers(search.knn(index, queries, rules, "signatures"))
    assert 0 < search.touched_share(index, queries, rules) <= 1
    early = VoteIndex.over(index.vectors.filter("vec_id < 50"), index.params, 1000, 64, 3).save(str(tmp_path / "b"), parts=2)
    grown = early.append(index.vectors.filter("vec_id >= 50"))
    for layout in ("auto", "signatures", "postings"):
        assert answers(search.knn(grown, queries, rules, layout)) == want
    whole = grown.compact(str(tmp_path / "c"), 3)
    a, b = grown.directory, whole.directory
    assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()
    assert a.exceptAll(index.directory).isEmpty() and index.directory.exceptAll(a).isEmpty()


def test_postings_are_written_without_a_row_each_in_the_shuffle(spark, monkeypatch, tmp_path):
    index, _ = make(spark, 3)
    want = sorted(map(tuple, index.postings.collect()))
    monkeypatch.setattr(indexes, "postings_of", None)
    early = VoteIndex.over(index.vectors.filter("vec_id % 3 > 0"), index.params, 1000, 64, 3).save(str(tmp_path / "p"), parts=5)
    stored = early.append(index.vectors.filter("vec_id % 3 = 0"), parts=4)
    rows = stored.postings.collect()
    assert sorted((r.fn, r.bid, r.vec_id) for r in rows) == want
    for zones in (range(5), range(5, 9)):
        fns = [{r.fn for r in rows if r.zone == z} for z in zones]
        assert all(fns) and sum(map(len, fns)) == index.base.m == len(set().union(*fns))
    table = pq.read_table(next((tmp_path / "p" / "postings" / "zone=2").glob("*.parquet")), partitioning=None).to_pylist()
    assert table == sorted(table, key=lambda r: (r["fn"], r["bid"], r["vec_id"])) != []


def test_a_search_opens_only_the_zones_of_its_buckets(spark, tmp_path):
    """Lookahead on objects with neighbours near by: under a fifth of the zones, all levels of the search together."""
    rng = np.random.default_rng(2)
    centres = rng.integers(-40_000, 40_000, (60, 16))
    rows = [(i, [int(v) for v in centres[i % 60] + rng.integers(-40, 40, 16)]) for i in range(600)]
    vecs = spark.createDataFrame(rows, "vec_id long, coords array<long>")
    index = VoteIndex.over(vecs, derive_params(600, 3, delta=0.45, v=60), 50_000, 16, 1)
    query = spark.createDataFrame([(-1, [int(v) for v in centres[7]])], "query_id long, coords array<long>")
    asked = search.QuerySet.of(index, query)
    result, trace = search.knn_levels(index, query, search.Rules(5))
    assert answers(result) == answers(search.knn_scan(index, query, search.Rules(5)))
    last = 3 ** trace.first().level
    keys = np.sort(bucket_key(np.arange(index.base.m), index.base.bids(np.array([r[1] for r in rows]))).ravel())
    zones = Zones(np.zeros(640, int), np.arange(640), *(np.array([z[i] for z in np.array_split(keys, 640)]) for i in (0, -1)))
    low = (asked.bids - asked.bids % last).ravel()
    opened = zones.meeting(bucket_key(np.arange(index.base.m), low), bucket_key(np.arange(index.base.m), low + last - 1))
    assert 0 < len(opened) < 0.2 * 640
    stored = index.save(str(tmp_path / "z"), parts=12)
    plan = search.met(stored, asked, last)._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters" in plan and "zone" in plan
    pushed = stored.postings.filter(range_predicate([(1, 10, 20)]))._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThanOrEqual(bid,10)" in pushed


def test_counts_match_in_both_layouts_and_with_early_stop(spark):
    index, queries = make(spark, 3)
    a = search.count_votes(index, queries, 243)
    b = search.count_votes_scan(index, queries, 243)
    assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()
    exactly = search.frequent(a, 20).select("query_id", "vec_id")
    stopped = search.count_votes_scan(index, queries, 243, 20, block=16).select("query_id", "vec_id")
    assert exactly.exceptAll(stopped).isEmpty() and stopped.exceptAll(exactly).isEmpty()
    wider = {(r.query_id, r.vec_id): r.votes for r in search.count_votes(index, queries, 729).collect()}
    assert all(wider[r.query_id, r.vec_id] >= r.votes for r in a.collect())


def test_many_pairs_are_counted_without_a_shuffle(spark, monkeypatch):
    index, queries = make(spark, 3)
    joined = search.count_votes(index, queries, 243)
    monkeypatch.setattr(search, "JOINED_PAIRS", 0)
    monkeypatch.setattr(search, "SLAB", 100)
    whole = search.count_votes(index, queries, 243)
    assert whole.exceptAll(joined).isEmpty() and joined.exceptAll(whole).isEmpty()
    assert "Exchange" not in whole._jdf.queryExecution().executedPlan().toString()
    some = search.count_votes(index, queries, 243, 20)
    assert some.exceptAll(search.frequent(joined, 20)).isEmpty() and search.frequent(joined, 20).exceptAll(some).isEmpty()


def test_votes_in_sql_shuffle_no_posting(spark):
    index, queries = make(spark, 3)
    api.register_views(index, queries)
    api.register_votes_function(index, queries)
    got = spark.sql("SELECT * FROM votes_of(TABLE(vote_signatures), 243, 20)")
    want = spark.sql("SELECT q.query_id, p.vec_id, count(*) AS votes FROM vote_postings p JOIN vote_queries q ON p.fn = q.fn AND level_bid(p.bid, 243) = level_bid(q.h, 243) GROUP BY ALL HAVING votes >= 20")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect())) != []
    plan = spark._jvm.PythonSQLUtils.explainString(votes.votes_in_sql(spark, SF)._jdf.queryExecution(), "formatted")
    assert "Exchange" not in plan and "Join" not in plan


def test_many_pairs_of_an_unwritten_index_are_searched_without_postings(spark, monkeypatch):
    index, queries = make(spark, 3)
    rules = search.Rules(5, "strict", "level")
    want = answers(search.knn(index, queries, rules, "postings"))
    monkeypatch.setattr(search, "JOINED_PAIRS", 0)
    monkeypatch.setattr(search, "met", None)  # the join of postings
    assert answers(search.knn(index, queries, rules, "postings")) == want != []


def test_many_pairs_of_a_written_index_are_searched_without_postings(spark, monkeypatch, tmp_path):
    index, _ = make(spark, 2)
    queries = index.vectors.filter("vec_id < 40").withColumnRenamed("vec_id", "query_id")  # so many that they meet most postings
    stored, rules = index.save(str(tmp_path / "s"), parts=3), search.Rules(5)
    want = answers(search.knn(stored, queries, rules, "postings"))
    monkeypatch.setattr(search, "JOINED_PAIRS", 0)
    monkeypatch.setattr(search, "met", None)  # the join of postings
    monkeypatch.setattr(search, "SLAB", 50)
    assert answers(search.knn(stored, queries, rules, "postings")) == want != []


@pytest.mark.parametrize(("c", "level"), [(2, 0), (2, 8), (3, 5), (3, 7)])
def test_what_a_walk_has_read_at_a_position_is_what_is_reached_by_then(c, level):
    """Windows of ranks against positions worked out one by one, at and around those of the objects."""
    rng = np.random.default_rng(level)
    base = H.make_base(8, 40, c, 1000, 1.0, 3)
    x = rng.integers(-300, 300, (200, 8))
    bids = base.bids(x)
    buckets = search.Buckets(40)
    assert buckets.add(bids)
    ranks = buckets.ranks()
    other = ranks.of(bids)
    columns, low = search.offsets_of(other)
    assert columns.dtype == np.uint8 and (columns.T + low == other).all()
    for own in base.bids(x[:10] + rng.integers(-20, 20, (10, 8))):
        ends = ranks.ends(own, c, level)
        for need in (1, 5, 20):
            pos = ends.reached(other.T, need)
            for edge in np.unique(np.concatenate([pos - 1, pos, [0, search.STEP, search.FAR - 1]])).tolist():
                if 0 <= edge < search.FAR:
                    assert (ends.read(columns, low, need, edge) == (pos <= edge)).all()


@pytest.mark.parametrize(("c", "scale", "n"), [(3, 1000, 480), (2, 100_000, 90), (3, 3, 90)])
def test_walks_of_large_bases_equal_those_of_arrays(spark, monkeypatch, c, scale, n):
    index, queries = make(spark, c, n, scale=scale)
    rules = [search.Rules(1, "strict"), search.Rules(5), search.Rules(20), search.Rules(5, "strict", "level"), search.Rules(5, "strict", "step", "end"), search.Rules(200)]
    want = sorted(map(tuple, arrays.walk_all(index, queries, rules, 256).collect()))
    monkeypatch.setattr(arrays, "BASE_BYTES", 0)
    monkeypatch.setattr(arrays, "Sorted", None)  # the base as arrays
    if scale > 1000:  # too far apart for flags
        monkeypatch.setattr(search, "BUCKET_FLAGS", 0)
    assert sorted(map(tuple, arrays.walk_all(index, queries, rules, 256).collect())) == want != []


@pytest.mark.parametrize(("c", "scale", "ranges"), [(2, 100_000, False), (3, 1000, True), (2, 3, True)])
def test_walks_of_more_buckets_than_can_be_listed_equal_those_of_arrays(spark, monkeypatch, c, scale, ranges):
    """From every so many-th bucket and looked-up ranks, with many copies of a vector and a repeated id."""
    index, queries = make(spark, c, 90, scale=scale)
    one = index.vectors.orderBy("vec_id").limit(1)
    copies = one.select(F.explode(F.sequence(F.lit(1000).cast("long"), F.lit(1040).cast("long"))).alias("vec_id"), "coords")
    index = index.append(copies.unionByName(one).repartition(2))
    rules = [search.Rules(1, "strict"), search.Rules(5), search.Rules(20), search.Rules(5, "strict", "level"), search.Rules(5, "strict", "step", "end"), search.Rules(200)]
    want = sorted(map(tuple, arrays.walk_all(index, queries, rules, 256).collect()))
    monkeypatch.setattr(arrays, "BASE_BYTES", 0)
    monkeypatch.setattr(search, "BUCKET_FLAGS", 0)
    monkeypatch.setattr(walks, "LISTED", 0)
    monkeypatch.setattr(listed, "THINNED", 700)
    if ranges:
        monkeypatch.setattr(listed, "RANGE", 20)
    assert sorted(map(tuple, arrays.walk_all(index, queries, rules, 256).collect())) == want
    assert any(row[2] == "C2" for row in want)


def test_ranks_that_are_looked_up(spark, monkeypatch):
    """Of buckets and of others, before the first and behind the last; from them back to buckets; and bounds from some."""
    index, _ = make(spark, 3, 90)
    monkeypatch.setattr(listed, "RANGE", 40)
    monkeypatch.setattr(listed, "THINNED", 500)
    table = listed.Listed(index)
    bids = np.array([r.bids for r in index.signatures.collect()])
    distinct = [np.unique(x) for x in bids.T]
    m, rng = len(distinct), np.random.default_rng(0)
    asked = np.concatenate([bids, rng.integers(bids.min() - 5, bids.max() + 5, (60, m)), np.full((1, m), -(10**9)), np.full((1, m), 10**9)])
    want = np.stack([np.searchsorted(d, asked[:, fn]) for fn, d in enumerate(distinct)], 1)
    assert table.n == sum(map(len, distinct)) and (table.known(bucket_key(np.arange(m), asked)).of(asked) == want).all()
    assert (table.whole().of(asked) == want).all()
    low, high = table.thinned().around(asked)
    assert (low <= want).all() and (want <= high).all() and (low < high).any() and len(table.thinned().keys) < table.n
    last = np.array([len(d) for d in distinct])
    ranks = np.stack([np.zeros(m, np.int64), last // 2, last - 1, last])
    got = table.bids(ranks)
    assert (got[:3] == [[d[r] for d, r in zip(distinct, row)] for row in ranks[:3]]).all() and (got[3] > bids.max()).all()


def test_flags_of_buckets_rank_them():
    rng = np.random.default_rng(0)
    parts, task = [rng.integers(a, a + 900, (40, 3)) * [1, 1, 70] - 500 for a in (0, 300, -4000)], []
    for p in parts:
        own = search.Buckets(3)
        assert own.add(p[:20]) and own.add(p[20:])
        task.append((own.low, own.packed()))
    whole = search.Buckets(3)
    assert all(whole.merge(*t) for t in task)
    asked = rng.integers(-400_000, 400_000, (500, 3))
    distinct = [np.unique(np.concatenate(parts)[:, fn]) for fn in range(3)]
    assert (whole.ranks().of(asked) == np.stack([np.searchsorted(d, asked[:, fn]) for fn, d in enumerate(distinct)], 1)).all()


def test_scan_writes_counts_and_answers_only(spark, monkeypatch):
    """Also where buckets lie too far apart for flags."""
    index, queries = make(spark, 3)
    rules, seen, write = search.Rules(5, "strict"), {}, search.materialize
    monkeypatch.setattr(search, "materialize", lambda df, name: seen.setdefault(name, write(df, name)))
    got = answers(search.knn(index, queries, rules, "signatures"))
    asked = queries.count()
    assert seen["levels"].count() <= 4 * (asked * (index.base.levels + 1) + 1)
    assert seen["answers"].filter("pos < 0").count() <= 4 * asked * rules.k
    monkeypatch.setattr(search, "materialize", write)
    monkeypatch.setattr(search, "BUCKET_FLAGS", 0)
    assert answers(search.knn(index, queries, rules, "signatures")) == got == answers(search.knn(index, queries, rules, "windows"))


def test_property_rates_send_sums_only(spark):
    index, queries = make(spark, 3)
    got = metrics.property_rates(index, queries, 243)
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "CartesianProduct" not in plan
    votes = {(r.query_id, r.vec_id): r.votes for r in search.count_votes(index, queries, 243).collect()}
    near = index.vectors.crossJoin(queries.select("query_id", queries.coords.alias("q"))).select("query_id", "vec_id", H.dist2(F.col("coords"), F.col("q")).alias("d")).collect()
    for r in got.collect():
        own = [(x.d, votes.get((x.query_id, x.vec_id), 0) >= index.params.strict) for x in near if x.query_id == r.query_id]
        want = sum(d <= 243**2 for d, _ in own), sum(d <= 243**2 and hit for d, hit in own), sum(d > 729**2 and hit for d, hit in own)
        assert (r.n_near, r.n_near_frequent, r.n_false) == want


def test_agreements_count_in_any_width():
    rng = np.random.default_rng(0)
    for top in (3, 40_000, 1 << 40):
        bids, own = rng.integers(-top, top, (50, 600)), rng.integers(-2 * top, 2 * top, 600)
        own[:300] = bids[7, :300]
        other = search.columns_of(bids)
        assert search.agreements(other, search.in_type_of(own, other)).tolist() == (bids == own).sum(1).tolist()


def test_plan_of_counting(spark):
    index, queries = make(spark, 3)
    plan = search.count_votes(index, queries, 243)._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and "CartesianProduct" not in plan and plan.count("hashpartitioning(query_id") == 1


def test_some_compound_of_l_functions_agrees_iff_votes_reach_l():
    rng = np.random.default_rng(1)
    for _ in range(200):
        m, l = 8, int(rng.integers(1, 8))
        a, b = rng.integers(0, 3, m), rng.integers(0, 3, m)
        assert any(all(a[i] == b[i] for i in s) for s in combinations(range(m), l)) == ((a == b).sum() >= l)


def test_edges(spark):
    one = spark.createDataFrame([(i, [7]) for i in range(12)], "vec_id long, coords array<long>")
    q = spark.createDataFrame([(100, [7]), (101, [-7]), (102, [7])], "query_id long, coords array<long>")
    index = VoteIndex.over(one, derive_params(12, 2, v=3), 7, 1, 1)
    for layout in ("signatures", "windows", "postings"):
        got = answers(search.knn(index, q, search.Rules(5), layout))
        assert [(g[2], g[3]) for g in got if g[0] == 100] == [(i, 0) for i in range(5)]
        assert [g[1:] for g in got if g[0] == 100] == [g[1:] for g in got if g[0] == 102]
    few = search.knn(VoteIndex.over(one.filter("vec_id < 3"), derive_params(12, 2, v=3), 7, 1, 1), q, search.Rules(5))
    assert max(g[1] for g in answers(few)) <= 3
    assert search.knn(index, q.limit(0), search.Rules(5)).count() == 0
    with pytest.raises(ValueError):
        search.Rules(5, order="other")
    with pytest.raises(ValueError):
        index.params.threshold("other")


def test_exact_scans_agree_and_answers_never_beat_them(spark):
    index, queries = make(spark, 3, n=300)
    truth = exact.knn_exact(index.vectors, queries, 7)
    assert answers(truth) == answers(exact.knn_exact_scan(index.vectors.repartition(5), queries, 7))
    result = search.knn(index, queries, search.Rules(7))
    ratios = [r.ratio for r in metrics.rank_ratio(result, truth).collect()]
    assert all(x >= 1 for x in ratios)
    found = result.collect()
    for q in {r.query_id for r in found}:
        own = sorted((r["rank"], r.dist2, r.vec_id) for r in found if r.query_id == q)
        assert [x[0] for x in own] == list(range(1, len(own) + 1)) and [x[1:] for x in own] == sorted(x[1:] for x in own) and len({x[2] for x in own}) == len(own)


def test_undefined_and_missing_ratios(spark):
    truth = spark.createDataFrame([(1, 1, 0.0), (1, 2, 0.0), (1, 3, 2.0), (1, 4, 2.0)], "query_id long, rank int, dist double")
    got = spark.createDataFrame([(1, 1, 0.0), (1, 2, 1.0), (1, 3, 3.0)], "query_id long, rank int, dist double")
    row = metrics.overall_ratio(got, truth).first()
    assert row.ratio == pytest.approx(1.25) and row.n_missing == 1 and row.n_undefined == 1


@pytest.mark.parametrize("c", [2, 3])
def test_properties_of_the_decision_over_seeds(c):
    """P1 with 1 - delta, P2 with more than a half, over 40 bases on clustered points."""
    rng = np.random.default_rng(5)
    n, d, R, v = 400, 12, c**3, 40
    p = derive_params(n, c, v=v)
    q = np.zeros(d, np.int64)
    near = np.zeros((20, d), np.int64)
    for x in near:
        x[rng.integers(0, d)] = int(R * rng.random())
    far = rng.integers(-8 * R, 8 * R, (n - 20, d))
    far = far[np.sqrt((far**2).sum(1)) > c * R]
    ok1 = ok2 = 0
    for seed in range(40):
        base = H.make_base(d, p.m, c, 8 * R, seed=seed)
        level = lambda x: np.floor_divide(base.bids(x), R)
        h = level(q[None])
        ok1 += bool(((level(near) == h).sum(1) >= p.strict).all())
        ok2 += ((level(far) == h).sum(1) >= p.strict).sum() < v
    assert ok1 / 40 >= 0.9 and ok2 / 40 > 0.5


def test_trends_of_cost(spark):
    """Buckets read fall from strict at c=2 over strict at 3 and lookahead at 2 to lookahead at 3."""
    cost = {}
    for c in (2, 3):
        index, queries = make(spark, c, n=300, v=20)
        for criterion in ("strict", "lookahead"):
            trace = search.knn_windows(index, queries, search.Rules(10, criterion))[1]
            cost[c, criterion] = sum(r.buckets_read for r in trace.collect())
    order = [cost[2, "strict"], cost[3, "strict"], cost[2, "lookahead"], cost[3, "lookahead"]]
    assert order == sorted(order, reverse=True) and order[0] > 8 * order[3]


def test_accuracy_on_documents_with_copies(spark):
    w, queries = vectors.hold_out(vectors.documents_histogram(spark, SF), 20)
    n, d, t = vectors.vector_stats(w)
    index = VoteIndex.over(w, derive_params(n, 3, v=20), t, d, 2)
    truth = exact.knn_exact_scan(w, queries, 5)
    for criterion, most in (("strict", 1.08), ("lookahead", 1.15)):
        result = search.knn(index, queries, search.Rules(5, criterion))
        assert metrics.average_ratio(result, truth).first().ratio <= most
    copy = w.filter("vec_id = 7").selectExpr("vec_id + 100000 AS query_id", "coords")
    top = search.knn(index, copy, search.Rules(1)).first()
    assert top.dist2 == 0


def test_layout_and_growth():
    assert search.plan_layout(10**6, 1000, 200, 0.02, 1) == "postings"
    assert search.plan_layout(10**6, 1000, 200, 0.5, 50) == "signatures"
    assert search.plan_layout(10**6, 64, 200, 0.5, 50) == "linear"
    p = derive_params(480, 3, v=20)
    assert drift(480, p) == (p.m, False) and drift(100_000, p)[1]
    assert math.isclose(p.beta, 20 / 480)
