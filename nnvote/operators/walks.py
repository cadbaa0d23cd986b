"""The walks of arrays.walk_all over bases of any size: passes over signatures instead of the base in every task.

One pass counts what qualifies and is ripe by level, and notes which buckets exist, which says where every rule stops; a
second returns answers and the position of the cut; a third counts the postings before both ends of what each table
reads. Queries and rules are few and stated; what reaches the driver are sums by query, rule and function, the flags of
buckets or, where these lie too far apart (operators.listed), a bounded list of some and the ranks that are looked up.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from nnvote.functions.hashing import matrix
from nnvote.operators import search
from nnvote.operators.exact import top_k
from nnvote.operators.index import ENTRY_BYTES, VoteIndex, bucket_key
from nnvote.operators.listed import LISTED, Bids, KnownRanks, Listed, ListedRanks, answers_by_bounds
from nnvote.operators.search import ANSWERS, COUNTED, SLAB, STEP, QuerySet, Ranks, Rules
from nnvote.sources.storage import discard, materialize

WALKS = (
    "rule int, query_id long, stop string, level int, n_candidates long, buckets_read long, postings_read long, postings_recounted long, "
    "pages_find long, pages_dist long, vec_ids array<long>, dist2s array<long>"
)


def walk_scan(index: VoteIndex, queries: DataFrame, rules: list[Rules], page_bytes: int = 4096) -> DataFrame:
    """One row per rule and query, in the form and with the values of arrays.walk_all."""
    asked, c, levels, extra, m = QuerySet.of(index, queries), index.params.c, index.base.levels, index.params.n_extra, index.base.m
    spark, n = index.spark, len(asked.ids)
    if not n:
        return spark.createDataFrame([], WALKS)
    objects = index.objects.select("vec_id", "bids", "coords")
    outcome, ranks = _stops(index, asked, rules, objects)
    listed = thinned = None
    if ranks is None:  # too far apart for flags
        listed = Listed(index)
        if listed.n <= LISTED:
            ranks = listed.whole()
        else:
            ranks, thinned = listed.known(_keys_of_ends(asked.bids, c, levels)), listed.thinned()
    # a pair is a rule and a query: number rule * n + query
    whole, cut, room, upto, ripe_at_end = (np.stack([outcome[r][i] for r in range(len(rules))]).reshape(len(rules) * n, -1) for i in range(5))
    whole, cut, room, ripe_at_end = whole[:, 0], cut[:, 0], room[:, 0], ripe_at_end[:, 0]
    edge, found = np.full(len(whole), 1 << 62), []
    more = np.zeros(len(whole), np.int64)
    for criterion, order in dict.fromkeys((r.criterion, r.order) for r in rules):
        own = np.concatenate([np.arange(i * n, (i + 1) * n) for i, r in enumerate(rules) if (r.criterion, r.order) == (criterion, order)])
        most = max(r.k for r in rules if (r.criterion, r.order) == (criterion, order))
        pairs, need = QuerySet(own, asked.coords[own % n], asked.bids[own % n]), index.params.threshold(criterion)
        if thinned is not None and order == "step" and (cut[own] >= 0).any():
            got = answers_by_bounds(index, listed, ranks, thinned, pairs, whole[own], cut[own], room[own], need, most)
        else:
            plan = spark.sparkContext.broadcast((pairs.ids, pairs.coords, pairs.bids, whole[own], cut[own], room[own], ranks))
            got = materialize(objects.mapInArrow(search._answer_kernel(plan, c, need, most, order == "step"), ANSWERS), "walked")
        place = F.rank().over(Window.partitionBy("query_id").orderBy("pos"))
        last = got.filter("pos >= 0").withColumn("place", place).filter("place <= room").drop("place")
        at = last.groupBy("query_id").agg(F.max("pos"), F.count("*")).toArrow()
        pair = at.column(0).to_numpy()
        edge[pair], more[pair] = at.column(1).to_numpy(), at.column(2).to_numpy()
        near = got.filter("pos < 0").unionByName(last).select("query_id", "vec_id", "dist2")
        t = top_k(near, most).orderBy("query_id", "rank").toArrow()
        found.append(tuple(t.column(x).to_numpy() for x in ("query_id", "vec_id", "dist2")))
        discard(got)
    walked = _Ends(ranks, asked.bids, c, levels)
    first, last = walked.of(np.tile(np.arange(n), len(rules)), whole, cut, edge)
    if thinned is None:
        a, b, runs = _postings(index, ranks, first, last, walked)
    else:
        a, b, runs = _postings(index, Bids(), listed.bids(first), listed.bids(last), _Ends(Bids(), asked.bids, c, levels))
    if listed is not None:
        discard(listed.pieces)
    per_page, per_vector = page_bytes // ENTRY_BYTES, max(1, -(-4 * index.base.d // page_bytes))
    answers, dists = [[] for _ in whole], [[] for _ in whole]
    for pair, vec, dist in found:
        starts = np.flatnonzero(np.diff(pair, prepend=-1))
        for lo, hi in zip(starts, [*starts[1:], len(pair)], strict=True):
            k = rules[pair[lo] // n].k
            answers[pair[lo]], dists[pair[lo]] = vec[lo:hi][:k].tolist(), dist[lo:hi][:k].tolist()
    rows = []
    for p in range(len(whole)):
        rule, q = rules[p // n], p % n
        stop = "C2" if cut[p] >= 0 else "C1" if whole[p] < levels or (rule.c1 == "end" and ripe_at_end[p] >= rule.k) else "exhausted"
        level = cut[p] if cut[p] >= 0 else whole[p] + rule.first if stop == "C1" else levels
        counted = cut[p] if cut[p] >= 0 and rule.order == "level" else whole[p]
        kept = int((upto[p, counted] if counted >= 0 else 0) + more[p])
        some, read = b[p] > a[p], int((b[p] - a[p]).sum())
        pages = int(((b[p] - 1) // per_page - a[p] // per_page + 1)[some].sum())
        again = int(runs[q, : whole[p] + 1].sum()) + (read if cut[p] >= 0 else 0)
        rows.append((p // n, int(asked.ids[q]), stop, int(level), kept, int((last[p] - first[p]).sum()), read, again, pages, kept * per_vector, answers[p], dists[p]))
    return spark.createDataFrame(rows, WALKS)


def _stops(index: VoteIndex, asked: QuerySet, rules: list[Rules], objects: DataFrame) -> tuple[dict[int, tuple], Ranks | None]:
    """By rule (last whole level, level that is cut, room, totals of qualified, ripe at the top) of each query; and the buckets."""
    c, levels, extra = index.params.c, index.base.levels, index.params.n_extra
    shared = index.spark.sparkContext.broadcast((asked.ids, asked.coords, asked.bids))
    out, ranks = {}, None
    for i, (criterion, first) in enumerate(dict.fromkeys((r.criterion, r.first) for r in rules)):
        mine = [j for j, r in enumerate(rules) if (r.criterion, r.first) == (criterion, first)]
        most = max(rules[j].k for j in mine) + extra
        counted = materialize(objects.mapInArrow(search._count_kernel(shared, c, levels, index.params.threshold(criterion), first, most, i == 0), COUNTED), "levels")
        upto, ripe = (search._running(counted, x, asked.ids, levels) for x in ("n", "ripe"))
        for j in mine:
            out[j] = (*rules[j].stops(upto, ripe, extra), upto, ripe[:, levels])
        if i == 0:
            ranks = search._ranks(counted, index.base.m)
        discard(counted)
    return out, ranks


def _runs(bids: np.ndarray, c: int, levels: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """By level the first buckets of the queries' larger ones, and those behind their last."""
    for j in range(levels + 1):
        low = bids - bids % c**j
        yield low, low + c**j


def _keys_of_ends(bids: np.ndarray, c: int, levels: int) -> np.ndarray:
    ends = [bids, *(x for run in _runs(bids, c, levels) for x in run)]
    return np.concatenate([np.unique(bucket_key(np.arange(bids.shape[1]), x)) for x in ends])


class _Ends:
    """Both ends, as numbers of buckets before them, of the runs that queries read."""

    def __init__(self, ranks: Ranks | ListedRanks | KnownRanks | Bids, bids: np.ndarray, c: int, levels: int):
        self.first, self.last = [], []
        for low, high in _runs(bids, c, levels):
            self.first.append(ranks.of(low))
            self.last.append(ranks.of(high))
        self.at, self.fn = ranks.of(bids), np.arange(bids.shape[1])

    def of(self, q: np.ndarray, whole: np.ndarray, cut: np.ndarray, edge: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(pairs, m): levels up to `whole`, and of level `cut` the buckets up to position `edge`."""
        a, b = np.zeros((len(q), len(self.fn)), np.int64), np.zeros((len(q), len(self.fn)), np.int64)
        for p, (i, w, j, e) in enumerate(zip(q, whole.tolist(), cut.tolist(), edge.tolist(), strict=True)):
            a[p], b[p] = (self.first[w][i], self.last[w][i]) if w >= 0 else (self.at[i], self.at[i])
            if j < 0:
                continue
            steps = (e - self.fn) // STEP
            if j == 0:
                b[p] += np.where(steps >= 1, self.last[0][i] - self.first[0][i], 0)
                continue
            left, right = (a[p] - self.first[j][i]).astype(np.int64), (self.last[j][i] - b[p]).astype(np.int64)
            # sides take turns, left first, until one has no bucket any more
            a[p] -= np.clip(np.maximum((steps + 1) // 2, steps - right), 0, left)
            b[p] += np.clip(np.maximum(steps // 2, steps - left), 0, right)
        return a, b


def _postings(index: VoteIndex, ranks: Ranks | ListedRanks | KnownRanks | Bids, first: np.ndarray, last: np.ndarray, walked: _Ends) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """How many postings of each function lie before both ends of every pair's run, (pairs, m); and how many each query
    reads in whole levels, (queries, levels + 1)."""
    pairs, m = first.shape
    ends = np.concatenate([first, last]).T
    levels = np.concatenate([np.stack(walked.first, 1), np.stack(walked.last, 1)]).transpose(2, 0, 1)  # m, both ends of queries, levels
    n = levels.shape[1] // 2
    shared = index.spark.sparkContext.broadcast((ranks, ends, levels))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ranks, ends, levels = shared.value
        before, read = np.zeros(ends.shape, np.int64), np.zeros((n, levels.shape[2]), np.int64)
        for batch in batches:
            for at in range(0, batch.num_rows, 4 * SLAB):
                own = np.sort(ranks.of(matrix(batch.slice(at, 4 * SLAB).column("bids"))).T, axis=1)
                for fn in range(m):
                    before[fn] += np.searchsorted(own[fn], ends[fn])
                    cells = np.searchsorted(own[fn], levels[fn].ravel()).reshape(levels[fn].shape)
                    read += cells[n:] - cells[:n]
        yield pa.RecordBatch.from_arrays([pa.array([x.tobytes()], pa.binary()) for x in (before, read)], names=["before", "read"])

    rows = index.objects.select("bids").mapInArrow(run, "before binary, read binary")
    before, read = np.zeros((m, 2 * pairs), np.int64), np.zeros((n, levels.shape[2]), np.int64)
    for r in materialize(rows, "ends").toLocalIterator():
        before += np.frombuffer(bytes(r.before), np.int64).reshape(before.shape)
        read += np.frombuffer(bytes(r.read), np.int64).reshape(read.shape)
    return before[:, :pairs].T, before[:, pairs:].T, read
