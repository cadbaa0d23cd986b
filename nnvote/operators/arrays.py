"""Vote search with the queries as the distributed side: the base, of checked size, goes to every task as sorted arrays.

The same walk and answers as the other executions, and all costs of it besides: every query
is followed level by level over its own runs of postings, for any number of rules at once.
This is how the experiment grids are run; bases beyond the bound are walked by passes over signatures (operators.walks).
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nnvote.functions.hashing import matrix
from nnvote.operators.index import ENTRY_BYTES, VoteIndex, bucket_key
from nnvote.operators.search import STEP, QuerySet, Rules
from nnvote.operators.walks import WALKS, walk_scan

#: Bytes of arrays that may be sent to every worker by choice of the planner, and up to which all costs are followed on them.
PLANNED_BYTES, BASE_BYTES = 128 << 20, 16 << 20


def fits(index: VoteIndex, limit: int = PLANNED_BYTES) -> bool:
    """Whether the counted base stays within the limit as arrays."""
    return index.vectors.count() * (4 * index.base.d + 16 * index.base.m) <= limit


@dataclass
class Sorted:
    """Postings of a base: keys ascending by (fn, bid), the object of each, and how many buckets begin before it."""

    ids: np.ndarray
    coords: np.ndarray
    keys: np.ndarray
    objects: np.ndarray
    buckets: np.ndarray

    @classmethod
    def of(cls, index: VoteIndex) -> Sorted:
        t = index.vectors.select("vec_id", "coords").toArrow()
        ids, x = t.column(0).to_numpy(), matrix(t.column(1).combine_chunks())
        order = np.argsort(ids)
        ids, x, n = ids[order], x[order], len(ids)
        bids = index.base.bids(x) if n else np.zeros((0, index.base.m), np.int64)
        by = np.argsort(bids, axis=0, kind="stable").T
        keys = bucket_key(np.arange(index.base.m)[:, None], np.take_along_axis(bids.T, by, 1)).ravel()
        new = np.concatenate([[True], keys[1:] != keys[:-1]]) if len(keys) else np.zeros(0, bool)
        return cls(ids, x.astype(np.int32) if x.size and np.abs(x).max() < 1 << 31 else x, keys, by.ravel().astype(np.int32), np.concatenate([[0], np.cumsum(new)]).astype(np.int32))


def _joined(starts: np.ndarray, stops: np.ndarray) -> np.ndarray:
    """All integers of many half-open runs."""
    sizes = np.maximum(stops - starts, 0)
    ends = np.cumsum(sizes)
    return np.arange(ends[-1] if len(ends) else 0) + np.repeat(starts - ends + sizes, sizes)


class Walk:
    """One query's runs of postings by level."""

    def __init__(self, s: Sorted, h: np.ndarray, c: int, levels: int):
        self.s, self.h, self.c, self.fn = s, h, c, np.arange(len(h))
        self.first, self.last = [], []
        for j in range(levels + 1):
            low = h - h % c**j
            self.first.append(np.searchsorted(s.keys, bucket_key(self.fn, low), "left"))
            self.last.append(np.searchsorted(s.keys, bucket_key(self.fn, low + c**j), "left"))

    def added(self, j: int) -> tuple[np.ndarray, np.ndarray]:
        """Positions of the postings that level j adds on the left and on the right."""
        if j == 0:
            return np.zeros(0, np.int64), _joined(self.first[0], self.last[0])
        return _joined(self.first[j], self.first[j - 1]), _joined(self.last[j - 1], self.last[j])

    def steps(self, j: int) -> tuple[np.ndarray, np.ndarray]:
        """Postings that level j adds, with their position step * STEP + fn in its outward walk."""
        left, right = self.added(j)
        b, f = self.s.buckets, self.first
        if j == 0:
            return right, STEP + (self.s.keys[right] >> 44)
        n_left = b[f[j - 1]] - b[f[j]]
        n_right = b[self.last[j]] - b[self.last[j - 1]]
        fl, fr = self.s.keys[left] >> 44, self.s.keys[right] >> 44
        rl = b[f[j - 1]][fl] - b[left + 1] + 1
        rr = b[right + 1] - b[self.last[j - 1]][fr]
        return np.concatenate([left, right]), np.concatenate([(rl + np.minimum(rl - 1, n_right[fl])) * STEP + fl, (rr + np.minimum(rr, n_left[fr])) * STEP + fr])

    def read(self, whole: int, cut: int, edge: int) -> tuple[np.ndarray, np.ndarray]:
        """Per function the run of postings read: levels up to `whole`, and of level `cut` what lies up to position `edge`."""
        if whole >= 0:
            a, b = self.first[whole].copy(), self.last[whole].copy()
        else:
            a = b = np.searchsorted(self.s.keys, bucket_key(self.fn, self.h), "left")
            a, b = a.copy(), b.copy()
        if cut >= 0:
            at, pos = self.steps(cut)
            at = at[pos <= edge]
            fn = self.s.keys[at] >> 44
            np.minimum.at(a, fn, at)
            np.maximum.at(b, fn, at + 1)
        return a, b


def follow(s: Sorted, params, levels: int, h: np.ndarray, q: np.ndarray, rules: list[Rules], page_bytes: int, d: int) -> list[tuple]:
    """The outcome of every rule for one query, in the order of WALKS without query_id."""
    walk, n, extra, c = Walk(s, h, params.c, levels), len(s.ids), params.n_extra, params.c
    needs = {r.criterion: params.threshold(r.criterion) for r in rules}
    most = {x: max(r.k for r in rules if r.criterion == x) + extra for x in needs}
    level = {x: np.full(n, levels + 1, np.int32) for x in needs}
    before = {x: np.zeros(n, np.int32) for x in needs}
    votes = np.zeros(n, np.int32)
    for j in range(levels + 1):
        new = votes + np.bincount(s.objects[np.concatenate(walk.added(j))], minlength=n).astype(np.int32) if n else votes
        for x, need in needs.items():
            hit = (votes < need) & (new >= need)
            level[x][hit], before[x][hit] = j, votes[hit]
        votes = new
        if all((level[x] <= levels).sum() >= most[x] for x in needs):
            break
    radii = np.array([float(c) ** (2 * (i + 1)) for i in range(levels + 2)])
    out, per_page, per_vector = [], page_bytes // ENTRY_BYTES, max(1, -(-4 * d // page_bytes))
    start = np.searchsorted(s.keys, bucket_key(walk.fn, -(1 << 43)), "left")
    cache = {}
    for x in needs:
        at = np.flatnonzero(level[x] <= levels)
        gap = s.coords[at].astype(np.int64) - q
        cache[x] = at, (gap * gap).sum(1), level[x][at]
    for number, rule in enumerate(rules):
        at, dist, own = cache[rule.criterion]
        near = np.searchsorted(radii, dist, "left")
        ripe = np.where(near < len(radii), np.maximum(near, own + rule.first), levels + 2)
        count = lambda v: np.cumsum(np.bincount(v[v <= levels], minlength=levels + 1))[None]
        whole, cut, room = (int(v[0]) for v in rule.stops(count(own), count(ripe), extra))
        kept, edge = own <= whole, 0
        if cut >= 0:
            here = np.flatnonzero(own == cut)
            pos = np.zeros(len(here), np.int64)
            if rule.order == "step":
                pos = _positions(walk, cut, at[here], needs[rule.criterion] - before[rule.criterion][at[here]])
            edge = int(np.partition(pos, room - 1)[room - 1]) if rule.order == "step" else 1 << 62
            kept[here[pos <= edge]] = True
        a, b = walk.read(whole, cut, edge)
        some = b > a
        pages = ((b - 1 - start) // per_page - (a - start) // per_page + 1)[some].sum()
        recounted = sum(int((walk.last[j] - walk.first[j]).sum()) for j in range(whole + 1)) + (int((b - a).sum()) if cut >= 0 else 0)
        stopped = "C2" if cut >= 0 else "C1" if whole < levels or (rule.c1 == "end" and count(ripe)[0, levels] >= rule.k) else "exhausted"
        where = np.flatnonzero(kept)
        best = where[np.lexsort((s.ids[at[where]], dist[where]))[: rule.k]]
        at_level = cut if cut >= 0 else whole + rule.first if stopped == "C1" else levels
        out.append((number, stopped, at_level, len(where), int((s.buckets[b] - s.buckets[a])[some].sum()), int((b - a).sum()), recounted, int(pages), len(where) * per_vector, s.ids[at[best]].tolist(), dist[best].tolist()))
    return out


def _positions(walk: Walk, cut: int, objects: np.ndarray, rest: np.ndarray) -> np.ndarray:
    """Position in the level at which each object gets the rest of its votes."""
    row = np.full(len(walk.s.ids), -1, np.int64)
    row[objects] = np.arange(len(objects))
    at, pos = walk.steps(cut)
    mine = row[walk.s.objects[at]]
    pos, mine = pos[mine >= 0], mine[mine >= 0]
    order = np.lexsort((pos, mine))
    starts = np.searchsorted(mine[order], np.arange(len(objects)))
    return pos[order][starts + rest - 1]


def walk_all(index: VoteIndex, queries: DataFrame, rules: list[Rules], page_bytes: int = 4096, tasks: int | None = None) -> DataFrame:
    """One row per rule and query: how the search stopped, what it read, and its answers."""
    if not fits(index, BASE_BYTES):
        return walk_scan(index, queries, rules, page_bytes)
    return walk_arrays(index, queries, rules, page_bytes, tasks)


def walk_arrays(index: VoteIndex, queries: DataFrame, rules: list[Rules], page_bytes: int = 4096, tasks: int | None = None) -> DataFrame:
    """The same by arrays of the whole base in every task."""
    spark, asked = index.spark, QuerySet.of(index, queries)
    shared = spark.sparkContext.broadcast((Sorted.of(index), asked))
    params, levels, d = index.params, index.base.levels, index.base.d
    names = [x.split()[0] for x in WALKS.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        s, asked = shared.value
        for batch in batches:
            for i in batch.column(0).to_pylist():
                rows = [(r[0], int(asked.ids[i]), *r[1:]) for r in follow(s, params, levels, asked.bids[i], asked.coords[i], rules, page_bytes, d)]
                types = [pa.int32(), pa.int64(), pa.string(), pa.int32(), *[pa.int64()] * 6, pa.list_(pa.int64()), pa.list_(pa.int64())]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=names)

    n = len(asked.ids)
    return spark.range(0, n, 1, max(1, min(n, tasks or 8))).mapInArrow(run, WALKS)


def answers_of(walks: DataFrame) -> DataFrame:
    """rule, query_id, rank, vec_id, dist2, dist."""
    rows = walks.select("rule", "query_id", F.posexplode(F.arrays_zip("vec_ids", "dist2s")).alias("i", "a"))
    return rows.select("rule", "query_id", (F.col("i") + 1).cast("int").alias("rank"), F.col("a.vec_ids").alias("vec_id"), F.col("a.dist2s").alias("dist2"), F.sqrt(F.col("a.dist2s").cast("double")).alias("dist"))
