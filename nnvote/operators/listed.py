"""Ranks of buckets that lie too far apart for flags: how many of a function's different buckets lie before a bid.

The buckets are written once, sorted, in pieces of bounded size. Few enough of them go to every task whole. Of more,
tasks get every so many-th, which bounds the rank of any other from both sides and so the position at which an object
is met; the ranks of the few objects that the bounds leave open, and those of the ends of queries' buckets, are looked
up in the pieces.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from nnvote.functions.hashing import SIGNED, matrix
from nnvote.operators.exact import squared
from nnvote.operators.index import VoteIndex, bucket_key
from nnvote.operators.search import ANSWERS, FAR, SLAB, Ends, QuerySet, Ranks, Slab, _nearest
from nnvote.sources.storage import discard, materialize

#: Different buckets that go to every task whole; about how many of them do if there are more.
LISTED, THINNED = 1 << 24, 1 << 22
#: Buckets of one written piece; objects for each range of a function's buckets that one task puts together.
PIECE, RANGE = 1 << 16, 1 << 19


class Bids:
    """Buckets in place of their ranks, where only their order counts."""

    def of(self, bids: np.ndarray) -> np.ndarray:
        return bids


@dataclass(frozen=True)
class ListedRanks:
    """Ranks from the sorted keys of all buckets."""

    keys: np.ndarray
    starts: np.ndarray

    def of(self, bids: np.ndarray) -> np.ndarray:
        fn = np.arange(len(self.starts))
        return np.searchsorted(self.keys, bucket_key(fn, bids)) - self.starts

    ends = Ranks.ends


@dataclass(frozen=True)
class KnownRanks:
    """Ranks of the keys that were looked up, and of no others."""

    keys: np.ndarray
    ranks: np.ndarray

    def of(self, bids: np.ndarray) -> np.ndarray:
        return self.ranks[np.searchsorted(self.keys, bucket_key(np.arange(bids.shape[-1]), bids))]

    ends = Ranks.ends


@dataclass(frozen=True)
class ThinnedRanks:
    """Some sorted keys of each function, its first and an end that lies beyond all buckets among them, and their ranks."""

    keys: np.ndarray
    ranks: np.ndarray
    starts: np.ndarray

    def around(self, bids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Least and largest rank that bids (rows, m) may have."""
        asked = bucket_key(np.arange(bids.shape[1]), bids)
        at = np.searchsorted(self.keys, asked)
        high = self.ranks[at]
        exact = (at == self.starts) | (self.keys[at] == asked)
        return np.where(exact, high, self.ranks[at - 1] + 1), high


class Listed:
    """The different buckets of each function, written in pieces (fn, low, n, bids); low is the key of a piece's first bucket."""

    def __init__(self, index: VoteIndex):
        self.spark, self.m = index.spark, index.base.m
        self.pieces = materialize(_pieces(index), "buckets")
        t = self.pieces.select("fn", "low", "n").orderBy("low").toArrow()
        fn, self.lows, sizes = (t.column(x).to_numpy() for x in ("fn", "low", "n"))
        self.n = int(sizes.sum())
        self.totals = np.bincount(fn, sizes, minlength=self.m).astype(np.int64) if len(fn) else np.zeros(self.m, np.int64)
        self.starts = np.cumsum(self.totals) - self.totals
        #: rank of each piece's first bucket in its function
        self.first = np.cumsum(sizes) - sizes - self.starts[fn]

    def every(self, step: int) -> tuple[np.ndarray, np.ndarray]:
        """Keys of each step-th bucket of every piece, sorted, and their ranks."""

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                keys = [own[::step].tobytes() for _, own in _keys(batch)]
                yield pa.RecordBatch.from_arrays([batch.column("low"), pa.array(keys, pa.binary())], names=["low", "keys"])

        keys, ranks = [None] * len(self.lows), [None] * len(self.lows)
        for r in self.pieces.select("fn", "low", "bids").mapInArrow(run, "low long, keys binary").toLocalIterator():
            i = int(np.searchsorted(self.lows, r.low))
            keys[i] = np.frombuffer(bytes(r["keys"]), np.int64)
            ranks[i] = self.first[i] + step * np.arange(len(keys[i]))
        none = [np.zeros(0, np.int64)]
        return np.concatenate(keys or none), np.concatenate(ranks or none)

    def whole(self) -> ListedRanks:
        return ListedRanks(self.every(1)[0], self.starts)

    def thinned(self) -> ThinnedRanks:
        keys, ranks = self.every(max(1, -(-self.n // THINNED)))
        ends = bucket_key(np.arange(self.m), (1 << 43) - 1)  # sorts behind the buckets of its function
        at = np.searchsorted(keys, ends)
        starts = np.concatenate([[0], at[:-1]]) + np.arange(self.m)
        return ThinnedRanks(np.insert(keys, at, ends), np.insert(ranks, at, self.totals), starts)

    def known(self, keys: np.ndarray) -> KnownRanks:
        """The ranks of any keys, which need not be those of buckets."""
        keys = np.unique(keys)
        return KnownRanks(keys, self._looked_up(keys, False, np.zeros(len(keys), np.int64)))

    def bids(self, ranks: np.ndarray) -> np.ndarray:
        """The buckets at ranks (..., m) of their functions; beyond the last, one that lies behind all."""
        asked = (np.arange(self.m) << 44) + ranks
        keys, back = np.unique(asked, return_inverse=True)
        return self._looked_up(keys, True, np.full(len(keys), (1 << 43) - 1))[back].reshape(ranks.shape)

    def _looked_up(self, asked: np.ndarray, by_rank: bool, out: np.ndarray) -> np.ndarray:
        """Ranks of sorted keys or, by rank, buckets of sorted (fn << 44) + rank; out has what those without a piece get."""
        shared = self.spark.sparkContext.broadcast((asked, self.lows, self.first))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            asked, lows, first = shared.value
            for batch in batches:
                at, found = [], []
                for fn, own in _keys(batch):
                    i = int(np.searchsorted(lows, own[0]))
                    base, stop = (fn << 44) + int(first[i]), (fn + 1) << 44
                    ends = (base, base + len(own)) if by_rank else (own[0], min(stop, int(lows[i + 1])) if i + 1 < len(lows) else stop)
                    a, b = np.searchsorted(asked, ends)
                    if b > a:
                        at.append(a)
                        found.append((own[asked[a:b] - base] - bucket_key(fn, 0) if by_rank else first[i] + np.searchsorted(own, asked[a:b])).tobytes())
                yield pa.RecordBatch.from_arrays([pa.array(at, pa.int64()), pa.array(found, pa.binary())], names=["at", "found"])

        for r in self.pieces.select("fn", "bids").mapInArrow(run, "at long, found binary").toLocalIterator():
            part = np.frombuffer(bytes(r.found), np.int64)
            out[r.at : r.at + len(part)] = part
        shared.unpersist()
        return out


def _keys(batch: pa.RecordBatch) -> Iterator[tuple[int, np.ndarray]]:
    for fn, bids in zip(batch.column("fn").to_pylist(), batch.column("bids"), strict=True):
        yield fn, bucket_key(fn, np.frombuffer(bids.as_buffer(), np.int64))


def _pieces(index: VoteIndex) -> DataFrame:
    """Buckets are put together by ranges of each function's; where these begin decides about work only."""
    ranges, cuts = max(1, index.params.n // RANGE), None
    if ranges > 1:
        some = np.sort(matrix(index.objects.select("bids").limit(2 * SLAB).toArrow().column(0).combine_chunks()), axis=0)
        cuts = some[np.arange(1, ranges) * len(some) // ranges]

    def own(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for fn, column in enumerate(matrix(batch.column("bids")).T if batch.num_rows else ()):
                found = np.unique(column)
                parts = [found] if cuts is None else np.split(found, np.searchsorted(found, cuts[:, fn]))
                rows += [(fn, i, x.tobytes()) for i, x in enumerate(parts) if len(x)]
            if rows:
                fn, at, bids = zip(*rows, strict=True)
                yield pa.RecordBatch.from_arrays([pa.array(fn, pa.int32()), pa.array(at, pa.int32()), pa.array(bids, pa.binary())], names=["fn", "at", "bids"])

    def together(t: pa.Table) -> pa.Table:
        fn = t.column("fn")[0].as_py()
        whole = np.unique(np.frombuffer(b"".join(t.column("bids").to_pylist()), np.int64))
        parts = [whole[i : i + PIECE] for i in range(0, len(whole), PIECE)]
        columns = [[fn] * len(parts), [int(bucket_key(fn, x[0])) for x in parts], [len(x) for x in parts], [x.tobytes() for x in parts]]
        return pa.table([pa.array(x, kind) for x, kind in zip(columns, (pa.int32(), pa.int64(), pa.int64(), pa.binary()), strict=True)], names=["fn", "low", "n", "bids"])

    rows = index.objects.select("bids").mapInArrow(own, "fn int, at int, bids binary")
    return rows.groupBy("fn", "at").applyInArrow(together, "fn int, low long, n long, bids binary")


def _nearest_and_farthest(ends: Ends, h: np.ndarray, c: int, bids: np.ndarray, low: np.ndarray, high: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Of objects, buckets (m, rows) with bounds of their ranks, the ranks at which a query's walk would meet them first
    and last. The bucket itself says on which side of the ends of the query's two buckets it lies."""
    radius, inner = c**ends.level, c ** (ends.level - 1) if ends.level else 0
    outer, own = h - h % radius, h - h % inner if inner else h
    side = sum((bids >= x[:, None]).astype(np.int8) for x in (outer, own, own + (inner or 1), outer + radius))
    edges = [np.asarray(x, np.int64) for x in (ends.a, ends.b, ends.e, ends.f)]
    fn = np.arange(len(h))[:, None]
    low = np.maximum(low, np.stack([np.zeros(len(h), np.int64), *edges])[side, fn])
    high = np.minimum(high, np.stack([*(x - 1 for x in edges), np.full(len(h), FAR)])[side, fn])
    return np.where(side < 2, high, low), np.where(side < 2, low, high)


BOUNDED = f"{ANSWERS}, far long, coords array<long>"


def _bounds_kernel(shared, c: int, need: int, k: int):
    """As search._answer_kernel in step order, but positions (pos, far) are bounds. Of the level that is cut come those objects
    whose least position is no larger than the largest of as many as there is room for; and their coordinates."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, q, qb, whole, cut, room, known, thinned = shared.value
        ends: list[Ends | None] = [None] * len(ids)
        kept: list[tuple | None] = [None] * len(ids)
        edge: list[tuple | None] = [None] * len(ids)
        for batch in batches:
            for at in range(0, batch.num_rows, SLAB):
                slab, around = Slab(batch.slice(at, SLAB), c), None
                for lo in range(0, len(ids), 256):
                    d2 = squared(slab.x, q[lo : lo + 256])
                    for i in range(lo, min(lo + 256, len(ids))):
                        top = max(int(whole[i]), int(cut[i]))
                        rows = slab.agreeing(qb[i], top, need) if top >= 0 else np.zeros(0, np.int64)
                        if cut[i] >= 0 and len(rows):
                            inside = slab.agreeing(qb[i], top - 1, need, rows) if top else rows[:0]
                            rest, rows = np.setdiff1d(rows, inside, assume_unique=True), inside
                            if len(rest):
                                ends[i] = known.ends(qb[i], c, top) if ends[i] is None else ends[i]
                                around = thinned.around(slab.bids) if around is None else around
                                edge[i] = _open(edge[i], ends[i], qb[i], c, need, int(room[i]), slab, rest, around, d2[i - lo])
                        if len(rows):
                            kept[i] = _nearest(kept[i], (d2[i - lo][rows], slab.vec[rows]), k)
        for i, own in enumerate(ids):
            if kept[i] is not None:
                dist, vec = kept[i]
                yield _bounded(own, vec, dist, np.full(len(vec), -1), room[i], np.full(len(vec), -1), None)
            if edge[i] is not None:
                pos, far, vec, dist, x = edge[i]
                yield _bounded(own, vec, dist, pos, room[i], far, x)

    return run


def _open(old: tuple | None, ends: Ends, h: np.ndarray, c: int, need: int, room: int, slab: Slab, rows: np.ndarray, around: tuple, d2: np.ndarray) -> tuple:
    """What may come within the room among those of before (least and largest position, id, distance, coordinates) and these rows."""
    near, far = _nearest_and_farthest(ends, h, c, slab.bids[rows].T, around[0][rows].T, around[1][rows].T)
    pos = ends.reached(near, need)
    if old is not None and len(old[0]) >= room:
        mine = pos <= old[1][np.argpartition(old[1], room - 1)[room - 1]]
        rows, pos, far = rows[mine], pos[mine], far[:, mine]
        if not len(rows):
            return old
    new = pos, ends.reached(far, need), slab.vec[rows], d2[rows], slab.x[rows]
    both = new if old is None else tuple(np.concatenate(x) for x in zip(old, new, strict=True))
    if len(both[0]) > room:
        early = both[0] <= np.partition(both[1], room - 1)[room - 1]
        both = tuple(x[early] for x in both)
    return both


def _bounded(own: int, vec: np.ndarray, dist: np.ndarray, pos: np.ndarray, room: int, far: np.ndarray, x: np.ndarray | None) -> pa.RecordBatch:
    n = len(vec)
    coords = pa.nulls(n, pa.list_(pa.int64())) if x is None else pa.ListArray.from_arrays(pa.array(np.arange(n + 1) * x.shape[1], pa.int32()), pa.array(x.astype(np.int64).ravel()))
    columns = [pa.array(np.asarray(v, np.int64)) for v in (np.full(n, own), vec, dist, pos, np.full(n, room), far)]
    return pa.RecordBatch.from_arrays([*columns, coords], names=["query_id", "vec_id", "dist2", "pos", "room", "far", "coords"])


def answers_by_bounds(index: VoteIndex, listed: Listed, known: KnownRanks, thinned: ThinnedRanks, pairs: QuerySet, whole: np.ndarray, cut: np.ndarray, room: np.ndarray, need: int, k: int) -> DataFrame:
    """The rows of search._answer_kernel in step order, written, beyond what the room leaves out of the level that is cut."""
    c, base, context = index.params.c, index.base, index.spark.sparkContext
    plan = context.broadcast((pairs.ids, pairs.coords, pairs.bids, whole, cut, room, known, thinned))
    found = materialize(index.objects.select("vec_id", "bids", "coords").mapInArrow(_bounds_kernel(plan, c, need, k), BOUNDED), "bounded")
    rows = found.filter("pos >= 0")
    place = F.row_number().over(Window.partitionBy("query_id").orderBy("far"))
    last = rows.withColumn("place", place).filter(F.col("place") <= F.col("room")).groupBy("query_id").agg(F.max("far").alias("last"))
    rows = materialize(rows.join(F.broadcast(last), "query_id").filter(F.col("pos") <= F.col("last")).select("query_id", "vec_id", "dist2", "room", "coords"), "open")

    def keys(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, SIGNED):
                own = bucket_key(np.arange(base.m), base.bids(matrix(batch.column("coords").slice(at, SIGNED))))
                yield pa.RecordBatch.from_arrays([pa.array([np.unique(own).tobytes()], pa.binary())], names=["keys"])

    parts = [np.frombuffer(bytes(r["keys"]), np.int64) for r in rows.select("coords").mapInArrow(keys, "keys binary").toLocalIterator()]
    exact = listed.known(np.concatenate([np.zeros(0, np.int64), *parts]))
    order = np.argsort(pairs.ids)
    shared = context.broadcast((pairs.ids[order], pairs.bids[order], cut[order], known, exact))

    def placed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, qb, cut, known, exact = shared.value
        for batch in batches:
            for at in range(0, batch.num_rows, SIGNED):
                part = batch.slice(at, SIGNED)
                ranks = exact.of(base.bids(matrix(part.column("coords")))).T
                which = np.searchsorted(ids, part.column("query_id").to_numpy())
                pos = np.zeros(len(which), np.int64)
                for i in np.unique(which).tolist():
                    pos[which == i] = known.ends(qb[i], c, int(cut[i])).reached(ranks[:, which == i], need)
                yield pa.RecordBatch.from_arrays([*(part.column(x) for x in ("query_id", "vec_id", "dist2")), pa.array(pos), part.column("room")], names=["query_id", "vec_id", "dist2", "pos", "room"])

    out = found.filter("pos < 0").select("query_id", "vec_id", "dist2", "pos", "room").unionByName(rows.mapInArrow(placed, ANSWERS))
    out = materialize(out, "walked")
    discard(found, rows)
    return out
