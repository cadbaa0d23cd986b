"""Vote search: counts, fixed-radius decision, and k nearest neighbours over virtual levels.

A posting's position in the walk of a query is (level, step, function): the level at
which its bucket falls into the query's, the round in which the outward walk over the
non-empty buckets of that level reaches it (left and right in turn, left first), and
the function. An object qualifies at its threshold-th smallest position. The search
ends at the beginning of the first level where k candidates lie within c times the
radius (C1), or at the position where k + n_extra objects have qualified (C2), whichever
comes first; everything else about the sequential walk follows from positions.

Executions with the same results in either order:

* knn_scan: one map over signatures counts the objects that qualify by level, tiny per-query
  sums give the stopping level, and a second map returns answers; positions are worked out
  only for the objects of the level in which C2 cuts. Two passes for any number of queries.
* knn_levels: level by level over stored postings. Only the zones are opened that hold
  buckets which the wider radius adds; votes are carried from level to level.
* knn_windows: positions of all matching postings by window functions, for small bases and as the SQL twin.
* arrays.walk_all (its own module): queries are the distributed side, the base is broadcast if its size allows.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from nnvote.functions.hashing import dist2, level_bid, levels_apart, matrix, meets, sign
from nnvote.operators.exact import collect_queries, knn_exact_scan, squared, top_k
from nnvote.operators.index import VoteIndex, bucket_counts, bucket_key, postings_of
from nnvote.plans.broadcasts import bounded, stated
from nnvote.sources.storage import discard, materialize

#: position = level * LEVEL + step * STEP + fn
LEVEL, STEP = 10**14, 10**4
#: Objects that a task holds beside each other as columns of buckets.
SLAB = 2048
#: Objects whose ranks are looked up at a time.
RANKED = 256
#: Pairs of objects and queries up to which votes of an unwritten index are counted by joins and shuffles.
JOINED_PAIRS = 4_000_000


def query_bids(index: VoteIndex, queries: DataFrame) -> DataFrame:
    """(query_id, fn, h) for a query set (query_id, coords) of checked size: it is what later joins broadcast."""
    queries, _ = stated(queries)
    signed = sign(queries.select(F.col("query_id").alias("vec_id"), "coords"), index.base)
    return signed.select(F.col("vec_id").alias("query_id"), F.posexplode("bids").alias("fn", "h"))


@dataclass(frozen=True)
class QuerySet:
    """A stated query set on the driver: ids, coordinates and buckets (queries, m)."""

    ids: np.ndarray
    coords: np.ndarray
    bids: np.ndarray

    @classmethod
    def of(cls, index: VoteIndex, queries: DataFrame, limit: int = 100_000) -> QuerySet:
        ids, coords = collect_queries(queries, limit)
        return cls(ids, coords, index.base.bids(coords) if len(ids) else np.zeros((0, index.base.m), np.int64))

    def at(self, which: np.ndarray) -> QuerySet:
        return QuerySet(self.ids[which], self.coords[which], self.bids[which])

    def buckets(self, spark: SparkSession, radius: int, inner: int = 0) -> DataFrame:
        """(query_id, fn, h, lbid, ibid): level-radius bucket and that of the level below; broadcast if small enough."""
        n, m = self.bids.shape
        flat = self.bids.ravel()
        columns = {"query_id": np.repeat(self.ids, m), "fn": np.tile(np.arange(m, dtype=np.int32), n), "h": flat, "lbid": np.floor_divide(flat, radius), "ibid": np.floor_divide(flat, max(1, inner))}
        frame = spark.createDataFrame(pa.table({k: pa.array(v) for k, v in columns.items()}), "query_id long, fn int, h long, lbid long, ibid long")
        return bounded(frame, n * m, 48)[0]

    def coordinates(self, spark: SparkSession) -> DataFrame:
        n, d = self.coords.shape
        lists = pa.ListArray.from_arrays(pa.array(np.arange(0, n * d + 1, max(d, 1)), pa.int32()), pa.array(self.coords.ravel()))
        frame = spark.createDataFrame(pa.table({"query_id": pa.array(self.ids), "q": lists}), "query_id long, q array<long>")
        return bounded(frame, n, 8 * d + 24)[0]


def met(index: VoteIndex, asked: QuerySet, radius: int, inner: int = 0) -> DataFrame:
    """(query_id, vec_id, fn, bid, h) of the postings in the queries' level-radius buckets, without those that level
    `inner` has covered already. Only zones that hold such buckets are opened."""
    low = asked.bids - asked.bids % radius
    runs = [(low, low + radius - 1)]
    if inner:
        covered = asked.bids - asked.bids % inner
        runs = [(low, covered - 1), (covered + inner, low + radius - 1)]
    fn = np.broadcast_to(np.arange(asked.bids.shape[1]), low.shape)
    some = [(fn[a <= b], a[a <= b], b[a <= b]) for a, b in runs]
    rows = index.postings_in(*(np.concatenate(x) for x in zip(*some, strict=True)))
    p = rows.select("fn", "bid", "vec_id", level_bid(F.col("bid"), radius).alias("lbid"))
    out = p.join(asked.buckets(index.spark, radius, inner), ["fn", "lbid"])
    if inner:
        out = out.filter(level_bid(F.col("bid"), inner) != F.col("ibid"))
    return out.select("query_id", "vec_id", "fn", "bid", "h")


def count_votes(index: VoteIndex, queries: DataFrame, radius: int = 1, least: int = 1) -> DataFrame:
    """(query_id, vec_id, votes): functions that put both into one level-radius bucket; pairs of fewer than `least` are left out.

    A written index is counted from the zones that hold the buckets. Where nothing is written and the pairs are many, an
    object is counted whole from its signature, which has all functions side by side, and no posting is shuffled."""
    asked = QuerySet.of(index, queries)
    if index.path is None and index.params.n * len(asked.ids) > JOINED_PAIRS:
        return count_whole(index, asked, radius, least)
    return met(index, asked, radius).groupBy("query_id", "vec_id").agg(F.count("*").alias("votes")).filter(F.col("votes") >= least)


def agreements(other: np.ndarray, own: np.ndarray, space: np.ndarray | None = None) -> np.ndarray:
    """How many functions agree with a query's buckets (m,), for objects in columns (m, rows)."""
    votes = np.zeros(other.shape[1], np.int32)
    for lo in range(0, len(own), 255):  # as many as a byte can count
        part = other[lo : lo + 255]
        same = np.equal(part, own[lo : lo + 255, None], out=None if space is None else space[: len(part), : part.shape[1]])
        votes += np.add.reduce(same.view(np.uint8), axis=0, dtype=np.uint8)
    return votes


def columns_of(bids: np.ndarray) -> np.ndarray:
    """Buckets (rows, m) as columns of objects, in 16 bits where they fit."""
    kind = np.int64
    for small in (np.int32, np.int16):
        if bids.size and -np.iinfo(small).max <= bids.min() and bids.max() <= np.iinfo(small).max:
            kind = small
    return np.ascontiguousarray(bids.T.astype(kind))


def in_type_of(own: np.ndarray, other: np.ndarray) -> np.ndarray:
    """A query's buckets in the type of the objects'; those that it can't hold equal none of them."""
    if other.dtype == own.dtype:
        return own
    least = np.iinfo(other.dtype).min  # columns_of leaves it unused
    return np.where(np.abs(own) <= np.iinfo(other.dtype).max, own, least).astype(other.dtype)


def offsets_of(bids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Buckets (rows, m) as columns of objects counted from the least of each function, in as few bytes as leave their
    largest number unused; and the least ones."""
    low = bids.min(0) if len(bids) else np.zeros(bids.shape[1], bids.dtype)
    shifted = bids - low
    most = int(shifted.max(initial=0))
    kind = next(k for k in (np.uint8, np.uint16, np.uint32, np.uint64) if most < np.iinfo(k).max)
    return np.ascontiguousarray(shifted.T.astype(kind)), low


def count_whole(index: VoteIndex, asked: QuerySet, radius: int, least: int = 1) -> DataFrame:
    """The same as a map over signatures."""
    shared = index.spark.sparkContext.broadcast((asked.ids, np.floor_divide(asked.bids, radius)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield from count_batch(batch, *shared.value, radius, least)

    return index.signatures.mapInArrow(run, "query_id long, vec_id long, votes long")


def count_batch(batch: pa.RecordBatch, ids: np.ndarray, qb: np.ndarray, radius: int, least: int) -> Iterator[pa.RecordBatch]:
    """(query_id, vec_id, votes) of signatures (vec_id, bids) and queries, whose level-radius buckets are qb (queries, m)."""
    for at in range(0, batch.num_rows, SLAB):
        part = batch.slice(at, SLAB)
        vec, other = part.column("vec_id").to_numpy(), columns_of(np.floor_divide(matrix(part.column("bids")), radius))
        space = np.empty((min(255, len(other)), len(vec)), bool)
        for lo in range(0, len(ids), 32):
            found = []
            for i in range(lo, min(lo + 32, len(ids))):
                votes = agreements(other, in_type_of(qb[i], other), space)
                hit = np.flatnonzero(votes >= least)
                found.append((np.full(len(hit), ids[i], np.int64), vec[hit], votes[hit].astype(np.int64)))
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*found, strict=True)], names=["query_id", "vec_id", "votes"])


def count_votes_scan(index: VoteIndex, queries: DataFrame, radius: int = 1, threshold: int = 1, block: int = 32) -> DataFrame:
    """The same for pairs of at least threshold votes from signatures, without a shuffle. Functions are taken in
    blocks, and pairs that can't reach the threshold any more are given up early; with `threshold` > 1 counting
    stops at the block in which a pair reaches it, so votes are lower bounds then."""
    asked = QuerySet.of(index, queries)
    shared = index.spark.sparkContext.broadcast((asked.ids, np.floor_divide(asked.bids, radius)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, qb = shared.value
        for batch in batches:
            vec, bids = batch.column("vec_id").to_numpy(), np.floor_divide(matrix(batch.column("bids")), radius)
            for i, own in zip(ids, qb, strict=True):
                votes, open_rows = np.zeros(len(vec), np.int64), np.arange(len(vec))
                for lo in range(0, len(own), block):
                    votes[open_rows] += (bids[open_rows, lo : lo + block] == own[lo : lo + block]).sum(1)
                    left = len(own) - lo - block
                    v = votes[open_rows]
                    open_rows = open_rows[(v + left >= threshold) & ((v < threshold) | (threshold == 1))]
                hit = votes >= threshold
                yield pa.RecordBatch.from_arrays([pa.array(np.full(hit.sum(), i, np.int64)), pa.array(vec[hit]), pa.array(votes[hit])], names=["query_id", "vec_id", "votes"])

    return index.signatures.mapInArrow(run, "query_id long, vec_id long, votes long")


def frequent(votes: DataFrame, threshold: float) -> DataFrame:
    return votes.filter(F.col("votes") >= threshold)


def decide(index: VoteIndex, queries: DataFrame, radius: int, criterion: str = "strict") -> DataFrame:
    """query_id, answer, vec_id, dist2: for a fixed radius, an object within c * radius among the frequent ones, if any.

    If more than n_extra objects are frequent, the first n_extra are judged, in the order
    of the function at which an object's votes reached the threshold, then of ids.
    """
    need, allowed = index.params.threshold(criterion), index.params.n_extra
    asked = QuerySet.of(index, queries)
    order = F.array_sort(F.collect_list("fn"))  # at most m functions
    reached = met(index, asked, radius).groupBy("query_id", "vec_id").agg(F.count("*").alias("votes"), order.alias("fns")).filter(F.col("votes") >= need)
    reached = reached.select("query_id", "vec_id", F.get("fns", F.lit(need - 1)).alias("fn"))
    first = F.row_number().over(Window.partitionBy("query_id").orderBy("fn", "vec_id"))
    judged = reached.withColumn("place", first).filter(F.col("place") <= allowed).select("query_id", "vec_id")
    near = with_distance(index.vectors, queries, judged).filter(F.col("dist2") <= (index.params.c * radius) ** 2)
    best = near.groupBy("query_id").agg(F.min(F.struct("dist2", "vec_id")).alias("b"))
    out = queries.select("query_id").join(best, "query_id", "left")
    return out.select("query_id", F.when(F.col("b").isNotNull(), "YES").otherwise("NO").alias("answer"), F.col("b.vec_id").alias("vec_id"), F.col("b.dist2").alias("dist2"))


def with_distance(vectors: DataFrame, queries: DataFrame, pairs: DataFrame) -> DataFrame:
    """pairs with dist2; the query set is the broadcast side."""
    q = queries.select("query_id", F.col("coords").alias("q"))
    return pairs.join(vectors.select("vec_id", "coords"), "vec_id").join(F.broadcast(q), "query_id").withColumn("dist2", dist2(F.col("coords"), F.col("q"))).drop("coords", "q")


@dataclass(frozen=True)
class Rules:
    """How a search counts and stops. order: 'step' walks buckets, 'level' takes a level at once. c1: tested at the
    'start' of a level or at the 'end' of it."""

    k: int
    criterion: str = "lookahead"
    order: str = "step"
    c1: str = "start"

    def __post_init__(self):
        if self.order not in ("step", "level") or self.c1 not in ("start", "end"):
            raise ValueError("order: step or level; c1: start or end")

    @property
    def first(self) -> int:
        """Levels between qualifying and counting for C1."""
        return 1 if self.c1 == "start" else 0

    def stops(self, upto: np.ndarray, ripe: np.ndarray, extra: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Per query, from running totals by level of qualified and of ripe objects: the last level that counts whole,
        the level C2 cuts (or -1) and how many objects the cut has room for."""
        levels = upto.shape[1] - 1
        none = levels + 1
        c2 = np.where((upto >= self.k + extra).any(1), (upto >= self.k + extra).argmax(1), none)
        c1 = np.where((ripe >= self.k).any(1), (ripe >= self.k).argmax(1), none)
        by_c1 = (c1 < none) & ((c1 <= c2) if self.c1 == "start" else (c1 < c2))
        cut = np.where(~by_c1 & (c2 < none), c2, -1)
        whole = np.where(by_c1, c1 - self.first, np.where(cut >= 0, c2 - 1, levels))
        before = np.where(cut > 0, np.take_along_axis(upto, np.maximum(cut - 1, 0)[:, None], 1)[:, 0], 0)
        return whole, cut, self.k + extra - before


def bucket_positions(directory: DataFrame, q: DataFrame, index: VoteIndex, order: str = "step") -> DataFrame:
    """(query_id, fn, bid, n_obj, level, pos) of every non-empty bucket that meets the query's at some level.

    Windows run over directory rows of one query, function, level and side."""
    pair = (F.col("bid"), F.col("h"), index.params.c, index.base.levels)
    met = directory.join(F.broadcast(q), "fn").filter(meets(*pair)).withColumn("level", levels_apart(*pair))
    if order == "level":
        return met.select("query_id", "fn", "bid", "n_obj", "level", (F.col("level") * LEVEL).alias("pos"))
    ring = Window.partitionBy("query_id", "fn", "level")
    left = F.col("bid") < F.col("h")
    gap = F.abs(F.col("bid") - F.col("h"))
    r = F.row_number().over(Window.partitionBy("query_id", "fn", "level", "left").orderBy("gap"))
    rows = met.withColumn("left", left).withColumn("gap", gap).withColumn("r", r).withColumn("nl", F.count_if("left").over(ring)).withColumn("n", F.count("*").over(ring))
    other = F.when(F.col("left"), F.least(F.col("r") - 1, F.col("n") - F.col("nl"))).otherwise(F.least("r", "nl"))
    step = F.when(F.col("level") == 0, 1).otherwise(F.col("r") + other)
    return rows.select("query_id", "fn", "bid", "n_obj", "level", (F.col("level") * LEVEL + step * STEP + F.col("fn")).alias("pos"))


def _stops(qualified: DataFrame, rules: Rules, extra: int, c: int, levels: int, queries: DataFrame) -> DataFrame:
    """(query_id, c1, c2, stop) from qualified (query_id, vec_id, pos, dist2)."""
    first = 1 if rules.c1 == "start" else 0
    good = F.lit(None).cast("int")
    for j in reversed(range(levels + 2)):
        good = F.when(F.col("dist2") <= F.lit(float(c) ** (2 * (j + 1))), j).otherwise(good)
    ripe = F.greatest(good, (F.floor(F.col("pos") / LEVEL) + first).cast("int"))
    rows = qualified.withColumn("ripe", F.when(good.isNotNull(), ripe))
    by_pos = F.row_number().over(Window.partitionBy("query_id").orderBy("pos"))
    by_ripe = F.row_number().over(Window.partitionBy("query_id").orderBy(F.col("ripe").asc_nulls_last()))
    ranked = rows.withColumn("np", by_pos).withColumn("nr", by_ripe)
    found = ranked.groupBy("query_id").agg(F.max(F.when(F.col("np") == rules.k + extra, F.col("pos"))).alias("c2"), F.max(F.when(F.col("nr") == rules.k, F.col("ripe"))).alias("c1"))
    found = queries.select("query_id").join(found, "query_id", "left").withColumn("c1", F.when(F.col("c1") <= levels, F.col("c1")))
    level2 = F.floor(F.col("c2") / LEVEL)
    earlier = (F.col("c1") <= level2) if rules.c1 == "start" else (F.col("c1") < level2)
    stop = F.when(F.col("c1").isNotNull() & (F.col("c2").isNull() | earlier), "C1").when(F.col("c2").isNotNull(), "C2").otherwise("exhausted")
    return found.withColumn("stop", stop)


def _within(pos, level_of, rules: Rules):
    """Whether a position lies before the stop."""
    c1 = (level_of < F.col("c1")) if rules.c1 == "start" else (level_of <= F.col("c1"))
    return F.when(F.col("stop") == "C1", c1).when(F.col("stop") == "C2", pos <= F.col("c2")).otherwise(F.lit(True))


def qualified_windows(index: VoteIndex, queries: DataFrame, rules: Rules) -> tuple[DataFrame, DataFrame]:
    """(qualified objects with position and distance, bucket positions) over all levels, written once for their many readers."""
    q = query_bids(index, queries)
    buckets = materialize(bucket_positions(index.directory, q, index, rules.order), "buckets")
    at = index.postings.join(buckets.select("query_id", "fn", "bid", "pos"), ["fn", "bid"])
    nth = F.row_number().over(Window.partitionBy("query_id", "vec_id").orderBy("pos"))
    reached = at.withColumn("nth", nth).filter(F.col("nth") == index.params.threshold(rules.criterion)).select("query_id", "vec_id", "pos")
    return materialize(with_distance(index.vectors, queries, reached), "qualified"), buckets


def knn_windows(index: VoteIndex, queries: DataFrame, rules: Rules) -> tuple[DataFrame, DataFrame]:
    """(result, trace) by windows over every matching posting: for small bases, tests and SQL."""
    qualified, buckets = qualified_windows(index, queries, rules)
    stops = _stops(qualified, rules, index.params.n_extra, index.params.c, index.base.levels, queries)
    kept = qualified.join(F.broadcast(stops), "query_id").filter(_within(F.col("pos"), F.floor(F.col("pos") / LEVEL), rules))
    return top_k(kept.select("query_id", "vec_id", "dist2"), rules.k), _trace(stops, kept, buckets, index, rules)


def _trace(stops: DataFrame, kept: DataFrame, buckets: DataFrame, index: VoteIndex, rules: Rules) -> DataFrame:
    """query_id, stop, level, n_candidates, buckets_read, postings_read, and postings_recounted: what would be read if
    every level counted all of its buckets again instead of those it adds."""
    n = kept.groupBy("query_id").agg(F.count("*").alias("n_candidates"))
    last = F.when(F.col("stop") == "C1", F.col("c1") - (1 if rules.c1 == "start" else 0)).when(F.col("stop") == "C2", F.floor(F.col("c2") / LEVEL)).otherwise(index.base.levels)
    read = buckets.join(F.broadcast(stops), "query_id").filter(_within(F.col("pos"), F.col("level"), rules)).withColumn("times", last - F.col("level") + 1)
    sums = [F.count("*").alias("buckets_read"), F.sum("n_obj").alias("postings_read"), F.sum(F.col("n_obj") * F.col("times")).alias("postings_recounted")]
    read = read.groupBy("query_id").agg(*sums)
    level = F.when(F.col("stop") == "C1", F.col("c1").cast("long")).when(F.col("stop") == "C2", F.floor(F.col("c2") / LEVEL)).otherwise(F.lit(index.base.levels).cast("long"))
    out = stops.join(n, "query_id", "left").join(read, "query_id", "left")
    return out.select("query_id", "stop", level.cast("int").alias("level"), *[F.coalesce(c, F.lit(0)).cast("long").alias(c) for c in ("n_candidates", "buckets_read", "postings_read", "postings_recounted")])


def first_levels(bids: list[np.ndarray], own: list[np.ndarray], need: int, top: int) -> np.ndarray:
    """The least level up to top at which a row agrees with the query on `need` functions, else top + 1.
    Votes grow with the level, so levels are halved, each time for the rows that are still open."""
    out = np.full(len(bids[0]), top + 1, np.int32)
    todo = [(None, 0, top + 1)]
    while todo:
        rows, lo, hi = todo.pop()
        if lo == hi:
            out[slice(None) if rows is None else rows] = lo
            continue
        mid = (lo + hi) // 2
        hit = ((bids[mid] if rows is None else bids[mid][rows]) == own[mid]).sum(1) >= need
        at = np.arange(len(out)) if rows is None else rows
        for part, a, b in ((at[hit], lo, mid), (at[~hit], mid + 1, hi)):
            if len(part):
                todo.append((part, a, b))
    return out


def _squares(c: int, levels: int) -> np.ndarray:
    return np.array([float(c) ** (2 * (j + 1)) for j in range(levels + 2)])


class Slab:
    """Some objects with their buckets as columns, level by level as they are asked for."""

    def __init__(self, part: pa.RecordBatch, c: int):
        self.vec, self.x, self.c = part.column("vec_id").to_numpy(), matrix(part.column("coords")), c
        self.bids = matrix(part.column("bids"))
        self.levels: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        self.space = np.empty((min(255, self.bids.shape[1]), len(self.vec)), bool)

    def at(self, level: int) -> tuple[np.ndarray, np.ndarray]:
        """The level's buckets as columns counted from the least of each function, and the least ones."""
        if level not in self.levels:
            self.levels[level] = offsets_of(np.floor_divide(self.bids, self.c**level))
        return self.levels[level]

    def agreeing(self, own: np.ndarray, level: int, need: int, rows: np.ndarray | None = None) -> np.ndarray:
        """Those of the rows (all) that agree with the query on `need` functions at the level."""
        other, low = self.at(level)
        mine, none = np.floor_divide(own, self.c**level) - low, np.iinfo(other.dtype).max  # which no object has
        mine = np.where((mine >= 0) & (mine < none), mine, none).astype(other.dtype)
        if rows is None:
            return np.flatnonzero(agreements(other, mine, self.space) >= need)
        if 4 * len(rows) > len(self.vec):  # reading all is less than picking these
            return rows[agreements(other, mine, self.space)[rows] >= need]
        return rows[agreements(other[:, rows], mine, self.space) >= need]


class Buckets:
    """Which buckets (fn, bid) exist: a row of bits for each function, 64 to a word, from a multiple of 64 on."""

    def __init__(self, m: int):
        self.low, self.words = np.zeros(m, np.int64), np.zeros((m, 0), np.uint64)

    def _cover(self, low: np.ndarray, high: np.ndarray) -> bool:
        old, span = self.low, self.words.shape[1]
        if span:
            low, high = np.minimum(low, old), np.maximum(high, old + 64 * span - 1)
        low = low - low % 64
        width = int((high - low).max()) // 64 + 1
        if len(low) * width * 64 > BUCKET_FLAGS:
            return False
        if not span or width > span or (low < old).any():
            words = np.zeros((len(low), width), np.uint64)
            for fn, at in enumerate(((old - low) // 64).tolist() if span else ()):
                words[fn, at : at + span] = self.words[fn][: width - at]
            self.low, self.words = low, words
        return True

    def add(self, bids: np.ndarray) -> bool:
        """Note the buckets of objects (rows, m); false if they lie too far apart for flags."""
        if not len(bids):
            return True
        if not self._cover(bids.min(0), bids.max(0)):
            return False
        for lo in range(0, len(bids), SLAB):
            at = bids[lo : lo + SLAB] - self.low
            cell = np.arange(bids.shape[1]) * self.words.shape[1] + (at >> 6)
            np.bitwise_or.at(self.words.reshape(-1), cell.ravel(), np.uint64(1) << (at & 63).astype(np.uint64).ravel())
        return True

    def merge(self, low: np.ndarray, packed: bytes) -> bool:
        words = np.frombuffer(packed, np.uint64).reshape(len(low), -1)
        span = words.shape[1]
        if not span:
            return True
        if not self._cover(low, low + 64 * span - 1):
            return False
        for fn, at in enumerate(((low - self.low) // 64).tolist()):
            self.words[fn, at : at + span] |= words[fn]
        return True

    def packed(self) -> bytes:
        return self.words.tobytes()

    def ranks(self) -> Ranks:
        before = np.pad(np.cumsum(np.bitwise_count(self.words), 1, dtype=np.int32), ((0, 0), (1, 0)))
        return Ranks(self.low, np.pad(self.words, ((0, 0), (0, 1))), before)


@dataclass(frozen=True)
class Ranks:
    """How many of a function's buckets lie before a bid: before[fn, i] in the words before the i-th, and bits in it."""

    low: np.ndarray
    words: np.ndarray
    before: np.ndarray

    def of(self, bids: np.ndarray) -> np.ndarray:
        """For bids (..., m) of any size."""
        if bids.ndim == 2 and len(bids) > RANKED:
            return np.concatenate([self.of(bids[i : i + RANKED]) for i in range(0, len(bids), RANKED)])
        at = np.clip(bids - self.low, 0, 64 * (self.words.shape[1] - 1))
        word, fn = at >> 6, np.arange(len(self.low))
        lower = (np.uint64(1) << (at & 63).astype(np.uint64)) - np.uint64(1)
        return self.before[fn, word] + np.bitwise_count(self.words[fn, word] & lower)

    def ends(self, h: np.ndarray, c: int, level: int) -> Ends:
        radius, inner = c**level, c ** (level - 1) if level else 0
        low, ilow = h - h % radius, h - h % inner if inner else h
        return Ends(*(np.asarray(self.of(v), np.int32) for v in (low, ilow, ilow + (inner or 1), low + radius)), level)


@dataclass(frozen=True)
class Ends:
    """Of a query, per function, ranks at which its bucket at a level and that of the level below begin and end: a <= b <= e <= f."""

    a: np.ndarray
    b: np.ndarray
    e: np.ndarray
    f: np.ndarray
    level: int

    def reached(self, other: np.ndarray, need: int) -> np.ndarray:
        """Position in the level's walk at which objects, ranks (m, rows), get the need-th vote; 0 if they have it before."""
        a, b, e, f = (v[:, None] for v in (self.a, self.b, self.e, self.f))
        fn = np.arange(len(a))[:, None]
        if not self.level:
            pos = np.where((other >= b) & (other < e), STEP + fn, FAR)
        else:
            left, right = b - other, other - e + 1
            ring = np.where(left > 0, left + np.minimum(left - 1, f - e), right + np.minimum(right, b - a)).astype(np.int64)
            pos = np.where((other >= a) & (other < f), np.where((other >= b) & (other < e), 0, ring * STEP + fn), FAR)
        return np.partition(pos, need - 1, axis=0)[need - 1]

    def upto(self, edge: int) -> tuple[np.ndarray, np.ndarray]:
        """Per function first rank and number of the buckets that the walk has read at position edge, those of the level below included."""
        steps = (edge - np.arange(len(self.a))) // STEP
        if not self.level:
            return self.b, np.where(steps >= 1, self.e - self.b, 0)
        left, right = self.b - self.a, self.f - self.e
        # sides take turns, left first, until one has no bucket any more
        first = self.b - np.clip(np.maximum((steps + 1) // 2, steps - right), 0, left)
        return first, self.e + np.clip(np.maximum(steps // 2, steps - left), 0, right) - first

    def read(self, other: np.ndarray, low: np.ndarray, need: int, edge: int) -> np.ndarray:
        """Which objects, columns of unsigned ranks counted from low, have `need` votes at position edge."""
        kind, (first, n) = other.dtype, self.upto(edge)
        top = int(np.iinfo(kind).max)
        start, stop = np.clip(first - low, 0, top), np.clip(first + n - low, 0, top)  # no rank is as large as top
        start, wide = start.astype(kind)[:, None], np.maximum(stop - start, 0).astype(kind)[:, None]
        votes = np.zeros(other.shape[1], np.int32)
        for lo in range(0, len(start), 255):  # as many as a byte can count; what lies before the start wraps round
            met = other[lo : lo + 255] - start[lo : lo + 255] < wide[lo : lo + 255]
            votes += np.add.reduce(met.view(np.uint8), axis=0, dtype=np.uint8)
        return votes >= need


#: Flags of buckets that one task may hold, a bit each; no position of a walk.
BUCKET_FLAGS, FAR = 1 << 29, 1 << 62


def _count_kernel(shared, c: int, levels: int, need: int, first: int, most: int, ranked: bool):
    """Rows (0, query, level, qualified there, ripe there, -) of a task's objects, and one (1, ...) of the buckets they lie in
    (unless too many). Once a task has `most` objects up to some level, the search can't go beyond it: later levels are left out."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, q, qb = shared.value
        radii = _squares(c, levels)
        seen, ripe, caps = np.zeros((len(ids), levels + 1), np.int64), np.zeros((len(ids), levels + 1), np.int64), np.full(len(ids), levels)
        buckets, size = Buckets(qb.shape[1]) if ranked else None, min(SLAB, 4 * most)  # a few objects say which levels are out of reach
        for batch in batches:
            if buckets is not None and batch.num_rows and not buckets.add(matrix(batch.column("bids"))):
                buckets = None
            at = 0
            while at < batch.num_rows:
                slab = Slab(batch.slice(at, size), c)
                at, size = at + size, SLAB
                for lo in range(0, len(ids), 256):
                    d2 = squared(slab.x, q[lo : lo + 256])
                    for i in range(lo, min(lo + 256, len(ids))):
                        rows = slab.agreeing(qb[i], int(caps[i]), need)
                        if not len(rows):
                            continue
                        level, left = np.full(len(slab.vec), caps[i]), rows
                        for j in range(int(caps[i]) - 1, -1, -1):
                            left = slab.agreeing(qb[i], j, need, left)
                            if not len(left):
                                break
                            level[left] = j
                        level = level[rows]
                        seen[i] += np.bincount(level, minlength=levels + 1)
                        near = np.searchsorted(radii, d2[i - lo][rows], side="left")
                        good = np.where(near < len(radii), np.maximum(near, level + first), levels + 1)
                        ripe[i] += np.bincount(good[good <= levels], minlength=levels + 1)
                        enough = np.cumsum(seen[i]) >= most
                        if enough.any():
                            caps[i] = min(caps[i], int(enough.argmax()))
        i, level = np.nonzero(seen + ripe)
        n = len(i)
        columns = [pa.array(np.zeros(n, np.int32)), pa.array(ids[i]), pa.array(level.astype(np.int32)), pa.array(seen[i, level]), pa.array(ripe[i, level]), pa.array([None] * n, pa.list_(pa.int64())), pa.array([None] * n, pa.binary())]
        yield pa.RecordBatch.from_arrays(columns, names=COUNTS)
        if ranked:
            flags = (None, None) if buckets is None else (buckets.low.tolist(), buckets.packed())
            row = [pa.array([1], pa.int32()), *(pa.array([0], t) for t in (pa.int64(), pa.int32(), pa.int64(), pa.int64())), pa.array([flags[0]], pa.list_(pa.int64())), pa.array([flags[1]], pa.binary())]
            yield pa.RecordBatch.from_arrays(row, names=COUNTS)

    return run


COUNTS = ["kind", "query_id", "level", "n", "ripe", "low", "flags"]
COUNTED = "kind int, query_id long, level int, n long, ripe long, low array<long>, flags binary"
ANSWERS = "query_id long, vec_id long, dist2 long, pos long, room long"


def _answer_kernel(shared, c: int, need: int, k: int, step: bool):
    """(query_id, vec_id, dist2, pos, room): of a task's objects the k nearest that qualify in whole levels (pos -1) and, of
    the level that is cut, those up to the position at which this task alone would use up the room. A position by which
    room is used up somewhere, if one is given, saves working out later ones."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, q, qb, whole, cut, room, ranks, *last = shared.value
        last = last[0].copy() if last else np.full(len(ids), FAR)
        ends: list[Ends | None] = [None] * len(ids)
        kept: list[tuple | None] = [None] * len(ids)
        edge: list[tuple | None] = [None] * len(ids)
        for batch in batches:
            for at in range(0, batch.num_rows, SLAB):
                slab, other = Slab(batch.slice(at, SLAB), c), None
                for lo in range(0, len(ids), 256):
                    d2 = squared(slab.x, q[lo : lo + 256])
                    for i in range(lo, min(lo + 256, len(ids))):
                        top = max(int(whole[i]), int(cut[i]))
                        if step and cut[i] >= 0:
                            ends[i] = ranks.ends(qb[i], c, top) if ends[i] is None else ends[i]
                            other = offsets_of(ranks.of(slab.bids)) if other is None else other
                            rows = np.flatnonzero(ends[i].read(*other, need, int(last[i])))
                            inside = slab.agreeing(qb[i], top - 1, need, rows) if top and len(rows) else rows[:0]
                            rest = np.setdiff1d(rows, inside, assume_unique=True)
                            rows = inside
                            if len(rest):
                                pos = ends[i].reached(other[0][:, rest].astype(np.int64) + other[1][:, None], need)
                                edge[i] = _earliest(edge[i], (pos, slab.vec[rest], d2[i - lo][rest]), int(room[i]))
                                if len(edge[i][0]) >= room[i]:
                                    last[i] = min(last[i], edge[i][0].max())
                        else:
                            rows = slab.agreeing(qb[i], top, need) if top >= 0 else ()
                        if len(rows):
                            kept[i] = _nearest(kept[i], (d2[i - lo][rows], slab.vec[rows]), k)
        for i, own in enumerate(ids):
            parts = []
            if kept[i] is not None:
                parts.append((kept[i][1], kept[i][0], np.full(len(kept[i][0]), -1, np.int64)))
            if edge[i] is not None:
                parts.append((edge[i][1], edge[i][2], edge[i][0]))
            if parts:
                vec, dist, pos = (np.concatenate(x) for x in zip(*parts, strict=True))
                columns = [np.full(len(vec), own, np.int64), vec, dist, pos, np.full(len(vec), room[i], np.int64)]
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in columns], names=["query_id", "vec_id", "dist2", "pos", "room"])

    return run


def _used_up(index: VoteIndex, asked: QuerySet, cut: np.ndarray, room: np.ndarray, ranks: Ranks, need: int) -> np.ndarray:
    """Per query a position of the cut's walk by which some of the objects alone use up the room (FAR if they don't): what
    comes later needs no position. They decide about work, never about answers. Queries are dealt out to tasks."""
    spark, c = index.spark, index.params.c
    some = index.objects.select("bids").limit(2 * SLAB).toArrow().column(0).combine_chunks()
    bids, which = matrix(some), np.flatnonzero(cut >= 0)
    if not len(some):
        return np.full(len(cut), FAR)
    shared = spark.sparkContext.broadcast((bids, asked.bids, cut, room, ranks))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bids, qb, cut, room, ranks = shared.value
        other, low = offsets_of(ranks.of(bids))
        for batch in batches:
            at, out = batch.column("id").to_numpy(), []
            for i in at.tolist():
                ends = ranks.ends(qb[i], c, int(cut[i]))
                mine = np.flatnonzero(ends.read(other, low, need, FAR))
                columns = np.ascontiguousarray(other[:, mine])
                least = int(room[i]) + int(ends.read(columns, low, need, 0).sum() if cut[i] else 0)
                few, many = 0, int(max(1, (ends.f - ends.a).max())) + 1  # steps: too few, enough if there are
                edge = FAR
                while len(mine) >= least and many - few > 1:
                    mid = (few + many) // 2
                    hit = ends.read(columns, low, need, mid * STEP + STEP - 1)
                    if hit.sum() >= least:
                        many, edge, columns = mid, mid * STEP + STEP - 1, np.ascontiguousarray(columns[:, hit])
                    else:
                        few = mid
                out.append(edge)
            yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(np.array(out, np.int64))], names=["id", "edge"])

    pieces = max(1, min(len(which) // 32, 4 * spark.sparkContext.defaultParallelism))
    t = spark.createDataFrame(pa.table({"id": pa.array(which)}), "id long").repartition(pieces).mapInArrow(run, "id long, edge long").toArrow()
    out = np.full(len(cut), FAR)
    out[t.column(0).to_numpy()] = t.column(1).to_numpy()
    return out


def _nearest(old: tuple | None, new: tuple, k: int) -> tuple:
    dist, vec = new if old is None else (np.concatenate(x) for x in zip(old, new, strict=True))
    best = np.lexsort((vec, dist))[:k]
    return dist[best], vec[best]


def _earliest(old: tuple | None, new: tuple, room: int) -> tuple:
    """Up to the room-th smallest position, its ties included."""
    pos, vec, dist = new if old is None else (np.concatenate(x) for x in zip(old, new, strict=True))
    if len(pos) > room:
        early = pos <= np.partition(pos, room - 1)[room - 1]
        pos, vec, dist = pos[early], vec[early], dist[early]
    return pos, vec, dist


def knn_scan(index: VoteIndex, queries: DataFrame, rules: Rules) -> DataFrame:
    """The result of knn_windows in two passes over signatures and vectors, which lie side by side: no join, and nothing but
    counts and answers leaves a task.

    The first pass counts, by query and level, the objects that qualify and that are ripe for C1, which says where each query
    stops; it also notes which buckets exist. The second returns the nearest of the levels that count whole and, of the
    level that C2 cuts, those up to the position of the cut. Buckets that lie too far apart for flags are met in joins.
    """
    c, levels, need, extra = index.params.c, index.base.levels, index.params.threshold(rules.criterion), index.params.n_extra
    asked = QuerySet.of(index, queries)
    if not len(asked.ids):
        return top_k(index.spark.createDataFrame([], "query_id long, vec_id long, dist2 long"), rules.k)
    context, step = index.spark.sparkContext, rules.order == "step"
    objects = index.objects.select("vec_id", "bids", "coords")
    shared = context.broadcast((asked.ids, asked.coords, asked.bids))
    counted = materialize(objects.mapInArrow(_count_kernel(shared, c, levels, need, rules.first, rules.k + extra, step), COUNTED), "levels")
    upto, ripe = (_running(counted, n, asked.ids, levels) for n in ("n", "ripe"))
    whole, cut, room = rules.stops(upto, ripe, extra)
    ranks = _ranks(counted, index.base.m) if step and (cut >= 0).any() else None
    joined = step and ranks is None and (cut >= 0).any()
    plan = (asked.ids, asked.coords, asked.bids, whole, cut, room, ranks)
    if ranks is not None and index.params.n * len(asked.ids) > JOINED_PAIRS:
        plan = (*plan, _used_up(index, asked, cut, room, ranks, need))
    plan = context.broadcast(plan)
    kernel = _answer_kernel(plan, c, need, rules.k, step) if not joined else _edge_kernel(plan, c, need)
    found = materialize(objects.mapInArrow(kernel, ANSWERS), "answers")
    kept, edge = found.filter("pos < 0").select("query_id", "vec_id", "dist2"), found.filter("pos >= 0")
    if joined:
        for level in np.unique(cut[cut >= 0]).tolist():
            kept = kept.unionByName(_cut(index, asked.at(cut == level), edge.filter(F.col("pos") == level), level, need, rules.k + extra))
    else:
        place = F.rank().over(Window.partitionBy("query_id").orderBy("pos"))
        kept = kept.unionByName(edge.withColumn("place", place).filter(F.col("place") <= F.col("room")).select("query_id", "vec_id", "dist2"))
    return top_k(kept, rules.k)


def _edge_kernel(shared, c: int, need: int):
    """(query_id, vec_id, dist2, pos, room) of all that qualifies up to a query's last level: pos is the level if that is cut, -1 before it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, q, qb, whole, cut, room, _ = shared.value
        for batch in batches:
            for at in range(0, batch.num_rows, SLAB):
                slab = Slab(batch.slice(at, SLAB), c)
                for i, own in enumerate(ids):
                    top = max(int(whole[i]), int(cut[i]))
                    rows = slab.agreeing(qb[i], top, need) if top >= 0 else ()
                    if len(rows):
                        pos = np.full(len(rows), -1, np.int64)
                        if cut[i] >= 0:
                            before = slab.agreeing(qb[i], top - 1, need, rows) if top else rows[:0]
                            pos[~np.isin(rows, before)] = top
                        d2 = squared(slab.x[rows], q[i : i + 1])[0]
                        columns = [np.full(len(rows), own, np.int64), slab.vec[rows], d2, pos, np.full(len(rows), room[i], np.int64)]
                        yield pa.RecordBatch.from_arrays([pa.array(x) for x in columns], names=["query_id", "vec_id", "dist2", "pos", "room"])

    return run


def _ranks(counted: DataFrame, m: int) -> Ranks | None:
    """The tasks' flags of buckets together; none if they lie too far apart."""
    rows, out = counted.filter("kind = 1").select("low", "flags"), Buckets(m)
    if not rows.filter("flags is null").isEmpty():
        return None
    for low, flags in rows.toLocalIterator():
        if not out.merge(np.array(low, np.int64), bytes(flags)):
            return None
    return out.ranks()


def _running(found: DataFrame, column: str, ids: np.ndarray, levels: int) -> np.ndarray:
    """Running totals (queries, levels + 1) of a count by level: at most that many rows reach the driver."""
    t = found.filter("kind = 0").groupBy("query_id", "level").agg(F.sum(column).alias("n")).toArrow()
    return _totals(t, ids, levels)


def _running_rows(found: DataFrame, column: str, ids: np.ndarray, levels: int) -> np.ndarray:
    """The same of rows by a level column."""
    return _totals(found.filter(F.col(column) <= levels).groupBy("query_id", column).agg(F.count("*").alias("n")).toArrow(), ids, levels)


def _totals(t: pa.Table, ids: np.ndarray, levels: int) -> np.ndarray:
    out, order = np.zeros((len(ids), levels + 1), np.int64), np.argsort(ids)
    at = order[np.searchsorted(ids, t.column(0).to_numpy(), sorter=order)]
    np.add.at(out, (at, t.column(1).to_numpy()), t.column(2).to_numpy())
    return np.cumsum(out, 1)


def ring_steps(index: VoteIndex, asked: QuerySet, radius: int, inner: int) -> DataFrame:
    """(query_id, fn, bid, pos) of the non-empty buckets that a level adds to the one below, pos = step * STEP + fn."""
    low = asked.bids - asked.bids % radius
    fn = np.broadcast_to(np.arange(asked.bids.shape[1]), low.shape)
    stored = index.counts if index.path is not None else bucket_counts(index.postings_in(fn.ravel(), low.ravel(), (low + radius - 1).ravel()))
    d = stored.select("fn", "bid", level_bid(F.col("bid"), radius).alias("lbid")).join(asked.buckets(index.spark, radius, inner), ["fn", "lbid"])
    if inner:
        d = d.filter(level_bid(F.col("bid"), inner) != F.col("ibid"))
    d = d.withColumn("left", F.col("bid") < F.col("h")).withColumn("gap", F.abs(F.col("bid") - F.col("h")))
    r = F.row_number().over(Window.partitionBy("query_id", "fn", "left").orderBy("gap"))
    whole = Window.partitionBy("query_id", "fn")
    d = d.withColumn("r", r).withColumn("nl", F.count_if("left").over(whole)).withColumn("n", F.count("*").over(whole))
    other = F.when(F.col("left"), F.least(F.col("r") - 1, F.col("n") - F.col("nl"))).otherwise(F.least("r", "nl"))
    step = F.when(F.col("gap") == 0, 1).otherwise(F.col("r") + other)
    return d.select("query_id", "fn", "bid", (step * STEP + F.col("fn")).alias("pos"))


def _reached(placed: DataFrame, need: int, most: int) -> DataFrame:
    """Of rows (query_id, vec_id, pos, room, ...) the objects whose need-th smallest position comes within the room left,
    ties of the last position included."""
    own = placed.groupBy("query_id", "vec_id").agg(F.array_sort(F.collect_list("pos")).alias("at"), F.first("room").alias("room"), F.first("need").alias("need"))
    own = own.select("query_id", "vec_id", "room", F.get("at", (F.col("need") - 1).cast("int")).alias("pos")).filter("pos is not null")
    rank = F.rank().over(Window.partitionBy("query_id").orderBy("pos"))
    return own.withColumn("place", rank).filter(F.col("place") <= most).filter("place <= room").select("query_id", "vec_id")


def _cut(index: VoteIndex, asked: QuerySet, edge: DataFrame, level: int, need: int, most: int) -> DataFrame:
    """Of the objects that qualify in the level of the cut, those up to the position where room is used up, ties included.

    Only these objects are signed again; votes from below the level count as position 0."""
    radius, inner = index.params.c**level, index.params.c ** (level - 1) if level else 0
    ids = edge.select("vec_id").distinct()
    rows = postings_of(sign(index.vectors.join(ids, "vec_id", "left_semi"), index.base))
    pairs = edge.select("query_id", "vec_id", "room").join(rows, "vec_id").withColumn("lbid", level_bid(F.col("bid"), radius))
    pairs = pairs.join(asked.buckets(index.spark, radius, inner).select("query_id", "fn", "lbid"), ["query_id", "fn", "lbid"])
    placed = pairs.join(ring_steps(index, asked, radius, inner), ["query_id", "fn", "bid"], "left")
    placed = placed.select("query_id", "vec_id", "room", F.coalesce("pos", F.lit(0).cast("long")).alias("pos"), F.lit(need).alias("need"))
    return edge.select("query_id", "vec_id", "dist2").join(_reached(placed, need, most), ["query_id", "vec_id"])


def knn_levels(index: VoteIndex, queries: DataFrame, rules: Rules) -> tuple[DataFrame, DataFrame]:
    """Level by level over postings, of a stored index from the zones alone that hold what the wider radius adds.

    One round per level for all unfinished queries: C1 on entry, then votes are added up over
    the added buckets, and new qualifiers get their distance from the zones that hold their
    vectors. In 'step' order the level in which C2 strikes is cut by positions. What the driver
    sees are counts per query and the ids of candidates, at most k + n_extra per query
    besides ties. Returns (result, trace of levels).
    """
    spark, c, need, extra = index.spark, index.params.c, index.params.threshold(rules.criterion), index.params.n_extra
    asked, levels = QuerySet.of(index, queries), index.base.levels
    n, most = len(asked.ids), rules.k + extra
    live, have = np.ones(n, bool), np.zeros(n, np.int64)
    ripe = np.zeros((n, levels + 3), np.int64)
    stop, at = np.full(n, "exhausted", object), np.full(n, levels)
    votes, kept, old = None, [], []

    def finish(which: np.ndarray, why: str, level: int) -> None:
        which = which & live
        stop[which], at[which] = why, level
        live[which] = False

    def per_query(frame: DataFrame) -> np.ndarray:
        t = frame.groupBy("query_id").agg(F.count("*").alias("n")).toArrow()
        out, order = np.zeros(n, np.int64), np.argsort(asked.ids)
        out[order[np.searchsorted(asked.ids, t.column(0).to_numpy(), sorter=order)]] = t.column(1).to_numpy()
        return out

    for j in range(levels + 1):
        radius, inner = c**j, c ** (j - 1) if j else 0
        if rules.c1 == "start" and j:
            finish(ripe[:, : j + 1].sum(1) >= rules.k, "C1", j)
        if not live.any():
            break
        open_set = asked.at(live)
        added = met(index, open_set, radius, inner).groupBy("query_id", "vec_id").agg(F.count("*").alias("new")).select("query_id", "vec_id", F.lit(0).cast("long").alias("before"), "new")
        if votes is not None:
            ids = bounded(spark.createDataFrame(pa.table({"query_id": pa.array(open_set.ids)}), "query_id long"), len(open_set.ids), 16)[0]
            carried = votes.join(ids, "query_id", "left_semi").select("query_id", "vec_id", (F.col("before") + F.col("new")).alias("before"), F.lit(0).cast("long").alias("new"))
            added = carried.unionByName(added).groupBy("query_id", "vec_id").agg(F.sum("before").alias("before"), F.sum("new").alias("new"))
        if votes is not None:
            old.append(votes)
        votes = materialize(added, "votes")
        hits = votes.filter((F.col("before") < need) & (F.col("before") + F.col("new") >= need))
        fresh = per_query(hits)
        full = live & (have + fresh >= most)
        if fresh.any():
            pairs = hits.select("query_id", "vec_id")
            if rules.order == "step" and full.any():
                pairs = _cut_by_postings(index, asked.at(full), most - have[full], hits, pairs, radius, inner, need, most)
            pairs = materialize(pairs, "qualified")
            near = _distances(index, asked, pairs)
            good = F.lit(levels + 2)
            for level in reversed(range(levels + 2)):
                good = F.when(F.col("dist2") <= F.lit(float(c) ** (2 * (level + 1))), level).otherwise(good)
            near = materialize(near.withColumn("ripe", F.greatest(good, F.lit(j + rules.first)).cast("int")), "candidates")
            kept.append(near)
            old.append(pairs)
            ripe += np.diff(_running_rows(near, "ripe", asked.ids, levels + 2), axis=1, prepend=0)
            have += fresh
        finish(full, "C2", j)
        if rules.c1 == "end":
            finish(ripe[:, : j + 1].sum(1) >= rules.k, "C1", j)
    discard(*old)
    trace = spark.createDataFrame(pa.table({"query_id": pa.array(asked.ids), "stop": pa.array(stop.tolist(), pa.string()), "level": pa.array(at.astype(np.int32))}), "query_id long, stop string, level int")
    found = spark.createDataFrame([], "query_id long, vec_id long, dist2 long")
    for part in kept:
        found = found.unionByName(part.select("query_id", "vec_id", "dist2"))
    return top_k(found, rules.k), trace


def _cut_by_postings(index: VoteIndex, asked: QuerySet, room: np.ndarray, hits: DataFrame, pairs: DataFrame, radius: int, inner: int, need: int, most: int) -> DataFrame:
    """pairs without those of the cut queries that qualify after the room is used up, from the postings that the level adds."""
    spark = index.spark
    rooms = bounded(spark.createDataFrame(pa.table({"query_id": pa.array(asked.ids), "room": pa.array(room)}), "query_id long, room long"), len(asked.ids), 24)[0]
    cutting = hits.join(rooms, "query_id").select("query_id", "vec_id", "room", (F.lit(need) - F.col("before")).alias("need"))
    at = met(index, asked, radius, inner).join(ring_steps(index, asked, radius, inner), ["query_id", "fn", "bid"])
    placed = at.select("query_id", "vec_id", "pos").join(cutting, ["query_id", "vec_id"])
    return pairs.join(rooms, "query_id", "left_anti").unionByName(_reached(placed, need, most))


def _distances(index: VoteIndex, asked: QuerySet, pairs: DataFrame) -> DataFrame:
    """(query_id, vec_id, dist2); vectors come from the zones that hold the candidates' ids."""
    vectors = index.vectors
    if index.path is not None:
        vectors = index.vectors_in(pairs.select("vec_id").distinct().toArrow().column(0).to_numpy())
    rows = pairs.join(vectors, "vec_id").join(asked.coordinates(index.spark), "query_id")
    return rows.select("query_id", "vec_id", dist2(F.col("coords"), F.col("q")).alias("dist2"))


def plan_layout(n: int, d: int, m: int, touched_share: float, queries: int) -> str:
    """Which layout reads least: 'postings' (about 5 bytes an entry, the touched share once per query), 'signatures' (4m
    bytes an object) or 'linear' (4d bytes an object); the latter two amortise one pass over all queries."""
    cost = {"postings": n * m * 5 * min(1.0, touched_share * queries), "signatures": n * 4 * m, "linear": n * 4 * d}
    return min(cost, key=lambda x: cost[x])


def touched_share(index: VoteIndex, queries: DataFrame, rules: Rules, sample: int = 512, asked: int = 16) -> float:
    """Share of the postings that one query reads, estimated from a bounded sample of objects and queries: it decides
    about cost, never about answers."""
    rows = index.objects.select("bids").limit(sample).toArrow().column(0).combine_chunks()
    q = QuerySet.of(index, queries.limit(asked))
    if not len(rows) or not len(q.ids):
        return 1.0
    bids, need, c, levels = matrix(rows), index.params.threshold(rules.criterion), index.params.c, index.base.levels
    least = max(1, round((rules.k + index.params.n_extra) * len(bids) / max(1, index.params.n)))
    by_level = [np.floor_divide(bids, c**j) for j in range(levels + 1)]
    shares = []
    for own in q.bids:
        mine = [np.floor_divide(own, c**j) for j in range(levels + 1)]
        stop = int(min(levels, np.partition(first_levels(by_level, mine, need, levels), least - 1)[least - 1]))
        shares.append(float((by_level[stop] == mine[stop]).mean()))
    return float(np.mean(shares))


def knn(index: VoteIndex, queries: DataFrame, rules: Rules, layout: str = "auto") -> DataFrame:
    """query_id, rank, vec_id, dist2, dist by the layout asked for: arrays, signatures, postings or windows, which give the
    same answers, or linear, which gives the exact ones. auto: arrays if the base fits into its bound, else, of a stored
    index, postings or signatures, whichever reads less."""
    from nnvote.operators import arrays  # it uses the rules above

    if layout == "auto":
        layout = "signatures"
        if arrays.fits(index):
            layout = "arrays"
        elif index.path is not None:
            share = touched_share(index, queries, rules)
            layout = plan_layout(index.params.n, 1 << 40, index.params.m, share, queries.count())
    if layout == "arrays":
        return arrays.answers_of(arrays.walk_arrays(index, queries, [rules])).drop("rule")
    if layout == "windows":
        return knn_windows(index, queries, rules)[0]
    if layout == "postings" and index.params.n * (asked := queries.count()) > JOINED_PAIRS:
        # many pairs are counted whole, as count_votes does, where no posting is written that a level could read or where
        # the queries together would read more of them than the signatures beside them
        if index.path is None or plan_layout(index.params.n, 1 << 40, index.params.m, touched_share(index, queries, rules), asked) != "postings":
            layout = "signatures"
    if layout == "postings":
        return knn_levels(index, queries, rules)[0]
    if layout == "signatures":
        return knn_scan(index, queries, rules)
    if layout == "linear":
        return knn_exact_scan(index.vectors, queries, rules.k)
    raise ValueError(f"layout {layout!r}")
