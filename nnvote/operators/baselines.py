"""The methods vote search is compared with: concatenated-hash tables, bit-interleaved ordered keys, rank aggregation."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from nnvote.functions.hashing import BITS, SIGNED, FunctionBase, check_headroom, dot, matrix, sign
from nnvote.operators.exact import collect_queries, squared, top_k
from nnvote.operators.search import with_distance
from nnvote.plans.broadcasts import bounded, stated
from nnvote.sources.storage import materialize, scratch


def compound_base(d: int, k: int, tables: int, t: int, w: float, radius: float = 1.0, seed: int = 0) -> FunctionBase:
    """k * tables functions for objects divided by radius: the bucket is radius times as wide."""
    rng = np.random.default_rng(seed)
    width = round(w * radius * (1 << BITS))
    a = np.rint(rng.standard_normal((k * tables, d)) * (1 << BITS)).astype(np.int64)
    b = np.floor(rng.random(k * tables) * width).astype(np.int64)
    check_headroom(t, d, int(np.abs(a).max(initial=1)), int(b.max(initial=0)))
    return FunctionBase(a, b, width, 2, 0, seed)


@dataclass(frozen=True)
class StaticTables:
    """`tables` hash tables keyed by k concatenated functions, for each of the radii (a rung each).

    All rungs share the projections; buckets are w * radius wide and offsets lie evenly in a bucket, so one projection of
    an object gives its keys for every radius. keys holds them as written, if they are.
    """

    vectors: DataFrame | None
    a: np.ndarray
    u: np.ndarray
    k: int
    tables: int
    c: int
    radii: tuple[float, ...]
    widths: tuple[int, ...]
    keys: DataFrame | None = None

    @classmethod
    def build(cls, vectors: DataFrame | None, d: int, k: int, tables: int, t: int, c: int = 2, w: float = 4.0, radii: tuple[float, ...] = (1.0,), seed: int = 0) -> StaticTables:
        rng, offsets = np.random.default_rng(seed), np.random.default_rng([seed, 1])
        a = np.rint(rng.standard_normal((k * tables, d)) * (1 << BITS)).astype(np.int64)
        widths = tuple(round(w * r * (1 << BITS)) for r in radii)
        check_headroom(t, d, int(np.abs(a).max(initial=1)), max(widths))
        return cls(vectors, a, offsets.random(k * tables), k, tables, c, tuple(radii), widths)

    def keys_of(self, vecs: DataFrame, probes: int = 0) -> DataFrame:
        """(vec_id, rung, tab, key): the whole key is kept, as 64-bit numbers, so that only equal keys meet. probes=1 adds
        the keys one step off in one function."""
        a, u, k, tables, widths = self.a.T.astype(np.float64), self.u, self.k, self.tables, self.widths
        moves = np.zeros((1, k), np.int64)
        if probes:
            moves = np.concatenate([moves, np.eye(k, dtype=np.int64), -np.eye(k, dtype=np.int64)])

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                if not batch.num_rows:
                    continue
                ids, x = batch.column("vec_id").to_numpy(), matrix(batch.column("coords")).astype(np.float64) @ a
                for rung, width in enumerate(widths):
                    g = np.floor((x + np.floor(u * width)) / width).astype("<i8").reshape(len(ids), tables, 1, k) + moves
                    n = tables * len(moves)
                    keys = pa.Array.from_buffers(pa.binary(8 * k), len(ids) * n, [None, pa.py_buffer(np.ascontiguousarray(g).tobytes())]).cast(pa.binary())
                    columns = [pa.array(np.repeat(ids, n)), pa.array(np.full(len(ids) * n, rung, np.int32)), pa.array(np.tile(np.repeat(np.arange(tables, dtype=np.int32), len(moves)), len(ids))), keys]
                    yield pa.RecordBatch.from_arrays(columns, names=["vec_id", "rung", "tab", "key"])

        return vecs.select("vec_id", F.col("coords").cast("array<bigint>").alias("coords")).mapInArrow(run, "vec_id long, rung int, tab int, key binary")

    def written(self) -> StaticTables:
        """The same with the objects' keys written once, for any number of searches."""
        return replace(self, keys=materialize(self.keys_of(self.vectors), "table-keys"))

    def colliding(self, queries: DataFrame, probes: int = 0) -> DataFrame:
        """(query_id, vec_id, rung, tab): every collision."""
        queries, n = stated(queries)
        q = self.keys_of(queries.select(F.col("query_id").alias("vec_id"), "coords"), probes).withColumnRenamed("vec_id", "query_id")
        q, _ = bounded(q, n * self.tables * len(self.radii) * (1 + 2 * self.k * probes), 8 * self.k + 32)
        own = self.keys if self.keys is not None else self.keys_of(self.vectors)
        return own.join(q, ["rung", "tab", "key"]).select("query_id", "vec_id", "rung", "tab")

    def checked(self, queries: DataFrame, budget: int | None = None, probes: int = 0) -> DataFrame:
        """(query_id, vec_id, rung, dist2) of the first `budget` (3 per table) different objects met on each rung, by table, then id."""
        met = self.colliding(queries, probes).groupBy("query_id", "rung", "vec_id").agg(F.min("tab").alias("tab"))
        place = F.row_number().over(Window.partitionBy("query_id", "rung").orderBy("tab", "vec_id"))
        first = met.withColumn("place", place).filter(F.col("place") <= (budget or 3 * self.tables)).select("query_id", "rung", "vec_id")
        return with_distance(self.vectors, queries, first).select("query_id", "vec_id", "rung", "dist2")

    def decide(self, queries: DataFrame) -> DataFrame:
        """query_id, answer, vec_id, dist2 for the first radius: the nearest checked object if it lies within c times it."""
        near = self.checked(queries).filter((F.col("rung") == 0) & (F.col("dist2") <= (self.c * self.radii[0]) ** 2))
        best = near.groupBy("query_id").agg(F.min(F.struct("dist2", "vec_id")).alias("b"))
        out = queries.select("query_id").join(best, "query_id", "left")
        return out.select("query_id", F.when(F.col("b").isNotNull(), "YES").otherwise("NO").alias("answer"), F.col("b.vec_id").alias("vec_id"), F.col("b.dist2").alias("dist2"))

    def knn(self, queries: DataFrame, k: int, probes: int = 0) -> DataFrame:
        """One heuristic radius for all queries: the k nearest of the checked objects, however far they are."""
        return top_k(self.checked(queries, 3 * self.tables + k - 1, probes).filter("rung = 0").select("query_id", "vec_id", "dist2"), k)

    def ladder(self, queries: DataFrame, k: int) -> DataFrame:
        """Radii ascending: a query is answered by the first rung whose checked objects hold k within c times its radius;
        queries that none answers get the checked objects of the last.

        Rungs are searched in turn, each for the queries that are still open and over the keys of that rung alone, so no
        collision is counted on a rung that its query doesn't ask for."""
        spark, budget, last = self.vectors.sparkSession, 3 * self.tables + k - 1, len(self.radii) - 1
        ids, coords = collect_queries(queries)
        found, waiting = [], np.ones(len(ids), bool)
        for rung, radius in enumerate(self.radii):
            if not waiting.any():
                break
            still, x = ids[waiting], coords[waiting]
            lists = pa.ListArray.from_arrays(pa.array(np.arange(0, x.size + 1, x.shape[1]), pa.int32()), pa.array(x.ravel()))
            asked = spark.createDataFrame(pa.table({"query_id": pa.array(still), "coords": lists}), "query_id long, coords array<long>")
            own = self._first(rung, asked, x, still, budget)
            answered = still
            if rung < last:
                near = own.filter(F.col("dist2") <= float((self.c * radius) ** 2)).groupBy("query_id").agg(F.count("*").alias("n"))
                answered = near.filter(F.col("n") >= k).select("query_id").toArrow().column(0).to_numpy()
            if len(answered):
                at = bounded(spark.createDataFrame(pa.table({"query_id": pa.array(answered)}), "query_id long"), len(answered), 16)[0]
                found.append(own.join(at, "query_id", "left_semi"))
                waiting &= ~np.isin(ids, answered)
        out = spark.createDataFrame([], "query_id long, vec_id long, dist2 long")
        for part in found:
            out = out.unionByName(part)
        return top_k(out, k)

    def _first(self, rung: int, asked: DataFrame, coords: np.ndarray, ids: np.ndarray, budget: int) -> DataFrame:
        """(query_id, vec_id, dist2) of the first `budget` objects that meet each query on the rung, by table, then id: a
        task keeps as many of its own."""
        width, k, tables = self.widths[rung], self.k, self.tables
        a, u = self.a.T.astype(np.float64), self.u
        hashed = lambda x: np.floor((x.astype(np.float64) @ a + np.floor(u * width)) / width).astype(np.int64).reshape(len(x), tables, k)
        shared = asked.sparkSession.sparkContext.broadcast((ids, coords, [[r.tobytes() for r in row] for row in hashed(coords)]))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            ids, q, keys = shared.value
            open_at = [{} for _ in range(tables)]
            for i, row in enumerate(keys):
                for tab, key in enumerate(row):
                    open_at[tab].setdefault(key, []).append(i)
            best: list[tuple | None] = [None] * len(ids)
            for batch in batches:
                for at in range(0, batch.num_rows, 2048):
                    part = batch.slice(at, 2048)
                    vec, x = part.column("vec_id").to_numpy(), matrix(part.column("coords"))
                    g, first = hashed(x), {}
                    for tab in range(tables):
                        groups: dict[bytes, list[int]] = {}
                        for j, row in enumerate(g[:, tab]):
                            if (key := row.tobytes()) in open_at[tab]:
                                groups.setdefault(key, []).append(j)
                        for key, rows in groups.items():
                            for i in open_at[tab][key]:
                                table = first.get(i)
                                if table is None:
                                    table = first[i] = np.full(len(vec), tables, np.int32)
                                table[rows] = np.minimum(table[rows], tab)
                    for i, table in first.items():
                        met = np.flatnonzero(table < tables)
                        met = met[np.lexsort((vec[met], table[met]))[:budget]]
                        new = table[met], vec[met], squared(x[met], q[i : i + 1])[0]
                        old = new if best[i] is None else tuple(np.concatenate(z) for z in zip(best[i], new, strict=True))
                        keep = np.lexsort((old[1], old[0]))[:budget]
                        best[i] = tuple(z[keep] for z in old)
            for i, own in enumerate(best):
                if own is not None:
                    columns = [np.full(len(own[0]), ids[i]), own[1], own[2], own[0].astype(np.int32)]
                    yield pa.RecordBatch.from_arrays([pa.array(z) for z in columns], names=["query_id", "vec_id", "dist2", "tab"])

        rows = self.vectors.select("vec_id", F.col("coords").cast("array<bigint>").alias("coords")).mapInArrow(run, "query_id long, vec_id long, dist2 long, tab int")
        place = F.row_number().over(Window.partitionBy("query_id").orderBy("tab", "vec_id"))
        return materialize(rows.withColumn("place", place).filter(F.col("place") <= budget).select("query_id", "vec_id", "dist2"), "rung")


def packed_keys(g: np.ndarray, bits: int) -> np.ndarray:
    """Interleaved keys (rows, bytes) of compound hashes (rows, k): bits from the highest on, function by function within a bit."""
    kind = np.uint32 if bits <= 32 else np.int64
    planes = (g.astype(kind)[:, None, :] >> np.arange(bits - 1, -1, -1, dtype=kind)[None, :, None]) & kind(1)
    return np.packbits(planes.reshape(len(g), -1).astype(np.uint8), axis=1)


#: Leading zero bits of a byte.
LEADING = np.array([8 - int(b).bit_length() for b in range(256)], np.int64)


def common_prefix(keys: np.ndarray, q: np.ndarray, length: int) -> np.ndarray:
    """Length in bits of the longest common prefix of each key (rows, bytes) with q."""
    x = keys ^ q
    first = (x != 0).argmax(1)
    byte = x[np.arange(len(x)), first]
    return np.where(byte == 0, length, np.minimum(8 * first + LEADING[byte], length))


ENTRIES = "query_id long, vec_id long, tree int, llcp int"


@dataclass(frozen=True)
class ZForest:
    """Ordered keys of interleaved bits, one tree per compound function; one tree is the plain Z-tree.

    shift makes every bucket number of coordinates up to t non-negative, bits is how many binary
    digits they need then. Keys are bit strings, which order like the interleaved numbers;
    stored, they are packed bytes behind the number of their tree.
    """

    vectors: DataFrame | None
    base: FunctionBase
    k: int
    trees: int
    shift: int
    bits: int
    w: float
    path: str | None = None

    @classmethod
    def build(cls, vectors: DataFrame | None, d: int, k: int, trees: int, t: int, w: float = 4.0, seed: int = 0) -> ZForest:
        base = compound_base(d, k, trees, t, w, 1.0, seed)
        bound = int(np.abs(base.a).sum(1).max()) * t // base.width + 2
        return cls(vectors, base, k, trees, bound, (2 * bound).bit_length(), w)

    def points(self, vecs: DataFrame) -> DataFrame:
        """(vec_id, tree, g): non-negative compound hashes."""
        cut = F.transform(F.sequence(F.lit(0), F.lit(self.trees - 1)), lambda i: F.transform(F.slice("bids", i * self.k + 1, self.k), lambda x: x + self.shift))
        return sign(vecs, self.base).select("vec_id", F.posexplode(cut).alias("tree", "g"))

    def zvalue(self, g: Column) -> Column:
        """Bits of g from the highest on, function by function within a bit."""
        digits = F.transform(g, lambda x: F.lpad(F.bin(x), self.bits, "0"))
        by_bit = F.transform(F.sequence(F.lit(1), F.lit(self.bits)), lambda i: F.concat_ws("", F.transform(digits, lambda s: F.substr(s, i, F.lit(1)))))
        return F.concat_ws("", by_bit)

    def entries(self) -> DataFrame:
        """(tree, z, vec_id) with z as a string of binary digits."""
        return self.points(self.vectors).select("tree", self.zvalue(F.col("g")).alias("z"), "vec_id")

    def tree_keys(self, x: np.ndarray) -> Iterator[np.ndarray]:
        """Packed keys (rows, bytes), tree by tree."""
        wide = x.astype(np.float64)
        for tree in range(self.trees):
            own = slice(tree * self.k, (tree + 1) * self.k)
            h = wide @ self.base.a[own].T.astype(np.float64) + self.base.b[own]
            yield packed_keys(np.floor(h / self.base.width).astype(np.int64) + self.shift, self.bits)

    def save(self, path: str, parts: int = 8) -> ZForest:
        """Write runs of (tree, key) as zones, and the zone map."""
        me = replace(self, vectors=None)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                if batch.num_rows:
                    ids, x = batch.column("vec_id"), matrix(batch.column("coords"))
                    for tree, keys in enumerate(me.tree_keys(x)):
                        whole = np.concatenate([np.full((len(keys), 1), tree, ">u4").view(np.uint8).reshape(len(keys), 4), keys], axis=1)
                        yield pa.RecordBatch.from_arrays([ids, pa.array([r.tobytes() for r in whole], pa.binary())], names=["vec_id", "key"])

        vectors, n = self.vectors.select("vec_id", F.col("coords").cast("array<bigint>").alias("coords")), self.vectors.count()
        # a task holds the entries of one tree; where a zone is less than a tree, rows are dealt out
        if parts <= self.trees and n <= TREE_ENTRIES:
            ranged = self._gathered(vectors, parts)
        else:
            ranged = vectors.mapInArrow(run, "vec_id long, key binary").repartitionByRange(parts, "key", "vec_id").withColumn("zone", F.spark_partition_id())
        ranged.sortWithinPartitions("zone", "key", "vec_id").write.mode("overwrite").partitionBy("zone").parquet(f"{path}/entries")
        stored = self.vectors.sparkSession.read.parquet(f"{path}/entries")
        stored.groupBy("zone").agg(F.min("key").alias("low"), F.max("key").alias("high"), F.count("*").alias("n")).coalesce(1).write.mode("overwrite").parquet(f"{path}/zones")
        return replace(self, path=path)

    def _gathered(self, vectors: DataFrame, parts: int) -> DataFrame:
        """(vec_id, key, zone) in zones of whole trees. A task's keys travel as one array for each tree instead of a row for
        each entry, and a tree is sorted at once."""
        me, width = replace(self, vectors=None), 4 + -(-self.bits * self.k // 8)

        def packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for at in range(0, batch.num_rows, SIGNED):
                    part = batch.slice(at, SIGNED)
                    ids = part.column("vec_id").to_numpy().astype("<i8").tobytes()
                    keys = [k.tobytes() for k in me.tree_keys(matrix(part.column("coords")))]
                    trees = np.arange(me.trees)
                    packs = [pa.array((trees * parts // me.trees).astype(np.int32)), pa.array(trees.astype(np.int32)), pa.array(keys, pa.binary()), pa.array([ids] * me.trees, pa.binary())]
                    yield pa.RecordBatch.from_arrays(packs, names=["part", "tree", "keys", "ids"])

        def together(t: pa.Table) -> pa.Table:
            ids, keys = (np.frombuffer(b"".join(t.column(c).to_pylist()), k) for c, k in (("ids", "<i8"), ("keys", np.uint8)))
            by_id = np.argsort(ids, kind="stable")
            keys, ids = _sorted_run(keys.reshape(len(ids), -1)[by_id], ids[by_id])
            whole = np.empty((len(ids), width), np.uint8)
            whole[:, :4] = np.frombuffer(t.column("tree")[0].as_py().to_bytes(4, "big"), np.uint8)
            whole[:, 4:] = keys
            fixed = pa.Array.from_buffers(pa.binary(width), len(ids), [None, pa.py_buffer(whole.tobytes())]).cast(pa.binary())
            return pa.table({"vec_id": pa.array(ids, pa.int64()), "key": fixed, "zone": pa.array(np.full(len(ids), t.column("part")[0].as_py(), np.int32))})

        rows = vectors.mapInArrow(packed, "part int, tree int, keys binary, ids binary")
        return rows.groupBy("part", "tree").applyInArrow(together, "vec_id long, key binary, zone int")

    def _found(self, queries: DataFrame, budget: int) -> DataFrame:
        """ENTRIES rows of the queries: all entries that share as long a prefix with one as its `budget` best do.

        A first pass counts entries by prefix length, which says how long that prefix is; a second sends what has it."""
        ids, x = collect_queries(queries)
        spark, me = self.vectors.sparkSession, replace(self, vectors=None)
        asked = [keys for keys in self.tree_keys(x)] if len(ids) else []
        if self.path is not None:
            rows, read = self._stored(spark, asked, budget).select("vec_id", "key"), _entry_runs
        else:
            rows, read = self.vectors.select("vec_id", F.col("coords").cast("array<bigint>").alias("coords")), _vector_runs
        shared = spark.sparkContext.broadcast((me, ids, asked, budget, None))
        least = np.zeros((len(ids), self.bits * self.k + 1), np.int64)
        for r in materialize(rows.mapInArrow(_count_entries(shared, read), "counts binary"), "prefixes").toLocalIterator():
            least += np.frombuffer(bytes(r.counts), np.int32).reshape(least.shape)
        shared = spark.sparkContext.broadcast((me, ids, asked, budget, prefix_needed(least, budget)))
        return rows.mapInArrow(_send_entries(shared, read), ENTRIES)

    def _stored(self, spark, asked: list[np.ndarray], budget: int) -> DataFrame:
        """The zones around each query's place in each tree: as far as `budget` entries reach on either side, and as far as
        the longest prefix reaches that this many entries are known to share."""
        z = spark.read.parquet(f"{self.path}/zones").orderBy("low").toArrow()
        low, high, n, zone = (z.column(c).to_pylist() for c in ("low", "high", "n", "zone"))
        from bisect import bisect_left, bisect_right

        wanted: set[int] = set()
        for tree, keys in enumerate(asked):
            head = tree.to_bytes(4, "big")
            for q in keys:
                key = head + q.tobytes()
                at = min(bisect_left(high, key), len(zone) - 1)
                lo = hi = at
                for step in (-1, 1):
                    i, have = at + step, 0
                    while 0 <= i < len(zone) and have < budget:
                        have += n[i]
                        lo, hi = min(lo, i), max(hi, i)
                        i += step
                # entries between the outer borders number `budget` at least: what they all share bounds the prefix asked for
                ends = [k for k in (low[lo], high[hi]) if k[:4] == head]
                share = min((int(common_prefix(np.frombuffer(k[4:], np.uint8)[None], q, self.bits * self.k)[0]) for k in ends), default=0) if len(ends) == 2 else 0
                bits = np.unpackbits(q)
                bits[share:] = 0
                first = bisect_left(high, head + np.packbits(bits).tobytes())
                bits[share:] = 1
                last = bisect_right(low, head + np.packbits(bits).tobytes())
                wanted.update(range(min(lo, first), max(hi + 1, last)))
        return spark.read.parquet(f"{self.path}/entries").filter(F.col("zone").isin([zone[i] for i in sorted(wanted)]))

    def visited(self, queries: DataFrame, k: int, budget: int, distance_rule: bool = True) -> DataFrame:
        """(query_id, vec_id, llcp, dist2, place): entries by falling prefix length (ties: tree, id) until `budget` entries
        are read or, with the rule, until k of those read lie within the cell size that the current prefix stands for."""
        place = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("llcp"), "tree", "vec_id"))
        first = self._found(queries, budget).withColumn("place", place).filter(F.col("place") <= budget)
        read = with_distance(self.vectors, queries, first)
        return self.stopped(materialize(read, "entries"), {k: budget}).drop("k") if distance_rule else read

    def stopped(self, read: DataFrame, budgets: dict[int, int]) -> DataFrame:
        """For each k and its budget, what of the entries read comes before k of them lie within the current cell."""
        ks = F.broadcast(read.sparkSession.createDataFrame(list(budgets.items()), "k int, budget int"))
        rows = read.crossJoin(ks).filter(F.col("place") <= F.col("budget")).drop("budget")
        cell = self.bits + 1 - F.ceil(F.log2(F.greatest(F.sqrt(F.col("dist2").cast("double")), F.lit(1.0)) / self.w))
        ripe = F.least(F.col("llcp"), self.k * cell + self.k - 1)
        nth = F.row_number().over(Window.partitionBy("k", "query_id").orderBy(F.desc("ripe")))
        # an object met in several trees is one answer: its longest prefix counts
        own = rows.groupBy("k", "query_id", "vec_id").agg(F.max("llcp").alias("llcp"), F.first("dist2").alias("dist2"))
        stop = own.withColumn("ripe", ripe).withColumn("nth", nth).filter(F.col("nth") == F.col("k")).select("k", "query_id", F.col("ripe").alias("stop"))
        return rows.join(stop, ["k", "query_id"], "left").filter(F.col("stop").isNull() | (F.col("llcp") >= F.col("stop"))).drop("stop")

    def knn(self, queries: DataFrame, k: int, budget: int, distance_rule: bool = True) -> DataFrame:
        """Queries are searched in blocks, so that the entries of one block at a time are held on disk."""
        n = queries.count()
        blocks = max(1, -(-n * budget // BLOCK_ENTRIES))
        out = None
        for i in range(blocks):
            own = queries if blocks == 1 else queries.filter(F.pmod(F.xxhash64("query_id"), F.lit(blocks)) == i)
            with scratch() as kept:
                seen = self.visited(own, k, budget, distance_rule).select("query_id", "vec_id", "dist2").distinct()
                kept.append(part := materialize(top_k(seen, k), "nearest"))
            out = part if out is None else out.unionByName(part)
        return out


#: Entries of a tree that one task may hold.
TREE_ENTRIES = 4_000_000
#: Entries that the queries of one block may read; pairs of entries and queries that a task compares at once.
BLOCK_ENTRIES, COMPARED = 4_000_000, 1 << 17


def prefix_needed(counts: np.ndarray, budget: int) -> np.ndarray:
    """Per query, from entries by prefix length, the longest prefix that `budget` entries share (0 if there are fewer)."""
    upto = np.cumsum(counts[:, ::-1], 1)[:, ::-1]
    return np.maximum((upto >= budget).sum(1) - 1, 0)


def prefix_runs(text: np.ndarray, q: np.ndarray, share: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Per query key (rows, bytes) the run of sorted keys that share its first `share` bits."""
    bits = np.unpackbits(q, axis=1)
    inside = np.arange(bits.shape[1]) < share[:, None]
    ends = (np.packbits(np.where(inside, bits, x), axis=1).view(f"S{q.shape[1]}").ravel() for x in (0, 1))
    return np.searchsorted(text, next(ends), "left"), np.searchsorted(text, next(ends), "right")


def _pairs(keys: np.ndarray, q: np.ndarray, share: np.ndarray, length: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(query, entry, prefix length) of the sorted keys that share `share` bits with each query, some queries at a time."""
    text = np.ascontiguousarray(keys).view(f"S{keys.shape[1]}").ravel()
    lo, hi = prefix_runs(text, q, share)
    block = np.cumsum(hi - lo) // COMPARED
    for i in np.split(np.arange(len(q)), np.flatnonzero(np.diff(block)) + 1):
        sizes = hi[i] - lo[i]
        query = np.repeat(i, sizes)
        entry = np.arange(len(query)) + np.repeat(lo[i] - np.cumsum(sizes) + sizes, sizes)
        if len(query):
            yield query, entry, common_prefix(keys[entry], q[query], length)


def _sorted_run(keys: np.ndarray, vec: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    order = np.argsort(np.ascontiguousarray(keys).view(f"S{keys.shape[1]}").ravel(), kind="stable")
    return keys[order], vec[order]


def _vector_runs(forest: ZForest, batch: pa.RecordBatch) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(tree, sorted keys, ids) of a batch of vectors."""
    vec, x = batch.column("vec_id").to_numpy(), matrix(batch.column("coords"))
    for tree, keys in enumerate(forest.tree_keys(x)):
        yield tree, *_sorted_run(keys, vec)


def _entry_runs(forest: ZForest, batch: pa.RecordBatch) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """The same of a batch of stored entries."""
    vec = batch.column("vec_id").to_numpy()
    whole = np.frombuffer(b"".join(batch.column("key").to_pylist()), np.uint8).reshape(len(vec), -1)
    tree_of = np.ascontiguousarray(whole[:, :4]).view(">u4").ravel().astype(np.int64)
    for tree in np.unique(tree_of).tolist():
        own = tree_of == tree
        yield tree, *_sorted_run(whole[own][:, 4:], vec[own])


def _count_entries(shared, read):
    """Entries of a task by query and prefix length; prefixes that a task has `budget` longer ones of are left out."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        forest, ids, asked, budget, _ = shared.value
        length = forest.bits * forest.k
        counts = np.zeros((len(ids), length + 1), np.int32)
        for batch in batches:
            if not batch.num_rows or not len(ids):
                continue
            for tree, keys, _ in read(forest, batch):
                for query, _, llcp in _pairs(keys, asked[tree], prefix_needed(counts, budget), length):
                    lo, hi = query[0], query[-1] + 1
                    counts[lo:hi] += np.bincount((query - lo) * (length + 1) + llcp, minlength=(hi - lo) * (length + 1)).reshape(hi - lo, -1).astype(np.int32)
        yield pa.RecordBatch.from_arrays([pa.array([counts.tobytes()], pa.binary())], names=["counts"])

    return run


def _send_entries(shared, read):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        forest, ids, asked, _, least = shared.value
        for batch in batches:
            if not batch.num_rows or not len(ids):
                continue
            for tree, keys, vec in read(forest, batch):
                for query, entry, llcp in _pairs(keys, asked[tree], least, forest.bits * forest.k):
                    columns = [ids[query], vec[entry], np.full(len(query), tree, np.int32), llcp.astype(np.int32)]
                    yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names=["query_id", "vec_id", "tree", "llcp"])

    return run


#: Bytes of sorted projections that may be sent to every worker.
LINES_BYTES = 256 << 20


def median_rank_knn(vectors: DataFrame, queries: DataFrame, base: FunctionBase, k: int) -> DataFrame:
    """query_id, rank, vec_id, median_rank: objects ordered by the rank they reach on more than half of the projections,
    where a projection ranks objects by their gap to the query's.

    The projections of a base of checked size go to every task, queries are dealt out; beyond the bound see
    median_rank_windows."""
    if vectors.count() * base.m * 12 > LINES_BYTES:
        return median_rank_windows(vectors, queries, base, k)
    spark, (asked, q) = vectors.sparkSession, collect_queries(queries)
    a = base.a.T.astype(np.float64)

    def project(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                h = (matrix(batch.column("coords")).astype(np.float64) @ a).astype(np.int64)
                yield pa.RecordBatch.from_arrays([batch.column("vec_id"), pa.array([x.tobytes() for x in h], pa.binary())], names=["vec_id", "h"])

    t = vectors.select("vec_id", F.col("coords").cast("array<bigint>").alias("coords")).mapInArrow(project, "vec_id long, h binary").toArrow()
    ids = t.column(0).to_numpy()
    lines = np.frombuffer(b"".join(t.column(1).to_pylist()), np.int64).reshape(len(ids), base.m)[by := np.argsort(ids, kind="stable")].T
    order = np.argsort(lines, axis=1, kind="stable").astype(np.int32)
    shared = spark.sparkContext.broadcast((ids[by], order, np.take_along_axis(lines, order, 1), asked, q.astype(np.float64) @ a if len(asked) else None))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, order, lines, asked, own = shared.value
        for batch in batches:
            for i in batch.column(0).to_pylist():
                which, median = median_ranks(lines, order, own[i].astype(np.int64), k)
                n = len(which)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(n, asked[i])), pa.array(np.arange(1, n + 1, dtype=np.int32)), pa.array(ids[which]), pa.array(median)], names=["query_id", "rank", "vec_id", "median_rank"])

    n = len(asked) if len(ids) else 0
    return spark.range(0, n, 1, max(1, min(n, 4 * spark.sparkContext.defaultParallelism))).mapInArrow(run, "query_id long, rank int, vec_id long, median_rank long")


def median_ranks(lines: np.ndarray, order: np.ndarray, g: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """(objects, median ranks) of the k objects that come first, from projections (m, n) in ascending order and the object
    of each; objects are numbered by id. Only the nearest `reach` of each projection are ranked, doubled until k objects
    have been met on more than half of the projections: nobody else can come before these."""
    m, n = lines.shape
    need, reach = m // 2 + 1, max(k, n // 16)
    while True:
        reach = min(2 * reach, n)
        met = []
        for line, own, at in zip(lines, order, g, strict=True):
            place = int(np.searchsorted(line, at))
            lo, hi = max(0, place - reach), min(n, place + reach)
            lo, hi = int(np.searchsorted(line, line[lo], "left")), int(np.searchsorted(line, line[hi - 1], "right"))
            found = own[lo:hi]
            met.append(found[np.lexsort((found, np.abs(line[lo:hi] - at)))[:reach]])
        times = np.bincount(np.concatenate(met), minlength=n)
        some = np.flatnonzero(times >= need)
        if len(some) >= k or reach >= n:
            break
    row = np.full(n, -1)
    row[some] = np.arange(len(some))
    ranks = np.full((len(some), m), n + 1, np.int64)
    for fn, found in enumerate(met):
        at = row[found]
        ranks[at[at >= 0], fn] = np.flatnonzero(at >= 0) + 1
    median = np.partition(ranks, need - 1, axis=1)[:, need - 1]
    best = np.lexsort((some, median))[:k]
    return some[best], median[best]


def median_rank_windows(vectors: DataFrame, queries: DataFrame, base: FunctionBase, k: int) -> DataFrame:
    """The same by windows over all pairs, for bases of any size."""
    queries, _ = stated(queries)
    lines = F.broadcast(base.frame(vectors.sparkSession))
    p = vectors.crossJoin(lines).select("vec_id", "fn", dot(F.col("a"), F.col("coords")).alias("h"))
    q = queries.crossJoin(lines).select("query_id", "fn", dot(F.col("a"), F.col("coords")).alias("g"))
    gaps = p.join(F.broadcast(q), "fn").withColumn("gap", F.abs(F.col("h") - F.col("g")))
    ranked = gaps.withColumn("r", F.row_number().over(Window.partitionBy("query_id", "fn").orderBy("gap", "vec_id")))
    nth = F.row_number().over(Window.partitionBy("query_id", "vec_id").orderBy("r"))
    middle = ranked.withColumn("nth", nth).filter(F.col("nth") == base.m // 2 + 1).select("query_id", "vec_id", F.col("r").cast("long").alias("median_rank"))
    order = F.row_number().over(Window.partitionBy("query_id").orderBy("median_rank", "vec_id"))
    return middle.withColumn("rank", order).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "median_rank")
