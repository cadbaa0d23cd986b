"""The vote index: signatures, postings sorted by bucket, a directory of buckets, and the base they belong to.

Postings are stored in zones: runs of (fn, bid, vec_id) that one task writes as one partition folder. The zone map
holds the first and last bucket of each, so a search opens only the folders that its bucket ranges meet. Every write
is a generation of its own zones; nothing that is stored is read again to append.
"""

from __future__ import annotations

import json
from collections.abc import Iterator
from dataclasses import asdict, dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from nnvote.functions.hashing import SIGNED, FunctionBase, make_base, matrix, sign
from nnvote.functions.params import VoteParams, planned

ENTRY_BYTES = 12
#: Postings of one zone, about 10 MB as written; objects of one zone.
ZONE_POSTINGS, ZONE_OBJECTS = 2_000_000, 100_000


def postings_of(signatures: DataFrame) -> DataFrame:
    """(fn, bid, vec_id), one row per object and function."""
    return signatures.select(F.posexplode("bids").alias("fn", "bid"), "vec_id").select("fn", "bid", "vec_id")


def gathered_postings(signatures: DataFrame, zones: int, m: int, start: int = 0) -> DataFrame:
    """(fn, bid, vec_id, zone): the same in zones of whole functions, about as many in each, in the order of their keys.

    A task's buckets travel as one array for each zone instead of a row for each posting, and are sorted by columns."""
    first = np.arange(zones + 1) * m // zones

    def packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, SIGNED):
                part = batch.slice(at, SIGNED)
                ids, bids = part.column("vec_id").to_numpy(), matrix(part.column("bids"))
                order = np.argsort(ids)
                columns = bids[order].T.astype("<i4" if np.abs(bids).max() < 1 << 31 else "<i8")
                blocks = [np.ascontiguousarray(columns[a:b]).tobytes() for a, b in zip(first, first[1:])]
                packs = [pa.array(np.arange(zones, dtype=np.int32)), pa.array(blocks, pa.binary()), pa.array([ids[order].astype("<i8").tobytes()] * zones, pa.binary())]
                yield pa.RecordBatch.from_arrays(packs, names=["at", "bids", "ids"])

    def together(t: pa.Table) -> pa.Table:
        zone = t.column("at")[0].as_py()
        own = range(first[zone], first[zone + 1])
        ids = [np.frombuffer(x, "<i8") for x in t.column("ids").to_pylist()]
        blocks = [np.frombuffer(x, f"<i{len(x) // len(i) // len(own)}").reshape(len(own), -1) for x, i in zip(t.column("bids").to_pylist(), ids, strict=True)]
        by_id = np.argsort(whole := np.concatenate(ids), kind="stable")
        out, n = [], len(whole)
        for fn, parts in zip(own, zip(*blocks, strict=True), strict=True):
            bids = np.concatenate(parts)[by_id]
            order = np.argsort(bids, kind="stable")
            columns = [np.full(n, fn, np.int32), bids[order].astype(np.int64), whole[by_id][order], np.full(n, zone + start, np.int32)]
            out.append(pa.RecordBatch.from_arrays([pa.array(x) for x in columns], names=["fn", "bid", "vec_id", "zone"]))
        return pa.Table.from_batches(out)

    return signatures.select("vec_id", "bids").mapInArrow(packed, "at int, bids binary, ids binary").groupBy("at").applyInArrow(together, "fn int, bid long, vec_id long, zone int")


def bucket_counts(postings: DataFrame) -> DataFrame:
    return postings.groupBy("fn", "bid").agg(F.count("*").alias("n_obj"))


def ranked_directory(counts: DataFrame, page_entries: int = 4096 // ENTRY_BYTES) -> DataFrame:
    """(fn, bid, n_obj, bucket_rank, first_page, last_page) from (fn, bid, n_obj).

    The running totals per function are taken over bucket counts, not objects.
    """
    order = Window.partitionBy("fn").orderBy("bid")
    before = F.coalesce(F.sum("n_obj").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    rows = counts.select("fn", "bid", "n_obj", F.row_number().over(order).cast("long").alias("bucket_rank"), before.alias("before"))
    first, last = F.floor(F.col("before") / page_entries), F.floor((F.col("before") + F.col("n_obj") - 1) / page_entries)
    return rows.select("fn", "bid", "n_obj", "bucket_rank", first.cast("long").alias("first_page"), last.cast("long").alias("last_page"))


def directory_of(postings: DataFrame, page_entries: int = 4096 // ENTRY_BYTES) -> DataFrame:
    """The directory of the buckets that exist."""
    return ranked_directory(bucket_counts(postings), page_entries)


def bucket_key(fn: np.ndarray, bid: np.ndarray) -> np.ndarray:
    """One ascending integer for (fn, bid); bucket numbers stay far below 2^43."""
    return (np.asarray(fn, np.int64) << 44) + np.asarray(bid, np.int64) + (1 << 43)


@dataclass(frozen=True)
class Zones:
    """First and last key of every stored zone, by generation."""

    generation: np.ndarray
    zone: np.ndarray
    low: np.ndarray
    high: np.ndarray

    def meeting(self, low: np.ndarray, high: np.ndarray) -> list[int]:
        """Zones that hold a key of any of the runs."""
        out = []
        for g in np.unique(self.generation):
            own = np.flatnonzero(self.generation == g)
            own = own[np.lexsort((self.zone[own], self.low[own]))]
            first, last = np.searchsorted(self.high[own], low, "left"), np.searchsorted(self.low[own], high, "right")
            change = np.zeros(len(own) + 1, np.int64)
            some = last > first
            np.add.at(change, first[some], 1)
            np.add.at(change, last[some], -1)
            out += self.zone[own][np.cumsum(change[:-1]) > 0].tolist()
        return sorted(out)


@dataclass
class VoteIndex:
    """Frames of one index. path is None while nothing is written.

    objects holds (vec_id, bids, coords) together, so that counting votes and judging distances is one scan; being
    columnar, it also serves as the signatures alone and the vectors alone.
    """

    vectors: DataFrame
    objects: DataFrame
    base: FunctionBase
    params: VoteParams
    path: str | None = None
    version: int = 0
    _zones: dict[str, Zones] = field(default_factory=dict, repr=False, compare=False)

    @property
    def spark(self) -> SparkSession:
        return self.objects.sparkSession

    @property
    def signatures(self) -> DataFrame:
        return self.objects.select("vec_id", "bids")

    @property
    def postings(self) -> DataFrame:
        if self.path is None:
            return postings_of(self.signatures)
        return self.spark.read.parquet(f"{self.path}/postings")

    @property
    def counts(self) -> DataFrame:
        """(fn, bid, n_obj) of the buckets that exist."""
        return bucket_counts(self.postings) if self.path is None else self.spark.read.parquet(f"{self.path}/directory-{self.version}").select("fn", "bid", "n_obj")

    @property
    def directory(self) -> DataFrame:
        return directory_of(self.postings) if self.path is None else self.spark.read.parquet(f"{self.path}/directory-{self.version}")

    def zones(self, what: str) -> Zones:
        """The zone map of postings or objects; one row per written folder."""
        if what not in self._zones:
            t = self.spark.read.parquet(f"{self.path}/{what}-zones").toArrow()
            self._zones[what] = Zones(*(t.column(c).to_numpy() for c in ("generation", "zone", "low", "high")))
        return self._zones[what]

    def postings_in(self, fn: np.ndarray, low: np.ndarray, high: np.ndarray) -> DataFrame:
        """Postings of the zones that meet any of the runs of buckets (all of an index that isn't written).

        Callers join on the exact buckets; this prunes the folders that are opened."""
        if self.path is None:
            return self.postings
        zones = self.zones("postings").meeting(bucket_key(fn, low), bucket_key(fn, high))
        return self.postings.filter(F.col("zone").isin(zones))

    def vectors_in(self, ids: np.ndarray) -> DataFrame:
        """(vec_id, coords) of the zones that may hold these ids."""
        if self.path is None:
            return self.vectors
        zones = self.zones("objects").meeting(ids, ids)
        return self.spark.read.parquet(f"{self.path}/objects").filter(F.col("zone").isin(zones)).select("vec_id", "coords")

    @classmethod
    def over(cls, vectors: DataFrame, params: VoteParams, t: int, d: int, seed: int = 0) -> VoteIndex:
        """An index that exists as a plan only."""
        base = make_base(d, params.m, params.c, t, params.w, seed)
        return cls(vectors, sign(vectors, base, keep_coords=True), base, params)

    def save(self, path: str, parts: int | None = None) -> VoteIndex:
        """Write objects (ranges of vec_id), postings (ranges of (fn, bid)), zone maps and directory; meta comes last."""
        self._write_generation(self.objects.select("vec_id", "bids", "coords"), self.vectors.count(), path, 0, parts, "overwrite")
        directory_of(self.spark.read.parquet(f"{path}/postings")).write.mode("overwrite").parquet(f"{path}/directory-0")
        self._write_meta(path, 0)
        return VoteIndex.load(self.spark, path)

    def _write_generation(self, objects: DataFrame, n: int, path: str, version: int, parts: int | None, mode: str) -> None:
        start = 0 if not version else max(int(self.zones(w).zone.max(initial=-1)) for w in ("postings", "objects")) + 1

        def ranged(rows: DataFrame, keys: list[str], pieces: int) -> DataFrame:
            return rows.repartitionByRange(pieces, *keys).withColumn("zone", F.spark_partition_id() + start)

        def write(rows: DataFrame, what: str, keys: list[str]) -> None:
            rows.sortWithinPartitions("zone", *keys).write.mode(mode).partitionBy("zone").parquet(f"{path}/{what}")

        write(ranged(objects, ["vec_id"], parts or max(1, n // ZONE_OBJECTS)), "objects", ["vec_id"])
        mine = F.col("zone") >= start
        kept = self.spark.read.parquet(f"{path}/objects").filter(mine)
        m, keys = self.base.m, ["fn", "bid", "vec_id"]
        pieces = parts or max(1, n * m // ZONE_POSTINGS)
        # a task holds the functions of one zone; where a zone is less than a function, rows are dealt out
        gathered = pieces <= m and n * -(-m // pieces) <= 2 * ZONE_POSTINGS
        write(gathered_postings(kept, pieces, m, start) if gathered else ranged(postings_of(kept), keys, pieces), "postings", keys)
        rows = self.spark.read.parquet(f"{path}/postings").filter(mine)
        key = F.shiftleft(F.col("fn").cast("long"), 44) + F.col("bid") + (1 << 43)
        for what, frame, at in (("postings", rows, key), ("objects", kept, F.col("vec_id"))):
            found = frame.groupBy("zone").agg(F.min(at).alias("low"), F.max(at).alias("high"))
            found.withColumn("generation", F.lit(version)).coalesce(1).write.mode(mode).parquet(f"{path}/{what}-zones")

    def _write_meta(self, path: str, version: int) -> None:
        meta = {"params": asdict(self.params), "base": {"a": self.base.a.tolist(), "b": self.base.b.tolist(), "width": self.base.width, "c": self.base.c, "levels": self.base.levels, "seed": self.base.seed}, "version": version}
        self.spark.createDataFrame([(json.dumps(meta),)], "meta string").coalesce(1).write.mode("overwrite").text(f"{path}/meta")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> VoteIndex:
        meta = json.loads(spark.read.text(f"{path}/meta").first()[0])
        b = meta["base"]
        base = FunctionBase(np.array(b["a"], np.int64), np.array(b["b"], np.int64), b["width"], b["c"], b["levels"], b["seed"])
        objects = spark.read.parquet(f"{path}/objects").select("vec_id", "bids", "coords")
        return cls(objects.select("vec_id", "coords"), objects, base, VoteParams(**meta["params"]), path, meta["version"])

    def append(self, vectors: DataFrame, parts: int | None = None) -> VoteIndex:
        """Add rows under the same base as a generation of zones; only bucket counts, not postings, are summed up again.
        stale() says when the base has become too small."""
        signed = sign(vectors, self.base, keep_coords=True)
        if self.path is None:
            return VoteIndex(self.vectors.unionByName(vectors), self.objects.unionByName(signed), self.base, self.params)
        version = self.version + 1
        self._write_generation(signed, vectors.count(), self.path, version, parts, "append")
        low = self.zones("postings").zone.max(initial=-1)
        new = bucket_counts(self.spark.read.parquet(f"{self.path}/postings").filter(F.col("zone") > int(low)))
        counts = self.counts.unionByName(new).groupBy("fn", "bid").agg(F.sum("n_obj").alias("n_obj"))
        ranked_directory(counts).write.mode("overwrite").parquet(f"{self.path}/directory-{version}")
        self._write_meta(self.path, version)
        return VoteIndex.load(self.spark, self.path)

    def compact(self, path: str, parts: int | None = None) -> VoteIndex:
        """Rewrite all generations as one sorted index at another path."""
        return VoteIndex(self.vectors, self.objects, self.base, self.params).save(path, parts)

    def stale(self, n: int) -> bool:
        """Whether n objects ask for more functions than the base has."""
        return planned(n, self.params.c, self.params.w, self.params.delta, self.params.n_extra).m > self.base.m


def range_predicate(ranges: list[tuple[int, int, int]]):
    """(fn, lo, hi) runs as one literal predicate, which reaches the parquet scan as row-group filters."""
    out = F.lit(False)
    for fn, lo, hi in ranges:
        out = out | ((F.col("fn") == fn) & F.col("bid").between(lo, hi))
    return out
