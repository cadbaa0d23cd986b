"""Repeated windows of tokens: which window starts have an equal window starting earlier.

Shared by substring dedup (words) and line dedup (lines). Occurrences travel packed:
one row carries, for one bucket of the key space, the keys, ids and positions of many
windows as binary columns, so that shuffles and sorts handle arrays, not rows. Before
a pack is sent, repeats inside it are settled on the spot: only the earliest
occurrence of a key leaves, so a window that a third of all documents share costs one
entry per pack. A corpus of many buckets is packed twice: by coarse buckets first, and
by fine ones in the tasks that each receive one coarse bucket, so that packs stay large.

A document is an id with its text. Different texts under one id are told apart by a
slot, the rank of the text's key among them, which travels in the upper half of a place
and costs nothing where there is none; they come in the order of (id, slot).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from nnvote.llm.rows import text_key
from nnvote.plans.broadcasts import bounded
from nnvote.sources.storage import materialize

#: Occurrences a task gathers before it sends a pack (about 30 bytes each).
PACK = 1_000_000
#: Distinct tokens whose hashes a Python worker keeps, and the longest that it does: some 100 MB at most.
CACHE, CACHED_BYTES = 300_000, 256
#: Bits of a coarse bucket, and the most that are packed at once.
COARSE, AT_ONCE = 12, 13
MULTIPLIERS = np.array([0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93], np.uint64)

PACKED = "bucket long, keys binary, extra binary, ids binary, places binary, settled boolean"
DEALT = "lot long, ids binary, places binary"
STARTS = "doc_id long, starts binary"


class Hashes(dict):
    """64-bit hashes of tokens, remembered up to a bound of tokens and of their length."""

    def __missing__(self, token: bytes) -> int:
        if len(token) > CACHED_BYTES:
            return xxhash.xxh3_64_intdigest(token)
        if len(self) >= CACHE:
            self.clear()
        value = self[token] = xxhash.xxh3_64_intdigest(token)
        return value

    def of(self, tokens: list[bytes]) -> np.ndarray:
        return np.fromiter(map(self.__getitem__, tokens), np.uint64, len(tokens))


def rolled(hashes: np.ndarray, width: int, lane: int = 0) -> np.ndarray:
    """A 64-bit key of every run of width consecutive tokens."""
    n = len(hashes) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    base = hashes if lane == 0 else hashes * np.uint64(0xC2B2AE3D27D4EB4F) ^ (hashes >> np.uint64(29))
    acc = np.zeros(n, np.uint64)
    for k in range(width):
        acc *= MULTIPLIERS[lane]
        acc += base[k : k + n]
    acc ^= acc >> np.uint64(32)
    acc *= np.uint64(0xFF51AFD7ED558CCD)
    acc ^= acc >> np.uint64(29)
    return acc


def buckets_for(occurrences: int, per_bucket: int = 400_000) -> int:
    """Bits of the key that name a bucket, so that a bucket holds about per_bucket occurrences."""
    return max(4, int(np.ceil(np.log2(max(1, occurrences) / per_bucket + 1))))


class Packer:
    """Gathers occurrences and yields packed rows by bucket.

    With first_only, later occurrences of a key inside the pack are settled as repeated
    and only the earliest is sent; without, every occurrence whose key repeats inside
    the pack is settled and one entry of it is sent without a place. Keys that only
    preselect (not first_only) travel with 32 bits besides their bucket: since a bucket
    holds some 400,000, one in ten thousand is preselected in vain at any size. Packs by
    coarse buckets (whole) keep all bits.
    """

    def __init__(self, bits: int, first_only: bool):
        self.whole = bits > AT_ONCE
        self.bits, self.first_only, self.held, self.parts = COARSE if self.whole else bits, first_only, 0, []

    @classmethod
    def fine(cls, bits: int, first_only: bool) -> Packer:
        out = cls(AT_ONCE, first_only)
        out.bits = bits
        return out

    def add(self, doc_id: int, keys: np.ndarray, extra: np.ndarray, places: np.ndarray, slot: int = 0) -> Iterator[pa.RecordBatch]:
        yield from self.hold(np.full(len(keys), doc_id, np.int64), keys, extra, places.astype(np.int64) + (slot << 32))

    def hold(self, ids: np.ndarray, keys: np.ndarray, extra: np.ndarray, places: np.ndarray) -> Iterator[pa.RecordBatch]:
        if len(keys):
            self.parts.append((ids, keys, extra, places))
            self.held += len(keys)
        if self.held >= PACK:
            yield from self.flush()

    def flush(self) -> Iterator[pa.RecordBatch]:
        if not self.held:
            return
        ids, keys, extra, places = (np.concatenate(x) for x in zip(*self.parts, strict=True))
        self.parts, self.held = [], 0
        order = np.lexsort((places, ids, extra, keys)) if self.first_only else np.argsort(keys, kind="stable")
        ids, keys, extra, places = ids[order], keys[order], extra[order], places[order]
        same = (keys[1:] == keys[:-1]) & (extra[1:] == extra[:-1])
        later = np.concatenate([[False], same])
        if self.first_only:
            known, sent, tagged = later & _elsewhere(later, ids, places), ~later, np.zeros(len(ids), bool)
        else:
            tagged = _crowded(later, places)
            known, sent = tagged & (places >= 0), ~later
        if known.any():
            by = np.flatnonzero(known)
            by = by[np.argsort(ids[by], kind="stable")]
            for lo in range(0, len(by), PACK // 4):
                part = by[lo : lo + PACK // 4]
                yield packed(0, keys[:0], extra[:0], ids[part], places[part], True)
        keys, extra, ids, places, tagged = keys[sent], extra[sent], ids[sent], places[sent], tagged[sent]
        places = np.where(tagged, -1, places)
        bucket = (keys >> np.uint64(64 - self.bits)).astype(np.int64)
        cuts = np.flatnonzero(np.diff(bucket)) + 1
        for lo, hi in zip([0, *cuts], [*cuts, len(bucket)], strict=True):
            inside = np.lexsort((places[lo:hi], ids[lo:hi])) + lo
            own = keys[inside] if self.first_only or self.whole else (keys[inside] << np.uint64(self.bits) >> np.uint64(32)).astype(np.uint32)
            yield packed(int(bucket[lo]), own, extra[inside] if self.first_only else extra[:0], ids[inside], places[inside], False)


def _crowded(later: np.ndarray, places: np.ndarray) -> np.ndarray:
    """Which keys of a sorted run occur twice, or once besides an entry that stands for a repeated key."""
    start = np.flatnonzero(~later)
    size = np.diff(np.append(start, len(later)))
    return np.repeat((size > 1) | np.logical_or.reduceat(places < 0, start), size)


def _elsewhere(later: np.ndarray, ids: np.ndarray, places: np.ndarray) -> np.ndarray:
    """Which occurrences are not the very place where their key's run begins (a repeated row is no second place)."""
    start = np.flatnonzero(~later)
    first = np.repeat(start, np.diff(np.append(start, len(later))))
    return (ids != ids[first]) | (places != places[first])


def packed(bucket: int, keys, extra, ids, places, settled: bool) -> pa.RecordBatch:
    if settled:  # nothing meets there: deal it out by its content
        bucket = -1 - int(ids[0] % 4096)
    blobs = (keys.tobytes(), extra.tobytes(), steps(ids), narrow(places + 1))
    columns = [pa.array([bucket], pa.int64()), *(pa.array([x], pa.binary()) for x in blobs), pa.array([settled])]
    return pa.RecordBatch.from_arrays(columns, names=["bucket", "keys", "extra", "ids", "places", "settled"])


def narrow(x: np.ndarray) -> bytes:
    """Non-negative integers in the least of 1, 2, 4 or 8 bytes each, after a byte that says which."""
    top = int(x.max()) if len(x) else 0
    size = 1 if top < 1 << 8 else 2 if top < 1 << 16 else 4 if top < 1 << 32 else 8
    return bytes([size]) + x.astype(f"<u{size}").tobytes()


def widen(data: bytes) -> np.ndarray:
    return np.frombuffer(data, f"<u{data[0]}", offset=1).astype(np.int64)


def steps(ids: np.ndarray) -> bytes:
    """Ascending ids as their first and the steps between them."""
    return ids[:1].astype("<i8").tobytes() + narrow(np.diff(ids).view(np.uint64))


def unstep(data: bytes) -> np.ndarray:
    if not data[8:]:
        return np.zeros(0, np.int64)
    with np.errstate(over="ignore"):
        return np.cumsum(np.concatenate([np.frombuffer(data, "<i8", 1), widen(data[8:])]))


def dealt(ids: np.ndarray, places: np.ndarray, bits: int) -> pa.Table:
    """Places packed by lot of documents: at most one row for each lot."""
    lots = ((ids.view(np.uint64) * MULTIPLIERS[0]) >> np.uint64(64 - bits)).astype(np.int64)
    order = np.lexsort((ids, lots))
    ids, places, lots = ids[order], places[order], lots[order]
    cuts = [0, *(np.flatnonzero(np.diff(lots)) + 1), len(lots)] if len(lots) else [0]
    spans = list(zip(cuts[:-1], cuts[1:], strict=True))
    columns = [pa.array([int(lots[lo]) for lo, _ in spans], pa.int64()), *(pa.array([f(x[lo:hi]) for lo, hi in spans], pa.binary()) for f, x in ((steps, ids), (narrow, places)))]
    return pa.Table.from_arrays(columns, names=["lot", "ids", "places"])


def _per_document(group: pa.Table) -> pa.Table:
    """One row per id of a lot with its places as packed 64-bit integers."""
    ids = np.concatenate([unstep(x) for x in group.column("ids").to_pylist()])
    places = np.concatenate([widen(x) for x in group.column("places").to_pylist()])
    order = np.argsort(ids, kind="stable")
    ids, places = ids[order], places[order]
    cuts = np.concatenate([[0], np.flatnonzero(np.diff(ids)) + 1, [len(ids)]]).astype(int)
    blobs = [places[a:b].tobytes() for a, b in zip(cuts[:-1], cuts[1:], strict=True)]
    return pa.table({"doc_id": pa.array(ids[cuts[:-1]], pa.int64()), "starts": pa.array(blobs, pa.binary())})


def _settle(first_only: bool, bits: int):
    def run(group: pa.Table) -> pa.Table:
        rows = group.to_pylist()
        done = [r for r in rows if r["settled"]]
        rest = [r for r in rows if not r["settled"]]
        ids = np.concatenate([unstep(r["ids"]) for r in done] or [np.zeros(0, np.int64)])
        places = np.concatenate([widen(r["places"]) for r in done] or [np.zeros(0, np.int64)]) - 1
        if rest:
            keys = np.concatenate([np.frombuffer(r["keys"], np.uint64 if first_only else np.uint32) for r in rest])
            extra = np.concatenate([np.frombuffer(r["extra"], np.uint32) for r in rest]) if first_only else np.zeros(len(keys), np.uint32)
            i = np.concatenate([unstep(r["ids"]) for r in rest])
            p = np.concatenate([widen(r["places"]) for r in rest]) - 1
            order = np.lexsort((p, i, extra, keys)) if first_only else np.argsort(keys, kind="stable")
            keys, extra, i, p = keys[order], extra[order], i[order], p[order]
            same = (keys[1:] == keys[:-1]) & (extra[1:] == extra[:-1])
            later = np.concatenate([[False], same])
            if first_only:
                hit = later & _elsewhere(later, i, p) if len(p) else later
            else:
                hit = _crowded(later, p) & (p >= 0) if len(p) else later
            ids, places = np.concatenate([ids, i[hit]]), np.concatenate([places, p[hit]])
        return dealt(ids, places, bits)

    return run


def _finer(first_only: bool, bits: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        packer = Packer.fine(bits, first_only)
        for batch in batches:
            for r in batch.to_pylist():
                if r["settled"]:
                    yield pa.RecordBatch.from_pylist([r], schema=batch.schema)
                    continue
                keys = np.frombuffer(r["keys"], np.uint64)
                extra = np.frombuffer(r["extra"], np.uint32) if first_only else np.zeros(len(keys), np.uint32)
                yield from packer.hold(unstep(r["ids"]), keys, extra, widen(r["places"]) - 1)
        yield from packer.flush()

    return run


def settled_starts(packs: DataFrame, first_only: bool, bits: int) -> DataFrame:
    """(doc_id, starts): the places whose key occurs earlier (first_only) or elsewhere, one row per id that has any."""
    if bits > AT_ONCE:
        packs = packs.repartition(1 << COARSE, "bucket").mapInArrow(_finer(first_only, bits), PACKED)
    lots = packs.groupBy("bucket").applyInArrow(_settle(first_only, bits), DEALT)
    return lots.groupBy("lot").applyInArrow(_per_document, STARTS)


def documents(docs: DataFrame, id_col: str, text_col: str) -> tuple[DataFrame, int]:
    """(doc_id, text, slot) and the bytes of text. Only ids that have different texts cost a join."""
    source = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    h = F.xxhash64(F.coalesce("text", F.lit("")))
    by_id = source.groupBy("doc_id").agg(F.min(h).alias("a"), F.max(h).alias("b"), F.sum(F.octet_length("text")).alias("size"))
    ids = materialize(by_id.select(F.when((F.col("a") != F.col("b")) & F.col("doc_id").isNotNull(), F.col("doc_id")).alias("doc_id"), "size").groupBy("doc_id").agg(F.sum("size").alias("size")), "ids")
    size = ids.agg(F.sum("size")).first()[0] or 0
    clashing = ids.filter("doc_id is not null").select("doc_id")
    n = clashing.count()
    if not n:
        return source.withColumn("slot", F.lit(0).cast("long")), size
    side, _ = bounded(clashing, n, 24)
    keyed = source.withColumn("key", text_key())
    texts = keyed.join(side, "doc_id", "left_semi").select("doc_id", "key").distinct()
    slots = materialize(texts.withColumn("slot", (F.row_number().over(Window.partitionBy("doc_id").orderBy("key")) - 1).cast("long")), "slots")
    slots, _ = bounded(slots, slots.count(), 64)
    return keyed.join(slots, ["doc_id", "key"], "left").select("doc_id", "text", F.coalesce("slot", F.lit(0).cast("long")).alias("slot")), size


def with_starts(source: DataFrame, starts: DataFrame, size: int) -> DataFrame:
    """source with each row's starts (null: none). Rows without an id have none and aren't shuffled; the others are, in
    partitions of some 64 MB of text if the session's number of them makes larger ones."""
    parts = size >> 26
    named = source.filter("doc_id is not null")
    if parts > int(source.sparkSession.conf.get("spark.sql.shuffle.partitions")):
        named, starts = named.repartition(parts, "doc_id"), starts.repartition(parts, "doc_id")
    nameless = source.filter("doc_id is null").withColumn("starts", F.lit(None).cast("binary"))
    return named.join(starts, "doc_id", "left").unionByName(nameless)


def texts(batch: pa.RecordBatch, step: int = 256) -> Iterator[tuple[int | None, bytes, np.ndarray, int]]:
    """doc_id, text as UTF-8, its own gathered places and its slot, row by row."""
    joined = "starts" in batch.schema.names
    for at in range(0, batch.num_rows, step):
        part = batch.slice(at, step)
        found = part.column("starts").to_pylist() if joined else [None] * part.num_rows
        rows = zip(part.column("doc_id").to_pylist(), part.column("text").cast(pa.binary()).to_pylist(), found, part.column("slot").to_pylist(), strict=True)
        for doc_id, text, packs, slot in rows:
            places = np.frombuffer(packs or b"", np.int64)
            yield doc_id, text or b"", (places[places >> 32 == slot] & 0xFFFFFFFF) if len(places) else places, slot


def covered(starts: np.ndarray, width: int, n: int) -> np.ndarray:
    """Which of n tokens lie in a window of that width at one of the starts: overlaps merge."""
    change = np.zeros(n + 1, np.int32)
    starts = np.unique(starts)
    np.add.at(change, starts, 1)
    np.add.at(change, np.minimum(starts + width, n), -1)
    return np.cumsum(change[:n]) > 0
