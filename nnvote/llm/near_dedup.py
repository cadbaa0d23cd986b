"""SimHash near-dedup with covering locality-sensitive hashing.

A fingerprint has a bit set where over half of the 64-bit hashes of the document's
word shingles have it set. Fingerprints within a radius r (default 3) are linked.
Every bit position carries a nonzero (r+1)-bit code, and table a (a = 1..2^(r+1)-1)
keeps the positions whose code has odd overlap with a. Up to r differing positions
have at most r codes, which some a is orthogonal to, so every pair within the radius
agrees on all kept bits of some table: no link is lost.

A bucket holding more than block_size fingerprints is dealt out again by the same
construction over the bits its table leaves out, after which at most some 15 bits are
free: no bucket can hold more than 2^15 distinct fingerprints whatever the data. Inside
a bucket links are found in blocks and leave as a spanning forest, never as all pairs.
Components come from alternating star contraction over written tables.

Defined results: null and blank texts have fingerprint zero and are linked like any
other; a text with fewer words than a shingle has its whole word sequence as its one
shingle. A null id takes part under the smallest id of its fingerprint. Repeated rows
get one row each. Further columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nnvote.llm.components import connected_components
from nnvote.llm.rows import one_of_each, text_key, without_rows
from nnvote.sources.storage import materialize, scratch

BITS = 64
SEED = 42
#: Least hashes of a document; BANDS of BAND of them meet, four bits of each are compared.
HASHES, BANDS, BAND = 256, 32, 4
ODD = np.random.default_rng(11).integers(0, 1 << 63, HASHES, np.uint64) * np.uint64(2) + np.uint64(1)


def fingerprint(text: bytes, width: int = 3) -> int:
    """SimHash of one text given as UTF-8; A-Z lower-cased, words split at ASCII white space."""
    h = shingle_hashes(text, width)
    return majority(h) if len(h) else 0


def shingle_hashes(text: bytes, width: int) -> np.ndarray:
    """Hash of every shingle of a text, repeats included; none for a text without words."""
    words = text.lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    ends = np.cumsum([len(w) + 1 for w in words])
    joined = b" ".join(words)
    if len(words) <= width:
        return np.array([xxhash.xxh64_intdigest(joined, SEED)], np.uint64)
    starts = [0, *ends[: len(words) - width].tolist()]
    return np.fromiter((xxhash.xxh64_intdigest(joined[i:j], SEED) for i, j in zip(starts, (ends[width - 1 :] - 1).tolist(), strict=True)), np.uint64)


def majority(h: np.ndarray, chunk: int = 1 << 15) -> int:
    """The fingerprint of shingle hashes."""
    ones = np.zeros(BITS, np.int64)
    for at in range(0, len(h), chunk):
        ones += np.unpackbits(h[at : at + chunk].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > len(h), bitorder="little").tobytes(), "little")


def least_hashes(h: np.ndarray, chunk: int = 1 << 12) -> np.ndarray:
    """The least value of each of HASHES functions over a set of shingles."""
    out = np.full(HASHES, 0xFFFFFFFF, np.uint32)
    for at in range(0, len(h), chunk):
        out = np.minimum(out, ((h[at : at + chunk, None] * ODD[None]) >> np.uint64(32)).min(axis=0).astype(np.uint32))
    return out


def _sketched(width: int):
    """Fingerprint, band keys and sketch of every text, from one pass over its shingles."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                fps, bands, sketches = [], [], []
                for text in part.column("text").cast(pa.binary()).to_pylist():
                    h = shingle_hashes(text or b"", width)
                    least = least_hashes(h)
                    fps.append(majority(h) if len(h) else 0)
                    bands.append([xxhash.xxh3_64_intdigest(least[i : i + BAND].tobytes()) for i in range(0, BANDS * BAND, BAND)])
                    low = (least & 0xF).astype(np.uint8)
                    sketches.append((low[0::2] << 4 | low[1::2]).tobytes())
                own = [n for n in part.schema.names if n != "text"]
                flat = np.array(bands, np.uint64).reshape(-1).view(np.int64)
                lists = pa.ListArray.from_arrays(pa.array(np.arange(0, len(flat) + 1, BANDS), pa.int32()), pa.array(flat))
                yield pa.RecordBatch.from_arrays([*map(part.column, own), pa.array(np.array(fps, np.uint64).view(np.int64)), lists, pa.array(sketches, pa.binary())], names=[*own, "fp", "bands", "sketch"])

    return run


def agreement(sketches: np.ndarray, one: np.ndarray) -> np.ndarray:
    """Estimated Jaccard similarity of sketches (rows, bytes) with one: chance agreements of four bits are taken off."""
    x = sketches ^ one
    same = ((x & 0xF0) == 0).sum(axis=1) + ((x & 0x0F) == 0).sum(axis=1)
    return (same / HASHES - 1 / 16) / (1 - 1 / 16)


def similar_forest(sketches: np.ndarray, ids: np.ndarray, least: float) -> tuple[np.ndarray, np.ndarray]:
    """Edges of a spanning forest of the pairs whose estimate reaches `least`, by a breadth-first walk as in link_forest."""
    left = np.argsort(ids, kind="stable")
    roots, members = [], []
    while len(left) > 1:
        root, left = left[0], left[1:]
        front = [root]
        while front and len(left):
            near = agreement(sketches[left], sketches[front.pop()]) >= least
            if near.any():
                roots.append(np.full(int(near.sum()), ids[root]))
                members.append(ids[left[near]])
                front += left[near].tolist()
                left = left[~near]
    none = np.zeros(0, np.int64)
    return np.concatenate(roots or [none]), np.concatenate(members or [none])


def _similar(least: float, keys: list[str]):
    """Edges of many buckets that one group holds."""

    def run(group: pa.Table) -> pa.Table:
        group = group.sort_by([(k, "ascending") for k in keys])
        rows = np.frombuffer(b"".join(group.column("sketch").to_pylist()), np.uint8).reshape(-1, HASHES // 2)
        nodes = group.column("node").to_numpy()
        new = np.zeros(len(nodes), bool)
        for k in keys:
            column = group.column(k).to_numpy()
            new[1:] |= column[1:] != column[:-1]
        cuts = [0, *np.flatnonzero(new).tolist(), len(nodes)]
        found = [similar_forest(rows[a:b], nodes[a:b], least) for a, b in zip(cuts[:-1], cuts[1:], strict=True)]
        u, v = (np.concatenate(x) for x in zip(*found, strict=True))
        return pa.table({"u": pa.array(u, pa.int64()), "v": pa.array(v, pa.int64())})

    return run


def _alike(least: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                a, b = (np.frombuffer(b"".join(batch.column(x).to_pylist()), np.uint8).reshape(batch.num_rows, -1) for x in ("a", "b"))
                near = pa.array(agreement(a, b) >= least)
                yield pa.RecordBatch.from_arrays([batch.column("u").filter(near), batch.column("v").filter(near)], names=["u", "v"])

    return run


def _chunked(rows: DataFrame, keys: list[str], n: int, least: float, size: int = 100_000) -> DataFrame:
    """Edges of all buckets of rows (keys, node, sketch), many small buckets a group."""
    chunk = F.pmod(F.xxhash64(*keys), F.lit(max(1, n // size)))
    return rows.withColumn("chunk", chunk).groupBy("chunk").applyInArrow(_similar(least, keys), "u long, v long")


def similar_links(nodes: DataFrame, similarity: float = 0.8, block_size: int = 4096) -> DataFrame:
    """Edges (u, v) that connect the nodes (node, bands, sketch) whose estimated Jaccard similarity reaches the threshold.

    Nodes meet where a band of their least hashes agrees: at a similarity of 0.8 all of 32
    bands of 4 differ with a chance of 5e-8. Buckets over block_size, of a passage that many
    unlike documents share, are dealt again by a second band of their members; a bucket of
    both that stays large holds documents that are alike, which the walk links in few steps.
    The estimate has a standard error of 0.026, of which one is conceded below the threshold.
    """
    least = similarity - 0.026
    level = materialize(nodes.select("node", F.posexplode("bands").alias("t", "key")), "similar-bands")
    # the same documents mostly meet in several bands: their bucket is judged once
    members = [F.count("*").alias("n"), F.min("node").alias("u"), F.max("node").alias("v"), F.bit_xor(F.xxhash64("node")).alias("who")]
    sizes = materialize(level.groupBy("t", "key").agg(*members).filter("n > 1").dropDuplicates(["n", "u", "v", "who"]), "similar-sizes")
    sketch = nodes.select("node", "sketch")
    pairs = sizes.filter("n = 2").select("u", "v")
    pairs = pairs.join(sketch.select(F.col("node").alias("u"), F.col("sketch").alias("a")), "u").join(sketch.select(F.col("node").alias("v"), F.col("sketch").alias("b")), "v")
    edges = pairs.select("u", "v", "a", "b").mapInArrow(_alike(least), "u long, v long")
    medium = sizes.filter((F.col("n") > 2) & (F.col("n") <= block_size))
    n = medium.agg(F.sum("n")).first()[0]
    if n:
        rows = level.join(medium.select("t", "key"), ["t", "key"]).join(sketch, "node")
        edges = edges.unionByName(_chunked(rows, ["t", "key"], n, least))
    crowded = sizes.filter(F.col("n") > block_size)
    n = crowded.agg(F.sum("n")).first()[0]
    if n:
        rest = level.join(crowded.select("t", "key"), ["t", "key"]).join(nodes, "node").select("t", "key", "node", "sketch", F.posexplode("bands").alias("t2", "key2")).filter("t <> t2")
        edges = edges.unionByName(_chunked(rest, ["t", "key", "t2", "key2"], BANDS * n, least))
    return materialize(edges.distinct(), "similar-links")


def _fingerprints(width: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                texts = part.column("text").cast(pa.binary()).to_pylist()
                prints = np.array([fingerprint(t or b"", width) for t in texts], np.uint64)
                own = [n for n in part.schema.names if n != "text"]
                yield pa.RecordBatch.from_arrays([*map(part.column, own), pa.array(prints.view(np.int64))], names=[*own, "fp"])

    return run


def simhash(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3) -> DataFrame:
    """doc_id and fp: the fingerprint as a signed 64-bit integer."""
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(_fingerprints(width), "doc_id long, fp long")


def covering_masks(positions: list[int], radius: int) -> list[int]:
    """2^(radius+1)-1 masks over the bit positions, as signed 64-bit integers."""
    n = (1 << (radius + 1)) - 1
    code = {p: i % n + 1 for i, p in enumerate(positions)}
    masks = []
    for a in range(1, n + 1):
        mask = sum(1 << p for p in positions if (code[p] & a).bit_count() & 1)
        masks.append(mask - (1 << BITS) if mask >> (BITS - 1) else mask)
    return masks


def _tables(masks: list[int], fp: Column) -> Column:
    return F.explode(F.array(*[F.struct(F.lit(t).alias("t"), fp.bitwiseAND(F.lit(m)).alias("key")) for t, m in enumerate(masks)]))


def link_forest(fps: np.ndarray, ids: np.ndarray, radius: int, block: int = 1024) -> tuple[np.ndarray, np.ndarray]:
    """Edges (root id, member id) of a spanning forest of the links within the radius.

    A breadth-first walk compares a block of reached fingerprints with those not yet
    reached, so a linked cluster of k costs far less than k^2 and leaves k-1 edges.
    """
    order = np.argsort(ids, kind="stable")
    fps, ids = fps[order], ids[order]
    left = np.arange(len(fps))
    roots, members = [], []
    while len(left) > 1:
        root, left = left[0], left[1:]
        front = np.array([root])
        while len(front) and len(left):
            part, front = front[:block], front[block:]
            near = np.zeros(len(left), bool)
            for x in fps[part]:
                near |= np.bitwise_count(fps[left] ^ x) <= radius
            got, left = left[near], left[~near]
            roots.append(np.full(len(got), ids[root]))
            members.append(ids[got])
            front = np.concatenate([front, got])
    none = np.zeros(0, np.int64)
    return np.concatenate(roots or [none]), np.concatenate(members or [none])


def _links(radius: int):
    def run(group: pa.Table) -> pa.Table:
        u, v = link_forest(group.column("fp").to_numpy().view(np.uint64), group.column("node").to_numpy(), radius)
        return pa.table({"u": pa.array(u, pa.int64()), "v": pa.array(v, pa.int64())})

    return run


def near_links(nodes: DataFrame, radius: int = 3, block_size: int = 4096) -> DataFrame:
    """Edges (u, v) that connect all nodes (node, fp) whose fingerprints are within the radius.

    fp must be distinct. Buckets of one fingerprint are dropped after counting, those of
    two are judged from their least and greatest member, and those over block_size go
    through the second level of masks.
    """
    masks = covering_masks(list(range(BITS)), radius)
    level = materialize(nodes.select("node", "fp", _tables(masks, F.col("fp")).alias("b")).select("node", "fp", "b.t", "b.key"), "simhash-buckets")
    keys = ["t", "key"]
    member = F.struct("node", "fp")
    sizes = level.groupBy(*keys).agg(F.count("*").alias("n"), F.min(member).alias("a"), F.max(member).alias("b")).filter("n > 1")
    sizes = materialize(sizes, "simhash-sizes")
    pairs = sizes.filter((F.col("n") == 2) & (F.bit_count(F.col("a.fp").bitwiseXOR(F.col("b.fp"))) <= radius))
    edges = pairs.select(F.col("a.node").alias("u"), F.col("b.node").alias("v"))
    medium = sizes.filter((F.col("n") > 2) & (F.col("n") <= block_size)).select(*keys)
    edges = edges.unionByName(level.join(medium, keys).groupBy(*keys).applyInArrow(_links(radius), "u long, v long"))
    crowded = sizes.filter(F.col("n") > block_size).select(*keys)
    if not crowded.isEmpty():
        edges = edges.unionByName(_deeper(level.join(crowded, keys), masks, radius))
    return edges.distinct()


def _deeper(rest: DataFrame, masks: list[int], radius: int) -> DataFrame:
    """Links inside crowded buckets: a second round of masks over the bits each table leaves out."""
    second = [[m for m in covering_masks(_outside(masks[t]), radius)] for t in range(len(masks))]
    dealt = rest.select("node", "fp", "t", "key", F.explode(F.sequence(F.lit(0), F.lit(len(masks) - 1))).alias("t2"))
    table = F.array(*[F.array(*[F.lit(m) for m in row]) for row in second])
    dealt = dealt.withColumn("key2", F.col("fp").bitwiseAND(F.get(F.get(table, F.col("t")), F.col("t2"))))
    return dealt.groupBy("t", "key", "t2", "key2").applyInArrow(_links(radius), "u long, v long")


def _outside(mask: int) -> list[int]:
    return [p for p in range(BITS) if not (mask >> p) & 1]


def simhash_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3, radius: int = 3, block_size: int = 4096) -> DataFrame:
    """doc_id, fingerprint (16 hex digits) and component_id (smallest id reachable over links)."""
    prints = materialize(simhash(docs, id_col, text_col, width), "simhash")
    nodes = materialize(prints.groupBy("fp").agg(F.min("doc_id").alias("node")), "simhash-nodes")
    known = nodes.filter("node is not null")
    labels = connected_components(near_links(known, radius, block_size))
    classes = nodes.join(labels, "node", "left").select("fp", F.coalesce("component", "node").alias("component_id"))
    return _labelled(prints, classes)


def _spread(prints: DataFrame, classes: DataFrame, parts: int = 32) -> DataFrame:
    """prints with the columns of classes by their fingerprint. Fingerprint and salt are the join key, so that one
    fingerprint of a third of all documents is dealt to many tasks; the class side has the (fp, salt) pairs that occur."""
    salted = prints.withColumn("salt", F.pmod(F.xxhash64("doc_id"), F.lit(parts)))
    spread = salted.select("fp", "salt").distinct().join(classes, "fp")
    return salted.join(spread, ["fp", "salt"])


def _labelled(prints: DataFrame, classes: DataFrame) -> DataFrame:
    return _spread(prints, classes).select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def without_near_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 5, radius: int = 3, similarity: float = 0.8, block_size: int = 4096) -> DataFrame:
    """One row of each component, with all its columns: that of the smallest id (null last), then of the smallest text
    key. Links are fingerprints within the radius and texts whose shingle sets are alike to the degree asked for: 64-bit
    fingerprints of texts with a Jaccard similarity of 0.8 differ in ten bits, which no covering code of workable size
    reaches, so those meet by least hashes. Vertices are fingerprints, not ids, so null ids are linked like others and an
    id of two texts links nothing."""
    source = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"), text_key(text_col).alias("key"))
    with scratch() as kept:
        prints = materialize(source.mapInArrow(_sketched(width), "doc_id long, key binary, fp long, bands array<long>, sketch binary"), "simhash").withColumn("node", F.xxhash64("sketch", "bands"))
        sets = materialize(prints.groupBy("node").agg(F.min("fp").alias("fp"), F.max("fp").alias("other"), F.first("bands").alias("bands"), F.first("sketch").alias("sketch")), "shingle-sets")
        prints = prints.drop("bands", "sketch")
        own = F.struct(F.col("doc_id").isNull().alias("nameless"), "doc_id", "key")
        nodes = materialize(prints.groupBy("fp").agg(F.min(own).alias("best"), F.count("*").alias("n")), "simhash-nodes")
        alike = similar_links(sets, similarity, block_size)
        at = sets.select("node", "fp")
        alike = alike.join(at.select(F.col("node").alias("u"), F.col("fp").alias("a")), "u").join(at.select(F.col("node").alias("v"), F.col("fp").alias("b")), "v").select(F.col("a").alias("u"), F.col("b").alias("v"))
        several = sets.filter("fp <> other").select("node", F.col("fp").alias("u"))  # one set of shingles, repeated differently
        if not several.isEmpty():
            alike = alike.unionByName(prints.select("node", F.col("fp").alias("v")).join(several, "node").select("u", "v").distinct())
        links = near_links(nodes.select(F.col("fp").alias("node"), "fp"), radius, block_size)
        labels = connected_components(links.unionByName(alike))
        member = nodes.join(labels.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "best", "n", F.coalesce("component", "fp").alias("component"))
        member = materialize(member, "simhash-members")
        heads = member.groupBy("component").agg(F.min("best").alias("head"), F.sum("n").alias("size")).filter("size > 1")
        classes = materialize(member.join(heads, "component").select("fp", "head"), "simhash-heads")
        judged = materialize(_spread(prints, classes).select("doc_id", "key", "head"), "simhash-judged")
        kept.append(judged)
    first = F.col("doc_id").eqNullSafe(F.col("head.doc_id")) & (F.col("key") == F.col("head.key"))
    left = without_rows(docs, judged.filter(~first), id_col, text_col)
    repeated = judged.filter(first).groupBy("doc_id", "key").count().filter("count > 1")
    return one_of_each(left, repeated, id_col, text_col)
