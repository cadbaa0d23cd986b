"""Integer vector sets (vec_id, coords) from the given tables, and the steps that make them."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from nnvote.sources.tables import table


def scale_to_int(v: Column, scale: int) -> Column:
    """Reals to integers: floor(x * scale + 1/2)."""
    return F.transform(v, lambda x: F.floor(x.cast("double") * F.lit(float(scale)) + F.lit(0.5)).cast("long"))


def check_vectors(vecs: DataFrame, d: int) -> tuple[DataFrame, DataFrame]:
    """(valid, quarantined): valid rows have an id and d coordinates, none of them null or not finite."""
    bad = F.exists("coords", lambda x: x.isNull() | F.isnan(x.cast("double")) | (F.abs(x.cast("double")) == float("inf")))
    ok = F.coalesce(F.col("vec_id").isNotNull() & (F.size("coords") == d) & ~bad, F.lit(False))
    return vecs.filter(ok), vecs.filter(~ok)


def vector_stats(vecs: DataFrame) -> tuple[int, int, int]:
    """n, d and t (the largest coordinate by size): the one trip to the driver before a build."""
    top = F.array_max(F.transform("coords", lambda x: F.abs(x)))
    n, d, t = vecs.agg(F.count("*"), F.max(F.size("coords")), F.max(top)).first()
    return n, d or 0, t or 0


def choose_scale(vecs: DataFrame, sample: int = 200) -> int:
    """Smallest power of ten that brings the median nearest distance of a bounded sample of real vectors to 100 or more."""
    rows = vecs.orderBy(F.xxhash64("vec_id")).limit(sample).select("v").collect()
    x = np.array([r.v for r in rows], float)
    gaps = np.sqrt(np.maximum(((x[:, None] - x[None]) ** 2).sum(-1), 0))
    np.fill_diagonal(gaps, np.inf)
    nearest = np.median(gaps.min(1)) if len(x) > 1 else 1.0
    scale = 1
    while nearest * scale < 100 and scale < 10**9:
        scale *= 10
    return scale


def hold_out(vecs: DataFrame, every: int, first: int = 0) -> tuple[DataFrame, DataFrame]:
    """(base, queries): ids divisible by `every` are queries and leave the base; with `first`, the ids below it are."""
    rule = F.col("vec_id") < first if first else F.col("vec_id") % every == 0
    return vecs.filter(~rule), vecs.filter(rule).withColumnRenamed("vec_id", "query_id")


def embeddings(spark: SparkSession, sf_dir: str, scale: int = 1000) -> DataFrame:
    e = table(spark, sf_dir, "embeddings")
    return e.select("vec_id", scale_to_int(F.col("embedding"), scale).alias("coords"))


#: Tokens whose bins a worker remembers, and the longest of them: some 60 MB at most.
CACHE, CACHED_LETTERS = 300_000, 64
BLANKS = str.maketrans("\t\n\r", "   ")


class Bins(dict):
    """Hash bin of a token."""

    def __init__(self, d: int):
        super().__init__()
        self.d = d

    def __missing__(self, token: str) -> int:
        value = int.from_bytes(hashlib.md5(token.encode()).digest()[:4], "big") % self.d
        if len(token) <= CACHED_LETTERS:
            if len(self) >= CACHE:
                self.clear()
            self[token] = value
        return value


def text_histogram(df: DataFrame, id_col: str, text_col: str, d: int, unit: int = 1000) -> DataFrame:
    """Share of each hash bin in a text's tokens, in 1/unit, rounded half up, for each row; texts without tokens have none.
    It is a map: no token leaves its task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bins = Bins(d)
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                ids, rows = [], []
                for vec_id, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True):
                    tokens = [t for t in (text or "").translate(BLANKS).split(" ") if t]
                    if tokens:
                        n = np.bincount(np.fromiter(map(bins.__getitem__, tokens), np.int64, len(tokens)), minlength=d)
                        ids.append(vec_id)
                        rows.append(np.floor(float(unit) * n / len(tokens) + 0.5).astype(np.int64))
                flat = np.concatenate(rows) if rows else np.zeros(0, np.int64)
                coords = pa.ListArray.from_arrays(pa.array(np.arange(0, len(flat) + 1, d), pa.int32()), pa.array(flat))
                yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), coords], names=["vec_id", "coords"])

    return df.select(F.col(id_col).cast("long"), F.lower(F.col(text_col))).mapInArrow(run, "vec_id long, coords array<long>")


def top_variance_dims(vecs: DataFrame, keep: int) -> list[int]:
    """Dimensions of largest population variance, ties to the lower one; fitted by sums of integers per dimension."""
    cells = vecs.select(F.posexplode("coords").alias("dim", "x"))
    n = F.count("*").cast("decimal(38,0)")
    spread = n * F.sum((F.col("x") * F.col("x")).cast("decimal(38,0)")) - F.sum(F.col("x").cast("decimal(19,0)")) * F.sum(F.col("x").cast("decimal(19,0)"))
    rows = cells.groupBy("dim").agg(spread.alias("s")).orderBy(F.desc("s"), "dim").limit(keep).collect()
    return sorted(r.dim for r in rows)


def keep_dims(vecs: DataFrame, dims: list[int]) -> DataFrame:
    return vecs.withColumn("coords", F.array(*[F.get("coords", F.lit(i)) for i in dims]))


def documents_histogram(spark: SparkSession, sf_dir: str, d: int = 192) -> DataFrame:
    return text_histogram(table(spark, sf_dir, "documents"), "doc_id", "text", d)


def documents_top(spark: SparkSession, sf_dir: str, bins: int = 784, keep: int = 50) -> DataFrame:
    """The bins of largest variance among the base (ids not divisible by 20), applied to all rows."""
    all_bins = documents_histogram(spark, sf_dir, bins)
    return keep_dims(all_bins, top_variance_dims(all_bins.filter("vec_id % 20 <> 0"), keep))


def pages_histogram(spark: SparkSession, sf_dir: str, d: int = 32) -> DataFrame:
    return text_histogram(table(spark, sf_dir, "pages"), "page_id", "html", d, 1_000_000)


def conversations_histogram(spark: SparkSession, sf_dir: str, d: int = 192) -> DataFrame:
    turns = table(spark, sf_dir, "conversations").withColumn("vec_id", F.col("conv_id") * 1000 + F.col("turn"))
    return text_histogram(turns, "vec_id", "text", d)


def benchmark_histogram(spark: SparkSession, sf_dir: str, d: int = 192) -> DataFrame:
    return text_histogram(table(spark, sf_dir, "benchmark"), "item_id", "text", d)


def uniform_int(keys: DataFrame, d: int, lo: int = 0, hi: int = 10_000, seed: int = 0) -> DataFrame:
    """Coordinates that a hash of (key, dimension, seed) draws evenly from lo..hi; keys in column vec_id."""
    draw = lambda j: F.lit(lo) + F.conv(F.substring(F.md5(F.concat_ws(":", F.col("vec_id").cast("string"), j.cast("string"), F.lit(str(seed)))), 1, 8), 16, 10).cast("long") % (hi - lo + 1)
    return keys.select("vec_id", F.transform(F.sequence(F.lit(0), F.lit(d - 1)), draw).alias("coords"))


def customer_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders, total price and days since the last order of each customer who has any."""
    o = table(spark, sf_dir, "orders")
    last = F.datediff(F.lit("2001-12-31").cast("date"), F.max("o_orderdate").cast("date"))
    return o.groupBy(F.col("o_custkey").alias("vec_id")).agg(F.array(F.count("*"), F.floor(F.sum(F.col("o_totalprice").cast("decimal(18,2)")) / 1000).cast("long"), last.cast("long")).alias("coords"))


#: Dimensions that types of events may become.
MOST_TYPES = 1000


def user_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts of the event types per user, types in the order of their names."""
    e = table(spark, sf_dir, "events")
    kinds = [r[0] for r in e.select("event_type").distinct().orderBy("event_type").limit(MOST_TYPES + 1).collect()]
    if len(kinds) > MOST_TYPES:
        raise ValueError(f"more than {MOST_TYPES} types: each is a dimension of its own")
    return e.groupBy(F.col("user_id").alias("vec_id")).agg(F.array(*[F.count_if(F.col("event_type") == k) for k in kinds]).alias("coords"))


def line_numbers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quantity, price, discount and tax of line items as integers; the key isn't unique, so ids hash the whole row."""
    li = table(spark, sf_dir, "lineitem")
    whole = lambda c, s: F.floor(F.col(c) * s + 0.5).cast("long")
    return li.select(F.xxhash64(*li.columns).alias("vec_id"), F.array(whole("l_quantity", 1), whole("l_extendedprice", 1), whole("l_discount", 100), whole("l_tax", 100)).alias("coords")).dropDuplicates(["vec_id"])
