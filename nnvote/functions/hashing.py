"""Fixed-point projection hashes with wide offsets, their levels, and the SQL functions around them.

Projections and coordinates are integers whose partial sums stay below 2^52, so numpy's
float64 products, SQL's 64-bit sums and any other order of summation agree bit for bit.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from nnvote.functions.params import max_level

BITS = 16
#: Objects that are signed at a time: some hundreds of buckets each, eight bytes a bucket.
SIGNED = 2048


@dataclass(frozen=True)
class FunctionBase:
    """m hash functions floor((a.x + b) / width) over d integer coordinates; levels are powers of c up to c^levels."""

    a: np.ndarray
    b: np.ndarray
    width: int
    c: int
    levels: int
    seed: int

    @property
    def m(self) -> int:
        return len(self.b)

    @property
    def d(self) -> int:
        return self.a.shape[1]

    def bids(self, x: np.ndarray) -> np.ndarray:
        """Bucket numbers (rows, m) of integer rows."""
        h = x.astype(np.float64) @ self.a.T.astype(np.float64) + self.b
        return np.floor(h / self.width).astype(np.int64)

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(i, [int(v) for v in self.a[i]], int(self.b[i])) for i in range(self.m)], "fn int, a array<long>, b long")

    def first(self, m: int) -> FunctionBase:
        return replace(self, a=self.a[:m], b=self.b[:m])

    def sql_values(self) -> str:
        """The base as rows (fn, a, b) for a WITH clause."""
        rows = ", ".join(f"({i}, [{', '.join(map(str, self.a[i]))}]::BIGINT[], {self.b[i]}::BIGINT)" for i in range(self.m))
        return f"(SELECT * FROM (VALUES {rows}) AS t(fn, a, b))"


def check_headroom(t: int, d: int, a_max: int, b_max: int) -> None:
    if t * d * a_max + b_max >= 1 << 52:
        raise ValueError("coordinates, dimensions or levels too large for exact projections: scale down or use fewer bits")


def make_base(d: int, m: int, c: int, t: int, w: float = 1.0, seed: int = 0, offset_rule: str = "exact", levels: int | None = None) -> FunctionBase:
    """m functions for coordinates of at most t in size (data and queries).

    Offsets are uniform over c^E * w ('exact': a whole number of top-level buckets for
    every w) or c^E * w^2 ('squared'); both agree at w = 1. The first functions of a larger
    base are those of a smaller one, so a base can grow with its table.
    """
    rng, offsets = np.random.default_rng(seed), np.random.default_rng([seed, 1])
    e = max_level(t, d, c) if levels is None else levels
    span = float(c) ** e * (w if offset_rule == "exact" else w * w)
    a = np.rint(rng.standard_normal((m, d)) * (1 << BITS)).astype(np.int64)
    b = np.floor(offsets.random(m) * span * (1 << BITS)).astype(np.int64)
    check_headroom(t, d, int(np.abs(a).max(initial=1)), int(b.max(initial=0)))
    return FunctionBase(a, b, round(w * (1 << BITS)), c, e, seed)


def basic_base(d: int, m: int, w: float = 1.0, seed: int = 0) -> FunctionBase:
    """Functions with offsets inside one bucket: no levels can be derived from them."""
    rng = np.random.default_rng(seed)
    a = np.rint(rng.standard_normal((m, d)) * (1 << BITS)).astype(np.int64)
    b = np.floor(rng.random(m) * w * (1 << BITS)).astype(np.int64)
    return FunctionBase(a, b, round(w * (1 << BITS)), 2, 0, seed)


def matrix(column: pa.Array) -> np.ndarray:
    """Rows of a list column of equal lengths."""
    n = len(column)
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(n, -1) if n else flat.reshape(0, 1)


def sign(vecs: DataFrame, base: FunctionBase, keep_coords: bool = False) -> DataFrame:
    """(vec_id, bids) of (vec_id, coords), with coords if asked for: one Arrow pass, no shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, SIGNED):
                part = batch.slice(at, SIGNED)
                bids = base.bids(matrix(part.column("coords")))
                lists = pa.ListArray.from_arrays(pa.array(np.arange(0, bids.size + 1, base.m), pa.int32()), pa.array(bids.ravel()))
                own = {"vec_id": part.column("vec_id"), "bids": lists} | ({"coords": part.column("coords")} if keep_coords else {})
                yield pa.RecordBatch.from_arrays(list(own.values()), names=list(own))

    schema = "vec_id long, bids array<long>" + ", coords array<long>" * keep_coords
    return vecs.select("vec_id", F.col("coords").cast("array<bigint>").alias("coords")).mapInArrow(run, schema)


def dot(x: Column, y: Column) -> Column:
    return F.aggregate(F.zip_with(x, y, lambda p, q: p * q), F.lit(0).cast("long"), lambda s, p: s + p)


def dist2(x: Column, y: Column) -> Column:
    """Exact squared distance of integer vectors."""
    return F.aggregate(F.zip_with(x, y, lambda p, q: (p - q) * (p - q)), F.lit(0).cast("long"), lambda s, p: s + p)


def sign_sql(vecs: DataFrame, base: FunctionBase) -> DataFrame:
    """(vec_id, fn, bid) by expressions alone; the base is the small side."""
    h = dot(F.col("a"), F.col("coords")) + F.col("b")
    return vecs.crossJoin(F.broadcast(base.frame(vecs.sparkSession))).select("vec_id", "fn", level_bid(h, base.width).alias("bid"))


def level_bid(h: Column, r: int) -> Column:
    """Floor of h / r, also for negative h (integer division truncates)."""
    return ((h - F.pmod(h, F.lit(r))) / F.lit(r)).cast("long")


def level_range(h: Column, r: int) -> tuple[Column, Column]:
    """First and last level-1 bucket of h's level-r bucket."""
    low = h - F.pmod(h, F.lit(r))
    return low, low + F.lit(r - 1)


def delta_ranges(h: Column, r: int, c: int) -> Column:
    """The one or two runs of level-1 buckets that level c*r adds to level r, as an array of (lo, hi)."""
    inner, outer = level_range(h, r), level_range(h, r * c)
    runs = F.array(F.struct(outer[0].alias("lo"), (inner[0] - 1).alias("hi")), F.struct((inner[1] + 1).alias("lo"), outer[1].alias("hi")))
    return F.filter(runs, lambda x: x["lo"] <= x["hi"])


def meets(a: Column, b: Column, c: int, levels: int) -> Column:
    """Whether two buckets fall together at the top level, and so at some level."""
    return F.floor(a / float(c**levels)) == F.floor(b / float(c**levels))


def levels_apart(a: Column, b: Column, c: int, levels: int) -> Column:
    """How many of the levels below the top keep two buckets apart: since levels nest, that is where they meet if they
    do. A flat sum that is evaluated once; doubles hold these integers exactly."""
    apart = F.lit(0)
    for j in range(levels):
        apart = apart + (F.floor(a / float(c**j)) != F.floor(b / float(c**j))).cast("int")
    return apart


def meet_level(a: Column, b: Column, c: int, levels: int) -> Column:
    """Least level at which two buckets fall together; null if none up to the top."""
    return F.when(meets(a, b, c, levels), levels_apart(a, b, c, levels))


def meet_level_sql(a: str, b: str, c: int, levels: int) -> str:
    """The same for DuckDB."""
    cases = " ".join(f"WHEN floor({a} / {float(c**j)}) = floor({b} / {float(c**j)}) THEN {j}" for j in range(levels + 1))
    return f"CASE {cases} END"


def register_functions(spark: SparkSession) -> None:
    """Temporary SQL functions that Catalyst inlines: vec_dot, vec_dist2, level_bid, range_lo, range_hi; and collision_prob over Arrow."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION vec_dot(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS BIGINT RETURN aggregate(zip_with(a, b, (x, y) -> x * y), 0L, (s, x) -> s + x)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION vec_dist2(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS BIGINT RETURN aggregate(zip_with(a, b, (x, y) -> (x - y) * (x - y)), 0L, (s, x) -> s + x)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION level_bid(h BIGINT, r BIGINT) RETURNS BIGINT RETURN CAST((h - pmod(h, r)) / r AS BIGINT)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION range_lo(h BIGINT, r BIGINT) RETURNS BIGINT RETURN h - pmod(h, r)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION range_hi(h BIGINT, r BIGINT) RETURNS BIGINT RETURN h - pmod(h, r) + r - 1")
    spark.udf.register("collision_prob", collision_prob_udf())


def collision_prob_udf():
    """Arrow UDF: collision chance of columns of distances and widths (Spark SQL has no error function)."""
    from pyspark.sql.types import DoubleType

    from nnvote.functions.params import collision_prob

    def run(s: pd.Series, w: pd.Series) -> pd.Series:
        return pd.Series([collision_prob(x, y) for x, y in zip(s, w, strict=True)], dtype="float64")

    return F.pandas_udf(run, DoubleType())
