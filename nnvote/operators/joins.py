"""Joins that Spark has no operator for, composed from equi-joins, windows and bounded broadcasts."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def range_join(points: DataFrame, ranges: DataFrame, point: str, lo: str, hi: str, width: int, key: list[str] | None = None) -> DataFrame:
    """Rows with lo <= point <= hi: ranges are dealt to the bins of `width` they touch, and meet points by bin."""
    keys = key or []
    r = ranges.withColumn("__bin", F.explode(F.sequence(F.floor(F.col(lo) / width), F.floor(F.col(hi) / width))))
    p = points.withColumn("__bin", F.floor(F.col(point) / width))
    return p.join(r, [*keys, "__bin"]).filter(F.col(point).between(F.col(lo), F.col(hi))).drop("__bin")


def interval_join(left: DataFrame, right: DataFrame, key: list[str], left_time: str, right_time: str, lower: int, upper: int) -> DataFrame:
    """Pairs of a key whose right time lies lower..upper seconds after the left one; each pair comes once.
    Time is cut into bins as long as the interval, so a left row looks into two or three of them."""
    width = max(1, upper - lower)
    seconds = lambda c: F.unix_micros(F.col(c).cast("timestamp")) / 1_000_000
    a = left.withColumn("__s", seconds(left_time))
    a = a.withColumn("__bin", F.explode(F.sequence(F.floor((F.col("__s") + lower) / width), F.floor((F.col("__s") + upper) / width))))
    b = right.withColumn("__t", seconds(right_time)).withColumn("__bin", F.floor(F.col("__t") / width))
    return a.join(b, [*key, "__bin"]).filter((F.col("__t") - F.col("__s")).between(lower, upper)).drop("__s", "__t", "__bin")


def asof_join(left: DataFrame, right: DataFrame, key: list[str], time: str, values: list[str], direction: str = "backward", tolerance: float | None = None) -> DataFrame:
    """left with, for each row, the values of the right row of its key that is last at or before it (backward), first at
    or after it (forward) or closest (nearest, ties backward). One union, one shuffle, no row-by-row search."""
    if direction not in ("backward", "forward", "nearest"):
        raise ValueError(f"direction {direction!r}")
    held = F.struct(F.col(time).alias("__t"), *[F.col(v) for v in values])
    own = [c for c in left.columns if c not in values]
    a = left.select(*own, F.lit(None).cast(right.select(held.alias("x")).schema["x"].dataType).alias("__r"), F.lit(1).alias("__side"))
    b = right.select(*[F.col(c) if c in [*key, time] else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in own], held.alias("__r"), F.lit(0).alias("__side"))
    w = Window.partitionBy(*key)
    before = F.last("__r", ignorenulls=True).over(w.orderBy(time, "__side").rowsBetween(Window.unboundedPreceding, 0))
    after = F.first("__r", ignorenulls=True).over(w.orderBy(F.col(time), F.col("__side").desc()).rowsBetween(0, Window.unboundedFollowing))
    both = a.unionByName(b).withColumn("__b", before).withColumn("__a", after).filter("__side = 1")
    gap = lambda c: F.abs(F.unix_micros(F.col(time).cast("timestamp")) - F.unix_micros(F.col(f"{c}.__t").cast("timestamp"))) / 1e6
    picks = {"backward": F.col("__b"), "forward": F.col("__a"), "nearest": F.when(F.col("__a").isNull() | (gap("__b") <= gap("__a")), F.col("__b")).otherwise(F.col("__a"))}
    out = both.withColumn("__p", picks[direction])
    if tolerance is not None:
        out = out.withColumn("__p", F.when(gap("__p") <= tolerance, F.col("__p")))
    return out.select(*own, *[F.col(f"__p.{v}").alias(v) for v in values])


def salted_join(big: DataFrame, small: DataFrame, key: list[str], salts: int = 16, how: str = "inner", spread: Column | None = None) -> DataFrame:
    """Join on key plus a salt: each big row takes one, each small row is repeated for all. For keys that hold a large
    share of the big side; left joins keep their meaning since the big side isn't repeated."""
    if how not in ("inner", "left", "left_semi", "left_anti"):
        raise ValueError(f"how {how!r}: the salted side must be kept")
    b = big.withColumn("__salt", F.pmod(spread if spread is not None else F.xxhash64(*big.columns), F.lit(salts)).cast("int"))
    s = small.withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return b.join(s, [*key, "__salt"], how).drop("__salt")


def top_k_per_group(df: DataFrame, keys: list[str], order: list[Column], k: int) -> DataFrame:
    """The first k rows of each group with rank; Spark limits each task's groups before the shuffle."""
    w = Window.partitionBy(*keys).orderBy(*order)
    return df.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k)


def prefix_sum(df: DataFrame, key: str, order: str, value: str, slices: int = 64) -> DataFrame:
    """df with total: the sum of value over rows of the key up to this one, ties of order by all columns.

    Two passes: slices of the order's range are summed, their running totals added to a window inside (key, slice);
    no task sees a whole key. Slice bounds come from approximate quantiles, which only balance the load."""
    cuts = df.select(F.percentile_approx(F.col(order).cast("double"), [i / slices for i in range(1, slices)]).alias("q")).first().q or []
    at = F.lit(0)
    for c in sorted(set(cuts)):
        at = at + F.when(F.col(order).cast("double") > c, 1).otherwise(0)
    rows = df.withColumn("__slice", at)
    sums = rows.groupBy(key, "__slice").agg(F.sum(value).alias("__sum"))
    up = Window.partitionBy(key).orderBy("__slice").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sums.select(F.col(key).alias("__k"), F.col("__slice").alias("__p"), F.coalesce(F.sum("__sum").over(up), F.lit(0)).alias("__off"))
    inside = Window.partitionBy(key, "__slice").orderBy(order, *[c for c in df.columns if c != order]).rowsBetween(Window.unboundedPreceding, 0)
    joined = rows.withColumn("__in", F.sum(value).over(inside)).join(offsets, F.col(key).eqNullSafe(F.col("__k")) & (F.col("__slice") == F.col("__p")))
    return joined.withColumn("total", F.col("__in") + F.col("__off")).drop("__in", "__off", "__k", "__p", "__slice")


def lateral_top(outer: DataFrame, inner: DataFrame, correlated: str, k: int, order: str) -> DataFrame:
    """Per row of outer the first k rows of inner under a correlated condition, as a LATERAL subquery."""
    sql = "SELECT o.*, i.* FROM {outer} o, LATERAL (SELECT * FROM {inner} WHERE " + correlated + f" ORDER BY {order} LIMIT {k}) i"
    return outer.sparkSession.sql(sql, outer=outer, inner=inner)
