"""Mixing sources to target weights.

A source's weight is the next of a repeating list, sources in code-point order with
null last. All sources together are to give share times the corpus, dealt by weight;
a target can't exceed max_epochs times its source's size, and what is cut off is dealt
to the others by weight until all fit. That water level has a closed form: order
sources by cap / weight, and the level is that of the first source which would stay
below its cap if all before it were full.

Documents of a source are ordered by a hash-random key. Whole epochs are taken as
long as the target covers the source, the last, partial epoch ends exactly at the
budget. The running totals are distributed: the key's range is cut into slices of
about slice_rows documents (5,000 by default), slice totals are summed up per source over the small slice
table, and the remaining prefix is a window inside (source, slice) - so a source with
a third of all rows is spread over as many tasks as it has slices.

Defined results: a null text has size 0; documents of size 0 take 0. Ties of the key
(repeated ids) are ordered by id and size. Further columns are kept out of the
result. An empty table gives no rows. A source whose documents are all empty has
target 0.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from nnvote.sources.storage import materialize

WORDS = r"[^\x20\x09-\x0D]+"


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORDS)), F.lit(0)).cast("long")


def source_targets(sizes: DataFrame, weights: tuple[int, ...], share: float, max_epochs: int) -> DataFrame:
    """sizes (source, source_size), one row per source, with target. The windows run over the list of sources only."""
    order = Window.orderBy(F.col("source").asc_nulls_last())
    listed = F.array(*[F.lit(float(w)) for w in weights])
    everything = Window.partitionBy()
    w = sizes.withColumn("weight", F.get(listed, F.pmod(F.row_number().over(order) - 1, F.lit(len(weights)))))
    w = w.withColumn("cap", F.col("source_size") * float(max_epochs)).withColumn("budget", F.sum("source_size").over(everything) * share)
    fill = Window.orderBy(F.col("cap") / F.col("weight"), F.col("source").asc_nulls_last())
    before = fill.rowsBetween(Window.unboundedPreceding, -1)
    onward = fill.rowsBetween(Window.currentRow, Window.unboundedFollowing)
    w = w.withColumn("level", (F.col("budget") - F.coalesce(F.sum("cap").over(before), F.lit(0.0))) / F.sum("weight").over(onward))
    w = w.withColumn("fits", F.col("level") * F.col("weight") <= F.col("cap"))
    w = w.withColumn("water", F.min(F.when(F.col("fits"), F.struct((F.col("cap") / F.col("weight")).alias("o"), F.col("level").alias("l")))).over(everything))
    target = F.least(F.col("cap"), F.coalesce(F.col("water.l"), F.lit(float("inf"))) * F.col("weight"))
    return w.select("source", "source_size", target.alias("target"))


def mix(
    docs: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    source_col: str = "source",
    weights: tuple[int, ...] = (3, 1, 2),
    share: float = 1.5,
    max_epochs: int = 2,
    seed: int = 7,
    slice_rows: int = 5_000,
) -> DataFrame:
    """doc_id, source, size, source_size, target, taken: the words the mix takes of each document."""
    key = F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(F.col("doc_id").cast("string"), F.lit(""))))
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(source_col).alias("source"), word_count(F.col(text_col)).alias("size"))
    rows = materialize(rows.withColumn("key", key), "mix-rows")
    n, slices = rows.count(), 1
    while slices * slice_rows < n:
        slices *= 2
    part = F.floor(F.conv(F.substring("key", 1, 8), 16, 10).cast("double") * slices / 2**32).cast("long")
    rows = rows.withColumn("slice", part)
    totals = rows.groupBy("source", "slice").agg(F.sum("size").alias("words"))
    totals = materialize(totals, "mix-slices")
    targets = source_targets(totals.groupBy("source").agg(F.sum("words").alias("source_size")), weights, share, max_epochs)
    up_to = Window.partitionBy("source").orderBy("slice").rowsBetween(Window.unboundedPreceding, -1)
    offsets = totals.select("source", "slice", F.coalesce(F.sum("words").over(up_to), F.lit(0)).alias("offset"))
    offsets = offsets.join(targets.withColumnRenamed("source", "s"), F.col("source").eqNullSafe(F.col("s"))).drop("s")
    inside = Window.partitionBy("source", "slice").orderBy("key", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    placed = rows.withColumn("ahead", F.coalesce(F.sum("size").over(inside), F.lit(0)))
    right = offsets.withColumnsRenamed({"source": "s", "slice": "p"})
    placed = placed.join(right, F.col("source").eqNullSafe(F.col("s")) & (F.col("slice") == F.col("p")))
    budget = F.floor("target")
    epochs = F.when(F.col("source_size") > 0, F.floor(budget / F.col("source_size"))).otherwise(0)
    rest = budget - epochs * F.col("source_size")
    last = F.least(F.greatest(rest - F.col("offset") - F.col("ahead"), F.lit(0)), F.col("size"))
    return placed.select("doc_id", "source", "size", "source_size", "target", (epochs * F.col("size") + last).cast("long").alias("taken"))


def mixed_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **how) -> DataFrame:
    """The rows of the mix with all columns of docs: one copy for each whole epoch, and for the document at the
    budget's end a copy cut after its last word taken. Rows that repeat an id get the largest take among them."""
    plan = mix(docs, id_col, text_col, **how).filter("taken > 0").groupBy(F.col("doc_id").alias("__id")).agg(F.max("taken").alias("__taken"))
    out = docs.join(plan, docs[id_col].eqNullSafe(F.col("__id"))).withColumn("__size", word_count(F.col(text_col)))
    part = F.col("__taken") % F.col("__size")
    whole = F.array_repeat(F.col("__size"), F.floor(F.col("__taken") / F.col("__size")).cast("int"))
    out = out.withColumn("__words", F.explode(F.concat(whole, F.when(part > 0, F.array(part)).otherwise(F.array().cast("array<bigint>")))))
    first = F.array_join(F.slice(F.regexp_extract_all(F.col(text_col), F.lit(f"({WORDS})")), F.lit(1), F.col("__words").cast("int")), " ")
    text = F.when(F.col("__words") == F.col("__size"), F.col(text_col)).otherwise(first)
    return out.withColumn(text_col, text).select(*docs.columns)


ORACLE = r"""
WITH r AS (
  SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size,
         md5('7:' || coalesce(CAST(doc_id AS VARCHAR), '')) AS key
  FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM r GROUP BY source),
w AS (SELECT *, CAST([3, 1, 2][(row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1] AS DOUBLE) AS weight,
             2.0::DOUBLE * source_size AS cap, 1.5::DOUBLE * sum(source_size) OVER () AS budget FROM s),
l AS (SELECT *, (budget - coalesce(sum(cap) OVER (ORDER BY cap / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
             / sum(weight) OVER (ORDER BY cap / weight, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level FROM w),
v AS (SELECT *, first_value(CASE WHEN level * weight <= cap THEN level END IGNORE NULLS) OVER (ORDER BY cap / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS water FROM l),
t AS (SELECT source, source_size, least(cap, coalesce(water, CAST('inf' AS DOUBLE)) * weight) AS target FROM v),
p AS (SELECT r.*, t.source_size, t.target, CAST(floor(t.target) AS BIGINT) AS goal,
             CAST(coalesce(sum(size) OVER (PARTITION BY r.source ORDER BY key, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS ahead
      FROM r JOIN t ON r.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, source, size, source_size, target,
       CAST(CASE WHEN source_size = 0 THEN 0 ELSE (goal // source_size) * size + least(greatest(goal % source_size - ahead, 0), size) END AS BIGINT) AS taken
FROM p
"""
