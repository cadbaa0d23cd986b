"""Exact dedup with DataFrame functions only.

Texts are equal when they are identical after deleting white space
[\\x20\\x09-\\x0D]. Documents meet by a 128-bit hash of the normalised text; inside
groups of two or more the normalised bytes themselves are compared, so that a
collision of the hash can't merge different texts.

Defined results: a null text counts as empty, all empty texts are one group. Of a
group the text with most code points stays, then the smallest id (a null id sorts
first). The id names a document: rows that repeat an id and its text share one
verdict. Further columns of the input are ignored. An empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nnvote.llm.rows import one_of_each, text_key, without_rows
from nnvote.plans.broadcasts import bounded
from nnvote.sources.storage import materialize

BLANKS = r"[\x20\x09-\x0D]+"


def squeezed(text: Column) -> Column:
    """The text without white space; null counts as empty."""
    return F.regexp_replace(F.coalesce(text, F.lit("")), BLANKS, "")


def content_hash(norm: Column) -> Column:
    """128 bits of the normalised text."""
    return F.unhex(F.md5(norm))


def exact_dedup(
    docs: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    hash_fn: Callable[[Column], Column] = content_hash,
    hot_rows: int = 100_000,
    salts: int = 64,
) -> DataFrame:
    """One row per document: doc_id, keep_id, group_size, kept, text_sha256.

    The text is read twice: once for hashes and lengths, once for the documents of
    repeated hashes alone. Only (hash, length, id) rows are shuffled for grouping,
    with partial sums, so a hot group arrives as one row per task. hot_rows is the
    size from which a group's key is salted where the groups must be joined by
    shuffle; at most rows / hot_rows groups can be that large.
    """
    source = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    norm = squeezed(F.col("text"))
    hashed = source.select("doc_id", norm.alias("norm"), F.length(F.coalesce("text", F.lit(""))).cast("long").alias("points"))
    rows = materialize(
        hashed.select("doc_id", "points", hash_fn(F.col("norm")).alias("h"), F.unhex(F.sha2("norm", 256)).alias("sha")),
        "exact-rows",
    )
    best = F.min(F.struct((-F.col("points")).alias("short"), "doc_id")).alias("best")
    groups = materialize(
        rows.groupBy("h").agg(F.count("*").alias("group_size"), best).filter("group_size > 1").select("h", "group_size", F.col("best.doc_id").alias("keep_id")),
        "exact-groups",
    )
    n_groups = groups.count()
    keys, fits = bounded(groups.select("h"), n_groups, 64)
    again = hashed.select("doc_id", "points", "norm", hash_fn(F.col("norm")).alias("h"))
    if fits:
        repeated = again.join(keys, "h", "left_semi")
    else:
        salted, spread = _salted(again, groups, hot_rows, salts)
        repeated = salted.join(spread.select("h", "salt"), ["h", "salt"], "left_semi")
    texts = repeated.groupBy("h", "norm").agg(F.count("*").alias("group_size"), best)
    clashing = materialize(texts.groupBy("h").agg(F.count("*").alias("n")).filter("n > 1").select("h"), "exact-clashes")
    plain, apart = rows, None
    if not clashing.isEmpty():
        plain = rows.join(clashing, "h", "left_anti")
        apart = _apart(again, clashing, best)
    out = _verdicts(plain, groups, n_groups, hot_rows, salts)
    return out.unionByName(apart) if apart is not None else out


def _apart(again: DataFrame, clashing: DataFrame, best: Column) -> DataFrame:
    """Verdicts for hashes that hold more than one text: the text itself is the key."""
    rows = again.join(clashing, "h", "left_semi")
    classes = rows.groupBy("h", "norm").agg(F.count("*").alias("group_size"), best)
    return rows.join(classes, ["h", "norm"]).select(
        "doc_id",
        F.col("best.doc_id").alias("keep_id"),
        "group_size",
        F.col("doc_id").eqNullSafe(F.col("best.doc_id")).alias("kept"),
        F.sha2("norm", 256).alias("text_sha256"),
    )


def _salted(rows: DataFrame, groups: DataFrame, hot_rows: int, salts: int) -> tuple[DataFrame, DataFrame]:
    """rows and groups with a salt beside h: rows of hot groups are dealt to `salts` of them, where their group is repeated."""
    hot = groups.filter(F.col("group_size") > hot_rows).select("h", F.lit(salts).alias("parts"))
    hot, _ = bounded(hot, hot.count(), 32)
    salt = F.pmod(F.xxhash64("doc_id", "points"), F.coalesce("parts", F.lit(1))).cast("int")
    spread = groups.withColumn("salt", F.explode(F.sequence(F.lit(0), F.when(F.col("group_size") > hot_rows, salts - 1).otherwise(0))))
    return rows.join(hot, "h", "left").withColumn("salt", salt).drop("parts"), spread


def _verdicts(rows: DataFrame, groups: DataFrame, n_groups: int, hot_rows: int, salts: int) -> DataFrame:
    found, fits = bounded(groups, n_groups, 96)
    if fits:
        joined = rows.join(found, "h", "left")
    else:
        salted, spread = _salted(rows, groups, hot_rows, salts)
        joined = salted.join(spread, ["h", "salt"], "left")
    keep = F.when(F.col("group_size").isNull(), F.col("doc_id")).otherwise(F.col("keep_id"))
    return joined.select(
        "doc_id",
        keep.alias("keep_id"),
        F.coalesce("group_size", F.lit(1)).cast("long").alias("group_size"),
        F.col("doc_id").eqNullSafe(keep).alias("kept"),
        F.lower(F.hex("sha")).alias("text_sha256"),
    )


def without_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row of each group of equal texts, with all its columns: that of the text with most code points, then of
    the smallest id (null first), then of the smallest text key. Texts are equal if 256 bits of them normalised are."""
    source = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    points = F.length(F.coalesce("text", F.lit(""))).cast("long").alias("points")
    hashed = source.select("doc_id", text_key().alias("key"), F.unhex(F.sha2(squeezed(F.col("text")), 256)).alias("sha"), points)
    texts = materialize(hashed.groupBy("sha", "doc_id", "key", "points").agg(F.count("*").alias("n")), "exact-texts")
    best = F.min(F.struct((-F.col("points")).alias("short"), "doc_id", "key")).alias("best")
    groups = materialize(texts.groupBy("sha").agg(F.sum("n").alias("size"), best, F.min_by("n", F.struct(-F.col("points"), "doc_id", "key")).alias("n")).filter("size > 1"), "exact-groups")
    side, _ = bounded(groups.select("sha", "best"), groups.count(), 128)
    first = F.col("doc_id").eqNullSafe(F.col("best.doc_id")) & F.col("key").eqNullSafe(F.col("best.key"))
    left = without_rows(docs, texts.join(side, "sha").filter(~first), id_col, text_col)
    return one_of_each(left, groups.filter("n > 1").select("best.doc_id", "best.key"), id_col, text_col)


ORACLE = r"""
WITH n AS (
  SELECT doc_id, length(coalesce(text, '')) AS points,
         regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g') AS norm
  FROM documents),
g AS (SELECT norm, count(*) AS group_size, arg_min(doc_id, (-points, doc_id)) AS keep_id FROM n GROUP BY norm)
SELECT doc_id, keep_id, CAST(group_size AS BIGINT) AS group_size, doc_id = keep_id AS kept, sha256(norm) AS text_sha256
FROM n JOIN g USING (norm)
"""
