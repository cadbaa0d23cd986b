"""Rows by what they hold: filtering stages judge rows, and an id may be null or stand for several texts.

A row's key is its id together with 128 bits of its text, both compared null-safely, a
null text counting as empty. A null id names nothing: each text under it is a document of
its own. Rows with the same id and the same text are copies of each other.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nnvote.plans.broadcasts import bounded
from nnvote.sources.storage import materialize


def text_key(text: str = "text") -> Column:
    return F.unhex(F.md5(F.coalesce(F.col(text), F.lit(""))))


def without_rows(docs: DataFrame, lost: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of docs whose id and text are not in lost (doc_id, key), with all their columns."""
    lost = materialize(lost.select(F.col("doc_id").alias("__id"), F.col("key").alias("__key")).distinct(), "lost")
    lost, _ = bounded(lost, lost.count(), 64)
    own = text_key(text_col).eqNullSafe(F.col("__key")) & docs[id_col].eqNullSafe(F.col("__id"))
    return docs.join(lost, own, "left_anti")


def one_of_each(docs: DataFrame, repeated: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs with one row for each id and text of repeated (doc_id, key); only the rows concerned are shuffled."""
    if repeated.isEmpty():
        return docs
    keyed = docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("row"), docs[id_col].alias("__id"), text_key(text_col).alias("__key"))
    marks = repeated.select(F.col("doc_id").alias("__i"), F.col("key").alias("__k"))
    own = F.col("__id").eqNullSafe(F.col("__i")) & F.col("__key").eqNullSafe(F.col("__k"))
    single = keyed.join(marks, own, "left_semi").groupBy("__id", "__key").agg(F.min_by("row", F.xxhash64("row")).alias("row"))
    return keyed.join(marks, own, "left_anti").select("row.*").unionByName(single.select("row.*"))
