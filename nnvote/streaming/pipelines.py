"""Structured Streaming around the index: ingest, queries on arriving vectors, windows over events, state per user."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from nnvote.functions.hashing import FunctionBase, sign
from nnvote.functions.params import VoteParams, planned
from nnvote.operators.exact import top_k
from nnvote.operators.index import VoteIndex, postings_of
from nnvote.operators.search import Rules, knn


def read_files(spark: SparkSession, path: str, schema, files_per_trigger: int = 1) -> DataFrame:
    """A file source; schema as of the batch table."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def run_available(df: DataFrame, checkpoint: str, write: Callable[[DataFrame, int], None] | None = None, path: str | None = None, mode: str = "append") -> None:
    """Process everything that is there and stop: into foreachBatch or as parquet."""
    w = df.writeStream.outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True)
    q = w.foreachBatch(write).start() if write else w.format("parquet").option("path", path).start()
    q.awaitTermination()


def ingest_postings(vectors: DataFrame, base: FunctionBase, path: str, checkpoint: str) -> None:
    """Sign arriving vectors and add their postings, one folder per batch: a replayed batch overwrites its own."""

    def write(batch: DataFrame, batch_id: int) -> None:
        postings_of(sign(batch, base)).write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    run_available(vectors, checkpoint, write)


def answer_queries(queries: DataFrame, index: VoteIndex, rules: Rules, path: str, checkpoint: str) -> None:
    """k nearest neighbours of arriving queries against a static index, batch by batch."""

    def write(batch: DataFrame, batch_id: int) -> None:
        knn(index, batch.persist(), rules).write.mode("overwrite").parquet(f"{path}/batch={batch_id}")
        batch.unpersist()

    run_available(queries, checkpoint, write)


def first_deliveries(vectors: DataFrame, time: str, late: str = "30 minutes", key: str = "vec_id") -> DataFrame:
    """Re-delivered rows dropped as long as the watermark remembers their key."""
    return vectors.withWatermark(time, late).dropDuplicatesWithinWatermark([key])


def instants(df: DataFrame, time: str = "ts") -> DataFrame:
    """Watermarks need instants; times without a zone are read in the session's."""
    return df.withColumn(time, F.col(time).cast("timestamp"))


def event_windows(events: DataFrame, width: str = "1 hour", slide: str | None = None, late: str = "30 minutes") -> DataFrame:
    """Counts and sums per type in tumbling or sliding windows; rows later than the watermark are dropped."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    g = instants(events).withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum("event_id").alias("ids"))
    return g.select(F.col("w.start").cast("timestamp_ntz").alias("start"), F.col("w.end").cast("timestamp_ntz").alias("stop"), "event_type", "n", "ids")


def event_sessions(events: DataFrame, gap: str = "6 hours", late: str = "30 minutes") -> DataFrame:
    g = instants(events).withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))
    return g.select(F.col("w.start").cast("timestamp_ntz").alias("start"), F.col("w.end").cast("timestamp_ntz").alias("stop"), "user_id", "n")


def view_to_purchase(events_a: DataFrame, events_b: DataFrame, hours: int = 6, late: str = "1 hour") -> DataFrame:
    """Stream-stream join: purchases within hours of a view of the same user."""
    v = instants(events_a).filter("event_type = 'view'").select(F.col("user_id").alias("u"), F.col("event_id").alias("view_id"), F.col("ts").alias("seen")).withWatermark("seen", late)
    p = instants(events_b).filter("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase_id"), F.col("ts").alias("bought")).withWatermark("bought", late)
    return v.join(p, F.expr(f"u = user_id AND bought >= seen AND bought <= seen + INTERVAL {hours} HOURS")).select("view_id", "purchase_id")


PROFILE = "user_id long, n long, total double"


def _profile(key: tuple, rows: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    n, total = state.get if state.exists else (0, 0.0)
    for part in rows:
        n, total = n + len(part), total + float(part["value"].sum())
    state.update((n, total))
    yield pd.DataFrame({"user_id": [key[0]], "n": [n], "total": [total]})


def user_profiles(events: DataFrame) -> DataFrame:
    """Running count and sum per user as arbitrary state; every batch emits the users it touched."""
    return events.select("user_id", "value").groupBy("user_id").applyInPandasWithState(_profile, PROFILE, "n long, total double", "update", GroupStateTimeout.NoTimeout)


def drift(n_rows: int, params: VoteParams) -> tuple[int, bool]:
    """(m that so many rows ask for, whether the built base has become too small)."""
    m = planned(n_rows, params.c, params.w, params.delta, params.n_extra).m
    return m, m > params.m


def watch_growth(vectors: DataFrame, params: VoteParams, path: str, checkpoint: str) -> None:
    """After every batch: rows so far, the base size they ask for, and whether the index is stale.

    What came before is read from what earlier batches wrote, so a restart goes on where it
    stopped and a replayed batch, which writes its own folder again, counts once."""

    def write(batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        earlier = 0
        if batch_id:
            earlier = spark.read.parquet(path).filter(F.col("batch_id") == batch_id - 1).first().n
        n = earlier + batch.count()
        m, stale = drift(n, params)
        spark.createDataFrame([(batch_id, n, m, stale)], "batch_id long, n long, m int, stale boolean").write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    run_available(vectors, checkpoint, write)


def merge_answers(parts: DataFrame, k: int) -> DataFrame:
    """Answers of several indexes or batches to one query set, merged."""
    return top_k(parts.select("query_id", "vec_id", "dist2").distinct(), k)
