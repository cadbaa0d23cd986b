"""Registered streaming queries: everything that is there is processed once; the SQL is the batch equivalent."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from nnvote.functions import params
from nnvote.operators.search import Rules
from nnvote.plans import duck, votes
from nnvote.sources import vectors
from nnvote.sources.storage import shared_dir
from nnvote.sources.tables import table
from nnvote.streaming import pipelines

QUERY, SQL = {}, {}


def query(name: str, sql: str | None = None):
    def keep(f):
        QUERY[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return keep


def folder(spark, name: str) -> str:
    return f"{shared_dir(spark)}/nnvote-stream-{name}-{uuid.uuid4().hex}"


def staged(spark, df, name: str, parts: int = 3):
    """df written as a few files and read back as a stream."""
    path = folder(spark, name)
    df.repartition(parts).write.parquet(path)
    return pipelines.read_files(spark, path, df.schema)


def finished(spark, df, name: str, mode: str = "append", schema=None):
    path = folder(spark, name)
    pipelines.run_available(df, f"{path}-state", path=path, mode=mode)
    return spark.read.schema(schema or df.schema).parquet(path)


def batches(spark, df, name: str, mode: str):
    """Rows of all batches of a non-append query."""
    path = folder(spark, name)
    pipelines.run_available(df, f"{path}-state", lambda b, i: b.withColumn("batch", F.lit(i)).write.mode("overwrite").parquet(f"{path}/b={i}"), mode=mode)
    return spark.read.parquet(path).drop("b")


def ordered_events(spark, sf):
    """Events as files of ranges of time, all of them one micro-batch: nothing is late, and no task holds the table."""
    e = table(spark, sf, "events")
    path = folder(spark, "events")
    e.repartitionByRange(8, "ts", "event_id").sortWithinPartitions("ts", "event_id").write.parquet(path)
    return pipelines.read_files(spark, path, e.schema, 1_000)


@query("stream_tumbling", "SELECT start, start + INTERVAL 1 HOUR AS stop, event_type, n, ids FROM (SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, event_type, count(*) AS n, CAST(sum(event_id) AS BIGINT) AS ids FROM events GROUP BY ALL)")
def stream_tumbling(spark, sf):
    """Complete mode: the last state of every window."""
    out = batches(spark, pipelines.event_windows(ordered_events(spark, sf)), "tumbling", "complete")
    return out.filter(F.col("batch") == out.agg(F.max("batch")).first()[0]).drop("batch")


@query("stream_sliding", "SELECT start, start + INTERVAL 1 HOUR AS stop, event_type, count(*) AS n, CAST(sum(event_id) AS BIGINT) AS ids FROM (SELECT *, unnest([time_bucket(INTERVAL 15 MINUTE, ts) - i * INTERVAL 15 MINUTE FOR i IN range(4)]) AS start FROM events) GROUP BY ALL")
def stream_sliding(spark, sf):
    out = batches(spark, pipelines.event_windows(ordered_events(spark, sf), "1 hour", "15 minutes"), "sliding", "complete")
    return out.filter(F.col("batch") == out.agg(F.max("batch")).first()[0]).drop("batch")


@query("stream_append_final", "SELECT start, start + INTERVAL 1 HOUR AS stop, event_type, n, ids FROM (SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, event_type, count(*) AS n, CAST(sum(event_id) AS BIGINT) AS ids FROM events GROUP BY ALL) WHERE start + INTERVAL 1 HOUR <= (SELECT max(ts) FROM events) - INTERVAL 30 MINUTE")
def stream_append_final(spark, sf):
    """Append mode: windows that the watermark has closed."""
    return finished(spark, pipelines.event_windows(ordered_events(spark, sf)), "append")


@query("stream_sessions", """WITH g AS (SELECT *, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOUR THEN 1 ELSE 0 END AS cut FROM events),
s AS (SELECT *, sum(cut) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS nr FROM g),
w AS (SELECT user_id, nr, min(ts) AS start, max(ts) + INTERVAL 6 HOUR AS stop, count(*) AS n FROM s GROUP BY ALL)
SELECT start, stop, user_id, n FROM w WHERE stop <= (SELECT max(ts) FROM events) - INTERVAL 30 MINUTE""")
def stream_sessions(spark, sf):
    return finished(spark, pipelines.event_sessions(ordered_events(spark, sf)), "sessions")


@query("stream_interval_join", "SELECT v.event_id AS view_id, p.event_id AS purchase_id FROM events v JOIN events p ON v.user_id = p.user_id AND v.event_type = 'view' AND p.event_type = 'purchase' AND p.ts BETWEEN v.ts AND v.ts + INTERVAL 6 HOUR")
def stream_interval_join(spark, sf):
    return finished(spark, pipelines.view_to_purchase(ordered_events(spark, sf), ordered_events(spark, sf)), "join")


@query("stream_dedup", "SELECT vec_id FROM embeddings")
def stream_dedup(spark, sf):
    """Every vector is delivered twice."""
    e = table(spark, sf, "embeddings").select("vec_id", F.timestamp_seconds(F.lit(1_700_000_000) + F.col("vec_id")).alias("at"))
    return finished(spark, pipelines.first_deliveries(staged(spark, e.unionByName(e), "twice", 1), "at").select("vec_id"), "dedup")


@query("stream_user_state", "SELECT user_id, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY user_id")
def stream_user_state(spark, sf):
    out = batches(spark, pipelines.user_profiles(staged(spark, table(spark, sf, "events"), "profiles")), "state", "update")
    last = out.groupBy("user_id").agg(F.max(F.struct("n", "total")).alias("s"))
    return last.select("user_id", "s.n", F.round("s.total", 4).alias("total"))


_BID = f"CAST(floor(({duck.DOT.format('b.a', 'x.coords')} + b.b) / {float(votes.small_base().width)}) AS BIGINT)"


@query("stream_ingest", duck.with_(duck.embedding_sets(), f"base AS {votes.small_base().sql_values()}") + f" SELECT CAST(b.fn AS INT) AS fn, {_BID} AS bid, x.vec_id FROM vecs x, base b")
def stream_ingest(spark, sf):
    """Postings appended batch by batch are those of the whole table."""
    path = folder(spark, "postings")
    pipelines.ingest_postings(staged(spark, vectors.embeddings(spark, sf), "vectors"), votes.small_base(), path, f"{path}-state")
    return spark.read.parquet(path).select("fn", "bid", "vec_id")


@query("stream_queries", votes.SQL["knn_lookahead_c3"])
def stream_queries(spark, sf):
    """The query set arrives as a stream of two files."""
    index, queries = votes.index_of(spark, sf, 3)
    path = folder(spark, "answers")
    pipelines.answer_queries(staged(spark, queries, "queries", 2), index, Rules(votes.K), path, f"{path}-state")
    return spark.read.parquet(path).drop("batch")


@query("stream_growth", """WITH objs AS (SELECT * FROM embeddings), """ + duck.planned(3) + """, total AS (SELECT CAST(n AS BIGINT) AS n, m FROM prm)
SELECT CAST(n AS BIGINT) AS n, CAST(m AS INT) AS m, TRUE AS stale FROM total""")
def stream_growth(spark, sf):
    """After the last batch: rows so far, the base size they ask for, and that a base for half of them is stale."""
    path = folder(spark, "growth")
    vecs = vectors.embeddings(spark, sf)
    pipelines.watch_growth(staged(spark, vecs, "growing"), params.planned(vecs.count() // 2, 3), path, f"{path}-state")
    return spark.read.parquet(path).orderBy(F.desc("batch_id")).limit(1).select("n", "m", "stale")
