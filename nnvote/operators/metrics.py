"""Accuracy, page reads and space."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nnvote.functions.hashing import matrix
from nnvote.functions.params import derive_params, forest_size
from nnvote.operators.exact import squared
from nnvote.operators.index import ENTRY_BYTES, VoteIndex, directory_of
from nnvote.operators.search import SLAB, QuerySet, Rules, _stops, _within, agreements, columns_of, in_type_of, qualified_windows
from nnvote.plans.broadcasts import bounded


def ratio_of(got: Column, true: Column) -> Column:
    """Found over true distance: equal zeros give 1, a positive distance over zero is undefined (null)."""
    return F.when(true > 0, got / true).when(got == 0, 1.0)


def rank_ratio(result: DataFrame, truth: DataFrame) -> DataFrame:
    """query_id, rank, ratio for every true rank; missing ranks have null."""
    t = truth.select("query_id", "rank", F.col("dist").alias("true"))
    r = result.select("query_id", "rank", F.col("dist").alias("got"))
    return t.join(r, ["query_id", "rank"], "left").select("query_id", "rank", ratio_of(F.col("got"), F.col("true")).alias("ratio"), F.col("got").isNull().alias("missing"))


def overall_ratio(result: DataFrame, truth: DataFrame) -> DataFrame:
    """query_id, ratio (mean over ranks returned), n_missing, n_undefined."""
    rows = rank_ratio(result, truth)
    return rows.groupBy("query_id").agg(F.avg("ratio").alias("ratio"), F.count_if("missing").alias("n_missing"), F.count_if(F.col("ratio").isNull() & ~F.col("missing")).alias("n_undefined"))


def average_ratio(result: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: the mean overall ratio over the query set."""
    return overall_ratio(result, truth).agg(F.avg("ratio").alias("ratio"), F.sum("n_missing").alias("n_missing"), F.sum("n_undefined").alias("n_undefined"))


def rank_ratio_curve(result: DataFrame, truth: DataFrame) -> DataFrame:
    """rank, ratio: mean over queries."""
    return rank_ratio(result, truth).groupBy("rank").agg(F.avg("ratio").alias("ratio"))


def recall_at_k(result: DataFrame, truth: DataFrame) -> DataFrame:
    """query_id, recall: share of the true objects that were found."""
    hit = truth.select("query_id", "vec_id").join(result.select("query_id", "vec_id", F.lit(1).alias("hit")), ["query_id", "vec_id"], "left")
    return hit.groupBy("query_id").agg((F.count("hit") / F.count("*")).alias("recall"))


def property_rates(index: VoteIndex, queries: DataFrame, radius: int, criterion: str = "strict") -> DataFrame:
    """query_id, n_near, n_near_frequent, n_false, p1_holds, p2_holds: whether all objects within the radius are frequent,
    and fewer than n_extra of those beyond c times it. Every pair is judged in one pass over objects, and sums leave it."""
    c, need = index.params.c, index.params.threshold(criterion)
    asked = QuerySet.of(index, queries)
    shared = index.spark.sparkContext.broadcast((asked.coords, np.floor_divide(asked.bids, radius)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        q, qb = shared.value
        sums = np.zeros((3, len(q)), np.int64)
        for batch in batches:
            for at in range(0, batch.num_rows, SLAB):
                part = batch.slice(at, SLAB)
                x, other = matrix(part.column("coords")), columns_of(np.floor_divide(matrix(part.column("bids")), radius))
                for lo in range(0, len(q), 256):
                    d2 = squared(x, q[lo : lo + 256])
                    for i in range(lo, min(lo + 256, len(q))):
                        hit = agreements(other, in_type_of(qb[i], other)) >= need
                        inside = d2[i - lo] <= radius**2
                        sums[:, i] += inside.sum(), (inside & hit).sum(), ((d2[i - lo] > (c * radius) ** 2) & hit).sum()
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(q))), *(pa.array(v) for v in sums)], names=["place", *names])

    names = ["n_near", "n_near_frequent", "n_false"]
    counted = index.objects.select("bids", "coords").mapInArrow(run, "place long, " + ", ".join(f"{v} long" for v in names))
    ids = bounded(index.spark.createDataFrame(pa.table({"place": pa.array(np.arange(len(asked.ids))), "query_id": pa.array(asked.ids)}), "place long, query_id long"), len(asked.ids), 16)[0]
    out = counted.groupBy("place").agg(*[F.sum(v).alias(v) for v in names]).join(ids, "place").drop("place")
    return out.withColumn("p1_holds", F.col("n_near") == F.col("n_near_frequent")).withColumn("p2_holds", F.col("n_false") < index.params.n_extra)


def scored(answers: DataFrame, truth: DataFrame) -> DataFrame:
    """method, k, ratio, recall: averages over the query set of many methods' answers (method, k, query_id, rank, vec_id,
    dist) at once; truth has the exact ranks (query_id, rank, vec_id, dist) up to the largest k."""
    asked = F.broadcast(answers.select("method", "k").distinct())
    t = truth.select("query_id", "rank", F.col("vec_id").alias("own"), F.col("dist").alias("true")).join(asked, F.col("rank") <= F.col("k"))
    got = answers.select("method", "k", "query_id", "rank", F.col("dist").alias("got"))
    hits = answers.select("method", "k", "query_id", F.col("vec_id").alias("own"), F.lit(1).alias("hit"))
    rows = t.join(got, ["method", "k", "query_id", "rank"], "left").join(hits, ["method", "k", "query_id", "own"], "left")
    each = rows.groupBy("method", "k", "query_id").agg(F.avg(ratio_of(F.col("got"), F.col("true"))).alias("ratio"), (F.count("hit") / F.count("*")).alias("recall"))
    return each.groupBy("method", "k").agg(F.avg("ratio").alias("ratio"), F.avg("recall").alias("recall"))


def tree_pages(read: DataFrame, trees: int, per_page: int) -> DataFrame:
    """k, pages: mean pages of a Z-forest search from the entries (k, query_id, tree) it read: one leaf in every tree, and
    the further leaves that the run of entries around the query's place fills."""
    own = read.groupBy("k", "query_id", "tree").agg(F.count("*").alias("n"))
    more = own.groupBy("k", "query_id").agg(F.sum(F.ceil(F.col("n") / per_page) - 1).alias("more"))
    return more.groupBy("k").agg((F.avg("more") + trees).alias("pages"))


def pages_of_vector(d: int, page_bytes: int) -> int:
    """Pages to fetch one vector of d 4-byte coordinates."""
    return max(1, math.ceil(4 * d / page_bytes))


def io_cost(index: VoteIndex, queries: DataFrame, rules: Rules, page_bytes: int = 4096) -> DataFrame:
    """query_id, pages_find, pages_dist, pages_total under the declared model: the different pages of each table that
    hold a bucket read up to the stop, and the pages of every candidate's vector."""
    qualified, buckets = qualified_windows(index, queries, rules)
    stops = F.broadcast(_stops(qualified, rules, index.params.n_extra, index.params.c, index.base.levels, queries))
    pages = directory_of(index.postings, page_bytes // ENTRY_BYTES).select("fn", "bid", "first_page", "last_page")
    read = buckets.join(stops, "query_id").filter(_within(F.col("pos"), F.col("level"), rules)).join(pages, ["fn", "bid"])
    touched = read.select("query_id", "fn", F.explode(F.sequence("first_page", "last_page")).alias("page")).distinct()
    find = touched.groupBy("query_id").agg(F.count("*").alias("pages_find"))
    kept = qualified.join(stops, "query_id").filter(_within(F.col("pos"), F.floor(F.col("pos") / 10**14), rules))
    dist = kept.groupBy("query_id").agg((F.count("*") * pages_of_vector(index.base.d, page_bytes)).alias("pages_dist"))
    out = queries.select("query_id").join(find, "query_id", "left").join(dist, "query_id", "left")
    out = out.select("query_id", *[F.coalesce(c, F.lit(0)).cast("long").alias(c) for c in ("pages_find", "pages_dist")])
    return out.withColumn("pages_total", F.col("pages_find") + F.col("pages_dist"))


def index_bytes(df: DataFrame) -> int:
    """Bytes of the files behind a frame, from the file system that holds them."""
    jvm, conf = df.sparkSession._jvm, df.sparkSession._jsc.hadoopConfiguration()
    total = 0
    for file in df.inputFiles():
        path = jvm.org.apache.hadoop.fs.Path(file)
        total += path.getFileSystem(conf).getFileStatus(path).getLen()
    return total


def space_model(n: int, d: int, c: int = 3, page_bytes: int = 4096, v: int = 100) -> dict[str, float]:
    """Modelled bytes of the three indexes: vote tables hold n entries each; a Z-tree holds keys and vectors of n objects,
    a Z-forest as many trees as the root of dn/B."""
    m = derive_params(n, c, v=v).m
    trees = forest_size(n, d, page_bytes)
    tree = n * (4 * d + ENTRY_BYTES)
    return {"m": m, "trees": trees, "vote_bytes": m * n * ENTRY_BYTES, "ztree_bytes": tree, "zforest_bytes": trees * tree}
