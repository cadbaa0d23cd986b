"""The experiment grids as report frames: all sets, all values of each parameter and 50 queries a set, at the size of the
given tables. Queries are 50 held-out rows; every other row is in the base."""

from __future__ import annotations

import uuid
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nnvote.functions.hashing import make_base
from nnvote.functions.params import collision_prob, forest_size, page_bytes_for, planned, ztree_key_length
from nnvote.operators import arrays, metrics
from nnvote.operators.baselines import ZForest
from nnvote.operators.exact import knn_exact_scan, top_k
from nnvote.operators.index import ENTRY_BYTES, VoteIndex
from nnvote.operators.search import Rules, plan_layout
from nnvote.plans import duck
from nnvote.sources import vectors
from nnvote.sources.storage import discard, materialize, shared_dir
from nnvote.sources.tables import table

QUERY, SQL = {}, {}

#: Values of the grids.
KS = (1, 10, 20, 30, 40, 50, 60, 70, 80, 90, 100)
DIMS = (100, 200, 300, 400, 500, 600, 700, 800, 900, 1000, 2000)
QUERIES = 50


def query(name: str, sql: str | None = None):
    def keep(f):
        QUERY[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return keep


@dataclass
class Workload:
    """A base and a query set with what parameters need to know."""

    name: str
    base: DataFrame
    queries: DataFrame
    n: int
    d: int
    t: int
    page: int


def workload(name: str, vecs: DataFrame, every: int = 20, held: DataFrame | None = None, queries: int = QUERIES, t: int | None = None) -> Workload:
    """The first 50 ids divisible by `every` are the queries and leave the base; or a separate query set as it is."""
    vecs = materialize(vecs, name)
    base, out = vecs, held
    if held is None:
        chosen = F.broadcast(vecs.filter(F.col("vec_id") % every == 0).select("vec_id").orderBy("vec_id").limit(queries))
        base, out = vecs.join(chosen, "vec_id", "left_anti"), vecs.join(chosen, "vec_id", "left_semi").withColumnRenamed("vec_id", "query_id")
    out = materialize(out, f"{name}-queries")
    if t is not None:  # known bounds need no pass over the coordinates
        n, d = base.count(), len(out.select("coords").first()[0])
    else:
        n, d, top = vectors.vector_stats(base)
        _, _, tq = vectors.vector_stats(out.select(F.col("query_id").alias("vec_id"), "coords"))
        t = max(top, tq, 1)
    return Workload(name, base, out, n, d, t, page_bytes_for(d))


#: Set -> how it is made, and every how many ids one may be a query.
SETS = {
    "embeddings": (vectors.embeddings, 7),
    "documents_top50": (vectors.documents_top, 20),
    "pages32": (vectors.pages_histogram, 5),
    "conversations192": (vectors.conversations_histogram, 3),
    "documents512": (lambda spark, sf: vectors.documents_histogram(spark, sf, 512), 20),
    "customers": (vectors.customer_profile, 20),
    "users": (vectors.user_events, 5),
    "lineitems": (vectors.line_numbers, 20),
}
#: The sets of the first-neighbour table; those of 192 and 512 dimensions; those of 32 and 50.
FIRST, HIGH, LOW = ("embeddings", "pages32", "documents_top50", "conversations192", "documents512"), ("conversations192", "documents512"), ("pages32", "documents_top50")


def load(spark: SparkSession, sf: str, name: str, queries: int = QUERIES) -> Workload:
    make, every = SETS[name]
    return workload(name, make(spark, sf), every, queries=queries)


def index_for(w: Workload, c: int, v: int = 100, width: float = 1.0, delta: float = 0.01, seed: int = 1) -> VoteIndex:
    return VoteIndex.over(w.base, planned(w.n, c, width, delta, v), w.t, w.d, seed)


def walked(w: Workload, index: VoteIndex, rules: list[Rules]) -> DataFrame:
    return materialize(arrays.walk_all(index, w.queries, rules, w.page), "walks")


def vote_answers(walks: DataFrame, rules: list[Rules], method: str = "vote") -> DataFrame:
    """method, k, query_id, rank, vec_id, dist."""
    ks = F.broadcast(walks.sparkSession.createDataFrame([(i, r.k) for i, r in enumerate(rules)], "rule int, k int"))
    return arrays.answers_of(walks).join(ks, "rule").select(F.lit(method).alias("method"), "k", "query_id", "rank", "vec_id", "dist")


def costs(walks: DataFrame) -> dict[int, dict]:
    """Mean costs of each rule over the query set."""
    pages = F.avg(F.col("pages_find") + F.col("pages_dist")).alias("pages")
    sums = [F.avg(x).alias(x) for x in ("buckets_read", "postings_read", "postings_recounted", "n_candidates")]
    rows = walks.groupBy("rule").agg(pages, *sums, F.count_if(F.col("stop") == "C1").alias("c1"), F.count_if(F.col("stop") == "C2").alias("c2")).collect()
    return {r.rule: r.asDict() for r in rows}


def truth_of(w: Workload, k: int) -> DataFrame:
    return materialize(knn_exact_scan(w.base, w.queries, k), "truth")


def first_neighbour_grid(works: list[Workload], cs=(2, 3), v: int = 100) -> list[tuple]:
    """m, ratio, pages and other work of 1-NN for each set, c and criterion."""
    out, rules = [], [Rules(1, "strict"), Rules(1, "lookahead")]
    for w in works:
        truth = truth_of(w, 1)
        for c in cs:
            index = index_for(w, c, v)
            walks = walked(w, index, rules)
            work = costs(walks)
            own = arrays.answers_of(walks).withColumn("method", F.col("rule").cast("string")).withColumn("k", F.lit(1))
            ratio = {r.method: r.ratio for r in metrics.scored(own, truth).collect()}
            for i, rule in enumerate(rules):
                x = work[i]
                out.append((w.name, w.n, w.d, c, rule.criterion, index.params.m, index.params.threshold(rule.criterion), ratio.get(str(i)), x["pages"], x["buckets_read"], x["postings_read"], x["n_candidates"], x["c1"], x["c2"]))
    return out


GRID = "set string, n long, d int, c int, criterion string, m int, votes int, ratio double, pages double, buckets double, postings double, candidates double, stopped_c1 long, stopped_c2 long"


@query("w01_first_neighbour")
def w01(spark, sf):
    return spark.createDataFrame(first_neighbour_grid([load(spark, sf, name) for name in FIRST]), GRID)


def forest_of(w: Workload, trees: int) -> ZForest:
    return ZForest.build(w.base, w.d, ztree_key_length(w.n, w.d, w.page), trees, w.t)


def methods_of(w: Workload, ks: tuple[int, ...], c: int = 3) -> tuple[DataFrame, dict, DataFrame]:
    """Answers (method, k, query_id, rank, vec_id, dist) of vote search (lookahead), Z-tree and Z-forest for each k; mean
    pages by (method, k); and the exact ranks. Every method is run once for all k."""
    truth = truth_of(w, max(ks))
    rules, index = [Rules(k) for k in ks], index_for(w, c)
    walks = walked(w, index, rules)
    pages = {("vote", rules[i].k): (x["pages"], index.params.m) for i, x in costs(walks).items()}
    answers = vote_answers(walks, rules)
    for method, trees in (("ztree", 1), ("zforest", forest_size(w.n, w.d, w.page))):
        forest, entries = forest_of(w, trees), 4 * (w.page // 4) * trees // w.d
        budgets = {k: max(k, entries) for k in ks}
        read = materialize(forest.visited(w.queries, max(ks), max(budgets.values()), distance_rule=False), "read")
        seen = materialize(forest.stopped(read, budgets), "seen")
        per_page = max(1, w.page // (4 * w.d + ENTRY_BYTES))
        pages |= {(method, r.k): (r.pages, trees) for r in metrics.tree_pages(seen, trees, per_page).collect()}
        own = seen.select("k", "query_id", "vec_id", "dist2").distinct().withColumn("query", F.struct("k", "query_id"))
        best = top_k(own.select(F.col("query").alias("query_id"), "vec_id", "dist2"), max(ks)).select(F.lit(method).alias("method"), "query_id.k", "query_id.query_id", "rank", "vec_id", "dist")
        answers = answers.unionByName(best.filter(F.col("rank") <= F.col("k")))
        discard(read)
    return materialize(answers, "answers"), pages, truth


def compare_methods(w: Workload, ks: tuple[int, ...], c: int = 3) -> list[tuple]:
    """Ratio, recall and pages of the three methods for each k."""
    answers, pages, truth = methods_of(w, ks, c)
    rows = metrics.scored(answers, truth).collect()
    return [(w.name, w.n, w.d, r.k, r.method, pages[r.method, r.k][1], r.ratio, r.recall, pages[r.method, r.k][0]) for r in rows]


METHODS = "set string, n long, d int, k int, method string, structures int, ratio double, recall double, pages double"


def uniform(spark: SparkSession, sf: str, keys: DataFrame, n: int, d: int, name: str) -> Workload:
    """Uniform integers keyed by the first n keys, and 50 generated queries."""
    held = spark.range(1, QUERIES + 1).select((-F.col("id")).alias("vec_id"))
    q = vectors.uniform_int(held, d).withColumnRenamed("vec_id", "query_id")
    return workload(name, vectors.uniform_int(keys.filter(F.col("vec_id") < n), d), held=q, t=10_000)


@query("w02_dimensions")
def w02(spark, sf, dims=DIMS, k=50):
    """10,000 uniform vectors keyed by parts (as many as there are below) for growing d."""
    keys = table(spark, sf, "part").select(F.col("p_partkey").alias("vec_id"))
    return spark.createDataFrame([r for d in dims for r in compare_methods(uniform(spark, sf, keys, 10_000, d, f"uniform_d{d}"), (k,))], METHODS)


@query("w03_sizes")
def w03(spark, sf, d=1000, k=50, steps=5):
    """Uniform integers keyed by orders, four doublings up to the table's size."""
    keys = table(spark, sf, "orders").select(F.col("o_orderkey").alias("vec_id"))
    top = keys.agg(F.max("vec_id")).first()[0] + 1
    return spark.createDataFrame([r for i in reversed(range(steps)) for r in compare_methods(uniform(spark, sf, keys, top >> i, d, f"uniform_n{top >> i}"), (k,))], METHODS)


SPACE = [(10_000, d) for d in DIMS] + [(n, 1000) for n in (20_000, 40_000, 80_000, 160_000)]


def _planned_sql(rows: str, c: int = 3) -> str:
    """CTEs up to m (n, ..., m) for rows (n, ...) at v = 100, delta = 0.01, w = 1."""
    p1, p2 = collision_prob(1), collision_prob(c)
    return f"""WITH g AS ({rows}), z AS (SELECT *, sqrt(ln(2.0 * n / 100) / ln(100.0)) AS z FROM g), a AS (SELECT *, (z * {p1!r} + {p2!r}) / (1 + z) AS alpha FROM z),
m AS (SELECT *, CAST(ceil(greatest(ln(100.0) / (2 * pow({p1!r} - alpha, 2)), ln(2.0 * n / 100) / (2 * pow(alpha - {p2!r}, 2))) - 1e-9) AS BIGINT) AS m FROM a)"""


@query("w04_space", _planned_sql(f"SELECT CAST(n AS BIGINT) AS n, CAST(d AS BIGINT) AS d, CASE WHEN d <= 300 THEN 4096 WHEN d <= 600 THEN 8192 WHEN d <= 1000 THEN 16384 ELSE 32768 END AS page FROM (VALUES {', '.join(map(str, SPACE))}) t(n, d)") + f""",
t AS (SELECT *, greatest(1, CAST(ceil(sqrt(ceil(CAST(d AS DOUBLE) * n / (page // 4)))) AS BIGINT)) AS trees FROM m)
SELECT n, d, m, trees, m * n * {ENTRY_BYTES} AS vote_bytes, n * (4 * d + {ENTRY_BYTES}) AS ztree_bytes, trees * n * (4 * d + {ENTRY_BYTES}) AS zforest_bytes FROM t""")
def w04(spark, sf):
    """Modelled bytes of the three indexes over the printed grid of n and d."""
    rows = [(n, d, *(int(x) for x in metrics.space_model(n, d, 3, page_bytes_for(d)).values())) for n, d in SPACE]
    return spark.createDataFrame(rows, "n long, d long, m long, trees long, vote_bytes long, ztree_bytes long, zforest_bytes long")


@query("w05_k_sweep")
def w05(spark, sf, names=HIGH, ks=KS):
    return spark.createDataFrame([r for name in names for r in compare_methods(load(spark, sf, name), ks)], METHODS)


@query("w06_rank_ratio")
def w06(spark, sf, names=HIGH, k=10):
    """Mean ratio at each rank for the three methods."""
    out = None
    for name in names:
        answers, _, truth = methods_of(load(spark, sf, name), (k,))
        t = truth.select("query_id", "rank", F.col("dist").alias("true"))
        ratio = metrics.ratio_of(F.col("dist"), F.col("true"))
        part = answers.join(t, ["query_id", "rank"]).groupBy("method", "rank").agg(F.round(F.avg(ratio), 6).alias("ratio")).withColumn("set", F.lit(name))
        out = part if out is None else out.unionByName(part)
    return out.select("set", "method", "rank", "ratio")


@query("w07_low_dimensions")
def w07(spark, sf, names=LOW, ks=KS):
    return spark.createDataFrame([r for name in names for r in compare_methods(load(spark, sf, name), ks)], METHODS)


@query("w08_space_of_sets")
def w08(spark, sf, names=(*LOW, *HIGH)):
    """Written bytes of the three indexes beside the models, for c = 3. Trees hold keys in order and, beside them, vectors."""
    rows = []
    for name in names:
        w = load(spark, sf, name)
        folder = f"{shared_dir(spark)}/nnvote-space-{uuid.uuid4().hex}"
        index = index_for(w, 3).save(f"{folder}/vote")
        model = metrics.space_model(w.n, w.d, 3, w.page, index.params.n_extra)
        trees = forest_size(w.n, w.d, w.page)
        vector_bytes = metrics.index_bytes(materialize(w.base, "base"))
        written = []
        for t in (1, trees):
            forest_of(w, t).save(f"{folder}/z{t}")
            written.append(metrics.index_bytes(spark.read.parquet(f"{folder}/z{t}/entries")) + t * vector_bytes)
        postings = metrics.index_bytes(index.postings)
        rows.append((name, w.n, w.d, index.params.m, trees, postings, *written, *(int(model[x]) for x in ("vote_bytes", "ztree_bytes", "zforest_bytes")), postings / (w.n * index.params.m)))
    return spark.createDataFrame(rows, "set string, n long, d int, m int, trees int, vote_written long, ztree_written long, zforest_written long, vote_model long, ztree_model long, zforest_model long, bytes_per_posting double")


STUDY = {"v": (10, 20, 50, 100, 200), "w": (0.5, 1.0, 2.0, 4.0), "delta": (0.001, 0.01, 0.05, 0.1), "c": (2, 3, 4)}


@query("w09_parameters")
def w09(spark, sf, name="documents_top50", k=10):
    """m, thresholds, ratio and cost on one set as one parameter moves: v, w, delta and c."""
    w, rows = load(spark, sf, name), []
    truth, rules = truth_of(w, k), [Rules(k, "strict"), Rules(k)]
    for parameter, values in STUDY.items():
        for x in values:
            how = {"c": 3, "v": 100, "width": 1.0, "delta": 0.01} | {"width" if parameter == "w" else parameter: x}
            index = index_for(w, **how)
            walks = walked(w, index, rules)
            work = costs(walks)
            own = arrays.answers_of(walks).withColumn("method", F.col("rule").cast("string")).withColumn("k", F.lit(k))
            ratio = {r.method: r.ratio for r in metrics.scored(own, truth).collect()}
            for i, rule in enumerate(rules):
                rows.append((parameter, float(x), rule.criterion, index.params.m, index.params.alpha, index.params.threshold(rule.criterion), ratio.get(str(i)), work[i]["pages"], work[i]["n_candidates"]))
            discard(walks)
    return spark.createDataFrame(rows, "parameter string, value double, criterion string, m int, alpha double, votes int, ratio double, pages double, candidates double")


@query("w09_parameter_table", " UNION ALL ".join(f"SELECT '{name}' AS parameter, {float(x)!r}::DOUBLE AS value, CAST(m AS INT) AS m, CAST(strict AS INT) AS strict_votes, CAST(lookahead AS INT) AS lookahead_votes FROM (WITH objs AS (SELECT 1 FROM range(60000)), {duck.planned(**({'c': 3} | {name: x}))} SELECT * FROM prm)" for name, xs in STUDY.items() for x in xs))
def w09_table(spark, sf):
    """m and thresholds alone, for 60,000 objects."""
    rows = []
    for name, xs in STUDY.items():
        for x in xs:
            p = planned(60_000, **({"c": 3} | {name: x}))
            rows.append((name, float(x), p.m, p.strict, p.lookahead))
    return spark.createDataFrame(rows, "parameter string, value double, m int, strict_votes int, lookahead_votes int")


@query("w11_candidates_per_answer")
def w11(spark, sf, name="embeddings", ks=KS):
    """The ratio grows with k since the candidates, k + v, grow less than the answers."""
    w = load(spark, sf, name)
    rules, index = [Rules(k) for k in ks], index_for(w, 3)
    walks = walked(w, index, rules)
    work = costs(walks)
    ratio = {r.k: r.ratio for r in metrics.scored(vote_answers(walks, rules), truth_of(w, max(ks))).collect()}
    return spark.createDataFrame([(r.k, work[i]["n_candidates"] / r.k, ratio[r.k]) for i, r in enumerate(rules)], "k int, candidates_per_answer double, ratio double")


@query("w12_ablations")
def w12(spark, sf, name="embeddings", k=10):
    """One rule changed at a time: stop test at the end of a level, whole levels instead of steps, recounting instead of delta ranges."""
    w, index_c = load(spark, sf, name), 3
    labels = {"default": Rules(k, "strict"), "c1 at end": Rules(k, "strict", c1="end"), "whole levels": Rules(k, "strict", "level"), "lookahead": Rules(k)}
    walks = walked(w, index_for(w, index_c), list(labels.values()))
    work = costs(walks)
    own = arrays.answers_of(walks).withColumn("method", F.col("rule").cast("string")).withColumn("k", F.lit(k))
    ratio = {r.method: r.ratio for r in metrics.scored(own, truth_of(w, k)).collect()}
    rows = [(label, ratio.get(str(i)), *(work[i][x] for x in ("pages", "buckets_read", "postings_read", "postings_recounted", "n_candidates"))) for i, label in enumerate(labels)]
    return spark.createDataFrame(rows, "rule string, ratio double, pages double, buckets double, postings double, postings_recounted double, candidates double")


#: The functions that SQL lists for document histograms, whose coordinates are per mille.
_HISTOGRAM_BASE = make_base(192, planned(2_000, 3).m, 3, 1000, seed=1)


@query("w13_separate_queries", duck.with_(f"objs AS ({duck.histogram('documents', 'doc_id', 'text', 192)})", f"qs AS (SELECT vec_id AS query_id, coords FROM ({duck.histogram('benchmark', 'item_id', 'text', 192)}))", duck.signatures(_HISTOGRAM_BASE), duck.search(_HISTOGRAM_BASE, duck.votes_needed("lookahead"), 3), duck.exact(3), f"got AS ({duck.top_k('kept', 3)})", f"truth AS ({duck.top_k('exact', 3)})") + """
SELECT g.query_id, g.rank, g.vec_id, g.dist2, round(CASE WHEN t.dist > 0 THEN g.dist / t.dist WHEN g.dist = 0 THEN 1.0 END, 6) AS ratio FROM got g JOIN truth t USING (query_id, rank)""")
def w13(spark, sf, k=3):
    """All benchmark texts as queries against all documents, with the ratio at each rank."""
    held = vectors.benchmark_histogram(spark, sf).withColumnRenamed("vec_id", "query_id")
    w = workload("documents192", vectors.documents_histogram(spark, sf), held=held, t=1000)
    got = arrays.answers_of(arrays.walk_all(index_for(w, 3), w.queries, [Rules(k)], w.page))
    t = truth_of(w, k).select("query_id", "rank", F.col("dist").alias("true"))
    ratio = F.round(metrics.ratio_of(F.col("dist"), F.col("true")), 6)
    return got.join(t, ["query_id", "rank"]).select("query_id", "rank", "vec_id", "dist2", ratio.alias("ratio"))


#: Dimensions, share touched and queries, for bases as large as the lines of each discount.
LAYOUTS = [(64, 0.02, 1), (64, 0.02, 50), (1000, 0.02, 1), (1000, 0.02, 50), (64, 1e-9, 1), (64, 1e-4, 50), (2000, 1e-3, 1000)]


@query("layout_plan", _planned_sql(f"SELECT CAST(n AS BIGINT) AS n, CAST(d AS INT) AS d, CAST(s AS DOUBLE) AS touched_share, CAST(q AS INT) AS queries FROM (SELECT count(*) AS n FROM lineitem GROUP BY l_discount) g, (VALUES {', '.join(map(str, LAYOUTS))}) t(d, s, q)") + """
SELECT n, d, CAST(m AS INT) AS m, touched_share, queries, CASE WHEN CAST(n AS DOUBLE) * m * 5 * least(1.0, touched_share * queries) <= least(CAST(n AS DOUBLE) * 4 * m, CAST(n AS DOUBLE) * 4 * d) THEN 'postings' WHEN m <= d THEN 'signatures' ELSE 'linear' END AS layout FROM m""")
def layout_plan(spark, sf):
    """Which layout reads least, for bases of counted sizes."""
    rows = []
    for (n,) in table(spark, sf, "lineitem").groupBy("l_discount").agg(F.count("*").alias("n")).select("n").collect():
        m = planned(n, 3).m
        rows += [(n, d, m, share, q, plan_layout(n, d, m, share, q)) for d, share, q in LAYOUTS]
    return spark.createDataFrame(rows, "n long, d int, m int, touched_share double, queries int, layout string")
