"""Relational operations around the search, each with its SQL twin. Money is summed as decimals so that both engines agree."""

from __future__ import annotations

import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from nnvote.operators import joins
from nnvote.sources.storage import materialize, shared_dir
from nnvote.sources.tables import table

QUERY, SQL = {}, {}


def query(name: str, sql: str | None = None):
    def keep(f):
        QUERY[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return keep


def money(c):
    return F.round(F.sum(F.col(c).cast("decimal(18,2)")), 2).cast("double")


MONEY = "CAST(round(sum(CAST({0} AS DECIMAL(18, 2))), 2) AS DOUBLE)"


@query("rel_filter_project", "SELECT l_orderkey, l_linenumber, l_quantity * 2 AS doubled, upper(l_returnflag) AS flag FROM lineitem WHERE l_shipdate >= TIMESTAMP '1998-01-01' AND l_quantity BETWEEN 5 AND 20 AND l_linestatus IN ('F', 'O')")
def rel_filter_project(spark, sf):
    li = table(spark, sf, "lineitem").filter((F.col("l_shipdate") >= F.lit("1998-01-01").cast("timestamp_ntz")) & F.col("l_quantity").between(5, 20) & F.col("l_linestatus").isin("F", "O"))
    return li.select("l_orderkey", "l_linenumber", (F.col("l_quantity") * 2).alias("doubled"), F.upper("l_returnflag").alias("flag"))


for _how, _sql in (("inner", "JOIN"), ("left", "LEFT JOIN"), ("right", "RIGHT JOIN"), ("full", "FULL JOIN")):

    @query(f"rel_join_{_how}", f"SELECT c_custkey, o_orderkey, o_totalprice FROM customer {_sql} orders ON c_custkey = o_custkey AND o_totalprice > 200000")
    def rel_join(spark, sf, how=_how):
        c, o = table(spark, sf, "customer").select("c_custkey"), table(spark, sf, "orders").select("o_orderkey", "o_custkey", "o_totalprice")
        on = (F.col("c_custkey") == F.col("o_custkey")) & (F.col("o_totalprice") > 200000)
        return c.join(o, on, how).select("c_custkey", "o_orderkey", "o_totalprice")


for _how, _sql in (("semi", "EXISTS"), ("anti", "NOT EXISTS")):

    @query(f"rel_join_{_how}", f"SELECT c_custkey, c_name FROM customer WHERE {_sql} (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'F' AND o_totalprice > 300000)")
    def rel_join_exists(spark, sf, how=_how):
        c = table(spark, sf, "customer").select("c_custkey", "c_name")
        o = table(spark, sf, "orders").filter("o_orderstatus = 'F' and o_totalprice > 300000").select("o_custkey")
        return c.join(o, c.c_custkey == o.o_custkey, f"left_{how}")


for _hint in ("merge", "shuffle_hash"):

    @query(f"rel_join_{_hint}", f"SELECT o_orderpriority, count(*) AS n, {MONEY.format('l_extendedprice')} AS price FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderpriority")
    def rel_join_hinted(spark, sf, hint=_hint):
        li, o = table(spark, sf, "lineitem"), table(spark, sf, "orders").hint(hint)
        return li.join(o, li.l_orderkey == o.o_orderkey).groupBy("o_orderpriority").agg(F.count("*").alias("n"), money("l_extendedprice").alias("price"))


@query("rel_join_star", f"SELECT r_name, n_name, count(*) AS n, {MONEY.format('l_extendedprice')} AS price FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name, n_name")
def rel_join_star(spark, sf):
    t = lambda n: table(spark, sf, n)
    j = t("lineitem").join(t("supplier"), F.col("l_suppkey") == F.col("s_suppkey")).join(t("nation"), F.col("s_nationkey") == F.col("n_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return j.groupBy("r_name", "n_name").agg(F.count("*").alias("n"), money("l_extendedprice").alias("price"))


@query("rel_join_cross", "SELECT a.r_name AS a, b.r_name AS b FROM region a CROSS JOIN region b")
def rel_join_cross(spark, sf):
    r = table(spark, sf, "region")
    return r.select(F.col("r_name").alias("a")).crossJoin(r.select(F.col("r_name").alias("b")))


@query("rel_join_theta", "SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_acctbal < b.s_acctbal")
def rel_join_theta(spark, sf):
    s = table(spark, sf, "supplier")
    a = s.select(F.col("s_suppkey").alias("a"), "s_nationkey", F.col("s_acctbal").alias("x"))
    b = s.select(F.col("s_suppkey").alias("b"), "s_nationkey", F.col("s_acctbal").alias("y"))
    return a.join(b, "s_nationkey").filter("x < y").select("a", "b")


@query("rel_join_range", "WITH b AS (SELECT i AS band, i * 5000 AS lo, i * 5000 + 7499 AS hi FROM range(0, 25) t(i)) SELECT band, count(*) AS n FROM lineitem JOIN b ON CAST(floor(l_extendedprice) AS BIGINT) BETWEEN lo AND hi GROUP BY band")
def rel_join_range(spark, sf):
    bands = spark.range(25).select(F.col("id").alias("band"), (F.col("id") * 5000).alias("lo"), (F.col("id") * 5000 + 7499).alias("hi"))
    points = table(spark, sf, "lineitem").select(F.floor("l_extendedprice").alias("price"))
    return joins.range_join(points, bands, "price", "lo", "hi", 5000).groupBy("band").agg(F.count("*").alias("n"))


@query("rel_join_interval", "SELECT v.event_id AS view_id, p.event_id AS purchase_id FROM events v JOIN events p ON v.user_id = p.user_id AND v.event_type = 'view' AND p.event_type = 'purchase' AND p.ts BETWEEN v.ts AND v.ts + INTERVAL 6 HOUR")
def rel_join_interval(spark, sf):
    e = table(spark, sf, "events")
    v = e.filter("event_type = 'view'").select("user_id", F.col("event_id").alias("view_id"), F.col("ts").alias("seen"))
    p = e.filter("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase_id"), F.col("ts").alias("bought"))
    return joins.interval_join(v, p, ["user_id"], "seen", "bought", 0, 6 * 3600).select("view_id", "purchase_id")


@query("rel_join_asof", """WITH c AS (SELECT user_id, ts, max(event_id) AS click_id FROM events WHERE event_type = 'click' GROUP BY ALL)
SELECT p.event_id, c.click_id FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN c ON p.user_id = c.user_id AND p.ts >= c.ts""")
def rel_join_asof(spark, sf):
    e = table(spark, sf, "events")
    clicks = e.filter("event_type = 'click'").groupBy("user_id", "ts").agg(F.max("event_id").alias("click_id"))
    return joins.asof_join(e.filter("event_type = 'purchase'").select("event_id", "user_id", "ts"), clicks, ["user_id"], "ts", ["click_id"]).select("event_id", "click_id")


@query("rel_join_asof_forward", """WITH c AS (SELECT user_id, ts, max(event_id) AS click_id FROM events WHERE event_type = 'click' GROUP BY ALL)
SELECT p.event_id, c.click_id FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN c ON p.user_id = c.user_id AND p.ts <= c.ts""")
def rel_join_asof_forward(spark, sf):
    e = table(spark, sf, "events")
    clicks = e.filter("event_type = 'click'").groupBy("user_id", "ts").agg(F.max("event_id").alias("click_id"))
    return joins.asof_join(e.filter("event_type = 'purchase'").select("event_id", "user_id", "ts"), clicks, ["user_id"], "ts", ["click_id"], "forward").select("event_id", "click_id")


@query("rel_join_salted", f"SELECT c_mktsegment, count(*) AS n, {MONEY.format('o_totalprice')} AS price FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment")
def rel_join_salted(spark, sf):
    o = table(spark, sf, "orders").select(F.col("o_custkey").alias("c_custkey"), "o_totalprice", "o_orderkey")
    j = joins.salted_join(o, table(spark, sf, "customer").select("c_custkey", "c_mktsegment"), ["c_custkey"], 8)
    return j.groupBy("c_mktsegment").agg(F.count("*").alias("n"), money("o_totalprice").alias("price"))


@query("rel_self_join", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND CAST(a.ts AS DATE) = CAST(b.ts AS DATE) AND a.event_type = 'purchase' AND b.event_type = 'purchase' AND a.event_id < b.event_id")
def rel_self_join(spark, sf):
    """Two purchases of one user on one day."""
    e = table(spark, sf, "events").filter("event_type = 'purchase'").select("user_id", F.col("ts").cast("date").alias("day"), "event_id")
    return e.withColumnRenamed("event_id", "a").join(e.withColumnRenamed("event_id", "b"), ["user_id", "day"]).filter("a < b").select("a", "b")


@query("rel_agg_hash", f"SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS quantity, {MONEY.format('l_extendedprice')} AS price, min(l_shipdate) AS first_ship, max(l_shipdate) AS last_ship FROM lineitem GROUP BY ALL")
def rel_agg_hash(spark, sf):
    return table(spark, sf, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum("l_quantity").cast("long").alias("quantity"), money("l_extendedprice").alias("price"), F.min("l_shipdate").alias("first_ship"), F.max("l_shipdate").alias("last_ship"))


@query("rel_agg_distinct", "SELECT l_suppkey, count(DISTINCT l_partkey) AS parts, CAST(sum(DISTINCT l_quantity) AS BIGINT) AS quantities FROM lineitem GROUP BY l_suppkey")
def rel_agg_distinct(spark, sf):
    return table(spark, sf, "lineitem").groupBy("l_suppkey").agg(F.count_distinct("l_partkey").alias("parts"), F.sum_distinct("l_quantity").cast("long").alias("quantities"))


@query("rel_agg_conditional", "SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') AS done, CAST(count_if(o_totalprice > 100000) AS BIGINT) AS large, bool_or(o_totalprice > 499000) AS huge, bool_and(o_totalprice > 0) AS positive, arg_max(o_orderkey, (o_totalprice, o_orderkey)) AS dearest FROM orders GROUP BY o_orderpriority")
def rel_agg_conditional(spark, sf):
    return table(spark, sf, "orders").groupBy("o_orderpriority").agg(F.count_if(F.col("o_orderstatus") == "F").alias("done"), F.count_if(F.col("o_totalprice") > 100000).alias("large"), F.bool_or(F.col("o_totalprice") > 499000).alias("huge"), F.bool_and(F.col("o_totalprice") > 0).alias("positive"), F.max_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("dearest"))


@query("rel_agg_stats", "SELECT l_returnflag, round(avg(l_quantity), 6) AS mean, round(stddev_samp(l_quantity), 6) AS sd, round(var_pop(l_quantity), 6) AS var, round(corr(l_quantity, l_extendedprice), 6) AS r, median(l_quantity) AS mid FROM lineitem GROUP BY l_returnflag")
def rel_agg_stats(spark, sf):
    return table(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.round(F.avg("l_quantity"), 6).alias("mean"), F.round(F.stddev_samp("l_quantity"), 6).alias("sd"), F.round(F.var_pop("l_quantity"), 6).alias("var"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"), F.median("l_quantity").alias("mid"))


@query("rel_percentile", "SELECT o_orderstatus, quantile_disc(o_totalprice, 0.5) AS p50, quantile_disc(o_totalprice, 0.9) AS p90 FROM orders GROUP BY o_orderstatus")
def rel_percentile(spark, sf):
    o = table(spark, sf, "orders")
    o.createOrReplaceTempView("__orders")
    return spark.sql("SELECT o_orderstatus, percentile_disc(0.5) WITHIN GROUP (ORDER BY o_totalprice) AS p50, percentile_disc(0.9) WITHIN GROUP (ORDER BY o_totalprice) AS p90 FROM __orders GROUP BY o_orderstatus")


for _how, _sql in (("cube", "CUBE (l_returnflag, l_linestatus)"), ("rollup", "ROLLUP (l_returnflag, l_linestatus)")):

    @query(f"rel_{_how}", f"SELECT l_returnflag, l_linestatus, CAST(grouping(l_returnflag) * 2 + grouping(l_linestatus) AS BIGINT) AS level, count(*) AS n FROM lineitem GROUP BY {_sql}")
    def rel_cube(spark, sf, how=_how):
        return getattr(table(spark, sf, "lineitem"), how)("l_returnflag", "l_linestatus").agg(F.grouping_id().cast("long").alias("level"), F.count("*").alias("n"))


@query("rel_grouping_sets", "SELECT l_returnflag, l_shipmonth, count(*) AS n FROM (SELECT *, month(l_shipdate) AS l_shipmonth FROM lineitem) GROUP BY GROUPING SETS ((l_returnflag), (l_shipmonth), ())")
def rel_grouping_sets(spark, sf):
    table(spark, sf, "lineitem").withColumn("l_shipmonth", F.month("l_shipdate").cast("long")).createOrReplaceTempView("__li")
    return spark.sql("SELECT l_returnflag, l_shipmonth, count(*) AS n FROM __li GROUP BY GROUPING SETS ((l_returnflag), (l_shipmonth), ())")


@query("rel_pivot", "SELECT user_id, CAST(count_if(event_type = 'click') AS BIGINT) AS click, CAST(count_if(event_type = 'purchase') AS BIGINT) AS purchase, CAST(count_if(event_type = 'view') AS BIGINT) AS view FROM events GROUP BY user_id")
def rel_pivot(spark, sf):
    return table(spark, sf, "events").groupBy("user_id").pivot("event_type", ["click", "purchase", "view"]).count().fillna(0)


@query("rel_unpivot", "SELECT p_partkey, measure, value FROM (SELECT p_partkey, CAST(p_size AS DOUBLE) AS size, p_retailprice AS price FROM part) UNPIVOT (value FOR measure IN (size, price))")
def rel_unpivot(spark, sf):
    p = table(spark, sf, "part").select("p_partkey", F.col("p_size").cast("double").alias("size"), F.col("p_retailprice").alias("price"))
    return p.unpivot("p_partkey", ["size", "price"], "measure", "value")


@query("rel_window_rank", "SELECT o_orderkey, rank() OVER w AS r, dense_rank() OVER w AS d, round(percent_rank() OVER w, 9) AS p, round(cume_dist() OVER w, 9) AS c FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderpriority)")
def rel_window_rank(spark, sf):
    w = Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    return table(spark, sf, "orders").select("o_orderkey", F.rank().over(w).cast("long").alias("r"), F.dense_rank().over(w).cast("long").alias("d"), F.round(F.percent_rank().over(w), 9).alias("p"), F.round(F.cume_dist().over(w), 9).alias("c"))


@query("rel_window_lag", "SELECT event_id, lag(event_id) OVER w AS before, lead(event_id, 2, -1) OVER w AS after, first_value(event_id) OVER w AS first_id, nth_value(event_id, 2) OVER w AS second_id FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def rel_window_lag(spark, sf):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(spark, sf, "events").select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id", 2, -1).over(w).alias("after"), F.first("event_id").over(w).alias("first_id"), F.nth_value("event_id", 2).over(w).alias("second_id"))


@query("rel_window_running", "SELECT o_orderkey, CAST(sum(CAST(o_totalprice AS DECIMAL(18, 2))) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING) AS DOUBLE) AS running FROM orders")
def rel_window_running(spark, sf):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return table(spark, sf, "orders").select("o_orderkey", F.sum(F.col("o_totalprice").cast("decimal(18,2)")).over(w).cast("double").alias("running"))


@query("rel_prefix_sum", "SELECT o_orderkey, CAST(sum(o_orderkey) OVER (PARTITION BY o_orderstatus ORDER BY o_custkey, o_orderkey, o_orderstatus ROWS UNBOUNDED PRECEDING) AS BIGINT) AS total FROM orders")
def rel_prefix_sum(spark, sf):
    o = table(spark, sf, "orders").select("o_custkey", "o_orderkey", "o_orderstatus")
    return joins.prefix_sum(o, "o_orderstatus", "o_custkey", "o_orderkey", 16).select("o_orderkey", "total")


@query("rel_window_sliding", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 3 PRECEDING AND 1 FOLLOWING) AS n, max(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 3 PRECEDING AND 1 FOLLOWING) AS top FROM events")
def rel_window_sliding(spark, sf):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-3, 1)
    return table(spark, sf, "events").select("event_id", F.count("*").over(w).alias("n"), F.max("event_id").over(w).alias("top"))


@query("rel_window_range_interval", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW) AS n FROM events")
def rel_window_range_interval(spark, sf):
    table(spark, sf, "events").createOrReplaceTempView("__events")
    return spark.sql("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW) AS n FROM __events")


@query("rel_window_ntile", "SELECT p_partkey, ntile(7) OVER (PARTITION BY p_brand ORDER BY p_retailprice, p_partkey) AS tile FROM part")
def rel_window_ntile(spark, sf):
    return table(spark, sf, "part").select("p_partkey", F.ntile(7).over(Window.partitionBy("p_brand").orderBy("p_retailprice", "p_partkey")).cast("long").alias("tile"))


@query("rel_topk_global", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
def rel_topk_global(spark, sf):
    return table(spark, sf, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25).select("o_orderkey", "o_totalprice")


@query("rel_topk_per_group", "SELECT o_orderpriority, o_orderkey, CAST(rank AS INT) AS rank FROM (SELECT *, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) AS rank FROM orders) WHERE rank <= 5")
def rel_topk_per_group(spark, sf):
    return joins.top_k_per_group(table(spark, sf, "orders"), ["o_orderpriority"], [F.desc("o_totalprice"), F.col("o_orderkey")], 5).select("o_orderpriority", "o_orderkey", "rank")


@query("rel_sort_limit_offset", "SELECT p_partkey, p_name FROM part ORDER BY p_retailprice DESC NULLS LAST, p_partkey LIMIT 20 OFFSET 15")
def rel_sort_limit_offset(spark, sf):
    return table(spark, sf, "part").orderBy(F.desc_nulls_last("p_retailprice"), "p_partkey").offset(15).limit(20).select("p_partkey", "p_name")


for _op, _sql in (("union", "UNION ALL"), ("intersect", "INTERSECT"), ("except", "EXCEPT")):

    @query(f"rel_{_op}", f"SELECT p_partkey AS k FROM part WHERE p_size < 30 {_sql} SELECT l_partkey FROM lineitem WHERE l_quantity > 45")
    def rel_set(spark, sf, op=_op):
        a = table(spark, sf, "part").filter("p_size < 30").select(F.col("p_partkey").alias("k"))
        b = table(spark, sf, "lineitem").filter("l_quantity > 45").select(F.col("l_partkey").alias("k"))
        return {"union": a.union, "intersect": a.intersect, "except": a.subtract}[op](b)


@query("rel_distinct", "SELECT DISTINCT o_orderstatus, o_orderpriority FROM orders")
def rel_distinct(spark, sf):
    return table(spark, sf, "orders").select("o_orderstatus", "o_orderpriority").distinct()


_SUBQUERIES = {
    "rel_subquery_scalar": "SELECT p_partkey FROM part WHERE p_retailprice > (SELECT avg(CAST(p_retailprice AS DECIMAL(18, 2))) FROM part)",
    "rel_subquery_in": "SELECT s_suppkey FROM supplier WHERE s_nationkey IN (SELECT n_nationkey FROM nation WHERE n_regionkey = 2)",
    "rel_subquery_exists": "SELECT o_orderkey FROM orders o WHERE EXISTS (SELECT 1 FROM lineitem l WHERE l.l_orderkey = o.o_orderkey AND l.l_quantity > 49)",
    "rel_subquery_correlated": "SELECT o_orderkey FROM orders o WHERE o_totalprice = (SELECT max(o_totalprice) FROM orders x WHERE x.o_custkey = o.o_custkey)",
    "rel_cte_recursive": "WITH RECURSIVE radii(level, r) AS (SELECT 0, CAST(1 AS BIGINT) UNION ALL SELECT level + 1, r * 3 FROM radii WHERE r < 64000) SELECT /*+ BROADCAST(radii) */ level, r, count(*) AS n FROM radii JOIN lineitem ON l_extendedprice >= r AND l_extendedprice < r * 3 GROUP BY level, r",
}
for _name, _text in _SUBQUERIES.items():

    @query(_name, _text)
    def rel_subquery(spark, sf, text=_text):
        for t in ("part", "supplier", "nation", "orders", "lineitem"):
            table(spark, sf, t).createOrReplaceTempView(t)
        return spark.sql(text)


@query("rel_lateral_topk", "SELECT c_custkey, o_orderkey FROM customer, LATERAL (SELECT o_orderkey FROM orders WHERE o_custkey = c_custkey ORDER BY o_totalprice DESC, o_orderkey LIMIT 2)")
def rel_lateral_topk(spark, sf):
    inner = table(spark, sf, "orders").select("o_orderkey", "o_custkey", "o_totalprice")
    return joins.lateral_top(table(spark, sf, "customer").select("c_custkey"), inner, "o_custkey = o.c_custkey", 2, "o_totalprice DESC, o_orderkey").select("c_custkey", "o_orderkey")


@query("rel_str_funcs", "SELECT p_partkey, upper(p_name) AS u, length(p_name) AS n, substr(p_name, 2, 4) AS s, replace(p_name, ' ', '_') AS r, lpad(CAST(p_size AS VARCHAR), 5, '0') AS padded, md5(p_name) AS m, string_split(p_name, ' ')[1] AS first_word, p_type LIKE '%STEEL%' AS steel, regexp_replace(p_brand, '[0-9]+', '#') AS brand, levenshtein(p_name, p_type) AS lev FROM part")
def rel_str_funcs(spark, sf):
    return table(spark, sf, "part").select(
        "p_partkey", F.upper("p_name").alias("u"), F.length("p_name").cast("long").alias("n"), F.substring("p_name", 2, 4).alias("s"), F.replace("p_name", F.lit(" "), F.lit("_")).alias("r"), F.lpad(F.col("p_size").cast("string"), 5, "0").alias("padded"),
        F.md5("p_name").alias("m"), F.split("p_name", " ")[0].alias("first_word"), F.col("p_type").like("%STEEL%").alias("steel"), F.regexp_replace("p_brand", "[0-9]+", "#").alias("brand"), F.levenshtein("p_name", "p_type").cast("long").alias("lev"),
    )


@query("rel_date_funcs", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, day(o_orderdate) AS d, CAST(date_trunc('month', o_orderdate) AS TIMESTAMP) AS t, date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS days, CAST(CAST(o_orderdate AS DATE) + INTERVAL 2 MONTH AS DATE) AS later, strftime(o_orderdate, '%Y/%m') AS f FROM orders")
def rel_date_funcs(spark, sf):
    d = F.col("o_orderdate")
    return table(spark, sf, "orders").select("o_orderkey", F.year(d).cast("long").alias("y"), F.month(d).cast("long").alias("m"), F.day(d).cast("long").alias("d"), F.date_trunc("month", d).cast("timestamp_ntz").alias("t"), F.datediff(d.cast("date"), F.lit("1995-01-01").cast("date")).cast("long").alias("days"), F.add_months(d.cast("date"), 2).alias("later"), F.date_format(d, "yyyy/MM").alias("f"))


@query("rel_math_funcs", "SELECT p_partkey, floor(p_retailprice) AS f, ceil(p_retailprice) AS c, round(sqrt(p_retailprice), 6) AS s, round(ln(p_retailprice), 6) AS l, round(pow(p_size, 1.5), 6) AS p, abs(p_size - 25) AS a, CAST(sign(p_size - 25) AS INT) AS g, greatest(p_size, 10) AS hi, least(p_size, 10) AS lo, p_size & 7 AS low_bits, p_size >> 2 AS shifted, xor(p_size, 5) AS flipped FROM part")
def rel_math_funcs(spark, sf):
    p, n = F.col("p_retailprice"), F.col("p_size")
    return table(spark, sf, "part").select("p_partkey", F.floor(p).cast("double").alias("f"), F.ceil(p).cast("double").alias("c"), F.round(F.sqrt(p), 6).alias("s"), F.round(F.log(p), 6).alias("l"), F.round(F.pow(n, F.lit(1.5)), 6).alias("p"), F.abs(n - 25).alias("a"), F.signum(n - 25).cast("int").alias("g"), F.greatest(n, F.lit(10)).alias("hi"), F.least(n, F.lit(10)).alias("lo"), n.bitwiseAND(7).alias("low_bits"), F.shiftright(n, 2).alias("shifted"), n.bitwiseXOR(5).alias("flipped"))


@query("rel_array_funcs", "SELECT vec_id, len(embedding) AS n, round(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * x)), 5) AS norm2, len(list_filter(embedding, lambda x: x > 0)) AS positive, embedding[1] AS head, list_max(embedding) AS top, list_slice(embedding, 2, 4) AS part, len(list_filter(list_zip(embedding, list_reverse(embedding)), lambda z: z[1] = z[2])) AS mirrored FROM embeddings")
def rel_array_funcs(spark, sf):
    e = F.col("embedding")
    return table(spark, sf, "embeddings").select(
        "vec_id", F.size(e).cast("long").alias("n"), F.round(F.aggregate(e, F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double")), 5).alias("norm2"), F.size(F.filter(e, lambda x: x > 0)).cast("long").alias("positive"),
        F.get(e, F.lit(0)).alias("head"), F.array_max(e).alias("top"), F.slice(e, 2, 3).alias("part"), F.size(F.filter(F.arrays_zip(e.alias("a"), F.reverse(e).alias("b")), lambda z: z["a"] == z["b"])).cast("long").alias("mirrored"),
    )


@query("rel_json_map_funcs", "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k, CAST(json_extract(props, '$.k') AS BIGINT) * 2 AS doubled, json_extract_string(props, '$.missing') AS missing FROM events")
def rel_json_map_funcs(spark, sf):
    e = table(spark, sf, "events").withColumn("m", F.from_json("props", "map<string,bigint>"))
    doubled = F.transform_values("m", lambda k, v: v * 2)
    return e.select("event_id", F.try_element_at("m", F.lit("k")).alias("k"), F.try_element_at(doubled, F.lit("k")).alias("doubled"), F.get_json_object("props", "$.missing").alias("missing"))


@query("rel_cond_null_funcs", "SELECT p_partkey, CASE WHEN p_size < 10 THEN 's' WHEN p_size < 30 THEN 'm' ELSE 'l' END AS class, nullif(p_size % 5, 0) AS odd, coalesce(nullif(p_size % 5, 0), -1) AS filled, CASE WHEN p_size % 5 = 0 THEN NULL ELSE CAST(p_size AS DOUBLE) / (p_size % 5) END AS ratio FROM part")
def rel_cond_null_funcs(spark, sf):
    n = F.col("p_size")
    odd = F.nullif(n % 5, F.lit(0))
    return table(spark, sf, "part").select("p_partkey", F.when(n < 10, "s").when(n < 30, "m").otherwise("l").alias("class"), odd.alias("odd"), F.coalesce(odd, F.lit(-1)).alias("filled"), F.try_divide(n.cast("double"), n % 5).alias("ratio"))


@query("rel_decimal", "SELECT l_returnflag, CAST(sum(CAST(l_extendedprice AS DECIMAL(12, 2)) * (1 - CAST(l_discount AS DECIMAL(4, 2)))) AS DECIMAL(38, 4)) AS revenue FROM lineitem GROUP BY l_returnflag")
def rel_decimal(spark, sf):
    value = F.col("l_extendedprice").cast("decimal(12,2)") * (F.lit(1).cast("decimal(1,0)") - F.col("l_discount").cast("decimal(4,2)"))
    return table(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.sum(value).cast("decimal(38,4)").alias("revenue"))


@query("rel_sample_rule", "SELECT doc_id FROM documents WHERE CAST(('0x' || substr(md5(CAST(doc_id AS VARCHAR)), 1, 8)) AS BIGINT) % 10 = 3")
def rel_sample_rule(spark, sf):
    """A deterministic hold-out: the sampling operator is the feature."""
    return table(spark, sf, "documents").filter(F.conv(F.substring(F.md5(F.col("doc_id").cast("string")), 1, 8), 16, 10).cast("long") % 10 == 3).select("doc_id")


@query("rel_approx_distinct", "SELECT o_orderpriority, count(DISTINCT o_custkey) AS exact, TRUE AS close FROM orders GROUP BY o_orderpriority")
def rel_approx_distinct(spark, sf):
    g = table(spark, sf, "orders").groupBy("o_orderpriority").agg(F.approx_count_distinct("o_custkey", 0.02).alias("a"), F.count_distinct("o_custkey").alias("e"))
    return g.select("o_orderpriority", F.col("e").alias("exact"), (F.abs(F.col("a") - F.col("e")) <= 0.1 * F.col("e")).alias("close"))


@query("rel_udf_sql", "SELECT vec_id, CAST(list_sum(list_transform(c, lambda x: x * x)) AS BIGINT) AS norm2 FROM (SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(CAST(x AS DOUBLE) * 1000.0 + 0.5) AS BIGINT)) AS c FROM embeddings)")
def rel_udf_sql(spark, sf):
    """An SQL-expression function, inlined by Catalyst."""
    from nnvote.functions.hashing import register_functions
    from nnvote.sources.vectors import embeddings

    register_functions(spark)
    embeddings(spark, sf).createOrReplaceTempView("__vecs")
    return spark.sql("SELECT vec_id, vec_dot(coords, coords) AS norm2 FROM __vecs")


@query("rel_udf_arrow", "SELECT 1.0::DOUBLE AS s, 0.368746::DOUBLE AS p UNION ALL SELECT 2.0, 0.195417 UNION ALL SELECT 3.0, 0.131763 UNION ALL SELECT 4.0, 0.099219 UNION ALL SELECT 9.0, 0.044281")
def rel_udf_arrow(spark, sf):
    """Collision chances by the Arrow UDF beside their literal values."""
    from nnvote.functions.hashing import register_functions

    register_functions(spark)
    spark.createDataFrame([(float(s),) for s in (1, 2, 3, 4, 9)], "s double").createOrReplaceTempView("__gaps")
    return spark.sql("SELECT s, round(collision_prob(s, CAST(1 AS DOUBLE)), 6) AS p FROM __gaps")


@query("rel_udaf_topk", "SELECT o_custkey, list_slice(list(o_orderkey ORDER BY o_totalprice DESC, o_orderkey), 1, 3) AS best FROM orders GROUP BY o_custkey")
def rel_udaf_topk(spark, sf):
    """A bounded sorted list as an aggregate: ranks first, so no list outgrows k."""
    top = joins.top_k_per_group(table(spark, sf, "orders"), ["o_custkey"], [F.desc("o_totalprice"), F.col("o_orderkey")], 3)
    return top.groupBy("o_custkey").agg(F.array_sort(F.collect_list(F.struct("rank", "o_orderkey"))).alias("l")).select("o_custkey", F.transform("l", lambda x: x["o_orderkey"]).alias("best"))


@query("rel_udtf", "SELECT h, r, lo, lo + r - 1 AS hi FROM (SELECT h, r, CAST(floor(h / CAST(r AS DOUBLE)) * r AS BIGINT) AS lo FROM (VALUES (4::BIGINT), (-4)) a(h), (VALUES (1::BIGINT), (3), (9)) b(r))")
def rel_udtf(spark, sf):
    """A table function that lists the level ranges of a bucket."""
    from pyspark.sql.functions import udtf

    class Levels:
        def eval(self, h: int, c: int, levels: int):
            for j in range(levels):
                r = c**j
                yield r, h // r * r, h // r * r + r - 1

    spark.udtf.register("level_ranges", udtf(Levels, returnType="r bigint, lo bigint, hi bigint"))
    return spark.sql("SELECT h, t.r, t.lo, t.hi FROM VALUES (4L), (-4L) AS a(h), LATERAL level_ranges(h, 3, 3) t")


for _format in ("parquet", "csv", "json", "orc"):

    @query(f"rel_io_roundtrip_{_format}", "SELECT n_nationkey, n_name, n_regionkey FROM nation")
    def rel_io(spark, sf, fmt=_format):
        df = table(spark, sf, "nation").select("n_nationkey", "n_name", "n_regionkey")
        path = f"{shared_dir(spark)}/nnvote-io-{uuid.uuid4().hex}"
        df.write.format(fmt).options(**({"header": "true"} if fmt == "csv" else {})).save(path)
        return spark.read.format(fmt).options(**({"header": "true"} if fmt == "csv" else {})).schema(df.schema).load(path)


@query("rel_io_text", "SELECT n_name AS value FROM nation")
def rel_io_text(spark, sf):
    """One line a row."""
    path = f"{shared_dir(spark)}/nnvote-io-{uuid.uuid4().hex}"
    table(spark, sf, "nation").select(F.col("n_name").alias("value")).write.text(path)
    return spark.read.text(path)


@query("rel_io_partitioned", "SELECT o_orderstatus, count(*) AS n FROM orders WHERE o_orderstatus = 'F' GROUP BY ALL")
def rel_io_partitioned(spark, sf):
    """Written by status, read with the partition pruned."""
    path = f"{shared_dir(spark)}/nnvote-io-{uuid.uuid4().hex}"
    table(spark, sf, "orders").repartition("o_orderstatus").write.partitionBy("o_orderstatus").parquet(path)
    return spark.read.parquet(path).filter("o_orderstatus = 'F'").groupBy("o_orderstatus").agg(F.count("*").alias("n"))


@query("rel_quantile_sketch", "SELECT l_returnflag, count(*) AS n, TRUE AS close FROM lineitem GROUP BY l_returnflag")
def rel_quantile_sketch(spark, sf):
    """Sketched median of the price per flag, within two hundredths of its rank."""
    li = table(spark, sf, "lineitem").select("l_returnflag", "l_extendedprice")
    mid = li.groupBy("l_returnflag").agg(F.percentile_approx("l_extendedprice", 0.5, 1000).alias("mid"))
    ranks = li.join(F.broadcast(mid), "l_returnflag").groupBy("l_returnflag").agg(F.count("*").alias("n"), F.avg((F.col("l_extendedprice") <= F.col("mid")).cast("double")).alias("r"))
    return ranks.select("l_returnflag", "n", (F.abs(F.col("r") - 0.5) <= 0.02).alias("close"))


@query("rel_bucketed_join", "SELECT count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey")
def rel_bucketed_join(spark, sf):
    """Both sides written in buckets of the key: the join needs no shuffle."""
    names = [f"nnvote_b{uuid.uuid4().hex[:12]}" for _ in range(2)]
    for name, source, key in ((names[0], "orders", "o_orderkey"), (names[1], "lineitem", "l_orderkey")):
        table(spark, sf, source).select(key).write.bucketBy(4, key).sortBy(key).option("path", f"{shared_dir(spark)}/{name}").saveAsTable(name)
    a, b = spark.table(names[0]), spark.table(names[1])
    out = materialize(a.hint("merge").join(b, a.o_orderkey == b.l_orderkey).agg(F.count("*").alias("n")), "bucketed")
    for name in names:
        spark.sql(f"DROP TABLE {name}")
    return out


@query("rel_sample_by", "SELECT o_orderstatus, count(*) AS n, TRUE AS close FROM orders GROUP BY o_orderstatus")
def rel_sample_by(spark, sf):
    """Stratified sampling, seeded: the shares come out near what was asked for."""
    o = table(spark, sf, "orders").select("o_orderstatus", "o_orderkey")
    want = {"F": 0.5, "O": 0.3, "P": 0.4}
    got = o.sampleBy("o_orderstatus", want, seed=3).groupBy("o_orderstatus").agg(F.count("*").alias("got"))
    asked = F.create_map(*[F.lit(x) for kv in want.items() for x in kv])
    return o.groupBy("o_orderstatus").agg(F.count("*").alias("n")).join(got, "o_orderstatus", "left").select("o_orderstatus", "n", (F.abs(F.coalesce("got", F.lit(0)) / F.col("n") - F.try_element_at(asked, F.col("o_orderstatus"))) < 0.1).alias("close"))


@query("rel_group_hint_rebalance", "SELECT o_orderstatus, count(*) AS n FROM orders GROUP BY o_orderstatus")
def rel_group_hint_rebalance(spark, sf):
    return table(spark, sf, "orders").hint("rebalance", "o_orderstatus").groupBy("o_orderstatus").agg(F.count("*").alias("n"))
