"""Surrounding operators, each as part of a task with series: sources, filters, joins, aggregates, windows, sorts, sets,
functions, sampling, subqueries and sinks."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators import preprocess
from ..sources import series as S
from ..sources import tables
from ..sources.tables import TABLES, load
from .core_queries import NATION, r6
from .registry import query

_M = "((year({0}) - 1995) * 12 + month({0}) - 1)::INTEGER"
_DAY = "datediff('day', DATE '2024-01-01', ts::DATE)::INTEGER"


def day():
    return S.day_index(F.col("ts")).alias("day")


@query("scan_counts", " UNION ALL ".join(f"SELECT '{t}' AS name, count(*) AS n FROM {t}" for t in TABLES))
def scan_counts(spark, d):
    return reduce(DataFrame.unionByName, [load(spark, d, t).agg(F.count(F.lit(1)).alias("n")).select(F.lit(t).alias("name"), "n") for t in TABLES])


@query("filter_window", "SELECT user_id, count(*) AS n, round(sum(value), 4) AS total FROM events WHERE ts >= TIMESTAMP '2024-01-08' AND ts < TIMESTAMP '2024-01-15' AND event_type IN ('click', 'view') GROUP BY 1")
def filter_window(spark, d):
    e = load(spark, d, "events").filter((F.col("ts") >= F.lit("2024-01-08").cast("timestamp_ntz")) & (F.col("ts") < F.lit("2024-01-15").cast("timestamp_ntz")) & F.col("event_type").isin("click", "view"))
    return e.groupBy("user_id").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total"))


@query("filter_text", "SELECT doc_id, lang, n_chars FROM documents WHERE lang IS NOT NULL AND source IS NOT NULL AND (regexp_matches(text, '[0-9]{3}') OR starts_with(text, 'The'))")
def filter_text(spark, d):
    return load(spark, d, "documents").filter(F.col("lang").isNotNull() & F.col("source").isNotNull() & (F.col("text").rlike("[0-9]{3}") | F.col("text").startswith("The"))).select("doc_id", "lang", "n_chars")


@query("project_case", "SELECT l_suppkey, CASE WHEN l_quantity < 10 THEN 'a' WHEN l_quantity < 25 THEN 'b' WHEN l_quantity < 40 THEN 'c' ELSE 'd' END AS symbol, count(*) AS n FROM lineitem GROUP BY 1, 2")
def project_case(spark, d):
    """Quantity bands as the symbols of a symbolic series."""
    q = F.col("l_quantity")
    return load(spark, d, "lineitem").withColumns({"symbol": F.when(q < 10, "a").when(q < 25, "b").when(q < 40, "c").otherwise("d")}).groupBy("l_suppkey", "symbol").agg(F.count(F.lit(1)).alias("n"))


@query("join_broadcast", "SELECT c_custkey, n_name, r_name FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")
def join_broadcast(spark, d):
    """Series labelled with nation and region: dimension tables of fixed size."""
    return load(spark, d, "customer").join(F.broadcast(load(spark, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(load(spark, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("c_custkey", "n_name", "r_name")


_SEG = f"SELECT c_mktsegment, {_M.format('o_orderdate')} AS t, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1, 2"


def _segments(spark, d, hint):
    o, c = load(spark, d, "orders"), load(spark, d, "customer").select("c_custkey", "c_mktsegment")
    return o.join(c.hint(hint), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment", S.month_index(F.col("o_orderdate")).alias("t")).agg(F.round(F.sum("o_totalprice"), 2).alias("total"))


query("join_hash", _SEG)(lambda spark, d: _segments(spark, d, "shuffle_hash"))


@query("join_merge", "SELECT l_suppkey, datediff('day', o_orderdate::DATE, l_shipdate::DATE)::INTEGER AS delay, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1, 2")
def join_merge(spark, d):
    items = load(spark, d, "lineitem").select("l_orderkey", "l_suppkey", "l_shipdate")
    return items.join(load(spark, d, "orders").select("o_orderkey", "o_orderdate").hint("merge"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("l_suppkey", F.datediff("l_shipdate", "o_orderdate").alias("delay")).agg(F.count(F.lit(1)).alias("n"))


@query("join_cross_pairs", "SELECT a.n_nationkey AS a, b.n_nationkey AS b, a.n_regionkey = b.n_regionkey AS same FROM nation a, nation b")
def join_cross_pairs(spark, d):
    """All pairs of nations, a table of fixed size."""
    n = load(spark, d, "nation")
    a, b = n.select(F.col("n_nationkey").alias("a"), F.col("n_regionkey").alias("ra")), n.select(F.col("n_nationkey").alias("b"), F.col("n_regionkey").alias("rb"))
    return a.crossJoin(F.broadcast(b)).select("a", "b", (F.col("ra") == F.col("rb")).alias("same"))


@query("join_theta_pairs", "SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_suppkey < b.s_suppkey AND abs(a.s_acctbal - b.s_acctbal) <= 50")
def join_theta_pairs(spark, d):
    """Pairs of suppliers whose balances lie within 50: a band join by buckets of that width, not a product."""
    s = load(spark, d, "supplier").select("s_suppkey", "s_acctbal", F.floor(F.col("s_acctbal") / 50).alias("cell"))
    a = s.select(F.col("s_suppkey").alias("a"), F.col("s_acctbal").alias("x"), F.explode(F.array(F.col("cell") - 1, F.col("cell"), F.col("cell") + 1)).alias("cell"))
    b = s.select(F.col("s_suppkey").alias("b"), F.col("s_acctbal").alias("y"), "cell")
    return a.join(b, "cell").filter((F.col("a") < F.col("b")) & (F.abs(F.col("x") - F.col("y")) <= 50)).select("a", "b")


@query("join_range", "SELECT e.event_id AS error_id, x.event_id AS next_id FROM events e JOIN events x ON e.user_id = x.user_id AND e.event_type = 'error' AND x.ts > e.ts AND x.ts <= e.ts + INTERVAL 1 HOUR")
def join_range(spark, d):
    """Events within an hour after an error of the same user: hour cells bound what each key brings together."""
    e = load(spark, d, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("us")).withColumn("cell", F.floor(F.col("us") / 3_600_000_000))
    err = e.filter("event_type = 'error'").select(F.col("event_id").alias("error_id"), "user_id", F.col("us").alias("at"), F.explode(F.array(F.col("cell"), F.col("cell") + 1)).alias("cell"))
    return err.join(e, ["user_id", "cell"]).filter((F.col("us") > F.col("at")) & (F.col("us") <= F.col("at") + 3_600_000_000)).select("error_id", F.col("event_id").alias("next_id"))


@query("join_asof", "SELECT e.event_id AS error_id, p.event_id AS purchase_id FROM (SELECT * FROM events WHERE event_type = 'error') e ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'purchase') p ON e.user_id = p.user_id AND e.ts >= p.ts")
def join_asof(spark, d):
    """The last purchase before each error: one sort per user, no product of the two sides."""
    e = load(spark, d, "events").filter(F.col("event_type").isin("error", "purchase")).select("event_id", "user_id", "event_type", "ts")
    w = Window.partitionBy("user_id").orderBy("ts", F.desc("event_type")).rowsBetween(Window.unboundedPreceding, 0)
    return e.withColumn("purchase_id", F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), True).over(w)).filter("event_type = 'error'").select(F.col("event_id").alias("error_id"), "purchase_id")


_SESS = "o AS (SELECT user_id, event_id, ts, CASE WHEN ts - lag(ts) OVER w > INTERVAL 12 HOUR OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), n AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS session FROM o), ss AS (SELECT user_id, session::BIGINT AS session, min(ts) AS lo, max(ts) AS hi, count(*) AS n FROM n GROUP BY 1, 2)"


def sessions(spark, d, hours: int = 12) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    us = F.unix_micros(F.col("ts").cast("timestamp"))
    gap = us - F.lag(us).over(w)
    e = load(spark, d, "events").select("user_id", "event_id", "ts").withColumn("new", F.when(gap.isNull() | (gap > hours * 3_600_000_000), 1).otherwise(0))
    return e.withColumn("session", F.sum("new").over(w)).groupBy("user_id", "session").agg(F.min("ts").alias("lo"), F.max("ts").alias("hi"), F.count(F.lit(1)).alias("n"))


@query("win_sessions", f"WITH {_SESS} SELECT user_id, session, n FROM ss")
def win_sessions(spark, d):
    return sessions(spark, d).select("user_id", "session", "n")


@query("join_interval", f"WITH {_SESS}, g AS (SELECT DISTINCT user_id, ts::DATE AS day FROM events) SELECT g.user_id, g.day::VARCHAR AS day, count(*) AS sessions FROM g JOIN ss ON g.user_id = ss.user_id AND ss.lo < g.day + INTERVAL 1 DAY AND ss.hi >= g.day GROUP BY 1, 2")
def join_interval(spark, d):
    """Sessions that overlap each active day of their user."""
    days = load(spark, d, "events").select("user_id", F.to_date("ts").alias("day")).distinct()
    s = sessions(spark, d)
    return days.join(s, "user_id").filter((F.to_date("lo") <= F.col("day")) & (F.to_date("hi") >= F.col("day"))).groupBy("user_id", F.col("day").cast("string").alias("day")).agg(F.count(F.lit(1)).alias("sessions"))


query("join_semi", "SELECT doc_id, lang FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)")(lambda spark, d: load(spark, d, "documents").select("doc_id", "lang").join(load(spark, d, "labels").select("doc_id"), "doc_id", "left_semi"))
query("join_anti", "SELECT doc_id, lang FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")(lambda spark, d: load(spark, d, "documents").select("doc_id", "lang").join(load(spark, d, "labels").select("doc_id"), "doc_id", "left_anti"))


@query("join_left_grid", f"SELECT u.user_id, g.day::INTEGER AS day, e.n FROM (SELECT DISTINCT user_id FROM events) u CROSS JOIN range(30) g(day) LEFT JOIN (SELECT user_id, {_DAY} AS day, count(*) AS n FROM events GROUP BY 1, 2) e ON e.user_id = u.user_id AND e.day = g.day")
def join_left_grid(spark, d):
    e = load(spark, d, "events").groupBy("user_id", day()).agg(F.count(F.lit(1)).alias("n"))
    grid = e.select("user_id").distinct().select("user_id", F.explode(F.sequence(F.lit(0), F.lit(29))).alias("day"))
    return grid.join(e, ["user_id", "day"], "left")


@query("join_full_outer", "SELECT coalesce(a.k, b.k) AS nation, a.n AS customers, b.n AS suppliers FROM (SELECT c_nationkey AS k, count(*) AS n FROM customer GROUP BY 1) a FULL JOIN (SELECT s_nationkey AS k, count(*) AS n FROM supplier GROUP BY 1) b ON a.k = b.k")
def join_full_outer(spark, d):
    a = load(spark, d, "customer").groupBy(F.col("c_nationkey").alias("nation")).agg(F.count(F.lit(1)).alias("customers"))
    return a.join(load(spark, d, "supplier").groupBy(F.col("s_nationkey").alias("nation")).agg(F.count(F.lit(1)).alias("suppliers")), "nation", "full_outer")


@query("join_self_lag", f"WITH b AS (SELECT user_id, {_DAY} AS day, round(sum(value), 4) AS v FROM events GROUP BY 1, 2) SELECT x.user_id, x.day, round(y.v - x.v, 4) AS step FROM b x JOIN b y ON x.user_id = y.user_id AND y.day = x.day + 1")
def join_self_lag(spark, d):
    b = load(spark, d, "events").groupBy("user_id", day()).agg(F.round(F.sum("value"), 4).alias("v"))
    y = b.select("user_id", (F.col("day") - 1).alias("day"), F.col("v").alias("next"))
    return b.join(y, ["user_id", "day"]).select("user_id", "day", F.round(F.col("next") - F.col("v"), 4).alias("step"))


@query("agg_hash", f"SELECT l_suppkey, {_M.format('l_shipdate')} AS t, round(sum(l_quantity), 4) AS s, round(avg(l_extendedprice), 4) AS a, min(l_discount) AS lo, max(l_tax) AS hi FROM lineitem GROUP BY 1, 2")
def agg_hash(spark, d):
    return load(spark, d, "lineitem").groupBy("l_suppkey", S.month_index(F.col("l_shipdate")).alias("t")).agg(F.round(F.sum("l_quantity"), 4).alias("s"), F.round(F.avg("l_extendedprice"), 4).alias("a"), F.min("l_discount").alias("lo"), F.max("l_tax").alias("hi"))


@query("agg_distinct", f"SELECT {_DAY} AS day, event_type, count(DISTINCT user_id) AS users FROM events GROUP BY 1, 2")
def agg_distinct(spark, d):
    return load(spark, d, "events").groupBy(day(), "event_type").agg(F.count_distinct("user_id").alias("users"))


@query("agg_approx_distinct")
def agg_approx_distinct(spark, d):
    return load(spark, d, "events").groupBy(day()).agg(F.approx_count_distinct("user_id").alias("users"), F.hll_sketch_estimate(F.hll_sketch_agg("user_id")).alias("users_hll"))


@query("agg_count_min")
def agg_count_min(spark, d):
    return load(spark, d, "events").groupBy("event_type").agg(F.length(F.count_min_sketch("user_id", F.lit(0.01), F.lit(0.9), F.lit(1))).alias("sketch_bytes"))


@query("agg_moments", "SELECT l_suppkey, round(stddev_pop(l_quantity), 6) AS sd, round(corr(l_quantity, l_extendedprice), 6) AS r, round(covar_pop(l_discount, l_tax), 8) AS c FROM lineitem GROUP BY 1")
def agg_moments(spark, d):
    return load(spark, d, "lineitem").groupBy("l_suppkey").agg(F.round(F.stddev_pop("l_quantity"), 6).alias("sd"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"), F.round(F.covar_pop("l_discount", "l_tax"), 8).alias("c"))


@query("agg_percentile", f"SELECT {_M.format('o_orderdate')} AS t, round(quantile_cont(o_totalprice, 0.5), 4) AS median FROM orders GROUP BY 1")
def agg_percentile(spark, d):
    return load(spark, d, "orders").groupBy(S.month_index(F.col("o_orderdate")).alias("t")).agg(F.round(F.percentile("o_totalprice", 0.5), 4).alias("median"))


@query("agg_percentile_approx")
def agg_percentile_approx(spark, d):
    return load(spark, d, "orders").groupBy(S.month_index(F.col("o_orderdate")).alias("t")).agg(F.percentile_approx("o_totalprice", 0.5).alias("median"))


@query("agg_collect_series", f"SELECT l_suppkey, (row_number() OVER (PARTITION BY l_suppkey ORDER BY t) - 1)::INTEGER AS i, round(q, 4) AS q FROM (SELECT l_suppkey, {_M.format('l_shipdate')} AS t, avg(l_quantity) AS q FROM lineitem GROUP BY 1, 2)")
def agg_collect_series(spark, d):
    per = load(spark, d, "lineitem").groupBy("l_suppkey", S.month_index(F.col("l_shipdate")).alias("t")).agg(F.avg("l_quantity").alias("q"))
    lists = per.groupBy("l_suppkey").agg(F.array_sort(F.collect_list(F.struct("t", "q"))).alias("s"))
    return lists.select("l_suppkey", F.posexplode("s").alias("i", "x")).select("l_suppkey", "i", F.round("x.q", 4).alias("q"))


_RNM = f"SELECT r_name, n_name, {_M.format('o_orderdate')} AS t, o_totalprice FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


def _rnm(spark, d):
    n = load(spark, d, "nation").join(load(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    c = load(spark, d, "customer").join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name", "r_name")
    return load(spark, d, "orders").join(c, F.col("o_custkey") == F.col("c_custkey")).select("r_name", "n_name", S.month_index(F.col("o_orderdate")).alias("t"), "o_totalprice")


def _totals(kind):
    return f"SELECT r_name, n_name, count(*) AS n, round(sum(o_totalprice), 2) AS total, (grouping(r_name) * 2 + grouping(n_name))::BIGINT AS level FROM ({_RNM}) GROUP BY {kind}"


def _sums():
    return F.count(F.lit(1)).alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"), F.grouping_id().alias("level")


@query("agg_grouping_sets", _totals("GROUPING SETS ((r_name), (n_name), ())"))
def agg_grouping_sets(spark, d):
    _rnm(spark, d).createOrReplaceTempView("rnm")
    return spark.sql("SELECT r_name, n_name, count(*) AS n, round(sum(o_totalprice), 2) AS total, grouping_id(r_name, n_name) AS level FROM rnm GROUP BY r_name, n_name GROUPING SETS ((r_name), (n_name), ())")


query("agg_cube", _totals("CUBE (r_name, n_name)"))(lambda spark, d: _rnm(spark, d).cube("r_name", "n_name").agg(*_sums()))
query("agg_rollup", _totals("ROLLUP (r_name, n_name)"))(lambda spark, d: _rnm(spark, d).rollup("r_name", "n_name").agg(*_sums()))


@query("agg_pivot", "SELECT user_id, " + ", ".join(f"count(*) FILTER (event_type = '{t}') AS n_{t}" for t in S.EVENT_TYPES) + " FROM events GROUP BY 1")
def agg_pivot(spark, d):
    wide = load(spark, d, "events").groupBy("user_id").pivot("event_type", S.EVENT_TYPES).agg(F.count(F.lit(1)))
    return wide.select("user_id", *[F.coalesce(t, F.lit(0)).alias(f"n_{t}") for t in S.EVENT_TYPES])


@query("agg_unpivot", "SELECT u.user_id, t.event_type, coalesce(e.n, 0) AS n FROM (SELECT DISTINCT user_id FROM events) u CROSS JOIN (SELECT DISTINCT event_type FROM events) t LEFT JOIN (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY 1, 2) e ON e.user_id = u.user_id AND e.event_type = t.event_type")
def agg_unpivot(spark, d):
    wide = load(spark, d, "events").groupBy("user_id").pivot("event_type", S.EVENT_TYPES).agg(F.count(F.lit(1))).na.fill(0)
    return wide.unpivot("user_id", S.EVENT_TYPES, "event_type", "n")


@query("agg_argmax", f"SELECT user_id, arg_max(day, (v, -day)) AS peak FROM (SELECT user_id, {_DAY} AS day, round(sum(value), 4) AS v FROM events GROUP BY 1, 2) GROUP BY 1")
def agg_argmax(spark, d):
    b = load(spark, d, "events").groupBy("user_id", day()).agg(F.round(F.sum("value"), 4).alias("v"))
    return b.groupBy("user_id").agg(F.max_by("day", F.struct("v", -F.col("day"))).alias("peak"))


query("agg_count_if", "SELECT quality, count(*) FILTER (toxic = 1) AS toxic, count(*) AS n FROM labels GROUP BY 1")(lambda spark, d: load(spark, d, "labels").groupBy("quality").agg(F.count_if(F.col("toxic") == 1).alias("toxic"), F.count(F.lit(1)).alias("n")))
query("agg_bool", "SELECT lang, bool_or(toxic = 1) AS some, bool_and(quality = 1) AS all_good FROM labels JOIN documents USING (doc_id) GROUP BY 1")(
    lambda spark, d: load(spark, d, "labels").join(load(spark, d, "documents").select("doc_id", "lang"), "doc_id").groupBy("lang").agg(F.bool_or(F.col("toxic") == 1).alias("some"), F.bool_and(F.col("quality") == 1).alias("all_good"))
)

_W = "WINDOW w AS (PARTITION BY c_mktsegment ORDER BY c_acctbal, c_custkey)"


@query("win_rank", "SELECT o_orderkey, rank() OVER w AS r, dense_rank() OVER w AS dr, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority, o_orderkey) AS rn, rank() OVER w + (count(*) OVER (PARTITION BY o_custkey, o_orderpriority) - 1) / 2.0 AS mean_rank FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderpriority)")
def win_rank(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    ties = F.count(F.lit(1)).over(Window.partitionBy("o_custkey", "o_orderpriority"))
    return load(spark, d, "orders").select("o_orderkey", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"), F.row_number().over(Window.partitionBy("o_custkey").orderBy("o_orderpriority", "o_orderkey")).alias("rn"), (F.rank().over(w) + (ties - 1) / 2.0).alias("mean_rank"))


@query("win_dist", f"SELECT c_custkey, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd, ntile(4) OVER w AS q FROM customer {_W}")
def win_dist(spark, d):
    w = Window.partitionBy("c_mktsegment").orderBy("c_acctbal", "c_custkey")
    return load(spark, d, "customer").select("c_custkey", F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"), F.ntile(4).over(w).alias("q"))


def by_customer():
    return Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")


@query("win_lag_diff", "SELECT o_orderkey, round(o_totalprice - lag(o_totalprice) OVER w, 2) AS step, round(lead(o_totalprice) OVER w - o_totalprice, 2) AS next FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def win_lag_diff(spark, d):
    p = F.col("o_totalprice")
    return load(spark, d, "orders").select("o_orderkey", F.round(p - F.lag(p).over(by_customer()), 2).alias("step"), F.round(F.lead(p).over(by_customer()) - p, 2).alias("next"))


_DAILY = f"WITH b AS (SELECT user_id, {_DAY} AS day, sum(value) AS v FROM events GROUP BY 1, 2)"


def _daily(spark, d):
    return load(spark, d, "events").groupBy("user_id", day()).agg(F.sum("value").alias("v"))


@query("win_moving_avg", f"{_DAILY} SELECT user_id, day, round(avg(v) OVER (PARTITION BY user_id ORDER BY day ROWS BETWEEN 1 PRECEDING AND 1 FOLLOWING), 6) AS m3, round(avg(v) OVER (PARTITION BY user_id ORDER BY day ROWS BETWEEN 3 PRECEDING AND 3 FOLLOWING), 6) AS m7 FROM b")
def win_moving_avg(spark, d):
    w = Window.partitionBy("user_id").orderBy("day")
    return _daily(spark, d).select("user_id", "day", F.round(F.avg("v").over(w.rowsBetween(-1, 1)), 6).alias("m3"), F.round(F.avg("v").over(w.rowsBetween(-3, 3)), 6).alias("m7"))


@query("win_range_frame", "SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate RANGE BETWEEN INTERVAL 90 DAY PRECEDING AND CURRENT ROW), 2) AS s FROM orders")
def win_range_frame(spark, d):
    w = Window.partitionBy("o_custkey").orderBy(F.datediff("o_orderdate", F.lit("1995-01-01"))).rangeBetween(-90, 0)
    return load(spark, d, "orders").select("o_orderkey", F.round(F.sum("o_totalprice").over(w), 2).alias("s"))


@query("win_fill_forward", f"{_DAILY} SELECT u.user_id, g.day::INTEGER AS day, round(last_value(b.v IGNORE NULLS) OVER (PARTITION BY u.user_id ORDER BY g.day ROWS UNBOUNDED PRECEDING), 6) AS v FROM (SELECT DISTINCT user_id FROM events) u CROSS JOIN range(30) g(day) LEFT JOIN b ON b.user_id = u.user_id AND b.day = g.day")
def win_fill_forward(spark, d):
    b = _daily(spark, d)
    grid = b.select("user_id").distinct().select("user_id", F.explode(F.sequence(F.lit(0), F.lit(29))).alias("day"))
    w = Window.partitionBy("user_id").orderBy("day").rowsBetween(Window.unboundedPreceding, 0)
    return grid.join(b, ["user_id", "day"], "left").select("user_id", "day", F.round(F.last("v", True).over(w), 6).alias("v"))


@query("win_fill_linear", f"WITH {S.VIEWS['series_events_daily_uni'].sql} SELECT series_id, t, round(value, 6) + 0.0 AS value FROM long")
def win_fill_linear(spark, d):
    return S.VIEWS["series_events_daily_uni"].build(spark, d).select("series_id", "t", r6(F.col("value")).alias("value"))


@query("win_cumsum", f"SELECT l_suppkey, t, round(sum(q) OVER (PARTITION BY l_suppkey ORDER BY t), 4) AS total FROM (SELECT l_suppkey, {_M.format('l_shipdate')} AS t, sum(l_quantity) AS q FROM lineitem GROUP BY 1, 2)")
def win_cumsum(spark, d):
    per = load(spark, d, "lineitem").groupBy("l_suppkey", S.month_index(F.col("l_shipdate")).alias("t")).agg(F.sum("l_quantity").alias("q"))
    return per.select("l_suppkey", "t", F.round(F.sum("q").over(Window.partitionBy("l_suppkey").orderBy("t").rowsBetween(Window.unboundedPreceding, 0)), 4).alias("total"))


@query("win_nth", "SELECT DISTINCT user_id, first_value(event_id) OVER w AS e1, nth_value(event_id, 2) OVER w AS e2, last_value(event_id) OVER w AS e9 FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def win_nth(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return load(spark, d, "events").select("user_id", F.first("event_id").over(w).alias("e1"), F.nth_value("event_id", 2).over(w).alias("e2"), F.last("event_id").over(w).alias("e9")).distinct()


_EMB = "x AS (SELECT vec_id, label, unnest(range(64)) AS i, unnest(embedding)::DOUBLE AS v FROM embeddings)"


def _flat(spark, d):
    return load(spark, d, "embeddings").select("vec_id", "label", F.posexplode("embedding").alias("i", "v")).withColumn("v", F.col("v").cast("double"))


@query("topk_global", f"WITH {_EMB}, m AS (SELECT i, avg(v) AS m FROM x GROUP BY 1) SELECT vec_id, round(sqrt(sum((v - m) * (v - m))), 6) AS dist FROM x JOIN m USING (i) GROUP BY 1 ORDER BY round(sqrt(sum((v - m) * (v - m))), 6), vec_id LIMIT 20")
def topk_global(spark, d):
    x = _flat(spark, d)
    m = x.groupBy("i").agg(F.avg("v").alias("m"))
    return x.join(F.broadcast(m), "i").groupBy("vec_id").agg(F.round(F.sqrt(F.sum((F.col("v") - F.col("m")) ** 2)), 6).alias("dist")).orderBy("dist", "vec_id").limit(20)


@query("topk_per_cluster", f"WITH {_EMB}, m AS (SELECT label, i, avg(v) AS m FROM x GROUP BY ALL), s AS (SELECT vec_id, label, round(sqrt(sum((v - m) * (v - m))), 6) AS dist FROM x JOIN m USING (label, i) GROUP BY 1, 2) SELECT label, vec_id, dist FROM (SELECT *, row_number() OVER (PARTITION BY label ORDER BY dist, vec_id) AS k FROM s) WHERE k <= 3")
def topk_per_cluster(spark, d):
    x = _flat(spark, d)
    m = x.groupBy("label", "i").agg(F.avg("v").alias("m"))
    s = x.join(m, ["label", "i"]).groupBy("vec_id", "label").agg(F.round(F.sqrt(F.sum((F.col("v") - F.col("m")) ** 2)), 6).alias("dist"))
    return s.withColumn("k", F.row_number().over(Window.partitionBy("label").orderBy("dist", "vec_id"))).filter("k <= 3").select("label", "vec_id", "dist")


query("sort_multi", "SELECT o_orderkey, row_number() OVER (ORDER BY o_orderpriority, o_totalprice DESC, o_orderkey) AS nth FROM orders ORDER BY nth LIMIT 50")(
    lambda spark, d: load(spark, d, "orders").orderBy("o_orderpriority", F.desc("o_totalprice"), "o_orderkey").limit(50).select("o_orderkey", F.row_number().over(Window.orderBy("o_orderpriority", F.desc("o_totalprice"), "o_orderkey")).cast("bigint").alias("nth"))
)
query("limit_offset", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 40")(lambda spark, d: load(spark, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(40).limit(20))


def _keys(spark, d):
    return load(spark, d, "customer").select(F.col("c_custkey").alias("k")), load(spark, d, "orders").select(F.col("o_custkey").alias("k"))


_SETS = {"union": lambda a, b: a.union(b).distinct(), "union_all": lambda a, b: a.unionByName(b), "intersect": lambda a, b: a.intersect(b), "intersect_all": lambda a, b: a.intersectAll(b), "except": lambda a, b: a.subtract(b), "except_all": lambda a, b: b.exceptAll(a)}
for _n, _f in _SETS.items():
    _left, _right = ("o_custkey AS k FROM orders", "c_custkey FROM customer") if _n == "except_all" else ("c_custkey AS k FROM customer", "o_custkey FROM orders")
    query(f"set_{_n}", f"SELECT {_left} {_n.replace('_', ' ').upper()} SELECT {_right}")(lambda spark, d, f=_f: f(*_keys(spark, d)))
query("set_distinct", "SELECT DISTINCT l_suppkey, l_partkey FROM lineitem")(lambda spark, d: load(spark, d, "lineitem").select("l_suppkey", "l_partkey").dropDuplicates())


@query("fn_string", "SELECT doc_id, length(text)::INTEGER AS n, len(string_split(text, ' '))::INTEGER AS words, substr(text, 1, 8) AS head, upper(lang) AS code, levenshtein(lang, 'en')::INTEGER AS far, md5(regexp_replace(text, '[aeiou]', '', 'g')) AS consonants FROM documents")
def fn_string(spark, d):
    return load(spark, d, "documents").select("doc_id", F.length("text").alias("n"), F.size(F.split("text", " ")).alias("words"), F.substring("text", 1, 8).alias("head"), F.upper("lang").alias("code"), F.levenshtein("lang", F.lit("en")).alias("far"), F.md5(F.regexp_replace("text", "[aeiou]", "")).alias("consonants"))


@query("fn_date", f"SELECT o_orderkey, {_M.format('o_orderdate')} AS t, dayofweek(o_orderdate)::INTEGER + 1 AS dow, quarter(o_orderdate)::INTEGER AS q, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month, strftime(o_orderdate + INTERVAL 2 MONTH, '%Y-%m-%d') AS later, datediff('day', DATE '1995-01-01', o_orderdate::DATE)::INTEGER AS days FROM orders")
def fn_date(spark, d):
    o = F.col("o_orderdate")
    return load(spark, d, "orders").select("o_orderkey", S.month_index(o).alias("t"), F.dayofweek(o).alias("dow"), F.quarter(o).alias("q"), F.date_format(F.trunc(o, "month"), "yyyy-MM-dd").alias("month"), F.date_format(F.add_months(o, 2), "yyyy-MM-dd").alias("later"), F.datediff(o, F.lit("1995-01-01")).alias("days"))


@query("fn_math", "SELECT l_orderkey, l_linenumber, l_suppkey, l_partkey, round(sqrt(l_quantity), 6) AS root, round(ln(l_extendedprice), 6) AS log, ((l_orderkey * 7) % 5)::BIGINT AS m, greatest(l_discount, l_tax) AS top, floor(l_quantity / 10)::BIGINT AS band FROM lineitem")
def fn_math(spark, d):
    return load(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_suppkey", "l_partkey", F.round(F.sqrt("l_quantity"), 6).alias("root"), F.round(F.ln("l_extendedprice"), 6).alias("log"), F.pmod(F.col("l_orderkey") * 7, F.lit(5)).alias("m"), F.greatest("l_discount", "l_tax").alias("top"), F.floor(F.col("l_quantity") / 10).alias("band"))


@query("fn_array", "SELECT vec_id, round(list_sum(list_transform(e, lambda x: x * x)), 6) AS norm2, round(e[64], 6) + 0.0 AS last, round(list_sum(e[1:8]), 6) + 0.0 AS head, list_position(e, list_max(e))::BIGINT AS peak, len(list_filter(e, lambda x: x > 0))::INTEGER AS positive FROM (SELECT vec_id, embedding::DOUBLE[] AS e FROM embeddings)")
def fn_array(spark, d):
    e = F.col("embedding").cast("array<double>")
    add = lambda v: F.aggregate(v, F.lit(0.0), lambda a, x: a + x)
    return load(spark, d, "embeddings").select("vec_id", F.round(add(F.transform(e, lambda x: x * x)), 6).alias("norm2"), r6(F.get(F.reverse(e), F.lit(0))).alias("last"), r6(add(F.slice(e, 1, 8))).alias("head"), F.array_position(e, F.array_max(e)).alias("peak"), F.size(F.filter(e, lambda x: x > 0)).alias("positive"))


@query("fn_map", "SELECT user_id, event_type AS kind, round(sum(value) * 2, 4) AS twice FROM events GROUP BY 1, 2")
def fn_map(spark, d):
    per = load(spark, d, "events").groupBy("user_id", "event_type").agg(F.sum("value").alias("v")).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "v"))).alias("m"))
    return per.select("user_id", F.explode(F.transform_values("m", lambda k, v: v * 2)).alias("kind", "v")).select("user_id", "kind", F.round("v", 4).alias("twice"))


@query("fn_json", "SELECT user_id, sum((props ->> '$.k')::BIGINT)::BIGINT AS k, max((props ->> '$.k')::INTEGER) AS top FROM events GROUP BY 1")
def fn_json(spark, d):
    e = load(spark, d, "events").select("user_id", F.from_json("props", "k int").alias("p"), F.get_json_object("props", "$.k").cast("int").alias("j"))
    return e.groupBy("user_id").agg(F.sum("p.k").alias("k"), F.max("j").alias("top"))


@query("fn_variant", "SELECT user_id, max((props ->> '$.k')::INTEGER) AS top FROM events GROUP BY 1")
def fn_variant(spark, d):
    return load(spark, d, "events").select("user_id", F.variant_get(F.parse_json("props"), "$.k", "int").alias("k")).groupBy("user_id").agg(F.max("k").alias("top"))


query("fn_struct", "SELECT user_id, event_type, min(value) AS lo FROM events GROUP BY 1, 2")(
    lambda spark, d: load(spark, d, "events").select(F.struct("user_id", "event_type").alias("key"), "value").groupBy("key").agg(F.min("value").alias("lo")).select("key.user_id", "key.event_type", "lo")
)
query("sample_hash", "SELECT vec_id, label FROM embeddings WHERE (vec_id * 7919 + 13) % 100 < 25")(lambda spark, d: load(spark, d, "embeddings").filter(F.pmod(F.col("vec_id") * 7919 + 13, F.lit(100)) < 25).select("vec_id", "label"))
query("sample_bernoulli")(lambda spark, d: load(spark, d, "embeddings").sample(0.25, 7).select("vec_id", "label"))


@query("sample_stratified", "SELECT vec_id, label FROM (SELECT vec_id, label, row_number() OVER (PARTITION BY label ORDER BY (vec_id * 7919) % 1009, vec_id) AS k FROM embeddings) WHERE k <= 5")
def sample_stratified(spark, d):
    w = Window.partitionBy("label").orderBy(F.col("vec_id") * 7919 % 1009, "vec_id")
    return load(spark, d, "embeddings").select("vec_id", "label", F.row_number().over(w).alias("k")).filter("k <= 5").select("vec_id", "label")


_SUB = {
    "subquery_scalar": "SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) FROM orders)",
    "subquery_exists": "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'F')",
    "subquery_in": "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_orderpriority = '1-URGENT')",
}
for _n, _text in _SUB.items():
    query(_n, _text)(lambda spark, d, text=_text: _sql(spark, d, text))


def _sql(spark, d, text):
    for t in ("orders", "customer"):
        load(spark, d, t).createOrReplaceTempView(t)
    return spark.sql(text)


@query("cte_recursive", "WITH RECURSIVE g(t) AS (SELECT 0 UNION ALL SELECT t + 1 FROM g WHERE t < 29) SELECT n_nationkey, t FROM nation, g")
def cte_recursive(spark, d):
    load(spark, d, "nation").createOrReplaceTempView("nation")
    return spark.sql("WITH RECURSIVE g(t) AS (SELECT 0 UNION ALL SELECT t + 1 FROM g WHERE t < 29) SELECT n_nationkey, t FROM nation CROSS JOIN g")


@query("roundtrip_parquet", f"WITH {S.VIEWS[NATION].sql} SELECT series_id, channel, t, round(value, 6) + 0.0 AS value FROM long")
def roundtrip_parquet(spark, d):
    """A view written partitioned by channel to the shared folder and read again."""
    path = shared_path(spark, "roundtrip")
    tables.write(S.VIEWS[NATION].build(spark, d), path, by=["channel"])
    return spark.read.parquet(path).select("series_id", F.col("channel").cast("int").alias("channel"), "t", r6(F.col("value")).alias("value"))


@query("roundtrip_formats", f"SELECT f.format, v.n, v.s FROM (VALUES ('csv'), ('json'), ('orc')) f(format), (WITH {S.VIEWS[NATION].sql} SELECT count(*) AS n, round(sum(value), 2) AS s FROM long) v")
def roundtrip_formats(spark, d):
    out = None
    view = S.VIEWS[NATION].build(spark, d)
    for form in ("csv", "json", "orc"):
        path = shared_path(spark, form)
        tables.write(view, path, form)
        one = tables.read_with_schema(spark, path, form, "series_id bigint, channel int, t int, value double").agg(F.lit(form).alias("format"), F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 2).alias("s"))
        out = one if out is None else out.unionByName(one)
    return out


@query("roundtrip_bucketed", "SELECT l_suppkey AS series_id, count(*) AS n FROM lineitem GROUP BY 1")
def roundtrip_bucketed(spark, d):
    """Aggregation over a bucketed table needs no exchange."""
    tables.write_bucketed(load(spark, d, "lineitem").select(F.col("l_suppkey").alias("series_id"), "l_quantity"), "shape_bucketed", shared_path(spark, "bucketed"), "series_id", 8)
    return spark.table("shape_bucketed").groupBy("series_id").agg(F.count(F.lit(1)).alias("n"))


@query("roundtrip_model")
def roundtrip_model(spark, d):
    """A fitted model saved, loaded, and asked again."""
    from ..operators.cluster import ShapeClusterer, ShapeClusterModel

    s = preprocess.znorm(S.series(spark, d, NATION))
    path = shared_path(spark, "model")
    ShapeClusterer(3, init="linear", max_iter=3).fit(s).save(spark, path)
    return ShapeClusterModel.load(spark, path).transform(s).select("series_id", "cluster", "shift", r6(F.col("dist")).alias("dist"))


@query("source_synth", "SELECT c_custkey AS series_id, (c_custkey % 3)::VARCHAR AS label FROM customer")
def source_synth(spark, d):
    """A planted series for every customer, from the Python data source: it makes the keys up to the largest, in tasks."""
    from ..sources.datasource import register

    register(spark)
    keys = load(spark, d, "customer").select("c_custkey")
    most = keys.agg(F.coalesce(F.max("c_custkey") + 1, F.lit(0))).first()[0]
    made = spark.read.format("shape_synth").option("n", most).option("partitions", spark.sparkContext.defaultParallelism).option("length", 40).option("k", 3).load().select("series_id", "label")
    return made.join(keys, F.col("series_id") == F.col("c_custkey"), "left_semi")


def shared_path(spark, label: str) -> str:
    """A new path in the folder of spark.checkpoint.dir, or a temporary one where that is unset."""
    import tempfile
    import uuid

    root = spark.sparkContext.getConf().get("spark.checkpoint.dir") or "file://" + tempfile.mkdtemp(prefix="shapeclust-")
    return f"{root.rstrip('/')}/{label}-{uuid.uuid4().hex[:12]}"
