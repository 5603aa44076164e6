"""Queries of the operators around the methods: joins, aggregations, windows, set operations, functions,
streams and the SQL surface."""

from __future__ import annotations

import itertools

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import catalogue_sql as sql
from . import streaming, udx
from .catalogue import QUERIES, _HIST8, _merged_hist, _stream, query, r6
from .functions import splits
from .operators.boost import BoostModel
from .operators.tree import Tree
from .sources import datasets, load, materialise, register_views

_count = itertools.count()


# --- joins --------------------------------------------------------------------------------------------------------


@query("""SELECT r_name, n_name, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue, count(*) AS n FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey
JOIN region ON n_regionkey = r_regionkey JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey GROUP BY 1, 2""")
def join_star(spark: SparkSession, d: str) -> DataFrame:
    t = lambda n: load(spark, d, n)
    rows = t("lineitem").join(t("supplier"), F.expr("l_suppkey = s_suppkey")).join(t("nation"), F.expr("s_nationkey = n_nationkey")).join(t("region"), F.expr("n_regionkey = r_regionkey"))
    rows = rows.join(t("part"), F.expr("l_partkey = p_partkey")).join(t("orders"), F.expr("l_orderkey = o_orderkey"))
    return rows.groupBy("r_name", "n_name").agg(F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue"), F.count("*").alias("n"))


@query("SELECT n_name, count(*) AS n FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY 1")
def join_broadcast(spark: SparkSession, d: str) -> DataFrame:
    """``nation`` has a fixed 25 rows."""
    return load(spark, d, "supplier").join(F.broadcast(load(spark, d, "nation")), F.expr("s_nationkey = n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n"))


@query("SELECT lang, count(*) AS n FROM documents WHERE doc_id IN (SELECT doc_id FROM labels) GROUP BY 1")
def join_semi(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "documents").join(load(spark, d, "labels"), "doc_id", "left_semi").groupBy("lang").agg(F.count("*").alias("n"))


@query(f"{sql.WITH} {sql.lines_cte()} SELECT count(*) AS hopeless FROM (SELECT DISTINCT query_id FROM lines WHERE split = 'test') q WHERE query_id NOT IN (SELECT query_id FROM lines WHERE label > 0)")
def join_anti(spark: SparkSession, d: str) -> DataFrame:
    """Test queries without any relevant document."""
    df = datasets.lines(spark, d)
    return df.filter("split = 'test'").select("query_id").distinct().join(df.filter("label > 0"), "query_id", "left_anti").agg(F.count("*").alias("hopeless"))


@query("SELECT c_custkey, count(o_orderkey) AS n, round(coalesce(sum(o_totalprice), 0), 2) AS total FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY 1")
def join_left(spark: SparkSession, d: str) -> DataFrame:
    rows = load(spark, d, "customer").join(load(spark, d, "orders"), F.expr("c_custkey = o_custkey"), "left")
    return rows.groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"), F.round(F.coalesce(F.sum("o_totalprice"), F.lit(0.0)), 2).alias("total"))


@query("""SELECT coalesce(a.k, b.k) AS k, coalesce(a.n, 0)::BIGINT AS documents, coalesce(b.n, 0)::BIGINT AS labels FROM (SELECT doc_id % 97 AS k, count(*) AS n FROM documents GROUP BY 1) a
FULL JOIN (SELECT doc_id % 101 AS k, count(*) AS n FROM labels GROUP BY 1) b ON a.k = b.k""")
def join_full(spark: SparkSession, d: str) -> DataFrame:
    a = load(spark, d, "documents").groupBy((F.col("doc_id") % 97).alias("k")).agg(F.count("*").alias("documents"))
    b = load(spark, d, "labels").groupBy((F.col("doc_id") % 101).alias("k")).agg(F.count("*").alias("labels"))
    return a.join(b, "k", "full").fillna(0, ["documents", "labels"])


@query(f"{sql.WITH} {sql.pairs_cte()} SELECT a.query_id, count(*) AS pairs FROM ord a JOIN ord b ON a.query_id = b.query_id AND a.label > b.label GROUP BY 1")
def join_theta(spark: SparkSession, d: str) -> DataFrame:
    o = datasets.order_pairs(spark, d).select("query_id", "label")
    return o.alias("a").join(o.alias("b"), F.expr("a.query_id = b.query_id AND a.label > b.label")).groupBy("a.query_id").agg(F.count("*").alias("pairs"))


@query("SELECT l_discount, l_tax FROM (SELECT DISTINCT l_discount FROM lineitem), (SELECT DISTINCT l_tax FROM lineitem)")
def join_cross(spark: SparkSession, d: str) -> DataFrame:
    """A grid of all discounts with all taxes that there are: the one product that is meant."""
    rows = load(spark, d, "lineitem")
    return rows.select("l_discount").distinct().crossJoin(F.broadcast(rows.select("l_tax").distinct()))  # some tens of values each


@query("SELECT s, count(o_orderkey) AS n FROM (SELECT unnest(range(1, 11)) * 50000e0 AS s) LEFT JOIN orders ON o_totalprice < s AND o_totalprice >= s - 50000e0 GROUP BY s")
def join_range(spark: SparkSession, d: str) -> DataFrame:
    """Ranges met through the number of their bucket."""
    s = spark.range(1, 11).select((F.col("id") * 50000.0).alias("s"), (F.col("id") - 1).alias("bucket"))
    o = load(spark, d, "orders").select("o_orderkey", "o_totalprice", F.floor(F.col("o_totalprice") / 50000.0).alias("bucket"))
    return s.join(o, (s["bucket"] == o["bucket"]) & F.expr("o_totalprice < s AND o_totalprice >= s - 50000"), "left").groupBy("s").agg(F.count("o_orderkey").alias("n"))


@query("""SELECT p.event_id, c.event_id AS click_id FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type = 'click' GROUP BY 1, 2) c
ON p.user_id = c.user_id AND p.ts >= c.ts""")
def join_asof(spark: SparkSession, d: str) -> DataFrame:
    """The user's latest click at each purchase: a window over the union, no pair is made."""
    e = load(spark, d, "events").filter("event_type IN ('click', 'purchase')")
    w = Window.partitionBy("user_id").orderBy("ts", F.when(F.col("event_type") == "click", 0).otherwise(1), "event_id")
    last = F.last(F.when(F.col("event_type") == "click", F.col("event_id")), ignorenulls=True).over(w)
    return e.withColumn("click_id", last).filter("event_type = 'purchase'").select("event_id", "click_id")


@query("SELECT p.event_id, count(c.event_id) AS clicks FROM events p LEFT JOIN events c ON p.user_id = c.user_id AND c.event_type = 'click' AND c.ts BETWEEN p.ts - INTERVAL 1 DAY AND p.ts WHERE p.event_type = 'purchase' GROUP BY 1")
def join_interval(spark: SparkSession, d: str) -> DataFrame:
    e = load(spark, d, "events").select("event_id", "user_id", "ts", "event_type")
    on = F.expr("p.user_id = c.user_id AND c.event_type = 'click' AND c.ts BETWEEN p.ts - INTERVAL 1 DAY AND p.ts")
    return e.alias("p").filter("event_type = 'purchase'").join(e.alias("c"), on, "left").groupBy("p.event_id").agg(F.count("c.event_id").alias("clicks"))


@query(f"{_HIST8} SELECT g, bin, round(p, 6) AS p FROM gaps")
def join_lateral(spark: SparkSession, d: str) -> DataFrame:
    """Histograms as arrays, taken apart by a table function."""
    udx.register(spark)
    h = _merged_hist(spark, d).groupBy("g").agg(F.array_sort(F.collect_list(F.struct("p", "m", "r"))).alias("h"))
    materialise(h, "histograms").createOrReplaceTempView("histograms_by_group")
    return spark.sql("SELECT g, b.bin, round(b.p, 6) AS p FROM histograms_by_group, LATERAL hist_bins(h) b")


# --- aggregations -------------------------------------------------------------------------------------------------


@query("SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1")
def agg_distinct(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers"))


@query("SELECT l_suppkey, count(*) FILTER (l_discount >= 0.05e0) AS cheap, round(avg(l_quantity) FILTER (l_tax < 0.04e0), 6) AS quantity FROM lineitem GROUP BY 1")
def agg_filter(spark: SparkSession, d: str) -> DataFrame:
    load(spark, d, "lineitem").createOrReplaceTempView("lineitem")
    return spark.sql("SELECT l_suppkey, count(*) FILTER (WHERE l_discount >= 0.05D) AS cheap, round(avg(l_quantity) FILTER (WHERE l_tax < 0.04D), 6) AS quantity FROM lineitem GROUP BY 1")


@query("SELECT l_returnflag, round(sum(CASE WHEN l_linestatus = 'F' THEN l_quantity END), 2) AS \"F\", round(sum(CASE WHEN l_linestatus = 'O' THEN l_quantity END), 2) AS \"O\" FROM lineitem GROUP BY 1")
def agg_pivot(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.round(F.sum("l_quantity"), 2))


@query("SELECT l_returnflag, round(quantile_cont(l_extendedprice, 0.5), 6) AS median, round(quantile_cont(l_extendedprice, 0.9), 6) AS p90 FROM lineitem GROUP BY 1")
def agg_percentile(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "lineitem").groupBy("l_returnflag").agg(r6(F.percentile("l_extendedprice", 0.5), "median"), r6(F.percentile("l_extendedprice", 0.9), "p90"))


@query("SELECT o_custkey, arg_max(o_orderkey, (o_totalprice, -o_orderkey)) AS dearest FROM orders GROUP BY 1")
def agg_argmax(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "orders").groupBy("o_custkey").agg(F.max_by("o_orderkey", F.struct("o_totalprice", -F.col("o_orderkey"))).alias("dearest"))


@query("SELECT l_returnflag, round(corr(l_quantity, l_extendedprice), 6) AS c, round(regr_slope(l_quantity, l_discount), 4) AS slope FROM lineitem GROUP BY 1")
def agg_corr(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "lineitem").groupBy("l_returnflag").agg(r6(F.corr("l_quantity", "l_extendedprice"), "c"), F.round(F.regr_slope("l_quantity", "l_discount"), 4).alias("slope"))


@query()
def agg_sketches(spark: SparkSession, d: str) -> DataFrame:
    """Approximate quantiles and distinct counts."""
    return load(spark, d, "lineitem").groupBy("l_returnflag").agg(
        F.approx_count_distinct("l_partkey").alias("parts"), F.percentile_approx("l_extendedprice", 0.5).alias("median"), F.expr("kll_sketch_get_quantile_double(kll_sketch_agg_double(l_extendedprice), 0.5)").alias("kll_median")
    )


# --- windows ------------------------------------------------------------------------------------------------------


@query("""SELECT l_orderkey, l_linenumber, l_partkey, rank() OVER w AS rk, dense_rank() OVER w AS dr, round(percent_rank() OVER w, 6) AS pr FROM lineitem WINDOW w AS (PARTITION BY l_suppkey ORDER BY l_quantity)""")
def win_rank(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("l_suppkey").orderBy("l_quantity")
    return load(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", F.rank().over(w).cast("long").alias("rk"), F.dense_rank().over(w).cast("long").alias("dr"), r6(F.percent_rank().over(w), "pr"))


@query("SELECT event_id, ntile(5) OVER (PARTITION BY user_id ORDER BY value, event_id) AS grade FROM events")
def win_ntile(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "events").select("event_id", F.ntile(5).over(Window.partitionBy("user_id").orderBy("value", "event_id")).cast("long").alias("grade"))


@query("SELECT event_id, lag(value) OVER w AS before, lead(value) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_lead_lag(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return load(spark, d, "events").select("event_id", F.lag("value").over(w).alias("before"), F.lead("value").over(w).alias("after"))


@query("SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING), 6) AS smooth FROM events")
def win_rows_frame(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 2)
    return load(spark, d, "events").select("event_id", r6(F.avg("value").over(w), "smooth"))


@query("SELECT l_orderkey, l_linenumber, l_partkey, count(*) OVER (PARTITION BY l_suppkey ORDER BY l_quantity RANGE BETWEEN 1 PRECEDING AND 1 FOLLOWING) AS near FROM lineitem")
def win_range_frame(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("l_suppkey").orderBy("l_quantity").rangeBetween(-1, 1)
    return load(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", F.count("*").over(w).alias("near"))


@query("SELECT event_id, last_value(CASE WHEN event_type = 'purchase' THEN value END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS last_purchase FROM events")
def win_last_value(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return load(spark, d, "events").select("event_id", F.last(F.when(F.col("event_type") == "purchase", F.col("value")), ignorenulls=True).over(w).alias("last_purchase"))


# --- set operations -----------------------------------------------------------------------------------------------

_KEYS = {"a": "SELECT o_custkey AS k FROM orders WHERE o_orderstatus = 'F'", "b": "SELECT o_custkey AS k FROM orders WHERE o_orderstatus = 'O'"}


def _keys(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    o = load(spark, d, "orders")
    return o.filter("o_orderstatus = 'F'").select(F.col("o_custkey").alias("k")), o.filter("o_orderstatus = 'O'").select(F.col("o_custkey").alias("k"))


@query(f"{_KEYS['a']} UNION {_KEYS['b']}")
def set_union(spark: SparkSession, d: str) -> DataFrame:
    a, b = _keys(spark, d)
    return a.unionByName(b).distinct()


@query(f"{_KEYS['a']} INTERSECT {_KEYS['b']}")
def set_intersect(spark: SparkSession, d: str) -> DataFrame:
    a, b = _keys(spark, d)
    return a.intersect(b)


@query(f"{_KEYS['a']} EXCEPT {_KEYS['b']}")
def set_except(spark: SparkSession, d: str) -> DataFrame:
    a, b = _keys(spark, d)
    return a.subtract(b)


@query(f"{_KEYS['a']} EXCEPT ALL {_KEYS['b']}")
def set_except_all(spark: SparkSession, d: str) -> DataFrame:
    a, b = _keys(spark, d)
    return a.exceptAll(b)


@query("SELECT DISTINCT l_returnflag, l_linestatus FROM lineitem")
def set_distinct(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "lineitem").dropDuplicates(["l_returnflag", "l_linestatus"]).select("l_returnflag", "l_linestatus")


# --- scalar functions ---------------------------------------------------------------------------------------------


@query("""SELECT p_partkey, regexp_extract(p_brand, '([0-9]+)', 1)::INTEGER AS brand, length(p_name)::INTEGER AS n, lower(p_type) AS kind, strpos(p_name, ' ')::INTEGER AS gap, string_split(p_name, ' ')[1] AS first,
levenshtein(p_name, p_type)::INTEGER AS distance FROM part""")
def str_functions(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "part").select(
        "p_partkey", F.regexp_extract("p_brand", "([0-9]+)", 1).cast("int").alias("brand"), F.length("p_name").alias("n"), F.lower("p_type").alias("kind"), F.instr("p_name", " ").alias("gap"), F.split("p_name", " ")[0].alias("first"), F.levenshtein("p_name", "p_type").alias("distance")
    )


@query("SELECT o_orderkey, isodow(o_orderdate)::INTEGER AS dow, month(o_orderdate)::INTEGER AS month, date_diff('day', DATE '1995-01-01', o_orderdate::DATE)::INTEGER AS days, date_trunc('month', o_orderdate)::DATE::VARCHAR AS since, epoch(o_orderdate)::BIGINT AS seconds FROM orders")
def date_functions(spark: SparkSession, d: str) -> DataFrame:
    at = F.col("o_orderdate")
    seconds = F.datediff(at, F.lit("1970-01-01").cast("date")).cast("long") * 86400 + F.hour(at) * 3600 + F.minute(at) * 60 + F.second(at)
    return load(spark, d, "orders").select(
        "o_orderkey", (F.weekday(at) + 1).alias("dow"), F.month(at).alias("month"), F.datediff(at, F.lit("1995-01-01").cast("date")).alias("days"), F.trunc(at, "month").cast("string").alias("since"), seconds.cast("long").alias("seconds")
    )


@query("""SELECT s_suppkey, round(ln(1 + abs(s_acctbal)), 6) AS l, round(log2(1 + abs(s_acctbal)), 6) AS l2, round(sqrt(abs(s_acctbal)), 6) AS q, (s_suppkey % 7)::BIGINT AS m, round(greatest(s_acctbal, 0), 6) AS up,
round(exp(-abs(s_acctbal) / 10000), 6) AS e, round(s_acctbal / nullif(s_nationkey, 0), 6) AS per FROM supplier""")
def math_functions(spark: SparkSession, d: str) -> DataFrame:
    a = F.abs("s_acctbal")
    return load(spark, d, "supplier").select(
        "s_suppkey", r6(F.log1p(a), "l"), r6(F.log2(a + 1), "l2"), r6(F.sqrt(a), "q"), F.pmod("s_suppkey", F.lit(7)).cast("long").alias("m"), r6(F.greatest(F.col("s_acctbal"), F.lit(0.0)), "up"), r6(F.exp(-a / 10000), "e"), r6(F.try_divide("s_acctbal", "s_nationkey"), "per")
    )


@query("SELECT vec_id, round(list_inner_product(embedding::DOUBLE[], embedding::DOUBLE[]), 6) AS norm FROM embeddings")
def array_dot(spark: SparkSession, d: str) -> DataFrame:
    e = F.transform("embedding", lambda x: x.cast("double"))
    return load(spark, d, "embeddings").select("vec_id", r6(F.aggregate(F.zip_with(e, e, lambda a, b: a * b), F.lit(0.0), lambda s, x: s + x), "norm"))


@query("SELECT vec_id, len(list_filter(embedding, lambda x: x > 0))::INTEGER AS positive, round(list_max(embedding)::DOUBLE, 6) AS top, (list_position(embedding, list_max(embedding)) - 1)::BIGINT AS at FROM embeddings")
def array_hof(spark: SparkSession, d: str) -> DataFrame:
    top = F.array_max("embedding")
    return load(spark, d, "embeddings").select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).alias("positive"), r6(top.cast("double"), "top"), (F.array_position("embedding", top) - 1).alias("at"))


@query("SELECT event_type, count(*) AS n, round(sum(json_extract_string(props, '$.k')::DOUBLE), 3) AS total FROM events GROUP BY 1")
def map_props(spark: SparkSession, d: str) -> DataFrame:
    m = F.transform_values(F.from_json("props", "map<string,double>"), lambda k, v: v * 1.0)
    return load(spark, d, "events").select("event_type", F.explode(m).alias("key", "v")).filter("key = 'k'").groupBy("event_type").agg(F.count("*").alias("n"), F.round(F.sum("v"), 3).alias("total"))


@query("SELECT event_id, json_extract_string(props, '$.k')::INTEGER AS k FROM events")
def json_props(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "events").select("event_id", F.expr("try_variant_get(parse_json(props), '$.k', 'int')").alias("k"))


@query("SELECT user_id, count(*) AS n, count(DISTINCT event_type) AS kinds FROM events GROUP BY 1")
def sql_views(spark: SparkSession, d: str) -> DataFrame:
    register_views(spark, d, ["events"])
    return spark.sql("SELECT user_id, count(*) AS n, count(DISTINCT event_type) AS kinds FROM events GROUP BY user_id")


# --- streams ------------------------------------------------------------------------------------------------------


def _run(stream: DataFrame, mode: str = "append") -> DataFrame:
    return streaming.run_once(stream, f"stream_{next(_count)}", mode)


def _utc(c: str) -> F.Column:
    return F.date_format(c, "yyyy-MM-dd HH:mm:ss").alias(c)


@query("SELECT strftime(time_bucket(INTERVAL 6 HOUR, ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1, 2")
def tumbling_window(spark: SparkSession, d: str) -> DataFrame:
    return _run(streaming.tumbling(streaming.event_stream(spark, d), "6 hours"), "complete").select(_utc("start"), "event_type", "n", F.round("total", 4).alias("total"))


@query("SELECT strftime(time_bucket(INTERVAL 6 HOUR, ts) - to_hours(6 * k), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM events, (SELECT unnest(range(0, 2))::INTEGER AS k) GROUP BY 1")
def sliding_window(spark: SparkSession, d: str) -> DataFrame:
    return _run(streaming.sliding(streaming.event_stream(spark, d), "12 hours", "6 hours"), "complete").select(_utc("start"), "n")


@query("""WITH e AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 8 HOUR THEN 0 ELSE 1 END AS opens FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
s AS (SELECT *, sum(opens) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e)
SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, strftime(max(ts) + INTERVAL 8 HOUR, '%Y-%m-%d %H:%M:%S') AS "end", count(*) AS n FROM s GROUP BY user_id, k""")
def session_window(spark: SparkSession, d: str) -> DataFrame:
    return _run(streaming.sessions(streaming.event_stream(spark, d), "8 hours"), "complete").select("user_id", _utc("start"), _utc("end"), "n")


@query("SELECT DISTINCT event_id FROM events")
def stream_dedup(spark: SparkSession, d: str) -> DataFrame:
    """Only what decides is shuffled and kept: the identifier and its time."""
    return _run(streaming.deduplicated(streaming.event_stream(spark, d).select("event_id", "ts")).select("event_id"))


@query(f"{sql.WITH} items AS (SELECT user_id AS g, row_number() OVER (PARTITION BY user_id ORDER BY event_id) AS n, value AS x, 1e0 AS w, 1e0 AS r FROM events), {sql.hist_cte('hist', 'items', 6)} SELECT g AS user_id, bin, round(p, 6) AS p, m::BIGINT AS m, round(r, 6) AS r FROM hist_b")
def stream_hist(spark: SparkSession, d: str) -> DataFrame:
    """Histograms by user over a stream; one micro-batch in event order gives the batch fold."""
    stream = streaming.event_stream(spark, d).withColumn("one", F.lit(1.0)).select("user_id", "event_id", "value", "one")
    return _run(streaming.histograms(stream, ["user_id"], "value", "one", 6, "event_id"), "update").select("user_id", "bin", r6("p"), F.col("m").cast("long").alias("m"), r6("r"))


@query()
def stream_late(spark: SparkSession, d: str) -> DataFrame:
    return _run(streaming.late_counted(streaming.event_stream(spark, d), "1 hour", "1 day"), "update")


_STUMP = Tree()
_STUMP.split(0, 0, 50.0, 0.0)
_STUMP.value = {1: 1.0, 2: 3.0}


@query("SELECT event_id AS row_id, CASE WHEN value < 50 THEN 0.1e0 ELSE 0.3e0 END AS score FROM events")
def stream_score(spark: SparkSession, d: str) -> DataFrame:
    stream = streaming.event_stream(spark, d).select(F.col("event_id").alias("row_id"), F.col("value").alias("f_0"))
    return _run(streaming.scored(stream, lambda s: BoostModel([_STUMP], 0.1, fill=None).predict(s, ["row_id"]))).select("row_id", r6("score"))


@query("SELECT event_id, n FROM events JOIN (SELECT user_id, count(*) AS n FROM events GROUP BY 1) USING (user_id)")
def stream_join_static(spark: SparkSession, d: str) -> DataFrame:
    users = load(spark, d, "events").groupBy("user_id").agg(F.count("*").alias("n"))
    return _run(streaming.with_static(streaming.event_stream(spark, d).select("event_id", "user_id"), users, "user_id")).select("event_id", "n")


@query("SELECT c.event_id AS c_id, p.event_id AS p_id FROM events c JOIN events p ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND c.ts BETWEEN p.ts - INTERVAL 1 HOUR AND p.ts")
def stream_join(spark: SparkSession, d: str) -> DataFrame:
    return _run(streaming.clicks_before_purchases(streaming.event_stream(spark, d)))


# --- the SQL surface ----------------------------------------------------------------------------------------------


@query("SELECT l_suppkey, round(sum(l_quantity), 6) AS l FROM lineitem GROUP BY 1")
def udaf_hist_build(spark: SparkSession, d: str) -> DataFrame:
    """The grouped aggregate from SQL; its response sums are exact."""
    udx.register(spark)
    _stream(spark, d).createOrReplaceTempView("hist_stream")
    spark.sql("SELECT l_suppkey, hist_build(x, l_quantity, 8) AS h FROM hist_stream GROUP BY l_suppkey").createOrReplaceTempView("hist_built")
    return spark.sql("SELECT l_suppkey, round(aggregate(h, 0D, (a, b) -> a + b.r), 6) AS l FROM hist_built")


@query(f"{_HIST8} SELECT g, bin, round(p, 6) AS p, round(m, 6) AS m FROM gaps")
def udtf_hist_bins(spark: SparkSession, d: str) -> DataFrame:
    udx.register(spark)
    h = _merged_hist(spark, d).groupBy("g").agg(F.array_sort(F.collect_list(F.struct("p", "m", "r"))).alias("h"))
    materialise(h, "histograms").createOrReplaceTempView("histograms_by_group")
    return spark.sql("SELECT g, b.bin, round(b.p, 6) AS p, round(b.m, 6) AS m FROM histograms_by_group, LATERAL hist_bins(h) b")


@query(f"{_HIST8}, {sql.uniform_cte(8)}, {sql.CUM} SELECT g, j, round(s, 6) AS s, round(m_at, 6) AS m, round(l_at, 6) AS l FROM cum")
def udtf_candidate_splits(spark: SparkSession, d: str) -> DataFrame:
    udx.register(spark)
    h = _merged_hist(spark, d).groupBy("g").agg(F.array_sort(F.collect_list(F.struct("p", "m", "r"))).alias("h"))
    materialise(h, "histograms").createOrReplaceTempView("histograms_by_group")
    return spark.sql("SELECT g, c.j, round(c.s, 6) AS s, round(c.m, 6) AS m, round(c.l, 6) AS l FROM histograms_by_group, LATERAL candidate_splits(h, 8) c")


@query("SELECT l_suppkey, round(sum(l_quantity) * sum(l_quantity) / count(*) + (100000 - sum(l_quantity)) * (100000 - sum(l_quantity)) / (5000 - count(*)) - 100000e0 * 100000 / 5000, 4) AS gain FROM lineitem GROUP BY 1")
def sql_udf(spark: SparkSession, d: str) -> DataFrame:
    """A SQL function that Catalyst inlines."""
    udx.register(spark)
    register_views(spark, d, ["lineitem"])
    return spark.sql("SELECT l_suppkey, round(split_gain(l, m, 100000D, 5000D), 4) AS gain FROM (SELECT l_suppkey, sum(l_quantity) AS l, count(*) AS m FROM lineitem GROUP BY l_suppkey)")


@query("SELECT l_suppkey, round(sum(l_quantity) * sum(l_quantity) / count(*) + (100000 - sum(l_quantity)) * (100000 - sum(l_quantity)) / (5000 - count(*)) - 100000e0 * 100000 / 5000, 4) AS gain FROM lineitem GROUP BY 1")
def udf_gain(spark: SparkSession, d: str) -> DataFrame:
    sums = load(spark, d, "lineitem").groupBy("l_suppkey").agg(F.sum("l_quantity").alias("l"), F.count("*").cast("double").alias("m"))
    return sums.select("l_suppkey", F.round(splits.gain(F.col("l"), F.col("m"), F.lit(100000.0), F.lit(5000.0)), 4).alias("gain"))


