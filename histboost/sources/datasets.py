"""The ranking sets that the experiments run on, built from the given tables (see FIXTURES.md).

All are wide: ``row_id, query_id, label, split, fold, worker_id`` and one double column per feature.
Grades are fixed formulas of features with a reproducible pseudo-noise.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import load

LINES_FEATURES = ("p_size", "p_retailprice", "brand_no", "type_rank", "s_acctbal", "s_nationkey", "o_totalprice", "order_dow", "c_acctbal", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "ship_delay")
LINES_PARTS = ("query",) * 4 + ("document",) * 5 + ("pair",) * 5
LINES_ORDER = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"]
EVENT_TYPES = ("click", "error", "purchase", "signup", "view")
EVENTS_FEATURES = ("value", "k", "hour", "dow", *(f"is_{t}" for t in EVENT_TYPES), "gap")


def feature_columns(df: DataFrame) -> list[str]:
    return sorted((c for c in df.columns if c.startswith("f_")), key=lambda c: int(c[2:]))


def graded(score: Column, bounds: tuple[float, ...]) -> Column:
    """Grade = number of bounds reached."""
    return sum((F.when(score >= F.lit(b), 1).otherwise(0) for b in bounds), F.lit(0)).cast("int")


def _split(df: DataFrame, workers: int) -> DataFrame:
    tenth = F.pmod("query_id", F.lit(10))
    return df.withColumns({
        "split": F.when(tenth <= 5, "train").when(tenth <= 7, "valid").otherwise("test"),
        "fold": F.pmod("query_id", F.lit(5)).cast("int"),
        "worker_id": F.pmod("row_id", F.lit(workers)).cast("int"),
    })


def _star(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The fact with its four dimensions; Catalyst broadcasts those that are small by its own size check."""
    part = load(spark, sf_dir, "part")
    types = part.select("p_type").distinct().withColumn("type_rank", F.dense_rank().over(Window.orderBy("p_type")))
    part = part.join(types, "p_type").select("p_partkey", "p_size", "p_retailprice", F.regexp_extract("p_brand", r"(\d+)", 1).cast("double").alias("brand_no"), "type_rank")
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_totalprice", "o_orderdate")
    orders = orders.join(load(spark, sf_dir, "customer").select("c_custkey", "c_acctbal"), F.col("o_custkey") == F.col("c_custkey"))  # before the fact: fewer rows to shuffle
    return (
        _numbered(load(spark, sf_dir, "lineitem"), LINE_KEY)
        .join(part, F.col("l_partkey") == F.col("p_partkey"))
        .join(load(spark, sf_dir, "supplier").select("s_suppkey", "s_acctbal", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey"))
        .join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    )


def _lines_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    star = _star(spark, sf_dir).withColumns({
        "order_dow": F.weekday("o_orderdate") + 1,
        "ship_delay": F.datediff("l_shipdate", "o_orderdate"),
    })
    one = lambda c: F.when(c, F.lit(1.0)).otherwise(F.lit(0.0))
    noise = F.pmod(F.lit(7919) * F.col("l_orderkey") + F.lit(104729) * F.col("l_linenumber") + F.lit(31) * F.col("l_partkey"), F.lit(1000)) / F.lit(1000.0)
    score = (
        one(F.col("l_discount") >= 0.05) * 1.2 * F.col("l_quantity") / 50.0 + one(F.col("p_size") <= 20) * 0.9 + F.lit(0.6) * F.col("s_acctbal") / 10000.0
        + one((F.col("o_totalprice") < 200000.0) & (F.col("l_tax") < 0.04)) * 0.5 + F.lit(0.4) * noise
    )
    return star.withColumn("label", graded(score, (1.15, 1.6, 2.05, 2.5))).withColumns({f"f_{k}": F.col(c).cast("double") for k, c in enumerate(LINES_FEATURES)})


#: The whole of ``lineitem``: its only key.
LINE_KEY = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]


def _numbered(rows: DataFrame, order: list[str]) -> DataFrame:
    """0-based numbers in a total order: ranges by the leading key keep the sort parallel, and the ranges' sizes are
    summed up inside ranges of ranges, so that no task sees one row for each of them."""
    block, wider = F.floor(F.col(order[0]) / 1024), F.floor(F.col("_block") / 65_536)
    sizes = rows.groupBy(block.alias("_block")).count().withColumn("_wide", wider)
    upto = lambda w: F.coalesce(F.sum("count").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    first = sizes.groupBy("_wide").agg(F.sum("count").alias("count")).select("_wide", upto(Window.orderBy("_wide")).alias("_first"))  # one row per 2 ** 26 keys
    base = sizes.withColumn("_base", upto(Window.partitionBy("_wide").orderBy("_block"))).join(F.broadcast(first), "_wide").select("_block", (F.col("_base") + F.col("_first")).alias("_base"))
    inside = Window.partitionBy("_block").orderBy(*order)
    return rows.withColumn("_block", block).withColumn("_at", F.row_number().over(inside) - 1).join(base, "_block").withColumn("row_id", F.col("_base") + F.col("_at")).drop("_block", "_base", "_at")


def lines(spark: SparkSession, sf_dir: str, workers: int = 4) -> DataFrame:
    """LINES, the large set: a query per part, its documents the lines that sold it; 14 features."""
    rows = _lines_rows(spark, sf_dir).withColumn("query_id", F.col("l_partkey"))
    return _split(rows.select("row_id", "query_id", "label", *(f"f_{k}" for k in range(len(LINES_FEATURES)))), workers)


def wide(spark: SparkSession, sf_dir: str, workers: int = 4) -> DataFrame:
    """WIDE, many documents a query: rows of LINES by supplier, return flag and line status, for five folds."""
    rows = _lines_rows(spark, sf_dir)
    flag = F.array_position(F.array(*map(F.lit, "ANR")), F.col("l_returnflag")) - 1
    status = F.array_position(F.array(*map(F.lit, "FO")), F.col("l_linestatus")) - 1
    rows = rows.withColumn("query_id", (6 * F.col("l_suppkey") + 2 * flag + status).cast("long"))
    return _split(rows.select("row_id", "query_id", "label", *(f"f_{k}" for k in range(len(LINES_FEATURES)))), workers)


def events(spark: SparkSession, sf_dir: str, workers: int = 4) -> DataFrame:
    """EVENTS, the smaller set: a query per user; the first event of a user lacks its last feature."""
    e = load(spark, sf_dir, "events")
    by_user = Window.partitionBy("user_id").orderBy("ts", "event_id")
    k = F.get_json_object("props", "$.k").cast("double")
    one = lambda c: F.when(c, F.lit(1.0)).otherwise(F.lit(0.0))
    hour = F.hour("ts")
    noise = F.pmod(F.lit(7919) * F.col("event_id") + F.lit(31) * F.col("user_id"), F.lit(1000)) / F.lit(1000.0)
    score = (
        one(F.col("event_type").isin("purchase", "click")) * 0.8 + F.lit(0.7) * F.least(F.col("value"), F.lit(150.0)) / 150.0
        + one(k < 30) * 0.5 + one((hour >= 9) & (hour <= 17)) * 0.4 + F.lit(0.4) * noise
    )
    seconds = F.unix_micros(F.col("ts").cast("timestamp")) / 1000000.0
    features = [F.col("value"), k, hour, F.weekday("ts") + 1, *(one(F.col("event_type") == t) for t in EVENT_TYPES), seconds - F.lag(seconds).over(by_user)]
    rows = e.select(F.col("event_id").alias("row_id"), F.col("user_id").alias("query_id"), graded(score, (1.0, 1.3, 1.65, 2.0)).alias("label"), *(c.cast("double").alias(f"f_{i}") for i, c in enumerate(features)))
    return _split(rows, workers)


def vectors(spark: SparkSession, sf_dir: str, workers: int = 4) -> DataFrame:
    """VECTORS: the embeddings' coordinates as features, their class as query."""
    e = load(spark, sf_dir, "embeddings")
    at = lambda k: F.get("embedding", F.lit(k)).cast("double")
    one = lambda c: F.when(c, F.lit(1.0)).otherwise(F.lit(0.0))
    score = one(at(0) > 0.05) + one((at(1) < 0) & (at(2) > 0)) * 0.7 + F.lit(2.0) * F.abs(at(3)) + F.lit(0.3) * (F.pmod(F.lit(7919) * F.col("vec_id"), F.lit(1000)) / F.lit(1000.0))
    return _split(e.select(F.col("vec_id").alias("row_id"), F.col("label").cast("long").alias("query_id"), graded(score, (0.6, 1.1, 1.4, 1.9)).alias("label"), *(at(k).alias(f"f_{k}") for k in range(64))), workers)


def docs(spark: SparkSession, sf_dir: str, workers: int = 4) -> DataFrame:
    """DOCS: labelled documents in tiny groups by language and source; text statistics as features."""
    d = load(spark, sf_dir, "documents")
    labelled = d.join(load(spark, sf_dir, "labels"), "doc_id")
    copies = d.groupBy(F.md5("text").alias("_h")).agg(F.count("*").alias("copies"))
    groups = labelled.select("lang", "source").distinct().withColumn("query_id", F.dense_rank().over(Window.orderBy("lang", "source")).cast("long"))
    n = F.length("text").cast("double")
    words = F.size(F.filter(F.split("text", "[ \n]"), lambda w: w != "")).cast("double")
    lines_ = F.split("text", "\n")
    features = [
        F.col("n_chars").cast("double"), words, F.size(lines_).cast("double"), F.try_divide(n, words), F.try_divide(F.regexp_count("text", F.lit("[0-9]")).cast("double"), n),
        F.try_divide(F.regexp_count("text", F.lit("[.,]")).cast("double"), n), F.try_divide(F.regexp_count("text", F.lit("[A-Z]")).cast("double"), n),
        F.size(F.array_distinct(lines_)) / F.size(lines_).cast("double"), F.regexp_count("text", F.lit("http")).cast("double"), F.col("copies").cast("double"),
    ]
    rows = labelled.withColumn("_h", F.md5("text")).join(copies, "_h").join(groups, ["lang", "source"])
    rows = rows.select(F.col("doc_id").alias("row_id"), "query_id", (3 * F.col("quality") + 1 - F.col("toxic")).cast("int").alias("label"), *(c.alias(f"f_{k}") for k, c in enumerate(features)))
    return _split(rows, workers)


def order_pairs(spark: SparkSession, sf_dir: str, workers: int = 4) -> DataFrame:
    """ORDERS: a query per customer, grades without any signal."""
    o = load(spark, sf_dir, "orders").join(load(spark, sf_dir, "customer").select("c_custkey", "c_acctbal"), F.col("o_custkey") == F.col("c_custkey"))
    label = (5 - F.substring("o_orderpriority", 1, 1).cast("int")).cast("int")
    status = F.array_position(F.array(*map(F.lit, "FOP")), F.col("o_orderstatus"))
    features = [F.col("o_totalprice"), F.dayofyear("o_orderdate"), status, F.col("c_acctbal")]
    return _split(o.select(F.col("o_orderkey").alias("row_id"), F.col("o_custkey").alias("query_id"), label.alias("label"), *(c.cast("double").alias(f"f_{k}") for k, c in enumerate(features))), workers)


def crossed(df: DataFrame) -> DataFrame:
    """The set with the products of all pairs of its features as more features: as wide as published ranking sets."""
    names = feature_columns(df)
    pairs = [(a, b) for k, a in enumerate(names) for b in names[k + 1 :]]
    return df.select("*", *((F.col(a) * F.col(b)).alias(f"f_{len(names) + k}") for k, (a, b) in enumerate(pairs)))


def inject_missing(df: DataFrame, percent: int) -> DataFrame:
    """Feature j of row i is null when (31 i + 17 j) mod 100 is below ``percent``."""
    hole = lambda k: F.pmod(31 * F.col("row_id") + 17 * k, F.lit(100)) < percent
    return df.withColumns({c: F.when(~hole(int(c[2:])), F.col(c)) for c in feature_columns(df)})


def filled(df: DataFrame, value: float = 0.0) -> DataFrame:
    return df.fillna(value, feature_columns(df))


def fold_split(df: DataFrame, k: int, folds: int = 5) -> DataFrame:
    """Rotating folds: fold k is test, the next one validation, the rest training."""
    return df.withColumn("split", F.when(F.col("fold") == k, "test").when(F.col("fold") == (k + 1) % folds, "valid").otherwise("train"))


def assign_workers(df: DataFrame, workers: int) -> DataFrame:
    return df.withColumn("worker_id", F.pmod("row_id", F.lit(workers)).cast("int"))


def skewed_workers(df: DataFrame, workers: int) -> DataFrame:
    """Half of all rows at worker 0."""
    return df.withColumn("worker_id", F.when(F.pmod("row_id", F.lit(2)) == 0, 0).otherwise(F.pmod(F.floor(F.col("row_id") / 2), F.lit(workers))).cast("int"))


def unpivoted(df: DataFrame, keep: list[str]) -> DataFrame:
    """(keep.., feature, x): one row per row and feature.  For exact splits and small sets only: it multiplies rows by features."""
    names = feature_columns(df)
    return df.select(*keep, F.posexplode(F.array(*names)).alias("feature", "x"))
