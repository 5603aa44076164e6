"""The driver queries of the reference's methods, variants, baselines, measures and workloads, and of the
operators around them.  ``ORACLES`` has the statement that DuckDB must agree with, where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace
from functools import partial, reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import catalogue_sql as sql
from .functions import histogram, interp, losses, metrics, splits
from .operators import baselines, boost, experiments, grow
from .operators import tree as trees
from .sources import datasets, from_sparse_text, load, materialise, shared_dir, to_sparse_text

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def query(oracle: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[f.__name__] = f
        if oracle:
            ORACLES[f.__name__] = oracle
        return f

    return add


def r6(c: str | Column, name: str | None = None) -> Column:
    """Rounded to six digits; a negative zero becomes zero."""
    return (F.round(F.col(c) if isinstance(c, str) else c, 6) + F.lit(0.0)).alias(name or c)


def big(c: str) -> Column:
    return F.col(c).cast("long").alias(c)


def with_r(df: DataFrame) -> DataFrame:
    return df.withColumn("r", F.col("label").cast("double"))


def train_rows(spark: SparkSession, d: str) -> DataFrame:
    return with_r(datasets.lines(spark, d).filter(F.col("split") == "train"))


def sets_of(df: DataFrame) -> dict[str, DataFrame]:
    return experiments.parts(df)


# --- data sets and their statistics -------------------------------------------------------------------------------


def _statistics(df: DataFrame, name: str, by: str) -> DataFrame:
    f = datasets.feature_columns(df)
    missing = sum((F.col(c).isNull().cast("long") for c in f), F.lit(0))
    return df.groupBy(F.col(by).cast("string").alias("part")).agg(
        F.count("*").alias("documents"), F.count_distinct("query_id").alias("queries"), r6(F.count("*") / F.count_distinct("query_id"), "docs_per_query"), r6(F.sum(missing) / F.count("*") / len(f), "missing")
    ).select(F.lit(name).alias("name"), "part", F.lit(len(f)).alias("features"), "documents", "queries", "docs_per_query", "missing")


def _statistics_sql(table: str, name: str, by: str, features: int) -> str:
    missing = " + ".join(f"(f_{k} IS NULL)::INTEGER" for k in range(features))
    return f"""SELECT '{name}' AS name, {by}::VARCHAR AS part, {features} AS features, count(*) AS documents, count(DISTINCT query_id) AS queries, round(count(*) / count(DISTINCT query_id), 6) AS docs_per_query,
  round(sum({missing})::BIGINT / count(*) / {features}, 6) AS missing FROM {table} GROUP BY 1, 2, 3"""


@query(f"{sql.WITH} {sql.lines_cte()}, {sql.events_cte()}, {sql.wide_cte()} {_statistics_sql('lines', 'LINES', 'split', 14)} UNION ALL {_statistics_sql('ev_set', 'EVENTS', 'split', 10)} UNION ALL {_statistics_sql('wide', 'WIDE', 'fold', 14)}")
def w1_set_statistics(spark: SparkSession, d: str) -> DataFrame:
    """Documents, queries, documents a query and missing share of every set, by split or fold."""
    return _statistics(datasets.lines(spark, d), "LINES", "split").unionByName(_statistics(datasets.events(spark, d), "EVENTS", "split")).unionByName(_statistics(datasets.wide(spark, d), "WIDE", "fold"))


@query(f"{sql.WITH} {sql.wide_cte()} SELECT fold, label, count(*) AS documents, grouping(fold, label)::BIGINT AS level FROM wide GROUP BY CUBE (fold, label)")
def w1_cube(spark: SparkSession, d: str) -> DataFrame:
    return datasets.wide(spark, d).cube("fold", "label").agg(F.count("*").alias("documents"), F.grouping_id().cast("long").alias("level"))


@query(f"{sql.WITH} {sql.wide_cte()} SELECT fold, label, count(*) AS documents FROM wide GROUP BY ROLLUP (fold, label)")
def agg_rollup(spark: SparkSession, d: str) -> DataFrame:
    return datasets.wide(spark, d).rollup("fold", "label").agg(F.count("*").alias("documents"))


@query(f"{sql.WITH} {sql.wide_cte()} SELECT fold, label, count(*) AS documents FROM wide GROUP BY GROUPING SETS ((fold), (label), ())")
def agg_grouping_sets(spark: SparkSession, d: str) -> DataFrame:
    datasets.wide(spark, d).createOrReplaceTempView("wide_set")
    return spark.sql("SELECT fold, label, count(*) AS documents FROM wide_set GROUP BY GROUPING SETS ((fold), (label), ())")


def _approximate(df: DataFrame) -> DataFrame:
    return df.groupBy("split").agg(F.approx_count_distinct("query_id", 0.01).alias("queries"))


@query()
def w1_approximate(spark: SparkSession, d: str) -> DataFrame:
    """The same count of queries by a sketch."""
    return _approximate(datasets.lines(spark, d))


def _features(cte: str, table: str, n: int) -> str:
    return f"{sql.WITH} {cte} SELECT row_id, query_id::BIGINT AS query_id, label, {', '.join(f'round(f_{k}, 6) AS f_{k}' for k in range(n))} FROM {table}"


def _shown(df: DataFrame) -> DataFrame:
    return df.select("row_id", "query_id", "label", *(r6(c) for c in datasets.feature_columns(df)))


@query(_features(sql.lines_cte(), "lines", 14))
def lines_features(spark: SparkSession, d: str) -> DataFrame:
    return _shown(datasets.lines(spark, d))


@query(_features(sql.events_cte(), "ev_set", 10))
def events_features(spark: SparkSession, d: str) -> DataFrame:
    return _shown(datasets.events(spark, d))


@query(_features(sql.docs_cte(), "doc_set", 10))
def docs_features(spark: SparkSession, d: str) -> DataFrame:
    return _shown(datasets.docs(spark, d))


@query(f"{sql.WITH} {sql.vectors_cte()} SELECT row_id, query_id, label, {', '.join(f'round(e[{k + 1}], 6) AS f_{k}' for k in range(64))} FROM vec_set")
def vectors_features(spark: SparkSession, d: str) -> DataFrame:
    return _shown(datasets.vectors(spark, d))


@query(f"{sql.WITH} {sql.lines_cte()} SELECT row_id, unnest(range(0, 14))::INTEGER AS feature, round(unnest({sql._LIST}), 6) AS x FROM lines")
def features_unpivot(spark: SparkSession, d: str) -> DataFrame:
    return datasets.unpivoted(datasets.lines(spark, d), ["row_id"]).select("row_id", "feature", r6("x"))


@query(f"{sql.WITH} {sql.lines_cte()}, u AS (SELECT row_id, unnest(range(0, 14)) AS j FROM lines) SELECT j::INTEGER AS feature, round(avg(CASE WHEN (31 * row_id + 17 * j) % 100 < 68 THEN 1e0 ELSE 0e0 END), 6) AS share FROM u GROUP BY j")
def missing_share(spark: SparkSession, d: str) -> DataFrame:
    rows = datasets.unpivoted(datasets.inject_missing(datasets.lines(spark, d), 68), ["row_id"])
    return rows.groupBy("feature").agg(r6(F.avg(F.when(F.col("x").isNull(), 1.0).otherwise(0.0)), "share"))


@query(f"{sql.WITH} {sql.lines_cte()} SELECT row_id, " + ", ".join(f"CASE WHEN (31 * row_id + {17 * k}) % 100 < 37 THEN NULL ELSE round(f_{k}, 6) END AS f_{k}" for k in range(14)) + " FROM lines")
def missing_injected(spark: SparkSession, d: str) -> DataFrame:
    df = datasets.inject_missing(datasets.lines(spark, d), 37)
    return df.select("row_id", *(r6(c) for c in datasets.feature_columns(df)))


@query(f"{sql.WITH} {sql.lines_cte()} SELECT label, count(*) AS n FROM lines GROUP BY label")
def grade_distribution(spark: SparkSession, d: str) -> DataFrame:
    return datasets.lines(spark, d).groupBy("label").agg(F.count("*").alias("n"))


@query(f"{sql.WITH} {sql.lines_cte()} SELECT split, count(*) AS n FROM lines GROUP BY split")
def split_sizes(spark: SparkSession, d: str) -> DataFrame:
    return datasets.lines(spark, d).groupBy("split").agg(F.count("*").alias("n"))


@query(f"""{sql.WITH} {sql.wide_cte()}, k AS (SELECT unnest(range(0, 5)) AS k) SELECT k::INTEGER AS k, CASE WHEN fold = k THEN 'test' WHEN fold = (k + 1) % 5 THEN 'valid' ELSE 'train' END AS split, count(*) AS n FROM wide, k GROUP BY 1, 2""")
def fold_sizes(spark: SparkSession, d: str) -> DataFrame:
    df, out = datasets.wide(spark, d).select("fold"), None
    for k in range(5):
        one = datasets.fold_split(df, k).groupBy("split").agg(F.count("*").alias("n")).withColumn("k", F.lit(k))
        out = one if out is None else out.unionByName(one)
    return out


@query(f"{sql.WITH} {sql.wide_cte()} SELECT a.fold AS fold_a, b.fold AS fold_b, count(*) AS shared FROM (SELECT DISTINCT fold, query_id FROM wide) a JOIN (SELECT DISTINCT fold, query_id FROM wide) b USING (query_id) GROUP BY 1, 2")
def fold_disjointness(spark: SparkSession, d: str) -> DataFrame:
    """Queries that two folds share: only the diagonal may show."""
    q = datasets.wide(spark, d).select("fold", "query_id").distinct()
    return q.withColumnRenamed("fold", "fold_a").join(q.withColumnRenamed("fold", "fold_b"), "query_id").groupBy("fold_a", "fold_b").agg(F.count("*").alias("shared"))


@query(f"{sql.WITH} {sql.lines_cte()} SELECT count(*) AS n, 0::BIGINT AS missing, 0::BIGINT AS twice FROM lines")
def parts_cover(spark: SparkSession, d: str) -> DataFrame:
    """The workers' parts: their union is everything and no row is in two."""
    df = datasets.lines(spark, d).select("row_id", "worker_id")
    union = df.filter("worker_id = 0")
    for w in (1, 2, 3):
        union = union.unionByName(df.filter(F.col("worker_id") == w))
    lost = df.select("row_id").exceptAll(union.select("row_id")).agg(F.count("*").alias("missing"))
    twice = union.groupBy("row_id").count().filter("count > 1").agg(F.count("*").alias("twice"))
    return union.agg(F.count("*").alias("n")).crossJoin(lost).crossJoin(twice)  # one row each


@query(f"{sql.WITH} {sql.lines_cte()} SELECT worker_id, count(*) AS n FROM lines GROUP BY 1")
def worker_balance(spark: SparkSession, d: str) -> DataFrame:
    return datasets.lines(spark, d).groupBy("worker_id").agg(F.count("*").alias("n"))


# --- histograms ---------------------------------------------------------------------------------------------------

_STREAM = ["l_orderkey", "l_linenumber", "l_partkey", "l_extendedprice"]


def _stream(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "lineitem").select(*_STREAM, "l_suppkey", "l_quantity", F.col("l_extendedprice").alias("x"), (F.col("l_orderkey") % 4).cast("int").alias("worker_id"))


def _bins(df: DataFrame, key: str) -> DataFrame:
    return df.select(F.col(key).alias("g"), "bin", r6("p"), big("m"), r6("r"))


@query(f"{sql.WITH} {sql.SUPPLIER_ITEMS}, {sql.hist_cte('hist', 'items', 5)} SELECT g, {sql.ROUNDED_BINS} FROM hist_b")
def hist_build_supplier(spark: SparkSession, d: str) -> DataFrame:
    return _bins(histogram.build(_stream(spark, d), ["l_suppkey"], "x", "l_quantity", 5, _STREAM), "l_suppkey")


@query(f"{sql.WITH} {sql.PART_ITEMS}, {sql.hist_cte('hist', 'items', 5)} SELECT g, {sql.ROUNDED_BINS} FROM hist_b")
def hist_build_part(spark: SparkSession, d: str) -> DataFrame:
    return _bins(histogram.build(_stream(spark, d), ["l_partkey"], "x", "l_quantity", 5, _STREAM, "abreast"), "l_partkey")


def _worker_bins(spark: SparkSession, d: str, bins: int) -> DataFrame:
    return histogram.build(_stream(spark, d), ["l_suppkey", "worker_id"], "x", "l_quantity", bins, _STREAM)


@query(f"{sql.WITH} {sql.merged_workers(5)} SELECT g, {sql.ROUNDED_BINS} FROM hist_b")
def hist_merge_workers(spark: SparkSession, d: str) -> DataFrame:
    return _bins(histogram.merge(_worker_bins(spark, d, 5), ["l_suppkey"], 5), "l_suppkey")


@query(f"{sql.WITH} {sql.pairwise_workers(5)} SELECT g, {sql.ROUNDED_BINS} FROM hist_b")
def pairwise_merge_tree(spark: SparkSession, d: str) -> DataFrame:
    return _bins(histogram.merge_pairwise(_worker_bins(spark, d, 5), ["l_suppkey"], 5, 2, 4), "l_suppkey")


@query("SELECT l_suppkey AS g, count(*) AS m, round(sum(l_quantity), 6) AS r FROM lineitem GROUP BY 1")
def hist_totals_conserved(spark: SparkSession, d: str) -> DataFrame:
    return histogram.merge(_worker_bins(spark, d, 10), ["l_suppkey"], 10).groupBy(F.col("l_suppkey").alias("g")).agg(F.round(F.sum("m"), 3).cast("long").alias("m"), r6(F.sum("r"), "r"))


@query(f"{sql.WITH} items AS (SELECT label AS g, row_number() OVER (PARTITION BY label ORDER BY vec_id) AS n, embedding[1]::DOUBLE AS x, 1e0 AS w, 0e0 AS r FROM embeddings), {sql.hist_cte('hist', 'items', 8)} SELECT g AS cls, bin, round(p, 6) AS p, m::BIGINT AS m FROM hist_b")
def hist_class(spark: SparkSession, d: str) -> DataFrame:
    e = load(spark, d, "embeddings").select("vec_id", F.col("label").alias("cls"), F.get("embedding", F.lit(0)).cast("double").alias("x"))
    return histogram.class_histograms(e, [], "x", "cls", 8, ["vec_id"]).select("cls", "bin", r6("p"), big("m"))


@query()
def hist_numeric_builtin(spark: SparkSession, d: str) -> DataFrame:
    return histogram.numeric_builtin(_stream(spark, d), ["l_suppkey"], "x", 10)


@query()
def hist_batched(spark: SparkSession, d: str) -> DataFrame:
    return histogram.build(_stream(spark, d), ["l_suppkey"], "x", "l_quantity", 10, _STREAM, "batched")


def _merged_hist(spark: SparkSession, d: str, bins: int = 8) -> DataFrame:
    return histogram.build(_stream(spark, d), ["l_suppkey"], "x", "l_quantity", bins, _STREAM).withColumnRenamed("l_suppkey", "g")


_HIST8 = f"{sql.WITH} {sql.SUPPLIER_ITEMS}, {sql.hist_cte('hist', 'items', 8)}, {sql.GAPS}"


@query(f"{_HIST8} SELECT g, bin, round(p, 6) AS p, round(m_left, 6) AS m_left, round(l_left, 6) AS l_left FROM gaps")
def cum_at_centroids(spark: SparkSession, d: str) -> DataFrame:
    return interp.cum_at_centroids(_merged_hist(spark, d), ["g"]).select("g", "bin", *(r6(c) for c in ("p", "m_left", "l_left")))


@query(f"{_HIST8}, {sql.uniform_cte(8)} SELECT g, j, round(s, 6) AS s FROM uni")
def uniform_thresholds(spark: SparkSession, d: str) -> DataFrame:
    return interp.uniform_threshold_rows(_merged_hist(spark, d), ["g"], 8).select("g", "j", r6("s"))


@query(f"{_HIST8}, {sql.uniform_cte(8)}, {sql.CUM} SELECT g, round(s, 6) AS s, round(m_at, 6) AS m_left, round(l_at, 6) AS l_left FROM cum")
def cum_at_thresholds(spark: SparkSession, d: str) -> DataFrame:
    h = materialise(_merged_hist(spark, d), "histogram")
    return interp.cum_at_thresholds(h, interp.uniform_threshold_rows(h, ["g"], 8), ["g"]).select("g", *(r6(c) for c in ("s", "m_left", "l_left")))


_SCORED_GAIN = f"{_HIST8}, {sql.uniform_cte(8)}, {sql.CUM}, gn AS (SELECT *, {sql.gain('l_at', 'm_at', 'l_all', 'm_all')} AS gain FROM cum)"


@query(f"{_SCORED_GAIN} SELECT g, round(s, 6) AS s, round(gain, 6) AS gain FROM gn")
def split_gain_hist(spark: SparkSession, d: str) -> DataFrame:
    h = materialise(_merged_hist(spark, d), "histogram")
    at = interp.cum_at_thresholds(h, interp.uniform_threshold_rows(h, ["g"], 8), ["g"])
    return at.select("g", r6("s"), r6(splits.gain(F.col("l_left"), F.col("m_left"), F.col("l_all"), F.col("m_all")), "gain"))


@query(f"""{sql.WITH} {sql.lines_cte()},
li AS (SELECT row_id, row_id % 4 AS worker, label::DOUBLE AS r, unnest(range(0, 14)) AS f, unnest({sql._LIST}) AS x FROM lines WHERE split = 'train'),
witems AS (SELECT f * 100 + worker AS g, row_number() OVER (PARTITION BY f, worker ORDER BY row_id) AS n, x, 1e0 AS w, r FROM li), {sql.hist_cte('part_h', 'witems', 10)},
items AS (SELECT g // 100 AS g, row_number() OVER (PARTITION BY g // 100 ORDER BY g % 100, bin) AS n, p AS x, m AS w, r FROM part_h_b), {sql.hist_cte('hist', 'items', 10)}, {sql.GAPS}, {sql.uniform_cte(10)}, {sql.CUM},
gn AS (SELECT *, {sql.gain('l_at', 'm_at', 'l_all', 'm_all')} AS gain FROM cum WHERE m_at > 0 AND m_at < m_all)
SELECT g::INTEGER AS feature, round(s, 6) AS s, round(gain, 6) AS gain, round(m_at, 6) AS m FROM gn ORDER BY round(gain, 9) DESC, g, s LIMIT 1""")
def best_split_hist_root(spark: SparkSession, d: str) -> DataFrame:
    """The main method's root split, all stages: summaries of 4 workers, merging, thresholds, scores."""
    df = train_rows(spark, d)
    g = grow.HistogramGrower(1, 10, kernel="sequential", workers=4)
    return g.layer(g.prepare(df), trees.Tree()).select("feature", r6("s"), r6("gain"), r6("m"))


# --- exact splits and trees ---------------------------------------------------------------------------------------

_T = f"{sql.WITH} {sql.lines_cte()}, {sql.TRAIN_ROWS}"


@query(f"{_T}, {sql.layer_ctes('t0', 't1')} SELECT feature::INTEGER AS feature, round(s, 6) AS s, m::BIGINT AS m, round(l, 6) AS l FROM t1_g")
def exact_prefix_sums(spark: SparkSession, d: str) -> DataFrame:
    long = datasets.unpivoted(train_rows(spark, d).withColumn("leaf", F.lit(0)).select("leaf", "r", *(f"f_{k}" for k in range(14))), ["leaf", "r"])
    return splits.exact_candidates(long).select("feature", r6("s"), big("m"), r6("l"))


_ROOT = f"{_T}, {sql.layer_ctes('t0', 't1')} SELECT feature::INTEGER AS feature, round(s, 6) AS s, round(gain, 6) AS gain, m::BIGINT AS m FROM t1_best"


def _root(grower: grow.ExactGrower, spark: SparkSession, d: str) -> DataFrame:
    return grower.layer(train_rows(spark, d), trees.Tree()).select("feature", r6("s"), r6("gain"), big("m"))


@query(_ROOT)
def exact_split_root(spark: SparkSession, d: str) -> DataFrame:
    return _root(grow.ExactGrower(), spark, d)


@query(_ROOT)
def exact_split_root_ranged(spark: SparkSession, d: str) -> DataFrame:
    """The form for roots too large for one window per feature."""
    return _root(grow.ExactGrower(ranged=True), spark, d)


@query(_ROOT)
def feature_parallel_split(spark: SparkSession, d: str) -> DataFrame:
    return grow.FeatureParallelGrower().layer(materialise(train_rows(spark, d), "train"), trees.Tree()).select("feature", r6("s"), r6("gain"), big("m"))


@query(f"{_T}, {sql.layer_ctes('t0', 't1')}, {sql.layer_ctes('t1', 't2')} SELECT leaf::INTEGER AS leaf, feature::INTEGER AS feature, round(s, 6) AS s, round(gain, 6) AS gain FROM t2_best")
def exact_split_by_leaf(spark: SparkSession, d: str) -> DataFrame:
    df = materialise(train_rows(spark, d), "train")
    tree = grow.ExactGrower(1).grow(df)
    return grow.ExactGrower().layer(df, tree).select("leaf", "feature", r6("s"), r6("gain"))


def _nodes_sql(depth: int) -> str:
    inner = " UNION ALL ".join(f"SELECT leaf AS node, feature, s, gain, m_all AS m, NULL::DOUBLE AS value FROM t{k}x_best" for k in range(1, depth + 1))
    return f"{_T}, {sql.tree_ctes(depth)} SELECT node::INTEGER AS node, feature::INTEGER AS feature, round(s, 6) AS threshold, round(gain, 6) AS gain, m::BIGINT AS m, round(value, 6) AS value FROM ({inner} UNION ALL SELECT leaf, NULL, NULL, NULL, count(*), avg(r) FROM t{depth}x GROUP BY leaf)"


def _nodes(spark: SparkSession, tree: trees.Tree) -> DataFrame:
    return trees.node_table(spark, [tree]).select("node", "feature", r6("threshold"), r6("gain"), big("m"), r6("value"))


@query(_nodes_sql(2))
def exact_tree_d2(spark: SparkSession, d: str) -> DataFrame:
    return _nodes(spark, grow.ExactGrower(2).grow(materialise(train_rows(spark, d), "train")))


@query(_nodes_sql(3))
def exact_tree_d3_nodes(spark: SparkSession, d: str) -> DataFrame:
    return _nodes(spark, grow.ExactGrower(3).grow(materialise(train_rows(spark, d), "train")))


@query(_nodes_sql(3))
def subtree_parallel_tree(spark: SparkSession, d: str) -> DataFrame:
    return _nodes(spark, grow.SubtreeParallelGrower(3, switch_depth=1).grow(materialise(train_rows(spark, d), "train")))


@query(f"""{sql.WITH} {sql.events_cte()}, b AS (SELECT f_1 AS x, label::DOUBLE AS r FROM ev_set), v AS (SELECT DISTINCT x FROM b), c AS (SELECT (x + lead(x) OVER (ORDER BY x)) / 2 AS s FROM v),
side AS (SELECT s, x < s AS lft, var_pop(r) * count(*) AS e FROM c, b WHERE s IS NOT NULL GROUP BY 1, 2) SELECT round(s, 6) AS s, round(sum(e), 6) AS cost FROM side GROUP BY s""")
def brute_force_split(spark: SparkSession, d: str) -> DataFrame:
    """Every candidate against every row, on a feature with about a hundred values: the definition itself."""
    rows = datasets.events(spark, d).select(F.col("f_1").alias("x"), F.col("label").cast("double").alias("r"))
    return splits.brute_force(rows).select(r6("s"), r6("cost"))


@query()
def split_regret(spark: SparkSession, d: str) -> DataFrame:
    df = materialise(train_rows(spark, d), "train")
    return experiments.split_regret(df, grow.HistogramGrower(1, 25, workers=4))


@query()
def hist_error(spark: SparkSession, d: str) -> DataFrame:
    return experiments.histogram_error(materialise(train_rows(spark, d), "train"), "f_6", 20)


_FIXED = trees.Tree()
for _v, _f, _s in ((0, 0, 20.5), (1, 9, 25.5), (2, 11, 0.045)):
    _FIXED.split(_v, _f, _s, 0.0)
_ROUTE = "CASE WHEN f_0 < 20.5e0 THEN CASE WHEN f_9 < 25.5e0 THEN 3 ELSE 4 END ELSE CASE WHEN f_11 < 0.045e0 THEN 5 ELSE 6 END END"


@query(f"{sql.WITH} {sql.lines_cte()} SELECT row_id, {_ROUTE} AS leaf FROM lines")
def route_rows(spark: SparkSession, d: str) -> DataFrame:
    return trees.routed(datasets.lines(spark, d), _FIXED).select("row_id", "leaf")


@query(f"{sql.WITH} {sql.lines_cte()} SELECT row_id, CASE WHEN f_0 < 20.5e0 THEN 1 ELSE 2 END AS leaf FROM lines")
def route_by_join(spark: SparkSession, d: str) -> DataFrame:
    df = datasets.lines(spark, d).withColumn("leaf", F.lit(0))
    layer = spark.createDataFrame([(0, 0, 20.5)], "leaf int, feature int, s double")
    return trees.routed_by_table(df, layer, [f"f_{k}" for k in range(14)]).select("row_id", "leaf")


@query(f"{sql.WITH} {sql.lines_cte()} SELECT {_ROUTE} AS leaf, round(avg(label), 6) AS value, count(*) AS m FROM lines GROUP BY 1")
def leaf_values(spark: SparkSession, d: str) -> DataFrame:
    return trees.leaf_values(with_r(trees.routed(datasets.lines(spark, d), _FIXED))).select("leaf", r6("value"), "m")


@query(f"{sql.WITH} {sql.lines_cte()}, z AS (SELECT row_id, label, {_ROUTE} AS leaf FROM lines) SELECT row_id, round(label - 0.1e0 * avg(label) OVER (PARTITION BY leaf), 6) + 0e0 AS r FROM z")
def residual_after_tree(spark: SparkSession, d: str) -> DataFrame:
    df = trees.routed(datasets.lines(spark, d), _FIXED)
    values = trees.leaf_values(with_r(df)).select("leaf", "value")
    return losses.SquaredLoss().gradient(df.join(values, "leaf").withColumn("h", F.lit(0.1) * F.col("value"))).select("row_id", r6("r"))


@query(f"{sql.WITH} {sql.lines_cte()}, {sql.boosted_ctes(2, 2)} SELECT row_id, round(h, 6) AS score FROM h2")
def boost_exact_predictions(spark: SparkSession, d: str) -> DataFrame:
    """Two exact trees of two layers: training rows' scores."""
    df = materialise(datasets.lines(spark, d).filter("split = 'train'"), "train")
    return boost.fit(df, n_trees=2, step=0.1, grower=grow.ExactGrower(2)).predict(df).select("row_id", r6("score"))


# --- boosting with histograms -------------------------------------------------------------------------------------

_HIST = f"{sql.WITH} {sql.vectors_cte()}"


def _hist_grower() -> grow.HistogramGrower:
    return grow.HistogramGrower(2, 8, kernel="sequential", workers=4)


@query(f"{_HIST}, {sql.hist_boosted_ctes(1, 8)} SELECT node::INTEGER AS node, feature::INTEGER AS feature, round(s, 6) AS threshold, round(gain, 6) AS gain, m::BIGINT AS m, round(value, 6) + 0e0 AS value FROM (SELECT leaf AS node, feature, s, gain, m_all AS m, NULL::DOUBLE AS value FROM b0x_best UNION ALL SELECT leaf, feature, s, gain, m_all, NULL FROM b0y_best UNION ALL SELECT leaf, NULL, NULL, NULL, count(*), avg(r) FROM b0y GROUP BY leaf)")
def hist_tree_d2(spark: SparkSession, d: str) -> DataFrame:
    """A tree of two layers from the histograms of four workers, over all features of VECTORS."""
    return _nodes(spark, _hist_grower().grow(with_r(datasets.vectors(spark, d))))


@query(f"{_HIST}, {sql.hist_boosted_ctes(2, 8)} SELECT row_id, round(h, 6) + 0e0 AS score FROM h2")
def boost_hist_d2_predictions(spark: SparkSession, d: str) -> DataFrame:
    """Two boosted trees of two layers from histograms: every row's score."""
    df = datasets.vectors(spark, d)
    return boost.fit(df, n_trees=2, step=0.1, grower=_hist_grower()).predict(df).select("row_id", r6("score"))


@query()
def boost_newton(spark: SparkSession, d: str) -> DataFrame:
    """Leaf values by second derivatives, with the pairwise cost."""
    s = sets_of(datasets.lines(spark, d))
    return metrics.ranking_quality(boost.fit(s["train"], loss=losses.PairwiseHinge(), n_trees=2, step=0.3, grower=grow.HistogramGrower(3, 25, leaf_values="newton")).predict(s["test"]))


def _kernel_query(kernel: str) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        s = sets_of(datasets.events(spark, d))
        return metrics.ranking_quality(boost.fit(s["train"], n_trees=3, step=0.3, grower=grow.HistogramGrower(3, 25, kernel=kernel, workers=4)).predict(s["test"]))

    run.__name__ = f"boost_kernel_{kernel}"
    return run


for _kernel in ("micro", "batched", "global"):
    query()(_kernel_query(_kernel))


@query()
def class_tree(spark: SparkSession, d: str) -> DataFrame:
    """The ancestor's classification tree, on the classes of VECTORS."""
    e = datasets.vectors(spark, d)
    rows = e.withColumn("label", F.col("query_id").cast("int"))
    classes = rows.agg(F.max("label")).first()[0] + 1
    return trees.node_table(spark, [grow.ClassHistogramGrower(3, 16, classes, "gini", 4).grow(rows)])


@query()
def boost_single_query(spark: SparkSession, d: str) -> DataFrame:
    """Instances without queries: all rows are documents of one."""
    df = materialise(datasets.events(spark, d).drop("query_id"), "plain")
    return boost.fit(df, n_trees=2, step=0.3, grower=grow.HistogramGrower(3, 25)).predict(df, ["row_id", "label"])


@query(_nodes_sql(3))
def subtree_parallel_by_rows(spark: SparkSession, d: str) -> DataFrame:
    """Nodes are handed to one task each once they have few rows; larger ones go on by layers."""
    df = materialise(train_rows(spark, d), "train")
    return _nodes(spark, grow.SubtreeParallelGrower(3, switch_rows=df.count() // 3).grow(df))


@query()
def boost_hist_predictions(spark: SparkSession, d: str) -> DataFrame:
    s = sets_of(datasets.lines(spark, d))
    return boost.fit(s["train"], n_trees=5, grower=grow.HistogramGrower(4, 25, workers=4)).rank(s["test"], 10)


@query()
def boost_hist_curve(spark: SparkSession, d: str) -> DataFrame:
    s = sets_of(datasets.lines(spark, d))
    return boost.staged_eval(boost.fit(s["train"], n_trees=6, grower=grow.HistogramGrower(4, 25)), s["test"], 2, config="hist d=4 b=25", split="test")


@query()
def boost_interpolated_leaves(spark: SparkSession, d: str) -> DataFrame:
    """Leaf values from the merged histograms instead of one exact sum."""
    s = sets_of(datasets.events(spark, d))
    return boost.fit(s["train"], n_trees=3, grower=grow.HistogramGrower(3, 25, leaf_values="interpolated")).nodes(spark)


@query()
def boost_tree_merge(spark: SparkSession, d: str) -> DataFrame:
    """Summaries merged pairwise among workers, without a master."""
    s = sets_of(datasets.events(spark, d))
    return boost.fit(s["train"], n_trees=2, grower=grow.HistogramGrower(3, 25, workers=16, merge="tree", fan_in=2)).nodes(spark)


@query()
def boost_pairwise(spark: SparkSession, d: str) -> DataFrame:
    s = sets_of(datasets.lines(spark, d))
    return metrics.ranking_quality(boost.fit(s["train"], loss=losses.PairwiseHinge(), n_trees=2, step=0.02, grower=grow.HistogramGrower(3, 25)).predict(s["test"]))


@query()
def boost_listwise(spark: SparkSession, d: str) -> DataFrame:
    s = sets_of(datasets.events(spark, d))
    return metrics.ranking_quality(boost.fit(s["train"], loss=losses.ListwiseSoftmax(), n_trees=2, step=1.0, grower=grow.HistogramGrower(3, 25)).predict(s["test"]))


@query()
def boost_ordinal(spark: SparkSession, d: str) -> DataFrame:
    s = sets_of(datasets.events(spark, d))
    return metrics.ranking_quality(boost.fit_ordinal(s["train"], n_trees=2, grower=grow.HistogramGrower(3, 25)).predict(s["test"]))


@query()
def boost_user_cost(spark: SparkSession, d: str) -> DataFrame:
    """A user's differentiable cost, here the logarithm of the hyperbolic cosine of the error."""
    s = sets_of(datasets.events(spark, d))
    return metrics.squared_loss(boost.fit(s["train"], loss=losses.ExprLoss(F.tanh(F.col("label") - F.col("h"))), n_trees=2, step=0.5, grower=grow.HistogramGrower(3, 25)).predict(s["test"]))


def _edges(df: DataFrame):  # noqa: ANN202
    """Fixed edges for the global kernel: eighths of each feature's range in LINES."""
    import numpy as np

    ranges = ((1, 50), (900, 2000), (1, 25), (1, 5), (-1000, 10000), (0, 24), (0, 500000), (1, 7), (-1000, 10000), (1, 50), (0, 100000), (0.0, 0.1), (0.0, 0.08), (-2500, 2500))
    del df
    return np.array([[a + (b - a) * k / 8 for k in range(1, 8)] for a, b in ranges])


def _global_sql() -> str:
    edges = _edges(None)
    code = ", ".join("(" + " + ".join(f"CASE WHEN f_{f} > {float(v)!r}::DOUBLE THEN 1 ELSE 0 END" for v in row) + ")" for f, row in enumerate(edges))
    return f"{sql.WITH} {sql.lines_cte()}, gb AS (SELECT f, bin, count(*) AS m, sum(r) AS l FROM (SELECT label::DOUBLE AS r, unnest(range(0, 14)) AS f, unnest([{code}]) AS bin FROM lines WHERE split = 'train') GROUP BY ALL)"


def _global(spark: SparkSession, d: str) -> DataFrame:
    df = train_rows(spark, d)
    return grow.global_bin_aggregate(grow.global_bins(df, _edges(df)), [])


@query(f"{_global_sql()} SELECT f::INTEGER AS feature, bin::INTEGER AS bin, m, round(l, 6) AS l FROM gb")
def global_bin_aggregate(spark: SparkSession, d: str) -> DataFrame:
    return _global(spark, d).select("feature", "bin", big("m"), r6("l"))


@query(f"""{_global_sql()}, c AS (SELECT f, bin, sum(m) OVER w AS m, sum(l) OVER w AS l, sum(m) OVER e AS ma, sum(l) OVER e AS la FROM gb WINDOW w AS (PARTITION BY f ORDER BY bin), e AS (PARTITION BY f))
SELECT f::INTEGER AS feature, bin::INTEGER AS bin, round({sql.gain('l', 'm::DOUBLE', 'la', 'ma::DOUBLE')}, 6) AS gain FROM c WHERE m < ma ORDER BY gain DESC, f, bin LIMIT 1""")
def global_bin_best_split(spark: SparkSession, d: str) -> DataFrame:
    w, e = Window.partitionBy("feature").orderBy("bin"), Window.partitionBy("feature")
    c = _global(spark, d).select("feature", "bin", F.sum("m").over(w).alias("m"), F.sum("l").over(w).alias("l"), F.sum("m").over(e).alias("ma"), F.sum("l").over(e).alias("la")).filter("m < ma")
    return c.select("feature", "bin", r6(splits.gain(F.col("l"), F.col("m"), F.col("la"), F.col("ma")), "gain")).orderBy(F.desc("gain"), "feature", "bin").limit(1)


@query(f"{sql.WITH} {sql.lines_cte()}, gb AS (SELECT f, bin, count(*) AS m, sum(r) AS l FROM (SELECT label::DOUBLE AS r, unnest(range(0, 14)) AS f, unnest([" + _global_sql().split("unnest([")[1].split("]) AS bin")[0] + "]) AS bin FROM lines WHERE split = 'train' AND f_0 >= 20.5e0) GROUP BY ALL) SELECT f::INTEGER AS feature, bin::INTEGER AS bin, m, round(l, 6) AS l FROM gb")
def sibling_subtraction(spark: SparkSession, d: str) -> DataFrame:
    df = train_rows(spark, d)
    df = grow.global_bins(df, _edges(df))
    return grow.sibling_by_subtraction(grow.global_bin_aggregate(df, []), grow.global_bin_aggregate(df.filter("f_0 < 20.5"), [])).select("feature", "bin", big("m"), r6("l"))


@query()
def class_split_gini(spark: SparkSession, d: str) -> DataFrame:
    e = datasets.vectors(spark, d).withColumnRenamed("query_id", "cls")
    return grow.class_split(e, datasets.feature_columns(e), "cls", 16, "gini")


@query()
def class_split_entropy(spark: SparkSession, d: str) -> DataFrame:
    e = datasets.vectors(spark, d).withColumnRenamed("query_id", "cls")
    return grow.class_split(e, datasets.feature_columns(e), "cls", 16, "entropy")


# --- costs and measures -------------------------------------------------------------------------------------------

_H = "(row_id % 7) / 7e0"


def _scored_orders(spark: SparkSession, d: str, name: str) -> DataFrame:
    return datasets.order_pairs(spark, d).withColumn(name, (F.col("row_id") % 7) / F.lit(7.0))


@query(f"""{sql.WITH} {sql.pairs_cte()}, h AS (SELECT *, {_H} AS h FROM ord), pr AS (SELECT a.row_id AS i, b.row_id AS j, 2 * greatest(0, 1 - (a.h - b.h)) AS g FROM h a JOIN h b ON a.query_id = b.query_id AND a.label > b.label),
e AS (SELECT i AS row_id, g FROM pr UNION ALL SELECT j, -g FROM pr) SELECT h.row_id, round(coalesce(sum(e.g), 0), 6) + 0e0 AS r FROM h LEFT JOIN e USING (row_id) GROUP BY h.row_id""")
def pair_gradient(spark: SparkSession, d: str) -> DataFrame:
    """By sorted ranges, without listing pairs."""
    return losses.PairwiseHinge().gradient(_scored_orders(spark, d, "h")).select("row_id", r6("r"))


@query(ORACLES["pair_gradient"])
def pair_gradient_listed(spark: SparkSession, d: str) -> DataFrame:
    return losses.PairwiseHinge().gradient_by_pairs(_scored_orders(spark, d, "h")).select("row_id", r6("r"))


_PAIRS = f"{sql.WITH} {sql.pairs_cte()}, h AS (SELECT *, {_H} AS h FROM ord), pr AS (SELECT a.h AS hi, b.h AS hj FROM h a JOIN h b ON a.query_id = b.query_id AND a.label > b.label)"


@query(f"{_PAIRS} SELECT round(sum(power(greatest(0, 1 - (hi - hj)), 2)), 3) AS loss, count(*) AS pairs FROM pr")
def pairwise_loss(spark: SparkSession, d: str) -> DataFrame:
    return metrics.pairwise_loss(_scored_orders(spark, d, "score")).select(F.round("loss", 3).alias("loss"), "pairs")


@query(f"{_PAIRS} SELECT round(avg(CASE WHEN hi > hj THEN 1e0 WHEN hi = hj THEN 0.5e0 ELSE 0e0 END), 6) AS accuracy FROM pr")
def pair_accuracy(spark: SparkSession, d: str) -> DataFrame:
    return metrics.pairwise_loss(_scored_orders(spark, d, "score")).select(r6("accuracy"))


@query(f"{sql.WITH} {sql.docs_cte()}, h AS (SELECT row_id, query_id, label, {_H} AS h FROM doc_set) SELECT row_id, round(power(2e0, label) / sum(power(2e0, label)) OVER q - exp(h - max(h) OVER q) / (sum(exp(h)) OVER q / exp(max(h) OVER q)), 6) + 0e0 AS r FROM h WINDOW q AS (PARTITION BY query_id)")
def listwise_gradient(spark: SparkSession, d: str) -> DataFrame:
    return losses.ListwiseSoftmax().gradient(datasets.docs(spark, d).withColumn("h", (F.col("row_id") % 7) / F.lit(7.0))).select("row_id", r6("r"))


@query(f"{sql.WITH} {sql.docs_cte()} SELECT c::INTEGER AS c, count(*) FILTER (label >= c) AS positive FROM doc_set, (SELECT unnest(range(1, 5)) AS c) GROUP BY c")
def ordinal_targets(spark: SparkSession, d: str) -> DataFrame:
    df, out = datasets.docs(spark, d), None
    for c in range(1, 5):
        one = losses.ordinal_targets(df, c).agg(F.sum("label").cast("long").alias("positive")).withColumn("c", F.lit(c))
        out = one if out is None else out.unionByName(one)
    return out


def _formula(spark: SparkSession, d: str) -> DataFrame:
    df = datasets.lines(spark, d).filter("split = 'test'")
    return df.select("row_id", "query_id", "label", (F.col("f_11") * 10 + F.col("f_9") / 50 + F.col("f_4") / 10000).alias("score"))


_S = f"{sql.WITH} {sql.lines_cte()}, {sql.SCORED}"


@query(f"{_S} SELECT round(sum(power(score - label, 2)), 3) AS loss, round(sqrt(avg(power(score - label, 2))), 6) AS rmse, count(*) AS n FROM scored")
def squared_loss(spark: SparkSession, d: str) -> DataFrame:
    return metrics.squared_loss(_formula(spark, d)).select(F.round("loss", 3).alias("loss"), r6("rmse"), "n")


@query(f"{_S}, {sql.metric_ctes('scored')} SELECT query_id, round(err, 6) AS err FROM err")
def err_by_query(spark: SparkSession, d: str) -> DataFrame:
    return metrics.err_by_query(_formula(spark, d)).select("query_id", r6("err"))


@query(f"{_S}, {sql.metric_ctes('scored')} SELECT query_id, round(ndcg, 6) AS ndcg FROM ndcg")
def ndcg_by_query(spark: SparkSession, d: str) -> DataFrame:
    return metrics.ndcg_by_query(_formula(spark, d)).select("query_id", r6("ndcg"))


@query(f"{_S}, {sql.metric_ctes('scored')} SELECT round(avg(err), 6) AS err, round(avg(ndcg), 6) AS ndcg, count(*) AS queries FROM err JOIN ndcg USING (query_id)")
def ranking_means(spark: SparkSession, d: str) -> DataFrame:
    return metrics.ranking_quality(_formula(spark, d)).select(r6("err"), r6("ndcg"), "queries")


@query(f"{sql.WITH} {sql.docs_cte()}, sc AS (SELECT row_id, query_id, label, f_0 AS score FROM doc_set), {sql.metric_ctes('sc')} SELECT round(avg(err), 6) AS err, round(avg(ndcg), 6) AS ndcg, count(*) AS queries FROM err JOIN ndcg USING (query_id)")
def ranking_means_docs(spark: SparkSession, d: str) -> DataFrame:
    """Tiny groups, single documents and queries without relevant ones."""
    return metrics.ranking_quality(datasets.docs(spark, d).select("row_id", "query_id", "label", F.col("f_0").alias("score"))).select(r6("err"), r6("ndcg"), "queries")


@query(f"{_S} SELECT query_id, row_id, label, rank FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, row_id)::INTEGER AS rank FROM scored) WHERE rank <= 5")
def rank_topk(spark: SparkSession, d: str) -> DataFrame:
    return metrics.top_k(_formula(spark, d), 5).select("query_id", "row_id", "label", "rank")


#: Rankers of the leaderboard: features of EVENTS as scores.
_RUNS = {"value": 0, "k": 1, "hour": 2}


@query(f"""{sql.WITH} {sql.events_cte()}, runs AS (SELECT row_id, 3 * query_id + n AS query_id, label, [f_0, f_1, f_2][n + 1] AS score FROM ev_set, (SELECT unnest([0, 1, 2]) AS n)), {sql.metric_ctes('runs')},
of_run AS (SELECT ['value', 'k', 'hour'][query_id % 3 + 1] AS run, round(avg(err), 9) AS err FROM err GROUP BY query_id % 3)
SELECT run, round(err, 6) AS err, rank() OVER (ORDER BY err DESC)::INTEGER AS place, round(1 - err / max(err) OVER (), 6) AS gap FROM of_run""")
def leaderboard(spark: SparkSession, d: str) -> DataFrame:
    """Places and gaps of three rankers by the mean ERR of all users of ``events``."""
    each = F.posexplode(F.array(*(F.col(f"f_{k}") for k in _RUNS.values()))).alias("n", "score")
    rows = datasets.events(spark, d).select("row_id", "query_id", "label", each).withColumn("query_id", len(_RUNS) * F.col("query_id") + F.col("n"))
    name = F.get(F.array(*map(F.lit, _RUNS)), F.pmod("query_id", F.lit(len(_RUNS))).cast("int"))
    runs = metrics.err_by_query(rows).groupBy(name.alias("run")).agg(F.round(F.avg("err"), 9).alias("err"))
    return metrics.leaderboard(runs, "err").select("run", r6("err"), "place", r6("gap"))


# --- experiments --------------------------------------------------------------------------------------------------


#: Trees of the registered experiments; the functions take any number.
TREES = {"curve": 12, "sweep": 12, "folds": 6}


def _both(spark: SparkSession, d: str) -> dict[str, dict[str, DataFrame]]:
    return {"LINES": sets_of(datasets.lines(spark, d)), "EVENTS": sets_of(datasets.events(spark, d))}


def _by_set(found: dict[str, DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, [df.withColumn("name", F.lit(name)) for name, df in found.items()])


@query()
def staged_curve(spark: SparkSession, d: str) -> DataFrame:
    """Metric against iteration, histogram and exact, several depths: b = 50 on the large set, 25 on the small one."""
    runs = {name: (s, experiments.accuracy_growers(50 if name == "LINES" else 25, (4, 5, 6), (4, 5))) for name, s in _both(spark, d).items()}
    return _by_set({name: experiments.curves(s, growers, TREES["curve"], 0.06, 5, ("test",)) for name, (s, growers) in runs.items()})


@query()
def iterations_to_target(spark: SparkSession, d: str) -> DataFrame:
    s = sets_of(datasets.events(spark, d))
    curve = experiments.curves(s, experiments.accuracy_growers(25, (3,), (3,)), 4, 0.3, 1, ("test",))
    return metrics.iterations_to(curve, "ndcg", 0.7)


@query()
def select_by_validation(spark: SparkSession, d: str) -> DataFrame:
    """Depth, bins and trees by validation."""
    return experiments.select(sets_of(datasets.events(spark, d)), {"depth": [4, 5, 6], "bins": [25, 50]}, TREES["sweep"], 0.3, 3)


@query()
def final_test_table(spark: SparkSession, d: str) -> DataFrame:
    """Histograms at depths 4 to 6 and exact trees at 4, trees by validation, on every set but the folds."""
    return _by_set({name: experiments.selected(experiments.curves(s, experiments.accuracy_growers(25, (4, 5, 6), (4,)), TREES["sweep"], 0.3, 3)) for name, s in _both(spark, d).items()})


@query()
def five_folds(spark: SparkSession, d: str) -> DataFrame:
    growers = {"hist d=6 b=100": grow.HistogramGrower(6, 100), "exact d=4": grow.ExactGrower(4)}
    return experiments.folds(datasets.wide(spark, d), growers, TREES["folds"], 0.1, 5, 5)


@query()
def bins_sweep_scaled(spark: SparkSession, d: str) -> DataFrame:
    return _by_set({name: experiments.bins_sweep(s, n_trees=TREES["sweep"], step=0.3) for name, s in _both(spark, d).items()})


@query()
def workers_sweep(spark: SparkSession, d: str) -> DataFrame:
    return experiments.workers_sweep(sets_of(datasets.lines(spark, d)), n_trees=TREES["sweep"], step=0.3)


@query()
def feature_sampling_ablation(spark: SparkSession, d: str) -> DataFrame:
    """All features, half of them by chance, half by what they gained before, and merging without a master."""
    s = sets_of(datasets.events(spark, d))
    weights = experiments.gain_weights(boost.fit(s["train"], n_trees=2, step=0.3, grower=grow.HistogramGrower(3, 25)), 10)
    half = {"workers": 8, "feature_fraction": 0.5}
    growers = {
        "plain": grow.HistogramGrower(4, 25, workers=8), "half, uniform": grow.HistogramGrower(4, 25, **half), "half, by gain": grow.HistogramGrower(4, 25, feature_weights=weights, **half),
        "pairwise merging": grow.HistogramGrower(4, 25, workers=8, merge="tree", fan_in=2),
    }
    return experiments.sweep(s, growers, TREES["sweep"], 0.3, 3)


@query()
def depth_sweep(spark: SparkSession, d: str) -> DataFrame:
    return experiments.depth_factor(spark, sets_of(datasets.lines(spark, d))["train"])


@query()
def compensation(spark: SparkSession, d: str) -> DataFrame:
    return experiments.compensation(sets_of(datasets.events(spark, d)), 4, 25, TREES["sweep"], 0.3)


@query()
def worker_speedup(spark: SparkSession, d: str) -> DataFrame:
    return experiments.worker_speedup(spark, sets_of(datasets.lines(spark, d))["train"], n_trees=1)


@query()
def exact_ratio(spark: SparkSession, d: str) -> DataFrame:
    return _by_set({name: experiments.exact_ratio(spark, s["train"], 1) for name, s in _both(spark, d).items()})


def _grid(spark: SparkSession, d: str) -> DataFrame:
    rows = materialise(train_rows(spark, d), "train")
    layers = [trees.Tree(), trees.Tree(), _FIXED]
    layers[1].split(0, 0, 20.5, 0.0)

    features = datasets.feature_columns(rows)
    edges = grow.fine_edges(rows.fillna(0.0, features), features)

    def laid_out(workers: int) -> list:
        g = grow.HistogramGrower(3, 0, workers=workers)
        blocks = g.prepare(rows, edges)  # the same for all bin counts
        return [partial(one, replace(g, bins=b), blocks, t) for b in (10, 25, 50) for t in layers]

    def one(g: grow.HistogramGrower, blocks: DataFrame, t: trees.Tree) -> DataFrame:
        return experiments.communication(blocks, t, g).select(F.lit(g.workers).alias("workers"), F.lit(g.bins).alias("bins_max"), "*")

    return reduce(DataFrame.unionByName, experiments.together([f for p in (2, 4, 8) for f in laid_out(p)]))


@query(f"""{sql.WITH} {sql.lines_cte()}, part AS (SELECT *, row_id % p AS worker, CASE depth WHEN 0 THEN 0 WHEN 1 THEN CASE WHEN f_0 < 20.5e0 THEN 1 ELSE 2 END ELSE {_ROUTE} END AS leaf
  FROM lines, (SELECT unnest([2, 4, 8]) AS p), (SELECT unnest([0, 1, 2]) AS depth) WHERE split = 'train'), sent AS (SELECT DISTINCT p, depth, worker, leaf, unnest(range(0, 14)) AS f FROM part)
SELECT p::INTEGER AS workers, b::INTEGER AS bins_max, depth::INTEGER AS depth, count(DISTINCT leaf * 100 + f) AS histograms, count(DISTINCT worker * 100 + f) AS messages FROM sent, (SELECT unnest([10, 25, 50]) AS b) GROUP BY ALL""")
def communication_grid(spark: SparkSession, d: str) -> DataFrame:
    """Histograms grow with the layer, messages do not: over workers, layers and bins."""
    return _grid(spark, d).select("workers", "bins_max", "depth", "histograms", "messages")


@query()
def communication_bytes(spark: SparkSession, d: str) -> DataFrame:
    """Bytes of a layer's histograms over workers, layers and bins."""
    return _grid(spark, d).select("workers", "bins_max", "depth", "bins", "bytes")


def _layer_costs(spark: SparkSession, d: str) -> DataFrame:
    g = grow.HistogramGrower(3, 10, workers=4)
    return experiments.communication(g.prepare(train_rows(spark, d)), _FIXED, g)


@query("SELECT 2 AS depth, (14 * 4)::BIGINT AS histograms")
def histograms_per_layer(spark: SparkSession, d: str) -> DataFrame:
    return _layer_costs(spark, d).select("depth", "histograms")


@query("SELECT 2 AS depth, (14 * 4)::BIGINT AS messages")
def messages_per_layer(spark: SparkSession, d: str) -> DataFrame:
    """A message holds all leaves of a feature: four workers send one for each of the fourteen, whatever the depth."""
    return _layer_costs(spark, d).select("depth", "messages")


@query()
def bytes_per_layer(spark: SparkSession, d: str) -> DataFrame:
    return _layer_costs(spark, d).select("depth", "bins", "bytes")


@query()
def feature_sample_counts(spark: SparkSession, d: str) -> DataFrame:
    g = grow.HistogramGrower(1, 10, workers=8, feature_fraction=0.5)
    return g.summaries(g.prepare(train_rows(spark, d)), trees.Tree()).groupBy("feature").agg(F.count("*").alias("workers"), F.sum(F.aggregate("rows", F.lit(0.0), lambda a, x: a + x)).alias("rows"))


@query()
def hist_feature_sampled(spark: SparkSession, d: str) -> DataFrame:
    s = sets_of(datasets.events(spark, d))
    return metrics.ranking_quality(boost.fit(s["train"], n_trees=3, step=0.3, grower=grow.HistogramGrower(3, 25, workers=8, feature_fraction=0.5)).predict(s["test"]))


@query()
def bagged_boosting(spark: SparkSession, d: str) -> DataFrame:
    s = sets_of(datasets.events(spark, d))
    return metrics.ranking_quality(baselines.mean_score(baselines.bagged_boosting(s["train"], 4, 3, 3, 0.3), s["test"]))


@query()
def trivial_rankers(spark: SparkSession, d: str) -> DataFrame:
    return baselines.trivial(sets_of(datasets.lines(spark, d))["test"])


@query()
def spark_ml_gbt(spark: SparkSession, d: str) -> DataFrame:
    s = sets_of(datasets.events(spark, d))
    return metrics.ranking_quality(baselines.spark_ml_gbt(s["train"], s["test"], 3, 3, 0.3))


@query()
def estimator_fit(spark: SparkSession, d: str) -> DataFrame:
    from .estimator import HistBoostRegressor

    s = sets_of(datasets.events(spark, d))
    return metrics.ranking_quality(HistBoostRegressor(maxIter=2, maxDepth=3, maxBins=25, stepSize=0.3).fit(s["train"]).transform(s["test"]))


# --- sources and sinks --------------------------------------------------------------------------------------------


def _io(spark: SparkSession, d: str) -> DataFrame:
    return datasets.lines(spark, d).filter("split = 'test'").select("row_id", "query_id", "label", "f_0", "f_9", "f_11")


_IO = f"{sql.WITH} {sql.lines_cte()} SELECT row_id, query_id, label, round(f_0, 6) AS f_0, round(f_9, 6) AS f_9, round(f_11, 6) AS f_11 FROM lines WHERE split = 'test'"


def _roundtrip(kind: str) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        import uuid

        df, path = _io(spark, d), f"{shared_dir(spark)}/io-{uuid.uuid4().hex}"
        df.write.format(kind).options(**({"header": "true"} if kind == "csv" else {})).save(path)
        return spark.read.format(kind).schema(df.schema).options(**({"header": "true"} if kind == "csv" else {})).load(path).select("row_id", "query_id", "label", r6("f_0"), r6("f_9"), r6("f_11"))

    run.__name__ = f"io_{kind}_roundtrip"
    return run


for _kind in ("parquet", "csv", "json", "orc"):
    query(_IO)(_roundtrip(_kind))


@query(f"{sql.WITH} {sql.lines_cte()} SELECT query_id, label, round(f_0, 6) AS f_0, round(f_9, 6) AS f_1, round(f_11, 6) AS f_2, count(*) AS n FROM lines WHERE split = 'test' GROUP BY ALL")
def io_sparse_text(spark: SparkSession, d: str) -> DataFrame:
    """Through the public ranking text format and back."""
    import uuid

    path = f"{shared_dir(spark)}/io-{uuid.uuid4().hex}"
    to_sparse_text(_io(spark, d), ["f_0", "f_9", "f_11"]).write.text(path)
    back = from_sparse_text(spark.read.text(path), 3)
    return back.groupBy("query_id", "label", r6("f_0"), r6("f_1"), r6("f_2")).agg(F.count("*").alias("n"))
