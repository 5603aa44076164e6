"""Ranking metrics and errors over (query_id, label, score, row_id)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def ranked(df: DataFrame, score: str = "score") -> DataFrame:
    """``rank`` by score, highest first, equal scores in row order."""
    return df.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc(score), "row_id")))


def top_k(df: DataFrame, k: int, score: str = "score") -> DataFrame:
    return ranked(df, score).filter(F.col("rank") <= k)


def stop_chance(label: str = "label", g_max: int = 4) -> Column:
    """Chance that a reader is satisfied by a document of this grade."""
    return (F.pow(F.lit(2.0), F.col(label)) - 1) / 2.0**g_max


def err_by_query(df: DataFrame, score: str = "score", g_max: int = 4, k: int | None = None) -> DataFrame:
    """Expected reciprocal rank of each query.  The chance to get past the documents above is a running
    product, taken as the exponential of a running sum of logarithms (chances stay below one)."""
    rows = ranked(df, score).withColumn("c", stop_chance(g_max=g_max))
    above = Window.partitionBy("query_id").orderBy("rank").rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn("past", F.exp(F.coalesce(F.sum(F.log1p(-F.col("c"))).over(above), F.lit(0.0))))
    rows = rows if k is None else rows.filter(F.col("rank") <= k)
    return rows.groupBy("query_id").agg(F.sum(F.col("c") * F.col("past") / F.col("rank")).alias("err"))


def ndcg_by_query(df: DataFrame, score: str = "score", k: int = 10, empty: str = "zero") -> DataFrame:
    """Normalised discounted gain at ``k``; a query without relevant documents counts as zero, one, or is skipped."""
    ideal = Window.partitionBy("query_id").orderBy(F.desc("label"), "row_id")
    rows = ranked(df, score).withColumn("best", F.row_number().over(ideal)).withColumn("g", F.pow(F.lit(2.0), F.col("label")) - 1)
    part = lambda at: F.sum(F.when(F.col(at) <= k, F.col("g") / F.log2(F.col(at) + 1.0)).otherwise(0.0))
    sums = rows.groupBy("query_id").agg(part("rank").alias("dcg"), part("best").alias("idcg"))
    if empty == "skip":
        sums = sums.filter("idcg > 0")
    return sums.select("query_id", F.when(F.col("idcg") > 0, F.col("dcg") / F.col("idcg")).otherwise(1.0 if empty == "one" else 0.0).alias("ndcg"))


def ranking_quality(df: DataFrame, score: str = "score", k: int = 10) -> DataFrame:
    """One row: mean err and ndcg over queries."""
    return err_by_query(df, score).join(ndcg_by_query(df, score, k), "query_id").agg(F.avg("err").alias("err"), F.avg("ndcg").alias("ndcg"), F.count("*").alias("queries"))


def squared_loss(df: DataFrame, score: str = "score") -> DataFrame:
    d = F.col(score) - F.col("label")
    return df.agg(F.sum(d * d).alias("loss"), F.sqrt(F.avg(d * d)).alias("rmse"), F.count("*").alias("n"))


def preference_pairs(df: DataFrame, score: str = "score") -> DataFrame:
    """(query_id, i, j, h_i, h_j): i of the higher grade in the same query; lazy, never stored."""
    a = df.select("query_id", F.col("row_id").alias("i"), F.col("label").alias("y_i"), F.col(score).alias("h_i"))
    b = df.select("query_id", F.col("row_id").alias("j"), F.col("label").alias("y_j"), F.col(score).alias("h_j"))
    return a.join(b, "query_id").filter("y_i > y_j").select("query_id", "i", "j", "h_i", "h_j")


def pairwise_loss(df: DataFrame, score: str = "score", margin: float = 1.0, grades: int = 5) -> DataFrame:
    """One row: squared hinge loss, share of pairs in the right order (ties half), and pairs of different grades.

    No pair is listed: sorted by score, the worse rows that a row has within its margin are a range, and running
    counts, sums and sums of squares per grade give what its pairs contribute."""
    frame = lambda to: f"OVER (PARTITION BY query_id ORDER BY _h RANGE BETWEEN {to})"
    near, upto, same, every = frame(f"{float(margin)!r}D PRECEDING AND UNBOUNDED FOLLOWING"), frame("UNBOUNDED PRECEDING AND CURRENT ROW"), frame("CURRENT ROW AND CURRENT ROW"), "OVER (PARTITION BY query_id)"
    rows, a = graded_rows(df, grades).withColumn("_h", F.col(score).cast("double")), margin - F.col("_h")
    loss, right, pairs = F.lit(0.0), F.lit(0.0), F.lit(0)
    for g in range(grades - 1):
        over = lambda what, frame, of="_h": F.coalesce(F.expr(f"{what}(CASE WHEN label = {g} THEN {of} END) {frame}"), F.lit(0.0))  # noqa: E731, B023
        better = F.col("label") > g
        loss = loss + F.when(better, a * a * over("count", near) + 2 * a * over("sum", near) + over("sum", near, "_h * _h")).otherwise(0.0)
        right = right + F.when(better, over("count", upto) - over("count", same) / 2).otherwise(0.0)
        pairs = pairs + F.when(better, over("count", every)).otherwise(0)
    sums = rows.select(loss.alias("loss"), right.alias("right"), pairs.cast("long").alias("pairs")).agg(F.sum("loss").alias("loss"), F.sum("right").alias("right"), F.sum("pairs").alias("pairs"))
    return sums.select(F.when(F.col("pairs") > 0, F.col("loss")).alias("loss"), F.try_divide("right", F.col("pairs").cast("double")).alias("accuracy"), F.coalesce("pairs", F.lit(0)).alias("pairs"))


def graded_rows(df: DataFrame, grades: int) -> DataFrame:
    """``df``, or an error if a grade is not one of 0 to ``grades`` - 1: its pairs would be missed."""
    wrong = F.raise_error(F.concat(F.lit(f"a grade is not one of 0 to {grades - 1}: "), F.coalesce(F.col("label").cast("string"), F.lit("null"))))
    return df.withColumn("label", F.when(F.col("label").isin(list(range(grades))), F.col("label")).otherwise(wrong))


def pairwise_loss_listed(df: DataFrame, score: str = "score", margin: float = 1.0) -> DataFrame:
    """The same by listing the pairs; for small queries and as a check."""
    slack = F.greatest(F.lit(0.0), margin - (F.col("h_i") - F.col("h_j")))
    right = F.when(F.col("h_i") > F.col("h_j"), 1.0).when(F.col("h_i") == F.col("h_j"), 0.5).otherwise(0.0)
    return preference_pairs(df, score).agg(F.sum(slack * slack).alias("loss"), F.avg(right).alias("accuracy"), F.count("*").alias("pairs"))


def scaled_by_best(df: DataFrame, columns: list[str]) -> DataFrame:
    """Each measure over its best value in the table (sweeps: a handful of rows)."""
    every = Window.partitionBy(F.lit(0))
    return df.select("*", *((F.col(c) / F.max(c).over(every)).alias(f"{c}_scaled") for c in columns))


def leaderboard(df: DataFrame, metric: str) -> DataFrame:
    """Place of each run and its gap to the top, as a share of the top."""
    every = Window.partitionBy(F.lit(0))
    return df.withColumn("place", F.rank().over(every.orderBy(F.desc(metric)))).withColumn("gap", 1 - F.col(metric) / F.max(metric).over(every))


def iterations_to(curve: DataFrame, metric: str, target: float) -> DataFrame:
    """(config, split, iter): the first iteration that reaches the target."""
    return curve.filter(F.col(metric) >= target).groupBy("config", "split").agg(F.min("iter").alias("iter"))
