"""Costs and their negative gradients: each turns (query_id, row_id, label, h) into a response ``r``."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


class SquaredLoss:
    """Pointwise; the response is the residual.  ``inline``: growers take it from label and h on the fly."""

    inline = True

    def gradient(self, df: DataFrame) -> DataFrame:
        return df.withColumn("r", F.col("label") - F.col("h"))

    def second(self, df: DataFrame) -> DataFrame:
        return self.gradient(df).withColumn("w", F.lit(1.0))


class PairwiseHinge:
    """Squared hinge over preference pairs of a query.

    For a pair with the better row i and the worse row j, slack = max(0, margin - (h_i - h_j)); row i gains
    twice the slack, row j loses it.  The pairs of a query are never listed: sorted by h, the rows that are
    within the margin form a range, and running sums per grade give each row's counts and sums of h.
    """

    inline = False

    def __init__(self, margin: float = 1.0, grades: int = 5):
        self.margin, self.grades = margin, grades

    def gradient(self, df: DataFrame) -> DataFrame:
        return self.second(df).drop("w")

    def second(self, df: DataFrame) -> DataFrame:
        """The response, and as ``w`` twice the number of the row's pairs within the margin.  Grades other than
        0 to ``grades`` - 1 raise an error: their pairs would be missed."""
        from .metrics import graded_rows

        df = graded_rows(df, self.grades)
        near = "OVER (PARTITION BY query_id ORDER BY h RANGE BETWEEN {} AND {})"
        above, below = near.format(f"{float(self.margin)!r}D PRECEDING", "UNBOUNDED FOLLOWING"), near.format("UNBOUNDED PRECEDING", f"{float(self.margin)!r}D FOLLOWING")
        up, down, pairs = F.lit(0.0), F.lit(0.0), F.lit(0.0)
        for g in range(self.grades):
            over = lambda what, frame: F.expr(f"{what}(CASE WHEN label = {g} THEN h END) {frame}")  # noqa: E731, B023
            # worse rows j of grade g with h_j > h_i - margin: slack = margin - h_i + h_j
            worse = over("count", above) * (self.margin - F.col("h")) + F.coalesce(over("sum", above), F.lit(0.0))
            # better rows i of grade g with h_i < h_j + margin: slack = margin - h_i + h_j
            better = over("count", below) * (self.margin + F.col("h")) - F.coalesce(over("sum", below), F.lit(0.0))
            up = up + F.when(F.col("label") > g, worse).otherwise(0.0)
            down = down + F.when(F.col("label") < g, better).otherwise(0.0)
            pairs = pairs + F.when(F.col("label") > g, over("count", above)).when(F.col("label") < g, over("count", below)).otherwise(0)
        return df.withColumns({"r": 2.0 * (up - down), "w": 2.0 * pairs})

    def gradient_by_pairs(self, df: DataFrame) -> DataFrame:
        """The same by listing the pairs; for small queries and as a check."""
        from .metrics import preference_pairs

        pairs = preference_pairs(df, "h").withColumn("g", 2.0 * F.greatest(F.lit(0.0), self.margin - (F.col("h_i") - F.col("h_j"))))
        each = pairs.select(F.explode(F.array(F.struct(F.col("i").alias("row_id"), F.col("g").alias("d")), F.struct(F.col("j").alias("row_id"), (-F.col("g")).alias("d")))).alias("e")).select("e.*")
        return df.join(each.groupBy("row_id").agg(F.sum("d").alias("r")), "row_id", "left").fillna(0.0, ["r"])


class ListwiseSoftmax:
    """Cross entropy between the grades' and the scores' shares within a query."""

    inline = False

    def gradient(self, df: DataFrame) -> DataFrame:
        every = Window.partitionBy("query_id")
        top = F.exp(F.col("h") - F.max("h").over(every))
        want = F.pow(F.lit(2.0), F.col("label"))
        return df.withColumn("r", want / F.sum(want).over(every) - top / F.sum(top).over(every))

    def second(self, df: DataFrame) -> DataFrame:
        """The response, and as ``w`` the variance of the score's share."""
        every = Window.partitionBy("query_id")
        top = F.exp(F.col("h") - F.max("h").over(every))
        share = top / F.sum(top).over(every)
        return self.gradient(df).withColumn("w", share * (1 - share))


class ExprLoss:
    """A user's negative gradient as an expression over label and h (and any other column)."""

    inline = False

    def __init__(self, negative_gradient: Column):
        self.expr = negative_gradient

    def gradient(self, df: DataFrame) -> DataFrame:
        return df.withColumn("r", self.expr)


class ArrowLoss:
    """A user's negative gradient as a vectorised Python function of (labels, h)."""

    inline = False

    def __init__(self, fn: Callable[[pd.Series, pd.Series], pd.Series]):
        self.fn = fn

    def gradient(self, df: DataFrame) -> DataFrame:
        return df.withColumn("r", F.pandas_udf(self.fn, "double")("label", "h"))


def ordinal_targets(df: DataFrame, threshold: int) -> DataFrame:
    """One of the binary tasks that a graded task splits into: is the grade at least ``threshold``?"""
    return df.withColumn("label", (F.col("label") >= threshold).cast("int"))
