"""Split scores from counts and response sums, and exact splits over sorted features."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Decimals to which gains are compared; equal ones go to the lowest feature, then the lowest threshold.
GAIN_DIGITS = 9


def gain(left: Column, count: Column, total: Column, size: Column) -> Column:
    """Reduction of squared error by a split with response sum ``left`` over ``count`` of ``size`` rows."""
    rest = size - count
    return left * left / count + (total - left) * (total - left) / rest - total * total / size


def gain_value(left: float, count: float, total: float, size: float) -> float:
    if not 0 < count < size:
        return float("-inf")
    return left * left / count + (total - left) ** 2 / (size - count) - total * total / size


def best_per_leaf(candidates: DataFrame, leaf: str = "leaf") -> DataFrame:
    """Of (leaf, feature, s, gain, ..): the best row of each leaf.  Partial maxima before the shuffle."""
    rest = [c for c in candidates.columns if c not in (leaf, "feature", "s", "gain")]
    top = F.max(F.struct(F.round("gain", GAIN_DIGITS).alias("gain"), (-F.col("feature")).alias("feature"), (-F.col("s")).alias("s"), *rest))
    best = candidates.groupBy(leaf).agg(top.alias("b"))
    return best.select(leaf, (-F.col("b.feature")).alias("feature"), (-F.col("b.s")).alias("s"), F.col("b.gain").alias("gain"), *(F.col(f"b.{c}").alias(c) for c in rest))


def exact_candidates(rows: DataFrame, leaf: str = "leaf", x: str = "x", r: str = "r") -> DataFrame:
    """(leaf, feature, s, gain, m, l, m_all, l_all) at the midpoint between each two neighbouring distinct values.

    Equal values are summed first, so the sort is over distinct values; prefix sums then give every
    split's statistics.  Null values go right with everything (they fulfil no ``x < s``).
    """
    each = rows.groupBy(leaf, "feature", x).agg(F.count("*").cast("double").alias("c"), F.sum(r).alias("v"))
    order = Window.partitionBy(leaf, "feature").orderBy(F.col(x).asc_nulls_last())
    upto, every = order.rowsBetween(Window.unboundedPreceding, Window.currentRow), Window.partitionBy(leaf, "feature")
    sums = each.select(leaf, "feature", x, F.lead(x).over(order).alias("next"), F.sum("c").over(upto).alias("m"), F.sum("v").over(upto).alias("l"), F.sum("c").over(every).alias("m_all"), F.sum("v").over(every).alias("l_all"))
    sums = sums.filter(F.col(x).isNotNull() & F.col("next").isNotNull())
    return sums.select(leaf, "feature", ((F.col(x) + F.col("next")) / 2).alias("s"), gain(F.col("l"), F.col("m"), F.col("l_all"), F.col("m_all")).alias("gain"), "m", "l", "m_all", "l_all")


def exact_candidates_ranged(rows: DataFrame, leaf: str = "leaf", x: str = "x", r: str = "r") -> DataFrame:
    """The same at scale: a root has only as many window groups as features, so prefix sums are taken inside
    value ranges and shifted by the sums of the ranges before."""
    each = rows.groupBy(leaf, "feature", x).agg(F.count("*").cast("double").alias("c"), F.sum(r).alias("v")).filter(F.col(x).isNotNull())
    ranged = each.repartitionByRange(leaf, "feature", x).withColumn("_part", F.spark_partition_id())
    local = Window.partitionBy("_part", leaf, "feature").orderBy(x)
    sums = ranged.withColumns({"m": F.sum("c").over(local), "l": F.sum("v").over(local), "next": F.lead(x).over(local)})
    totals = ranged.groupBy("_part", leaf, "feature").agg(F.sum("c").alias("pc"), F.sum("v").alias("pv"), F.min(x).alias("lo"))  # one row per range and feature
    order = Window.partitionBy(leaf, "feature").orderBy("lo")
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    totals = totals.select("_part", leaf, "feature", F.coalesce(F.sum("pc").over(before), F.lit(0.0)).alias("m0"), F.coalesce(F.sum("pv").over(before), F.lit(0.0)).alias("l0"), F.lead("lo").over(order).alias("after"))
    whole = rows.groupBy(leaf, "feature").agg(F.count("*").cast("double").alias("m_all"), F.sum(r).alias("l_all"))
    full = sums.join(totals, ["_part", leaf, "feature"]).join(whole, [leaf, "feature"]).withColumn("next", F.coalesce("next", "after")).filter("next is not null")
    m, l = F.col("m") + F.col("m0"), F.col("l") + F.col("l0")  # noqa: E741
    return full.select(leaf, "feature", ((F.col(x) + F.col("next")) / 2).alias("s"), gain(l, m, F.col("l_all"), F.col("m_all")).alias("gain"), m.alias("m"), l.alias("l"), "m_all", "l_all")


def brute_force(rows: DataFrame, x: str = "x", r: str = "r") -> DataFrame:
    """(s, cost): squared errors of both sides summed at every candidate, all candidates against all rows.
    An oracle for small sets only: it takes their product."""
    values = rows.select(F.col(x).alias("v")).distinct()
    cand = values.select(((F.col("v") + F.lead("v").over(Window.orderBy("v"))) / 2).alias("s")).filter("s is not null")
    paired = cand.crossJoin(rows.select(F.col(x).alias("x"), F.col(r).alias("r"))).withColumn("left", F.col("x") < F.col("s"))
    side = paired.groupBy("s", "left").agg(F.var_pop("r").alias("v"), F.count("*").alias("n"))
    return side.groupBy("s").agg(F.sum(F.col("v") * F.col("n")).alias("cost"))
