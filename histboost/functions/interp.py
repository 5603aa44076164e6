"""Counts and response sums left of a threshold, and equal-mass thresholds, read off a histogram.

Half of a bin lies left of its centroid; between centroids the mass under the linear curve is taken.
With u the way from bin i to i + 1, the part of the gap's mass is u (v_i + v_s) / 2 where
v_s = v_i + u (v_{i+1} - v_i): the ratio of areas with the gap's whole area cancelled, so no division
by a response sum is left.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def cum_at(p: np.ndarray, m: np.ndarray, r: np.ndarray, s: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(counts, response sums) left of each s; nothing left of the first centroid, all right of the last."""
    p, m, r, s = (np.asarray(v, float) for v in (p, m, r, s))
    i = np.clip(np.searchsorted(p, s, side="right") - 1, 0, len(p) - 1)
    j = np.minimum(i + 1, len(p) - 1)
    width = np.where(j > i, p[j] - p[i], 1.0)
    u = np.clip((s - p[i]) / width, 0.0, 1.0)
    out = []
    for v in (m, r):
        base = np.cumsum(v)[i] - v[i] / 2
        inside = base + u * (2 * v[i] + u * (v[j] - v[i])) / 2
        out.append(np.where(s < p[0], 0.0, np.where(s > p[-1], v.sum(), np.where(j > i, inside, base))))
    return out[0], out[1]


def uniform_thresholds(p: np.ndarray, m: np.ndarray, k: int) -> np.ndarray:
    """k - 1 thresholds with equal mass between them: in the gap that holds a target, u solves
    (m_j - m_i) u^2 + 2 m_i u = 2 (target - mass up to the gap's first centroid)."""
    p, m = np.asarray(p, float), np.asarray(m, float)
    at = np.cumsum(m) - m / 2
    target = np.arange(1, k) * m.sum() / k
    found = np.searchsorted(at, target, side="right") - 1
    i = np.clip(found, 0, max(0, len(p) - 2))
    j = np.minimum(i + 1, len(p) - 1)
    d, a = 2 * (target - at[i]), m[j] - m[i]
    u = np.where(a == 0, d / (2 * m[i]), (-m[i] + np.sqrt(np.maximum(0.0, m[i] ** 2 + a * d))) / np.where(a == 0, 1.0, a))
    return np.where(found < 0, p[0], np.where(found >= len(p) - 1, p[-1], p[i] + u * (p[j] - p[i])))


def cum_at_centroids(bin_rows: DataFrame, keys: list[str]) -> DataFrame:
    """keys.., bin, p, m_left, l_left at every centroid: all bins before it and half of its own."""
    before = Window.partitionBy(*keys).orderBy("p").rowsBetween(Window.unboundedPreceding, -1)
    left = lambda v: F.coalesce(F.sum(v).over(before), F.lit(0.0)) + F.col(v) / 2
    return bin_rows.select(*keys, "bin", "p", left("m").alias("m_left"), left("r").alias("l_left"))


def with_neighbours(bin_rows: DataFrame, keys: list[str]) -> DataFrame:
    """Each bin beside the next one, with what lies left of its centroid and the totals."""
    order = Window.partitionBy(*keys).orderBy("p")
    before, every = order.rowsBetween(Window.unboundedPreceding, -1), Window.partitionBy(*keys)
    left = lambda v: F.coalesce(F.sum(v).over(before), F.lit(0.0)) + F.col(v) / 2
    return bin_rows.select(
        *keys, "bin", "p", "m", "r", F.lead("p").over(order).alias("p2"), F.lead("m").over(order).alias("m2"), F.lead("r").over(order).alias("r2"),
        left("m").alias("m_left"), left("r").alias("l_left"), F.sum("m").over(every).alias("m_all"), F.sum("r").over(every).alias("l_all"),
        F.min("p").over(every).alias("p_min"), F.max("p").over(every).alias("p_max"),
    )


def _inside(u: Column, one: str, two: str) -> Column:
    return u * (2 * F.col(one) + u * (F.col(two) - F.col(one))) / 2


def cum_at_thresholds(bin_rows: DataFrame, thresholds: DataFrame, keys: list[str]) -> DataFrame:
    """thresholds (keys.., s) with m_left, l_left and the totals, as a join to the gap that holds s."""
    gaps = with_neighbours(bin_rows, keys)
    holds = (F.col("s") >= F.col("p")) & (F.coalesce(F.col("s") < F.col("p2"), F.lit(True)))
    low = (F.col("s") < F.col("p_min")) & (F.col("p") == F.col("p_min"))
    u = (F.col("s") - F.col("p")) / (F.col("p2") - F.col("p"))
    value = lambda left, one, two, whole: F.when(low, 0.0).when(F.col("s") > F.col("p_max"), F.col(whole)).when(F.col("p2").isNull(), F.col(left)).otherwise(F.col(left) + _inside(u, one, two))
    return thresholds.join(gaps, keys).filter(holds | low).select(*keys, "s", value("m_left", "m", "m2", "m_all").alias("m_left"), value("l_left", "r", "r2", "l_all").alias("l_left"), "m_all", "l_all")


def uniform_threshold_rows(bin_rows: DataFrame, keys: list[str], k: int) -> DataFrame:
    """keys.., j, s for j = 1 .. k - 1, in Catalyst."""
    gaps = with_neighbours(bin_rows, keys)
    first = F.row_number().over(Window.partitionBy(*keys).orderBy("p")) == 1
    gaps = gaps.withColumn("m_next", F.col("m_left") + (F.col("m") + F.col("m2")) / 2).withColumn("first", first)
    targets = gaps.withColumn("j", F.explode(F.sequence(F.lit(1), F.lit(k - 1)))).withColumn("target", F.col("j") * F.col("m_all") / k)
    inside = (F.col("target") >= F.col("m_left")) & F.coalesce(F.col("target") < F.col("m_next"), F.lit(True))
    below = F.col("first") & (F.col("target") < F.col("m_left"))
    a, d = F.col("m2") - F.col("m"), 2 * (F.col("target") - F.col("m_left"))
    u = F.when(a == 0, d / (2 * F.col("m"))).otherwise((-F.col("m") + F.sqrt(F.greatest(F.lit(0.0), F.col("m") * F.col("m") + a * d))) / a)
    s = F.when(below | F.col("p2").isNull(), F.col("p")).otherwise(F.col("p") + u * (F.col("p2") - F.col("p")))
    return targets.filter(inside | below).select(*keys, "j", s.alias("s"))
