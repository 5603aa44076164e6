"""Connected components of a link table, wholly inside Spark.

Alternating star contraction: every round replaces a node's links by links to the smallest node of
its neighbourhood.  The number of rounds grows with the logarithm of the longest chain, each round is
two hash aggregations and two joins, and neither links nor labels ever reach the driver.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._support import materialise


def _fingerprint(edges: DataFrame) -> tuple[int, int]:
    row = edges.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("h")).first()
    return row["n"], row["h"]


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("w")).select("u", F.least("u", "w").alias("m"))
    return both.filter("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v")


def _small_star(edges: DataFrame) -> DataFrame:
    down = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    least = down.groupBy("u").agg(F.min("v").alias("m"))
    linked = down.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v")
    return linked.unionByName(least.withColumnRenamed("m", "v")).distinct()


def rough_components(edges: DataFrame, left: str, right: str, steps: int = 2) -> DataFrame:
    """(node, label) where equal labels mean one component, but not the other way round: the smallest label within
    ``steps`` links of a node.  A few shuffles, for callers that only want to skip what is joined already."""
    both = edges.select(F.col(left).alias("u"), F.col(right).alias("v")).unionByName(edges.select(F.col(right).alias("u"), F.col(left).alias("v")))
    label = both.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("node"), F.least("u", "m").alias("label"))
    for _ in range(steps - 1):
        near = both.join(label, both["v"] == label["node"]).groupBy("u").agg(F.min("label").alias("m"))
        label = near.select(F.col("u").alias("node"), F.least("u", "m").alias("label"))
    return label


def connected_components(edges: DataFrame, left: str, right: str, max_rounds: int = 60) -> DataFrame:
    """(node, label) for every node with a link to another one; label = smallest node it reaches.

    Self links and rows with a null end are ignored; repeated links do no harm; an empty table gives
    an empty table.
    """
    now = materialise(
        edges.select(F.greatest(left, right).alias("u"), F.least(left, right).alias("v")).filter("u <> v").distinct(), "links"
    )
    seen = _fingerprint(now)
    if not seen[0]:
        return now.select(F.col("u").alias("node"), F.col("v").alias("label"))
    for _ in range(max_rounds):
        now = materialise(_small_star(_large_star(now)), "links")
        print_ = _fingerprint(now)
        if print_ == seen:
            break
        seen = print_
    else:
        raise RuntimeError(f"no fixed point after {max_rounds} rounds")
    return now.select(F.col("u").alias("node"), F.col("v").alias("label")).unionByName(
        now.select(F.col("v").alias("node"), F.col("v").alias("label"))
    ).distinct()
