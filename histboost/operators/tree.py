"""Layered regression trees: nodes, routing of rows, leaf values.

Nodes are numbered like a heap: the children of v are 2v + 1 (x < threshold) and 2v + 2.  A tree is
small, so it travels to the rows: as a nested expression for Catalyst, as arrays for the kernels.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

NODE_SCHEMA = "tree int, node int, depth int, feature int, threshold double, value double, gain double, m double, is_leaf boolean"


@dataclass
class Tree:
    feature: dict[int, int] = field(default_factory=dict)
    threshold: dict[int, float] = field(default_factory=dict)
    gain: dict[int, float] = field(default_factory=dict)
    value: dict[int, float] = field(default_factory=dict)
    size: dict[int, float] = field(default_factory=dict)
    missing: str = "right"

    def split(self, node: int, feature: int, threshold: float, gain: float) -> None:
        self.feature[node], self.threshold[node], self.gain[node] = feature, threshold, gain

    def leaves(self) -> list[int]:
        open_, out = [0], []
        while open_:
            v = open_.pop()
            if v in self.feature:
                open_ += [2 * v + 2, 2 * v + 1]
            else:
                out.append(v)
        return out

    def depth(self) -> int:
        return max((v + 1).bit_length() - 1 for v in self.leaves())

    def arrays(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(feature or -1, threshold, value) by node number."""
        n = max(self.leaves()) + 1
        f, t, v = np.full(n, -1), np.zeros(n), np.zeros(n)
        for k in self.feature:
            f[k], t[k] = self.feature[k], self.threshold[k]
        for k, x in self.value.items():
            v[k] = x
        return f, t, v

    def route(self, x: np.ndarray) -> np.ndarray:
        """Leaf of each row of the matrix; a missing value fulfils no ``x < s`` and goes right unless told otherwise."""
        f, t, _ = self.arrays()
        at = np.zeros(len(x), np.int64)
        while len(live := np.nonzero(f[at] >= 0)[0]):
            now = at[live]
            values = x[live, f[now]]
            left = values < t[now]
            if self.missing == "left":
                left |= np.isnan(values)
            at[live] = 2 * now + np.where(left, 1, 2)
        return at

    def predict(self, x: np.ndarray) -> np.ndarray:
        return self.arrays()[2][self.route(x)]

    def route_columns(self, column, n: int) -> np.ndarray:  # noqa: ANN001
        """``route`` of ``n`` rows given as columns: ``column(f)`` are the values of feature f."""
        at = np.zeros(n, np.int64)
        open_: list[tuple[int, np.ndarray | None]] = [(0, None)]
        while open_:
            v, rows = open_.pop()
            if v not in self.feature:
                at[slice(None) if rows is None else rows] = v
                continue
            x = column(self.feature[v])
            x = x if rows is None else x[rows]
            left = x < self.threshold[v]
            if self.missing == "left":
                left |= np.isnan(x)
            for child, side in ((2 * v + 1, left), (2 * v + 2, ~left)):
                open_.append((child, np.nonzero(side)[0] if rows is None else rows[side]))
        return at

    def used(self) -> set[int]:
        return set(self.feature.values())

    def _nested(self, node: int, at_leaf) -> Column:  # noqa: ANN001
        if node not in self.feature:
            return at_leaf(node)
        x = F.col(f"f_{self.feature[node]}")
        left = F.coalesce(x < F.lit(self.threshold[node]), F.lit(self.missing == "left"))
        return F.when(left, self._nested(2 * node + 1, at_leaf)).otherwise(self._nested(2 * node + 2, at_leaf))

    def leaf_column(self) -> Column:
        return self._nested(0, lambda v: F.lit(v))

    def value_column(self) -> Column:
        return self._nested(0, lambda v: F.lit(float(self.value.get(v, 0.0))))

    def rows(self, number: int = 0) -> list[tuple]:
        out = []
        for v in sorted({*self.feature, *self.leaves()}):
            inner = v in self.feature
            out.append((number, v, (v + 1).bit_length() - 1, self.feature.get(v), self.threshold.get(v), None if inner else self.value.get(v, 0.0), self.gain.get(v), self.size.get(v), not inner))
        return out

    @classmethod
    def of_rows(cls, rows: list) -> Tree:
        t = cls()
        for r in rows:
            if r["is_leaf"]:
                t.value[r["node"]] = r["value"]
            else:
                t.split(r["node"], r["feature"], r["threshold"], r["gain"])
            t.size[r["node"]] = r["m"]
        return t


def routed(df: DataFrame, tree: Tree, name: str = "leaf") -> DataFrame:
    return df.withColumn(name, tree.leaf_column())


def routed_by_table(df: DataFrame, layer: DataFrame, features: list[str]) -> DataFrame:
    """Routing one layer by a join, for layers too wide for an expression: ``layer`` has (leaf, feature, s)."""
    joined = df.join(layer.select("leaf", "feature", "s"), "leaf", "left")
    x = F.get(F.array(*features), F.col("feature"))
    child = 2 * F.col("leaf") + F.when(F.coalesce(x < F.col("s"), F.lit(False)), 1).otherwise(2)
    return joined.withColumn("leaf", F.when(F.col("feature").isNull(), F.col("leaf")).otherwise(child)).drop("feature", "s")


def leaf_values(df: DataFrame, leaf: str = "leaf", r: str = "r") -> DataFrame:
    """(leaf, value, m): the mean response of each leaf's rows."""
    return df.groupBy(leaf).agg(F.avg(r).alias("value"), F.count("*").alias("m"))


def node_table(spark: SparkSession, trees: list[Tree]) -> DataFrame:
    return spark.createDataFrame([row for k, t in enumerate(trees) for row in t.rows(k)], NODE_SCHEMA)
