"""The boosting loop, the ensemble, and evaluation after every tree."""

from __future__ import annotations

import json
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import metrics
from ..functions.losses import SquaredLoss, ordinal_targets
from ..sources.datasets import feature_columns
from .grow import HistogramGrower, State, matrix
from .tree import NODE_SCHEMA, Tree, node_table


@dataclass
class BoostModel:
    """step times the sum of trees.  Saved as the node table plus a row of settings."""

    trees: list[Tree] = field(default_factory=list)
    step: float = 0.1
    fill: float | None = 0.0

    def _kernel(self, features: list[str], cuts: list[int] | None):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for frame in batches:
                x = matrix(frame, features, self.fill)
                h, stages = np.zeros(len(x)), []
                for k, t in enumerate(self.trees):
                    h = h + self.step * t.predict(x)
                    if cuts and k + 1 in cuts:
                        stages.append(h)
                scores = pa.array(np.column_stack(stages).tolist() if stages else [[]] * len(x), pa.list_(pa.float64())) if cuts else pa.array(h)
                keep = [n for n in frame.schema.names if n not in features]
                yield pa.RecordBatch.from_arrays([*(frame.column(frame.schema.names.index(n)) for n in keep), scores], names=[*keep, "score"])

        return run

    def predict(self, df: DataFrame, keep: list[str] | None = None) -> DataFrame:
        """Adds ``score``: a small ensemble as one expression in Catalyst, a large one in a vectorised kernel.
        Only features that the trees use are read."""
        keep = keep or ["row_id", "query_id", "label"]
        if sum(len(t.feature) for t in self.trees) <= 200:
            named = df.fillna(self.fill, feature_columns(df)) if self.fill is not None else df
            total = F.lit(0.0)
            for t in self.trees:
                total = total + F.lit(self.step) * t.value_column()
            return named.select(*keep, total.alias("score"))
        return self._scored(df, keep, None, "double")

    def _scored(self, df: DataFrame, keep: list[str], cuts: list[int] | None, kind: str) -> DataFrame:
        features = feature_columns(df)
        schema = ", ".join(f"{c} {df.schema[c].dataType.simpleString()}" for c in keep)
        return df.select(*keep, *features).mapInArrow(self._kernel(features, cuts), f"{schema}, score {kind}")

    def rank(self, df: DataFrame, k: int | None = None) -> DataFrame:
        scored = self.predict(df)
        return metrics.ranked(scored) if k is None else metrics.top_k(scored, k)

    def staged(self, df: DataFrame, every: int = 10) -> DataFrame:
        """(row_id, query_id, label, iter, score): scores after each ``every``-th tree, in one pass."""
        cuts = sorted({*range(every, len(self.trees) + 1, every), len(self.trees)} - {0})
        scored = self._scored(df, ["row_id", "query_id", "label"], cuts, "array<double>")
        return scored.select("row_id", "query_id", "label", F.posexplode("score").alias("at", "score")).withColumn("iter", F.element_at(F.array(*map(F.lit, cuts)), F.col("at") + 1)).drop("at")

    def nodes(self, spark: SparkSession) -> DataFrame:
        return node_table(spark, self.trees)

    def save(self, spark: SparkSession, path: str) -> None:
        self.nodes(spark).coalesce(1).write.mode("overwrite").parquet(f"{path}/nodes")
        spark.createDataFrame([(self.step, self.fill, len(self.trees))], "step double, fill double, trees int").coalesce(1).write.mode("overwrite").parquet(f"{path}/settings")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> BoostModel:
        settings = spark.read.parquet(f"{path}/settings").first()
        rows = spark.read.parquet(f"{path}/nodes").collect()  # a model's nodes: bounded by trees and depth
        trees = [Tree.of_rows([r for r in rows if r["tree"] == k]) for k in range(settings["trees"])]
        return cls(trees, settings["step"], settings["fill"])

    def to_json(self) -> str:
        names = [f.split()[0] for f in NODE_SCHEMA.split(", ")]
        return json.dumps({"step": self.step, "fill": self.fill, "nodes": [dict(zip(names, row)) for k, t in enumerate(self.trees) for row in t.rows(k)]})


def fit(train: DataFrame, *, loss=None, n_trees: int = 10, step: float = 0.1, grower=None, checkpoint_every: int = 10, patience: int | None = None, valid: DataFrame | None = None) -> BoostModel:  # noqa: ANN001
    """Boosting: each tree fits the negative gradient of the cost at the scores so far.

    Features never change and lie stored in workers' order; of the state only ``h`` does.  With squared
    loss and a histogram grower the responses are taken inside the summarising pass, so rows are never
    shuffled after the first layout; other costs shuffle narrow rows by query for their gradient.  Every
    ``checkpoint_every`` trees the scores are written with the rows, in between the last trees are
    re-evaluated.  With ``patience`` growth ends when the validation error has not improved for as many
    checkpoints.  Without ``query_id`` all rows are documents of one query.
    """
    loss, grower = loss or SquaredLoss(), grower or HistogramGrower()
    features, fill = feature_columns(train), getattr(grower, "fill", 0.0)
    rows = train.withColumns({c: F.lit(0) for c in ("query_id", "worker_id") if c not in train.columns}).select("row_id", "query_id", "worker_id", "label", *features)
    rows = rows.fillna(fill, features) if fill is not None else rows
    now = grower.prepare(rows.withColumn("h", F.lit(0.0)))
    model, state, best, stale = BoostModel([], step, fill), State((), step), float("inf"), 0
    for k in range(n_trees):
        tree = grower.grow(now, state, k) if loss.inline else grower.grow(grower.with_responses(now, state, loss), State((), step), k)
        model.trees.append(tree)
        state = State((*state.trees, tree), step)
        if (k + 1) % checkpoint_every == 0 and k + 1 < n_trees:
            now, state = grower.advanced(now, state), State((), step)
            if patience and valid is not None:
                error = metrics.squared_loss(model.predict(valid)).first()["rmse"]
                best, stale = (error, 0) if error < best else (best, stale + 1)
                if stale >= patience:
                    break
    return model


def staged_eval(model: BoostModel, df: DataFrame, every: int = 10, k: int = 10, config: str = "", split: str = "") -> DataFrame:
    """(config, split, iter, err, ndcg, rmse): the curve of the metrics over the trees, in one evaluation."""
    rows = model.staged(df, every).withColumn("query_id", F.struct("iter", "query_id"))
    err = metrics.err_by_query(rows).groupBy("query_id.iter").agg(F.avg("err").alias("err"))
    ndcg = metrics.ndcg_by_query(rows, k=k).groupBy("query_id.iter").agg(F.avg("ndcg").alias("ndcg"))
    d = F.col("score") - F.col("label")
    rmse = rows.groupBy("iter").agg(F.sqrt(F.avg(d * d)).alias("rmse"))
    return err.join(ndcg, "iter").join(rmse, "iter").select(F.lit(config).alias("config"), F.lit(split).alias("split"), "iter", "err", "ndcg", "rmse")


@dataclass
class OrdinalModel:
    """A graded task as binary ones: an ensemble per 'grade at least c', the score is the sum of their chances."""

    models: list[BoostModel]

    def predict(self, df: DataFrame) -> DataFrame:
        scored = None
        for k, m in enumerate(self.models):
            one = m.predict(df).withColumnRenamed("score", f"s_{k}")
            scored = one if scored is None else scored.join(one.select("row_id", f"s_{k}"), "row_id")
        return scored.select("row_id", "query_id", "label", sum((F.greatest(F.lit(0.0), F.least(F.lit(1.0), F.col(f"s_{k}"))) for k in range(len(self.models))), F.lit(0.0)).alias("score"))


def fit_ordinal(train: DataFrame, grades: int = 4, **settings) -> OrdinalModel:  # noqa: ANN003
    return OrdinalModel([fit(ordinal_targets(train, c), **settings) for c in range(1, grades + 1)])
