"""What the main method is compared with."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import metrics
from ..sources.datasets import feature_columns
from .boost import BoostModel
from .grow import grow_locally
from .tree import NODE_SCHEMA, Tree


def bagged_boosting(train: DataFrame, parts: int, n_trees: int, depth: int, step: float = 0.1) -> list[BoostModel]:
    """Parallel boosting that is indifferent to the weak learner: a model per part in its own task; the
    ensemble's score is their mean.  A part must fit one task: choose ``parts`` by size."""
    features = feature_columns(train)

    def boost(pdf: pd.DataFrame) -> pd.DataFrame:
        x, y = pdf[features].fillna(0.0).to_numpy(float), pdf["label"].to_numpy(float)
        h, rows = y * 0, []
        for k in range(n_trees):
            t = grow_locally(x, y - h, depth)
            h = h + step * t.predict(x)
            rows += [(int(pdf["part"].iloc[0]) * n_trees + k, *r[1:]) for r in t.rows()]
        return pd.DataFrame(rows, columns=[c.split()[0] for c in NODE_SCHEMA.split(", ")]).astype({"feature": "Int32"})

    dealt = train.select("label", *features, F.pmod("row_id", F.lit(parts)).cast("int").alias("part"))
    rows = dealt.groupBy("part").applyInPandas(boost, NODE_SCHEMA).collect()  # parts * trees * nodes: the models
    by_tree: dict[int, list] = {}
    for r in rows:
        by_tree.setdefault(r["tree"], []).append(r)
    return [BoostModel([Tree.of_rows(by_tree[p * n_trees + k]) for k in range(n_trees)], step) for p in range(parts) if p * n_trees in by_tree]


def mean_score(models: list[BoostModel], df: DataFrame) -> DataFrame:
    """All trees of all parts as one ensemble with a smaller step."""
    return BoostModel([t for m in models for t in m.trees], models[0].step / len(models), models[0].fill).predict(df)


def trivial(df: DataFrame) -> DataFrame:
    """(ranker, err, ndcg) of rankers that learn nothing or next to nothing: constant, pseudo-random, ideal, and the
    single feature that correlates most with the grade."""
    features = feature_columns(df)
    corr = df.agg(*(F.corr("label", c).alias(c) for c in features)).first()
    best = max(features, key=lambda c: abs(corr[c] or 0.0))
    scores = {"constant": F.lit(0.0), "random": F.xxhash64("row_id").cast("double"), "ideal": F.col("label").cast("double"), "one_feature": F.col(best) * (1.0 if (corr[best] or 0) > 0 else -1.0)}
    out = None
    for name, score in scores.items():
        one = metrics.ranking_quality(df.select("row_id", "query_id", "label", score.alias("score"))).withColumn("ranker", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out.select("ranker", "err", "ndcg")


def spark_ml_gbt(train: DataFrame, test: DataFrame, n_trees: int = 5, depth: int = 3, step: float = 0.1) -> DataFrame:
    """Second opinion: the library's own boosted trees, scored like ours."""
    from pyspark.ml.feature import VectorAssembler
    from pyspark.ml.regression import GBTRegressor

    features = feature_columns(train)
    assemble = VectorAssembler(inputCols=features, outputCol="features", handleInvalid="keep")
    prepared = lambda d: assemble.transform(d.fillna(0.0, features)).select("row_id", "query_id", F.col("label").cast("double").alias("label"), "features")
    model = GBTRegressor(maxIter=n_trees, maxDepth=depth, stepSize=step, seed=1).fit(prepared(train))
    return model.transform(prepared(test)).select("row_id", "query_id", F.col("label").cast("int").alias("label"), F.col("prediction").alias("score"))
