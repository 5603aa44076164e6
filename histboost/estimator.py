"""The boosted ranker behind the library's Estimator interface."""

from __future__ import annotations

from pyspark.ml import Estimator, Model
from pyspark.ml.param import Param, Params, TypeConverters
from pyspark.sql import DataFrame

from .functions import losses
from .operators.boost import BoostModel, fit
from .operators.grow import ExactGrower, HistogramGrower

LOSSES = {"squared": losses.SquaredLoss, "pairwise": losses.PairwiseHinge, "listwise": losses.ListwiseSoftmax}


class _Settings(Params):
    maxDepth = Param(Params._dummy(), "maxDepth", "layers of splits", TypeConverters.toInt)
    maxIter = Param(Params._dummy(), "maxIter", "trees", TypeConverters.toInt)
    stepSize = Param(Params._dummy(), "stepSize", "step of each tree", TypeConverters.toFloat)
    maxBins = Param(Params._dummy(), "maxBins", "bins of a histogram; 0 for exact splits", TypeConverters.toInt)
    workers = Param(Params._dummy(), "workers", "parts that are summarised apart", TypeConverters.toInt)
    loss = Param(Params._dummy(), "loss", "squared, pairwise or listwise", TypeConverters.toString)


class HistBoostRegressor(Estimator, _Settings):
    """Fits on (row_id, query_id, label, worker_id, f_0 ..)."""

    def __init__(self, **settings):  # noqa: ANN003
        super().__init__()
        self._setDefault(maxDepth=4, maxIter=10, stepSize=0.1, maxBins=50, workers=4, loss="squared")
        self._set(**settings)

    def _fit(self, df: DataFrame) -> HistBoostModel:
        get = lambda p: self.getOrDefault(p)
        grower = HistogramGrower(get(self.maxDepth), get(self.maxBins), workers=get(self.workers)) if get(self.maxBins) else ExactGrower(get(self.maxDepth))
        return HistBoostModel(fit(df, loss=LOSSES[get(self.loss)](), n_trees=get(self.maxIter), step=get(self.stepSize), grower=grower))


class HistBoostModel(Model):
    """Adds ``score``; lazy."""

    def __init__(self, model: BoostModel | None = None):
        super().__init__()
        self.model = model or BoostModel()

    def _transform(self, df: DataFrame) -> DataFrame:
        return self.model.predict(df, [c for c in df.columns if not c.startswith("f_")])
