"""SQL surface: functions, aggregates and table functions over histograms."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .functions.histogram import Histogram
from .functions.interp import cum_at, uniform_thresholds


_DOUBLE = T.DoubleType()
_HISTOGRAM = T.ArrayType(T.StructType([T.StructField(c, _DOUBLE) for c in "pmr"]))
_CUM = T.StructType([T.StructField(c, _DOUBLE) for c in "ml"])


def _columns(**types: T.DataType) -> T.StructType:
    return T.StructType([T.StructField(k, v) for k, v in types.items()])


def _arrays(h) -> tuple[np.ndarray, np.ndarray, np.ndarray]:  # noqa: ANN001
    get = lambda b, c: b[c] if isinstance(b, dict) else getattr(b, c)
    return tuple(np.array([get(b, c) for b in h], float) for c in "pmr")  # type: ignore[return-value]


def _dicts(h: Histogram) -> list[dict]:
    return [{"p": p, "m": m, "r": r} for p, m, r in h.triples()]


@F.pandas_udf(_CUM)
def hist_cum(h: pd.Series, s: pd.Series) -> pd.DataFrame:
    """Counts and response sums left of ``s``."""
    out = [[float(v[0]) for v in cum_at(*_arrays(x), np.array([t]))] if x is not None and len(x) else [None, None] for x, t in zip(h, s)]
    return pd.DataFrame(out, columns=["m", "l"])


@F.pandas_udf(T.ArrayType(_DOUBLE))
def hist_uniform(h: pd.Series, k: pd.Series) -> pd.Series:
    """Thresholds of equal mass."""
    return pd.Series([uniform_thresholds(*_arrays(x)[:2], int(n)).tolist() if x is not None and len(x) else [] for x, n in zip(h, k)])


@F.pandas_udf(_HISTOGRAM)
def hist_merge2(a: pd.Series, b: pd.Series, bins: pd.Series) -> pd.Series:
    """The second histogram's bins inserted into the first one."""
    return pd.Series([_dicts(Histogram(int(n), zip(*_arrays(x))).absorb(Histogram(10**9, zip(*_arrays(y))))) for x, y, n in zip(a, b, bins)])


def _build(x: pd.Series, r: pd.Series, bins: pd.Series) -> list:
    """A histogram of a group's values, in ascending order of (x, r).  A group is one task's; at scale build per
    part and merge."""
    frame = pd.DataFrame({"x": x, "r": r}).dropna().sort_values(["x", "r"], kind="stable")
    return _dicts(Histogram(int(bins.iloc[0]), ((a, 1.0, b) for a, b in zip(frame["x"], frame["r"]))))


@F.udtf(returnType=_columns(bin=T.IntegerType(), p=_DOUBLE, m=_DOUBLE, r=_DOUBLE))
class HistBins:
    """A histogram as rows."""

    def eval(self, h) -> Iterator[tuple]:  # noqa: ANN001
        for k, (p, m, r) in enumerate(zip(*_arrays(h or []))):
            yield k, float(p), float(m), float(r)


@F.udtf(returnType=_columns(j=T.IntegerType(), s=_DOUBLE, m=_DOUBLE, l=_DOUBLE))
class CandidateSplits:
    """A histogram's thresholds of equal mass, with what lies left of them."""

    def eval(self, h, k: int) -> Iterator[tuple]:  # noqa: ANN001
        p, m, r = _arrays(h or [])
        s = uniform_thresholds(p, m, k) if len(p) else np.zeros(0)
        for j, (t, c, v) in enumerate(zip(s, *cum_at(p, m, r, s) if len(s) else ([], []))):
            yield j + 1, float(t), float(c), float(v)


@F.udtf(returnType=_columns(tree=T.IntegerType(), node=T.IntegerType(), depth=T.IntegerType(), feature=T.IntegerType(), threshold=_DOUBLE, value=_DOUBLE, is_leaf=T.BooleanType()))
class TreeNodes:
    """The nodes of a model in JSON form."""

    def eval(self, model: str) -> Iterator[tuple]:
        import json

        for n in json.loads(model)["nodes"]:
            yield tuple(n[c] for c in ("tree", "node", "depth", "feature", "threshold", "value", "is_leaf"))


#: SQL functions, which Catalyst inlines.
SQL_FUNCTIONS = {
    "split_gain": "(l DOUBLE, m DOUBLE, l_all DOUBLE, m_all DOUBLE) RETURNS DOUBLE RETURN l * l / m + (l_all - l) * (l_all - l) / (m_all - m) - l_all * l_all / m_all",
    "dcg_gain": "(g INT) RETURNS DOUBLE RETURN power(2.0D, g) - 1",
    "err_stop": "(g INT) RETURNS DOUBLE RETURN (power(2.0D, g) - 1) / 16",
}


def register(spark: SparkSession) -> None:
    """Makes all of the above callable from SQL in this session."""
    for name, body in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}{body}")
    for name, f in (("hist_cum", hist_cum), ("hist_uniform", hist_uniform), ("hist_merge2", hist_merge2), ("hist_build", hist_build_agg())):
        spark.udf.register(name, f)
    for name, f in (("hist_bins", HistBins), ("candidate_splits", CandidateSplits), ("tree_nodes", TreeNodes)):
        spark.udtf.register(name, f)


def hist_build_agg():  # noqa: ANN201
    """``hist_build`` as a grouped-aggregate function: (x, r, bins) -> array of bins."""
    from pyspark.sql.pandas.functions import PandasUDFType

    return F.pandas_udf(_build, _HISTOGRAM, PandasUDFType.GROUPED_AGG)
