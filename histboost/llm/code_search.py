"""Approximate nearest neighbours by inner product from randomly rotated one-bit codes.

A vector is stored as the signs of its rotated offset from the centroid (packed bits) plus two
correction scalars: the offset's norm and the cosine between the offset and its code.  The code gives
an unbiased estimate of a query's product with the offset, to which the query's own product with the
centroid is added; the cosine bounds the error.  A block's scan keeps for each query the vectors whose
upper bound reaches the k-th best exact score of the block's best-looking ones, and scores just these
in double precision.

Every row is indexed and every query meets every block of codes: a stated query set against all rows.
Blocks and query groups are dealt by hashed row numbers, so no task holds more than a block and a group,
whatever the data.  A row travels once per query group and a query once per block, in the column's own
precision; nearly every row of a block is among the candidates of some query of a group, so fetching the
chosen vectors afterwards would move as much.  Groups are therefore as large as a task can hold.
"""

from __future__ import annotations

import functools
import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ._support import column_of, materialise
from .near_vectors import finite_vectors, precision

BASE_TYPE = "vec_id long, dim int, vector binary"
CODE_TYPE = "vec_id long, dim int, code binary, norm double, cosine float, vector binary, row long"


@functools.lru_cache(16)
def _turn(dim: int, seed: int) -> np.ndarray:
    q, r = np.linalg.qr(np.random.default_rng([seed, dim]).standard_normal((dim, dim)))
    return (q * np.sign(np.diag(r))).astype(np.float32)


def encode(x: np.ndarray, centroid: np.ndarray, seed: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(packed signs, norm of the offset, cosine to its code) per row, and the centroid they are taken from."""
    with np.errstate(all="ignore"):  # parts too large for squares: an infinite norm, and then an infinite bound
        away = x - centroid
        norm = np.sqrt((away * away).sum(axis=1))
        turned = (away / np.where(norm > 0, norm, 1.0)[:, None]).astype(np.float32) @ _turn(x.shape[1], seed).T
        cosine = np.abs(turned).sum(axis=1) / math.sqrt(x.shape[1])
        return np.packbits(turned > 0, axis=1), norm, np.maximum(cosine, 1e-6), centroid


def estimate(code: np.ndarray, norm: np.ndarray, cosine: np.ndarray, centroid: np.ndarray, queries: np.ndarray, seed: int, epsilon: float) -> tuple[np.ndarray, np.ndarray]:
    """Estimated products (queries x codes), and the half width of their error bound for queries of norm one.

    <x, q> = <x - c, q> + <c, q>: the code stands for the first product, the second is the query's alone."""
    dim = queries.shape[1]
    sign = np.unpackbits(code, axis=1, count=dim).astype(np.float32) * 2 - 1
    turned = queries.astype(np.float32) @ _turn(dim, seed).T
    with np.errstate(all="ignore"):
        scale = (norm / (cosine * math.sqrt(dim))).astype(np.float32)
        half = norm * np.sqrt(np.maximum(0.0, 1 / cosine**2 - 1)) * epsilon / math.sqrt(max(1, dim - 1))
        return (turned @ sign.T) * scale[None, :] + (queries @ centroid).astype(np.float32)[:, None], half.astype(np.float32)


def _vectors(id_col: str, vec_col: str, kind: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ok, found = finite_vectors(column_of(batch, vec_col))
            ids = column_of(batch, id_col).cast(pa.int64()).filter(pa.array(ok))
            yield pa.RecordBatch.from_arrays([ids, pa.array([len(x) for x in found], pa.int32()), pa.array([x.astype(kind).tobytes() for x in found], pa.binary())], names=["vec_id", "dim", "vector"])

    return run


def _sums(kind: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[int, np.ndarray] = {}
        rows: dict[int, int] = {}
        for batch in batches:
            dims = column_of(batch, "dim").to_numpy()
            for dim in np.unique(dims):
                some = column_of(batch, "vector").filter(pa.array(dims == dim)).to_pylist()
                with np.errstate(over="ignore"):
                    total[dim] = total.get(dim, 0) + np.frombuffer(b"".join(some), kind).reshape(-1, dim).astype(np.float64).sum(axis=0)
                rows[dim] = rows.get(dim, 0) + len(some)
        for dim, x in total.items():
            yield pa.RecordBatch.from_arrays([pa.array(np.full(dim, dim), pa.int32()), pa.array(np.arange(dim), pa.int32()), pa.array(x), pa.array(np.full(dim, rows[dim]), pa.int64())], names=["dim", "part", "total", "rows"])

    return run


def _codes(centroids: dict[int, np.ndarray], seed: int, kind: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            dims = column_of(batch, "dim").to_numpy()
            for dim in np.unique(dims):
                rows = batch.take(pa.array(np.nonzero(dims == dim)[0]))
                x = np.frombuffer(b"".join(column_of(rows, "vector").to_pylist()), kind).reshape(-1, dim).astype(np.float64)
                code, norm, cosine, _ = encode(x, centroids[int(dim)], seed)
                yield pa.RecordBatch.from_arrays(
                    [column_of(rows, "vec_id"), column_of(rows, "dim"), pa.array([c.tobytes() for c in code], pa.binary()), pa.array(norm), pa.array(cosine, pa.float32()), column_of(rows, "vector"), column_of(rows, "row")],
                    names=["vec_id", "dim", "code", "norm", "cosine", "vector", "row"],
                )

    return run


def _scan(k: int, centroids: dict[int, np.ndarray], seed: int, epsilon: float, kind: str, queries_at_once: int = 256):
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        ask, have = pdf[pdf["is_query"]], pdf[~pdf["is_query"]].sort_values("vec_id", kind="stable")
        out: list[pd.DataFrame] = []
        if len(ask) and len(have):
            dim = int(pdf["dim"].iloc[0])
            q, x = (np.frombuffer(b"".join(rows["vector"]), kind).reshape(-1, dim).astype(np.float64) for rows in (ask, have))
            code = np.frombuffer(b"".join(have["code"]), np.uint8).reshape(len(have), -1)
            norm, cosine = (have[c].to_numpy(np.float64) for c in ("norm", "cosine"))
            ids, asked = have["vec_id"].to_numpy(), ask["vec_id"].to_numpy()
            largest = np.abs(q).max(axis=1)
            unit = q / largest[:, None]
            length = np.sqrt((unit * unit).sum(axis=1))
            unit /= length[:, None]
            with np.errstate(over="ignore"):
                length *= largest
            for lo in range(0, len(q), queries_at_once):
                some = slice(lo, lo + queries_at_once)
                guess, half = estimate(code, norm, cosine, centroids[dim], unit[some], seed, epsilon)
                with np.errstate(all="ignore"):
                    for row, y, own, size in zip(guess, q[some], asked[some], length[some]):
                        other = ids != own
                        row[~other] = -np.inf
                        probe = min(len(row), 3 * k)
                        lead = np.argpartition(-row, probe - 1)[:probe]
                        lead = lead[other[lead]]
                        scores = np.einsum("ij,j->i", x[lead], y)
                        bar = np.sort(scores)[-k] / size if len(scores) >= k else -np.inf
                        pick = np.union1d(np.nonzero(~(row + half < bar) & other)[0], lead)
                        if len(pick):
                            scores = np.einsum("ij,j->i", x[pick], y)
                            best = np.lexsort((ids[pick], -scores))[:k]
                            out.append(pd.DataFrame({"query_id": own, "vec_id": ids[pick][best], "score": scores[best], "scored": len(pick)}))
        return pd.concat(out) if out else pd.DataFrame({"query_id": pd.Series(dtype="int64"), "vec_id": pd.Series(dtype="int64"), "score": pd.Series(dtype="float64"), "scored": pd.Series(dtype="int64")})

    return run


def code_search(
    df: DataFrame, queries: Column, id_col: str = "vec_id", vec_col: str = "embedding", k: int = 20,
    epsilon: float = 1.9, block_rows: int = 32_768, query_rows: int = 65_536, seed: int = 7,
) -> DataFrame:
    """The ``k`` nearest rows found for each id that fulfils ``queries``: query_id, rank, vec_id, score, scored.

    ``scored`` counts the block's rows whose exact product was taken.  Rows with the query's own id are
    no candidates; rows with a null id or an unusable vector (null, zero, null or non-finite parts) take
    no part; vectors meet only vectors of their length.  Ties go to the smaller id; a repeated row is a
    candidate as often as it is there, but a repeated query is asked once, and an id with several vectors
    asks with the shortest of them (in parts), of these with the first in byte order.  An empty table, or
    one without queries, gives no rows.  Products beyond the range of doubles are infinite.  ``epsilon`` is
    the width of the error bound: 1.9 misses a true neighbour about once in forty, and higher values scan
    more and miss less.
    """
    spark = df.sparkSession
    kind = precision(df, vec_col)
    base = materialise(df.filter(F.col(id_col).isNotNull()).select(id_col, vec_col).mapInArrow(_vectors(id_col, vec_col, kind), BASE_TYPE).withColumn("row", F.monotonically_increasing_id()), "search-vectors")
    parts = base.select("dim", "vector").mapInArrow(_sums(kind), "dim int, part int, total double, rows long").groupBy("dim", "part").agg((F.sum("total") / F.sum("rows")).alias("mean"), F.sum("rows").alias("n"))
    means = sorted(parts.collect())  # one number per coordinate
    if not means:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double, scored long")
    centroids = {d: np.array([r["mean"] for r in means if r["dim"] == d]) for d in {r["dim"] for r in means}}
    asked = base.filter(queries).groupBy("vec_id").agg(F.min(F.struct("dim", "vector", "row")).alias("q")).select("vec_id", "q.*")
    groups = max(1, math.ceil(asked.count() / query_rows))
    # Blocks: as few as their size allows, but work for every core.
    most, cores = max(r["n"] for r in means), 2 * spark.sparkContext.defaultParallelism
    blocks = max(1, math.ceil(most / block_rows), min(math.ceil(cores / groups), math.ceil(most / 2_048)))
    index = base.mapInArrow(_codes(centroids, seed, kind), CODE_TYPE)
    asked = asked.select("vec_id", "dim", *(F.lit(None).cast(t).alias(c) for c, t in (("code", "binary"), ("norm", "double"), ("cosine", "float"))), "vector", "row")
    spread = lambda n, salt: F.pmod(F.xxhash64("row", F.lit(salt)), F.lit(n)).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    rows = index.select("*", F.lit(False).alias("is_query"), spread(blocks, 1).alias("block")).withColumn("group", every(groups)).unionByName(
        asked.select("*", F.lit(True).alias("is_query"), spread(groups, 2).alias("group")).withColumn("block", every(blocks))
    )
    near = rows.drop("row").groupBy("dim", "block", "group").applyInPandas(_scan(k, centroids, seed, epsilon, kind), "query_id long, vec_id long, score double, scored long")
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return near.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score", "scored")
