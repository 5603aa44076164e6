"""Near-duplicate embeddings: exact cosine links through a subspace pigeonhole join.

Unit vectors x, y with cosine >= t are within squared distance 2 - 2t.  After a random rotation the
coordinates are cut into low-dimensional blocks; if every block of a pair exceeded its share of that
distance (its share of the dimensions) the sum would exceed the whole.  So each link shows in at
least one block, and the union of the blocks' range joins holds every link; the union is then
verified on the original vectors in double precision.

How it runs: rotated coordinates are integers (fixed point), so block distances are exact whatever
order they are summed in.  A block's range join is a grid join on its first few coordinates: a row
lives in its own cell and visits the forward neighbour cells that its range reaches, so a pair meets
once per block.  A pair that meets in several blocks belongs to the first of them - any task can
tell - so links are counted where they are found and never listed: a task returns one row per vector
it linked, with the count and one spanning link.  For that a row takes its whole vector along, in the
column's own precision: pairs that only a later join could verify would have to be listed, all pairs of a
crowd among them.  Copies are folded to one row with a weight first.  Crowded cells are cut into chunks by
hash, and chunk pairs are the tasks.
"""

from __future__ import annotations

import functools
import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._support import column_of, materialise
from .components import connected_components

#: Fixed-point steps per unit, for the rotation's product and for the block distances.
FINE, COARSE = 1 << 20, 1 << 10


@functools.lru_cache(16)
def rotation(dim: int, seed: int) -> np.ndarray:
    """A random orthogonal matrix in fixed point; every process gets the same one."""
    q, r = np.linalg.qr(np.random.default_rng([seed, dim]).standard_normal((dim, dim)))
    return np.rint(q * np.sign(np.diag(r)) * FINE)


def unit_rows(x: np.ndarray) -> np.ndarray:
    return x / np.sqrt(np.add.reduce(x * x, axis=1))[:, None]


def rotated_steps(x: np.ndarray, seed: int) -> np.ndarray:
    """Rotated unit vectors in COARSE steps.  All sums are of integers below 2**53: exact, so equal everywhere."""
    whole = np.rint(unit_rows(x) * FINE) @ rotation(x.shape[1], seed)
    return np.rint(whole / (FINE * (FINE // COARSE)))


def block_plan(dim: int, block_dim: int, cosine: float) -> list[tuple[int, int, float]]:
    """(first, end, squared range in steps) of each block.  Rounding moves a difference by a step at most, which the range allows for."""
    n = max(1, round(dim / block_dim))
    edges = [round(k * dim / n) for k in range(n + 1)]
    whole = 2 - 2 * cosine
    return [(a, b, (math.sqrt(max(0.0, whole) * (b - a) / dim) * COARSE + 1.05 * math.sqrt(b - a) + 0.01) ** 2) for a, b in zip(edges, edges[1:])]


def finite_vectors(column: pa.Array) -> tuple[np.ndarray, list[np.ndarray]]:
    """Flags of the usable rows (not null, no null or non-finite part, not zero), and their vectors as doubles."""
    ok, out = np.zeros(len(column), bool), []
    for k, row in enumerate(column):
        if row.is_valid and len(row.values) and not row.values.null_count:
            x = row.values.to_numpy(zero_copy_only=False).astype(np.float64)
            if np.isfinite(x).all() and x.any():
                ok[k] = True
                out.append(x + 0.0)
    return ok, out


def measurable(x: np.ndarray) -> np.ndarray:
    """The vector, or where its squares leave the safe range of doubles the vector over its largest part: cosines stay."""
    with np.errstate(over="ignore", under="ignore"):
        square = np.add.reduce(x * x)
    return x if 1e-200 < square < 1e200 else x / np.abs(x).max()


def precision(df: DataFrame, vec_col: str) -> str:
    """How the column's numbers are stored without loss."""
    return "<f4" if df.schema[vec_col].dataType.simpleString() == "array<float>" else "<f8"


def _digest_rows(id_col: str, vec_col: str, kind: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ok, vectors = finite_vectors(column_of(batch, vec_col))
            raw = [measurable(x).astype(kind).tobytes() for x in vectors]
            found = iter(raw)
            data = [next(found) if k else None for k in ok]
            yield pa.RecordBatch.from_arrays(
                [column_of(batch, id_col).cast(pa.int64()), pa.array([x and hashlib.blake2b(x, digest_size=16).digest() for x in data], pa.binary()), pa.array(data, pa.binary())],
                names=["vec_id", "digest", "vector"],
            )

    return run


def _cells(block_dim: int, cosine: float, grid_dims: int, seed: int, kind: str):
    """Rows (block, cell, probe, sid, weight, vector): one home per block, and the neighbour cells in range."""

    def of(x: np.ndarray):
        steps = rotated_steps(x, seed)
        for k, (a, b, reach) in enumerate(block_plan(x.shape[1], block_dim, cosine)):
            g, width = min(grid_dims, b - a), math.ceil(math.sqrt(reach))
            part = steps[:, a : a + g]
            home = np.floor(part / width)
            low, high = part - home * width, (home + 1) * width - part
            for shift in np.ndindex(*[3] * g):
                move = np.array(shift) - 1
                first = move[np.nonzero(move)[0][:1]]
                if len(first) and first[0] < 0:
                    continue  # its opposite visits instead
                gap = np.where(move < 0, low, np.where(move > 0, high, 0.0))
                near = np.nonzero((gap * gap).sum(axis=1) <= reach)[0]
                if len(near):
                    code = np.zeros(len(near), np.int64)
                    for c in (home[near] + move).T.astype(np.int64):
                        code = code * 4099 + c + 2048
                    yield np.full(len(near), x.shape[1] * 1024 + k), code, np.full(len(near), bool(len(first))), near

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes = np.array([len(v) for v in column_of(batch, "vector").to_pylist()], np.int64)
            for size in np.unique(sizes):
                rows = batch.take(pa.array(np.nonzero(sizes == size)[0]))
                x = np.frombuffer(b"".join(column_of(rows, "vector").to_pylist()), kind).astype(np.float64).reshape(rows.num_rows, -1)
                for block, code, probe, at in of(x):
                    part = rows.take(pa.array(at))
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(block, pa.int32()), pa.array(code), pa.array(probe), *(column_of(part, c) for c in ("sid", "weight", "vector"))],
                        names=["block", "cell", "probe", "sid", "weight", "vector"],
                    )

    return run


class _Forest:
    """Smallest-member labels under batches of links between positions."""

    def __init__(self, n: int):
        self.label = np.arange(n)

    def join(self, i: np.ndarray, j: np.ndarray) -> None:
        while True:
            a, b = self.label[i], self.label[j]
            low = np.minimum(a, b)
            if np.array_equal(a, b):
                return
            np.minimum.at(self.label, a, low)
            np.minimum.at(self.label, b, low)
            while not np.array_equal(up := self.label[self.label], self.label):
                self.label = up


def _tile(block_dim: int, cosine: float, seed: int, kind: str, rows_at_once: int = 512, pairs_at_once: int = 65_536):
    """The pairs of one task: those of its left rows among themselves (diagonal tasks) or left with right rows."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        x = np.frombuffer(b"".join(pdf["vector"]), kind).astype(np.float64).reshape(len(pdf), -1)
        steps, exact = rotated_steps(x, seed), x
        norm = np.sqrt(np.add.reduce(x * x, axis=1))
        plan = block_plan(x.shape[1], block_dim, cosine)
        mine = int(pdf["block"].iloc[0]) % 1024
        a, b, reach = plan[mine]
        right = np.nonzero(pdf["side"].to_numpy() == 1)[0]
        left = np.nonzero(pdf["side"].to_numpy() == 0)[0]
        diagonal = bool(pdf["diagonal"].iloc[0])
        right = left if diagonal else right
        weight, sid = pdf["weight"].to_numpy(), pdf["sid"].to_numpy()
        links, forest = np.zeros(len(pdf), np.int64), _Forest(len(pdf))
        part = steps[:, a:b].astype(np.float32)
        square = (part * part).sum(axis=1)
        for lo in range(0, len(left), rows_at_once):
            some = left[lo : lo + rows_at_once]
            others = right[lo:] if diagonal else right
            for at in range(0, len(others), 8192):
                more = others[at : at + 8192]
                d = square[some][:, None] + square[more][None, :] - 2 * (part[some] @ part[more].T)
                p, q = np.nonzero(d <= reach)
                i, j = some[p], more[q]
                if diagonal:
                    i, j = i[i < j], j[i < j]
                for k in range(0, len(i), pairs_at_once):
                    u, v = i[k : k + pairs_at_once], j[k : k + pairs_at_once]
                    first = np.ones(len(u), bool)
                    for c, e, r in plan[:mine]:
                        diff = steps[u, c:e] - steps[v, c:e]
                        first &= (diff * diff).sum(axis=1) > r
                    u, v = u[first], v[first]
                    ok = np.einsum("ij,ij->i", exact[u], exact[v]) >= cosine * (norm[u] * norm[v])
                    u, v = u[ok], v[ok]
                    np.add.at(links, u, weight[v])
                    np.add.at(links, v, weight[u])
                    forest.join(u, v)
        hit = np.nonzero(links)[0]
        return pd.DataFrame({"sid": sid[hit], "hub": sid[forest.label[hit]], "links": links[hit]})

    return run


def near_vectors(
    df: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding", cosine: float = 0.95,
    block_dim: int = 8, grid_dims: int | None = None, tile_rows: int = 16_384, seed: int = 20_240,
) -> DataFrame:
    """One row per row of ``df``: vec_id, n_links, component_id, kept.

    Vectors that are null, zero or hold null or non-finite parts link with nothing and stay.  Only
    vectors of one length are compared.  Equal vectors (repeated rows too) are each other's links.
    A row with a null id takes part like any other, but cannot name a component; if a component has no
    id at all its ``component_id`` is null and its rows are kept.  ``block_dim`` trades a block's
    selectivity against its range; ``grid_dims`` (coordinates of a block that form the grid) follows
    the number of distinct vectors unless given.  An empty table gives an empty result.
    """
    spark, kind = df.sparkSession, precision(df, vec_col)
    raw = materialise(df.select(id_col, vec_col).mapInArrow(_digest_rows(id_col, vec_col, kind), "vec_id long, digest binary, vector binary"), "vectors")
    groups = raw.filter("digest is not null").groupBy("digest").agg(F.min("vec_id").alias("least_id"), F.count("*").alias("weight"), F.first("vector").alias("vector"))
    groups = materialise(groups.withColumn("sid", F.monotonically_increasing_id()), "distinct-vectors")
    n = groups.count()
    g = grid_dims or min(block_dim, 2 + max(0, math.ceil(math.log(max(n, 1) / 200_000, 6))))
    homes = groups.select("sid", "weight", "vector").repartition(max(spark.sparkContext.defaultParallelism, n // 20_000)).mapInArrow(
        _cells(block_dim, cosine, g, seed, kind), "block int, cell long, probe boolean, sid long, weight long, vector binary"
    )
    homes = materialise(homes, "cells")
    counts = homes.groupBy("block", "cell").agg(
        F.ceil(F.count_if(~F.col("probe")) / tile_rows).cast("int").alias("homes"), F.ceil(F.count_if("probe") / tile_rows).cast("int").alias("probes")
    ).filter("homes > 0")
    placed = homes.join(counts, ["block", "cell"]).withColumn("own", F.pmod(F.xxhash64("sid"), F.when(F.col("probe"), F.col("probes")).otherwise(F.col("homes"))).cast("int"))
    # Task (i, j): home chunk i with home chunk j >= i, or with probe chunk j - homes.
    home_tasks = F.expr("""transform(sequence(0, homes + probes - 1), j -> if(j < own, named_struct('i', j, 'j', own, 'side', 1), named_struct('i', own, 'j', j, 'side', 0)))""")
    probe_tasks = F.expr("transform(sequence(0, homes - 1), i -> named_struct('i', i, 'j', homes + own, 'side', 1))")
    tasks = placed.withColumn("t", F.explode(F.when(F.col("probe"), probe_tasks).otherwise(home_tasks))).select(
        "block", "cell", "t.i", "t.j", "t.side", (F.col("t.i") == F.col("t.j")).alias("diagonal"), "sid", "weight", "vector"
    )
    found = materialise(tasks.groupBy("block", "cell", "i", "j").applyInPandas(_tile(block_dim, cosine, seed, kind), "sid long, hub long, links long"), "vector-links")
    label = connected_components(found, "sid", "hub")
    links = found.groupBy("sid").agg(F.sum("links").alias("links"))
    named = groups.drop("vector").join(label, groups["sid"] == label["node"], "left").withColumn("label", F.coalesce("label", "sid")).drop("node")
    least = named.groupBy("label").agg(F.min("least_id").alias("component_id"))
    by_digest = named.join(least, "label").join(links, "sid", "left").select(
        "digest", "component_id", (F.coalesce("links", F.lit(0)) + F.col("weight") - 1).alias("n_links")
    )
    out = raw.select("vec_id", "digest").join(by_digest, "digest", "left")
    component = F.when(F.col("digest").isNull(), F.col("vec_id")).otherwise(F.col("component_id"))
    return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.coalesce(F.col("vec_id") == component, component.isNull()).alias("kept"))
