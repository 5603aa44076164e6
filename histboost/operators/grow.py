"""Growing one regression tree layer by layer.

``HistogramGrower`` is the main method: each worker's rows are summarised in one pass by a small
histogram per leaf and feature, the summaries are merged in worker order by reducers keyed on (leaf,
feature), thresholds of equal mass are scored from interpolated cumulatives, and the driver gets one
row per leaf - the next layer.  What is shuffled does not depend on the number of rows.

``ExactGrower`` is the baseline on sorted features; feature-parallel and subtree-parallel growers
complete the set, and ``ClassHistogramGrower`` has the ancestor's trees from histograms per class.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import splits
from ..functions.histogram import Histogram, joined, shrink_rows
from ..functions.interp import cum_at, uniform_thresholds
from ..sources import materialise, materialise_bucketed
from ..sources.datasets import feature_columns, unpivoted
from .blocks import BUCKET, CODES, COUNT_BYTES, MISSING, Block, blocks_of, bucketed_scans, features_of, is_blocks, one_worker, packed, unpacked, with_column
from .tree import Tree, leaf_values, routed


@dataclass(frozen=True)
class State:
    """What a kernel applies to the stored rows before it summarises them: trees since the last checkpoint."""

    trees: tuple[Tree, ...] = ()
    step: float = 0.1

    def used(self) -> set[int]:
        return set().union(*(t.used() for t in self.trees))

    def scores(self, b: Block) -> np.ndarray:
        h = b.column("h")
        for t in self.trees:
            h = h + self.step * t.arrays()[2][t.route_columns(b.value, b.n)]
        return h

    def response(self, b: Block) -> np.ndarray:
        return b.column("r") if "r" in b.records[0] else b.column("label") - self.scores(b)


def matrix(frame: pa.RecordBatch, features: list[str], fill: float | None) -> np.ndarray:
    x = np.column_stack([frame.column(frame.schema.names.index(c)).to_numpy(zero_copy_only=False).astype(float) for c in features]) if features else np.zeros((frame.num_rows, 0))
    return x if fill is None else np.where(np.isnan(x), fill, x)


def chosen_features(worker: int, tree: int, features: int, fraction: float, seed: int, weights: np.ndarray | None = None) -> np.ndarray:
    """The features that a worker summarises for a tree: a sample by seed, uniform or by weight."""
    n = max(1, math.ceil(fraction * features))
    p = None if weights is None or not weights.sum() else (weights + weights.mean() * 0.1) / (weights + weights.mean() * 0.1).sum()
    return np.sort(np.random.default_rng([seed, worker, tree]).choice(features, n, replace=False, p=p))


def fine_edges(df: DataFrame, features: list[str], fine: int = 255) -> np.ndarray:
    """Equal-mass edges of the fine bins, once per training set: (features, fine - 1), ascending."""
    shares = [k / fine for k in range(1, fine)]
    row = df.agg(*(F.percentile_approx(c, shares, 10_000).alias(c) for c in features)).first()
    return np.array([np.maximum.accumulate(np.array(row[c] or [0.0] * (fine - 1), float)) for c in features])


def bin_centres(count: np.ndarray, total: np.ndarray) -> np.ndarray:
    """Mean values of fine bins, to twelve digits: a bin of one value has that value at every worker and in any order of
    summing, so that equal centroids coincide when histograms are merged."""
    c = np.divide(total, count, out=np.zeros_like(total), where=count > 0)
    digits = 11 - np.floor(np.log10(np.abs(c), out=np.zeros_like(c), where=c != 0)).clip(-290, 290)
    scale = 10.0 ** np.abs(digits)
    with np.errstate(over="ignore", invalid="ignore"):
        rounded = np.where(digits >= 0, np.round(c * scale) / scale, np.round(c / scale) * scale)
    return np.where(np.isfinite(rounded), rounded, c)


#: The message of a worker about a feature: the histograms of all leaves of the layer, one after the other.
SUMMARY = "worker_id int, feature int, leaf array<int>, rows array<double>, size array<int>, p array<double>, m array<double>, r array<double>"
BEST = "leaf int, feature int, s double, gain double, m double, l double, m_all double, l_all double"
#: leaf -> (rows, centroids, counts, sums)
Message = dict[int, tuple[float, np.ndarray, np.ndarray, np.ndarray]]
KERNELS = ("micro", "sequential", "batched", "global")


def messages(worker: int, found: dict[int, Message]) -> pa.RecordBatch:
    """A record per feature with a leaf that has rows."""
    some = [(f, sorted(one.items())) for f, one in sorted(found.items()) if one]
    flat = lambda k: pa.array([np.concatenate([h[k] for _, h in one]) for _, one in some], pa.list_(pa.float64()))
    return pa.RecordBatch.from_arrays(
        [pa.array([worker] * len(some), pa.int32()), pa.array([f for f, _ in some], pa.int32()), pa.array([[v for v, _ in one] for _, one in some], pa.list_(pa.int32())),
         pa.array([[float(h[0]) for _, h in one] for _, one in some], pa.list_(pa.float64())), pa.array([[len(h[1]) for _, h in one] for _, one in some], pa.list_(pa.int32())), flat(1), flat(2), flat(3)],
        names=[c.split()[0] for c in SUMMARY.split(", ")],
    )


def read_messages(frame: pa.RecordBatch) -> Iterator[tuple[int, int, Message]]:
    """(feature, worker, message) of a batch, in its order."""
    plain = lambda name: frame.column(frame.schema.names.index(name)).to_pylist()
    lists = [frame.column(frame.schema.names.index(c)) for c in ("p", "m", "r")]
    for k, (f, w, leaves, rows, size) in enumerate(zip(plain("feature"), plain("worker_id"), plain("leaf"), plain("rows"), plain("size"))):
        p, m, r = (c[k].values.to_numpy(zero_copy_only=False) for c in lists)
        ends = np.cumsum([0, *size])
        yield f, w, {v: (n, p[a:b], m[a:b], r[a:b]) for v, n, a, b in zip(leaves, rows, ends, ends[1:])}


def summaries_of(features: int, tree: Tree, leaves: list[int], state: State, bins: int, kernel: str, fraction: float, number: int, seed: int, weights: np.ndarray | None):
    """The worker role: one pass over a worker's blocks to its messages about ``leaves``."""
    place = np.full(max(tree.leaves()) + 1, -1)
    place[leaves] = range(len(leaves))
    chosen = lambda w: chosen_features(w, number, features, fraction, seed, weights)

    def routed_rows(b: Block) -> tuple[np.ndarray, np.ndarray, np.ndarray | slice]:
        """(place of the leaf, response, which rows) of the rows in ``leaves``."""
        leaf, r = place[tree.route_columns(b.value, b.n)], state.response(b)
        if len(leaf) and leaf.min() < 0:
            rows = np.nonzero(leaf >= 0)[0]
            return leaf[rows], r[rows], rows
        return leaf, r, slice(None)

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Counts and sums of fine bins; ``micro`` brings them down to adaptive bins, ``global`` hands them on."""
        worker, fine, total = None, None, np.zeros((2, features, len(leaves) * CODES))
        for worker, b in one_worker(blocks_of(batches, max(16_384, COUNT_BYTES // max(1, features)))):
            if not isinstance(b, Block):
                fine = b
                continue
            leaf, r, rows = routed_rows(b)
            base, codes = leaf * CODES, b.codes()
            for f in chosen(worker):
                code = base + codes[f][rows]
                total[0, f] += np.bincount(code, minlength=total.shape[2])
                total[1, f] += np.bincount(code, r, minlength=total.shape[2])
        if worker is None:
            return
        m, r = (t.reshape(features * len(leaves), CODES)[:, :MISSING] for t in total)
        if kernel == "global":
            p = np.repeat(fine[2][:, :MISSING], len(leaves), axis=0)
            found = [(p[k][full], m[k][full], r[k][full]) for k in range(len(m)) for full in [m[k] > 0]]
        else:
            centre = bin_centres(fine[0], fine[1])[:, :MISSING]
            p, m_, r_, size = shrink_rows(np.repeat(centre, len(leaves), axis=0), m, r, bins)
            found = [(p[k, :n], m_[k, :n], r_[k, :n]) for k, n in enumerate(size)]
        yield messages(worker, {f: {v: (h[1].sum(), *h) for j, v in enumerate(leaves) if len((h := found[f * len(leaves) + j])[0])} for f in range(features)})

    def inserted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Values one by one in row order (``sequential``), or block by block (``batched``)."""
        worker, kept = None, {}
        for worker, b in one_worker(blocks_of(batches)):
            leaf, r, rows = routed_rows(b)
            for f in map(int, chosen(worker)):
                x = b.value(f)[rows]
                for j, v in enumerate(leaves):
                    mine = (leaf == j) & ~np.isnan(x)
                    if not mine.any():
                        continue
                    if kernel == "batched":
                        units = (x[mine], np.ones(mine.sum()), r[mine])
                        kept[f, v] = joined([kept[f, v], units] if (f, v) in kept else [units], bins)
                    else:
                        h = kept.setdefault((f, v), Histogram(bins))
                        for a, c in zip(x[mine].tolist(), r[mine].tolist()):
                            h.add(a, 1.0, c)
        if worker is not None:
            found: dict[int, Message] = {f: {} for f in range(features)}
            for (f, v), h in kept.items():
                p, m, r = h if kernel == "batched" else (np.array(c) for c in (h.p, h.m, h.r))
                found[f][v] = (m.sum(), p, m, r)
            yield messages(worker, found)

    return counted if kernel in ("micro", "global") else inserted


def merged_message(some: list[Message], bins: int, kernel: str) -> Message:
    """The master role's first half: the messages of several workers about a feature, in worker order."""
    out: Message = {}
    for v in sorted({v for one in some for v in one}):
        have = [one[v] for one in some if v in one]
        if kernel == "sequential":
            h = Histogram(bins)
            for _, *bars in have:
                for t in zip(*(c.tolist() for c in bars)):
                    h.add(*t)
            bars = tuple(np.array(c) for c in (h.p, h.m, h.r))
        else:
            bars = joined([h[1:] for h in have], 1 << 30 if kernel == "global" else bins)
        out[v] = (sum(h[0] for h in have), *bars)
    return out


def grouped(batches: Iterator[pa.RecordBatch], fan_in: int | None = None) -> Iterator[tuple[int, int, list[Message]]]:
    """(feature, worker, messages) of runs of one feature, or of one feature and ``fan_in`` workers, in sorted batches."""
    key, some = None, []
    for frame in batches:
        for f, w, one in read_messages(frame):
            now = (f, w // fan_in if fan_in else 0)
            if now != key:
                if some:
                    yield *key, some
                key, some = now, []
            some.append(one)
    if some:
        yield *key, some


def best_of_histogram(p: np.ndarray, m: np.ndarray, r: np.ndarray, candidates: int, scale: float = 1.0) -> tuple[float, float, float, float] | None:
    """(gain, threshold, count left, sum left) of the best equal-mass threshold; lower thresholds win ties."""
    s = np.unique(uniform_thresholds(p, m, candidates))
    left, total = cum_at(p, m, r, s)
    return _best(s, left * scale, total * scale, m.sum() * scale, r.sum() * scale)


def _best(s: np.ndarray, left: np.ndarray, total: np.ndarray, size: float, whole: float) -> tuple[float, float, float, float] | None:
    ok = (left > 0) & (left < size)
    if not ok.any():
        return None
    s, left, total = s[ok], left[ok], total[ok]
    gain = left_gain(total, left, whole, size)
    k = int(np.argmax(np.round(gain, splits.GAIN_DIGITS)))
    return float(gain[k]), float(s[k]), float(left[k]), float(total[k])


def left_gain(total: np.ndarray, left: np.ndarray, whole: float, size: float) -> np.ndarray:
    return total * total / left + (whole - total) ** 2 / (size - left) - whole * whole / size


def _scored(bins: int, candidates: int, kernel: str, whole: dict[int, float]):
    """The master role: merges a feature's messages, scores its thresholds, and keeps the best split of each leaf
    among the task's features.  Rows come sorted by feature and worker, so a task holds one feature at a time."""
    names = [c.split()[0] for c in BEST.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        top: dict[int, tuple] = {}
        for feature, _, some in grouped(batches):
            _score(feature, merged_message(some, bins, kernel), candidates, kernel, whole, top)
        kinds = [pa.int32(), pa.int32()] + [pa.float64()] * 6
        yield pa.RecordBatch.from_arrays([pa.array([row[k] for row in top.values()], t) for k, t in enumerate(kinds)], names=names)

    return run


def _score(feature: int, message: Message, candidates: int, kernel: str, whole: dict[int, float], top: dict[int, tuple]) -> None:
    """Puts the feature's best split of each leaf into ``top`` where it is better than what is there."""
    for leaf, (rows, p, m, r) in message.items():
        scale = whole.get(leaf, rows) / rows if whole else 1.0
        if kernel == "global":  # bins end at the thresholds: cumulative counts are exact
            best = _best(p[:-1], np.cumsum(m)[:-1] * scale, np.cumsum(r)[:-1] * scale, m.sum() * scale, r.sum() * scale)
        else:
            best = best_of_histogram(p, m, r, candidates, scale) if len(p) > 1 else None
        if best:
            row = (leaf, feature, best[1], best[0], best[2], best[3], m.sum() * scale, r.sum() * scale)
            if leaf not in top or _rank(row) > _rank(top[leaf]):
                top[leaf] = row


def _rank(row) -> tuple[float, int, float]:  # noqa: ANN001
    """Order of splits: gain, then the lowest feature, then the lowest threshold."""
    return round(row[3], splits.GAIN_DIGITS), -row[1], -row[2]


def _paired(bins: int, kernel: str, fan_in: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for feature, worker, some in grouped(batches, fan_in):
            yield messages(worker, {feature: merged_message(some, bins, kernel)})

    return run


@dataclass
class HistogramGrower:
    """Histogram-parallel growth.  ``workers`` deals the rows (the result depends on it: merges are inexact);
    ``merge`` is ``flat`` or ``tree`` with ``fan_in``; ``leaf_values`` is ``exact``, ``interpolated``, or
    ``newton`` for costs with second derivatives.  Kernels: ``micro`` counts fine bins and brings them down to
    adaptive ones, ``sequential`` and ``batched`` insert raw values, ``global`` scores the fine bins as they are."""

    max_depth: int = 4
    bins: int = 50
    candidates: int | None = None
    workers: int | None = None
    kernel: str = "micro"
    merge: str = "flat"
    fan_in: int = 4
    leaf_values: str = "exact"
    min_rows: float = 1.0
    min_gain: float = 0.0
    feature_fraction: float = 1.0
    feature_weights: np.ndarray | None = None
    seed: int = 0
    fine: int = 255
    fill: float | None = 0.0
    missing: str = "right"

    def __post_init__(self) -> None:
        for name, known in (("kernel", KERNELS), ("merge", ("flat", "tree")), ("leaf_values", ("exact", "interpolated", "newton")), ("missing", ("left", "right"))):
            if getattr(self, name) not in known:
                raise ValueError(f"{name} {getattr(self, name)!r} is none of {', '.join(known)}")
        if not 2 <= self.fine <= MISSING:
            raise ValueError(f"fine {self.fine} is not within 2 and {MISSING}")

    def prepare(self, df: DataFrame, edges: np.ndarray | None = None) -> DataFrame:
        """The rows as a table of blocks, a bucket per worker: once for a whole training.  ``df`` is read twice, or once
        where the ``fine_edges`` are known."""
        features = feature_columns(df)
        df = df.fillna(self.fill, features) if self.fill is not None else df
        df = df if "query_id" in df.columns else df.withColumn("query_id", F.lit(0))
        if self.workers:
            df = df.withColumn("worker_id", F.pmod("row_id", F.lit(self.workers)).cast("int"))
        workers = self.workers or (df.agg(F.max("worker_id")).first()[0] or 0) + 1
        if self.kernel not in ("micro", "global"):
            edges = None
        elif edges is None:
            edges = fine_edges(df, features, self.fine)
        return packed(df, features, workers, edges, [c for c in ("label", "h", "r") if c in df.columns])

    def stored(self, df: DataFrame) -> DataFrame:
        return df if is_blocks(df) else self.prepare(df)

    def _parts(self, df: DataFrame) -> int:
        return self.workers or (df.agg(F.max("worker_id")).first()[0] or 0) + 1

    def _summaries(self, df: DataFrame, tree: Tree, state: State, number: int, leaves: list[int] | None = None) -> DataFrame:
        features = features_of(df)
        leaves = sorted(v for v in tree.leaves() if (v + 1).bit_length() - 1 == tree.depth()) if leaves is None else leaves
        inserts = self.kernel in ("sequential", "batched")
        raw = set(features) if inserts else tree.used() | (set() if "r" in df.columns else state.used())
        need = [*BUCKET, "block", "n", *(["r"] if "r" in df.columns else ["label", "h"]), *([] if inserts else ["codes"]), *(f"v_{f}" for f in sorted(raw))]
        kernel = summaries_of(len(features), tree, leaves, state, self.bins, self.kernel, self.feature_fraction, number, self.seed, self.feature_weights)
        return (df.filter("block >= 0") if inserts else df).select(*need).mapInArrow(kernel, SUMMARY)

    def summaries(self, df: DataFrame, tree: Tree, state: State = State(), number: int = 0) -> DataFrame:
        """The messages of all workers about a layer, as a table."""
        df = self.stored(df)
        with bucketed_scans(df.sparkSession):
            return materialise(self._summaries(df, tree, state, number), "summaries")

    def _layer(self, df: DataFrame, tree: Tree, state: State, number: int, leaves: list[int] | None = None, parts: int | None = None) -> DataFrame:
        found, whole = self._summaries(df, tree, state, number, leaves), {}
        if self.feature_fraction < 1:  # sampled features: counts are scaled up to the leaf's rows
            found = materialise(found, "summaries")
            each = found.select("worker_id", F.explode(F.arrays_zip("leaf", "rows")).alias("e")).select("worker_id", "e.leaf", "e.rows")
            rows = each.groupBy("leaf", "worker_id").agg(F.max("rows").alias("n")).groupBy("leaf").agg(F.sum("n").alias("n"))
            whole = {r["leaf"]: r["n"] for r in rows.collect()}  # one row a leaf
        if self.merge == "tree":
            parts = parts or self._parts(df)
            while parts > self.fan_in:
                dealt = found.repartition("feature", F.floor(F.col("worker_id") / self.fan_in)).sortWithinPartitions("feature", "worker_id")
                found, parts = dealt.mapInArrow(_paired(self.bins, self.kernel, self.fan_in), SUMMARY), -(-parts // self.fan_in)
        dealt = found.repartition("feature").sortWithinPartitions("feature", "worker_id")
        return dealt.mapInArrow(_scored(self.bins, self.candidates or self.bins, self.kernel, whole), BEST)

    def layer(self, df: DataFrame, tree: Tree, state: State = State(), number: int = 0) -> DataFrame:
        """The best split of each leaf: (leaf, feature, s, gain, m, l, m_all, l_all), at most one row a leaf."""
        df = self.stored(df)
        with bucketed_scans(df.sparkSession):
            return splits.best_per_leaf(materialise(self._layer(df, tree, state, number), "layer"))

    def grow(self, df: DataFrame, state: State = State(), number: int = 0) -> Tree:
        df = self.stored(df)
        with bucketed_scans(df.sparkSession):
            return self._grow(df, state, number)

    def _grow(self, df: DataFrame, state: State, number: int) -> Tree:
        parts = self._parts(df) if self.merge == "tree" else None
        layer = lambda tree, open_: self._layer(df, tree, state, number, open_, parts).collect()  # noqa: E731  a row per task and leaf at most
        return self.assembled(layer, lambda tree: leaf_sums(df, tree, state, self.leaf_values == "newton"))

    def assembled(self, layer, sums) -> Tree:  # noqa: ANN001
        """A tree from ``layer(tree, leaves)``, rows of BEST, and at the end ``sums(tree)``, (leaf, sum, rows, weight)."""
        tree, open_ = Tree(missing=self.missing), [0]
        estimate: dict[int, tuple[float, float]] = {}
        for _ in range(self.max_depth):
            top: dict[int, tuple] = {}
            for r in layer(tree, open_):
                if r[0] not in top or _rank(r) > _rank(top[r[0]]):
                    top[r[0]] = r
            open_ = []
            for v, (_, feature, s, gain, m, l, m_all, l_all) in sorted(top.items()):  # noqa: E741  at most 2 ** depth leaves
                if gain > self.min_gain and min(m, m_all - m) >= self.min_rows:
                    tree.split(v, feature, s, gain)
                    tree.size[v] = m_all
                    estimate[2 * v + 1], estimate[2 * v + 2] = (l, m), (l_all - l, m_all - m)
                    open_ += [2 * v + 1, 2 * v + 2]
            if not open_:
                break
        if self.leaf_values == "interpolated" and tree.feature:
            for v in tree.leaves():
                total, n = estimate[v]
                tree.value[v], tree.size[v] = (total / n if n else 0.0), n
        else:
            for v, total, n, weight in sums(tree):
                tree.value[v], tree.size[v] = (total / weight if weight else 0.0), n
        return tree

    def boosted_in_memory(self, frames: dict[int, list[pa.RecordBatch]], features: int, n_trees: int, step: float) -> list[Tree]:
        """Boosting with squared loss in one task that holds the blocks of all workers (``frames`` by worker, a record
        each): the same roles as on the cluster, called one after the other."""
        trees: list[Tree] = []
        for number in range(n_trees):

            def layer(tree: Tree, open_: list[int]) -> list[tuple]:
                kernel = summaries_of(features, tree, open_, State(), self.bins, self.kernel, self.feature_fraction, number, self.seed, self.feature_weights)  # noqa: B023
                found: dict[int, list[tuple[int, Message]]] = {}
                for w in sorted(frames):
                    for f, _, one in (x for batch in kernel(iter(frames[w])) for x in read_messages(batch)):
                        found.setdefault(f, []).append((w, one))
                most: dict[tuple[int, int], float] = {}
                for w, v, n in ((w, v, h[0]) for some in found.values() for w, one in some for v, h in one.items()):
                    most[w, v] = max(n, most.get((w, v), 0.0))
                whole = {v: sum(n for (_, u), n in most.items() if u == v) for v in open_} if self.feature_fraction < 1 else {}
                top: dict[int, tuple] = {}
                for f, some in sorted(found.items()):
                    parts = max(frames) + 1
                    while self.merge == "tree" and parts > self.fan_in:
                        groups: dict[int, list[Message]] = {}
                        for w, one in some:
                            groups.setdefault(w // self.fan_in, []).append(one)
                        some, parts = [(w, merged_message(ones, self.bins, self.kernel)) for w, ones in sorted(groups.items())], -(-parts // self.fan_in)
                    _score(f, merged_message([one for _, one in some], self.bins, self.kernel), self.candidates or self.bins, self.kernel, whole, top)
                return list(top.values())

            rows = [b for some in frames.values() for _, b in blocks_of(iter(some), 65_536) if isinstance(b, Block)]

            def sums(tree: Tree) -> list[tuple[int, float, float, float]]:
                size = max(tree.leaves()) + 1
                total = sum(np.stack([np.bincount(leaf, State().response(b), minlength=size), np.bincount(leaf, minlength=size)]) for b in rows for leaf in [tree.route_columns(b.value, b.n)])  # noqa: B023
                return [(int(v), total[0, v], total[1, v], total[1, v]) for v in np.nonzero(total[1])[0]]

            trees.append(self.assembled(layer, sums))
            frames = {w: [_rescored(one, State((trees[-1],), step)) for one in some] for w, some in frames.items()}
        return trees

    def advanced(self, df: DataFrame, state: State) -> DataFrame:
        """The blocks with ``h`` brought up to date, where they are."""
        workers = self._parts(df)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for frame in batches:
                for k in range(frame.num_rows):
                    yield _rescored(frame.slice(k, 1), state)

        with bucketed_scans(df.sparkSession):
            return materialise_bucketed(df.mapInArrow(run, df.schema), "blocks", workers, "slot")

    def with_responses(self, df: DataFrame, state: State, loss) -> DataFrame:  # noqa: ANN001
        """The blocks with the cost's responses as ``r`` (and its second derivatives as ``w``).  Scores leave the
        blocks as narrow rows, responses return to them; the features stay where they are."""
        workers = self._parts(df)
        with bucketed_scans(df.sparkSession):
            rows = unpacked(df, ["label"], lambda b: {"h": state.scores(b)}, "h double", ["h", *(f"v_{f}" for f in sorted(state.used()))])
            found = (loss.second if self.leaf_values == "newton" else loss.gradient)(rows)
            if "slot" not in found.columns:
                found = materialise(rows, "rows").select("row_id", "slot", "block", "at").join(found, "row_id")
            for name in ("r", "w") if self.leaf_values == "newton" else ("r",):
                df = with_column(df, found, name, workers)
            return df


def _rescored(frame: pa.RecordBatch, state: State) -> pa.RecordBatch:
    """One record with its ``h`` brought up to date."""
    names = frame.schema.names
    one = {c: frame.column(i)[0].as_py() for i, c in enumerate(names)}
    new = state.scores(Block(one["worker_id"], [one])).tobytes() if one["block"] >= 0 else b""
    return pa.RecordBatch.from_arrays([pa.array([new], pa.binary()) if c == "h" else frame.column(i) for i, c in enumerate(names)], names=names)


def leaf_sums(df: DataFrame, tree: Tree, state: State, weighted: bool = False) -> list[tuple[int, float, float, float]]:
    """Exact (leaf, response sum, rows, weight): summed per part where the rows are, at most 2 ** depth rows a part.
    The weight is the sum of second derivatives if asked for and known, else the number of rows."""
    weighted = weighted and "w" in df.columns
    used = tree.used() | (set() if "r" in df.columns else state.used())
    need = ["worker_id", "block", "n", *(["r"] if "r" in df.columns else ["label", "h"]), *(["w"] if weighted else []), *(f"v_{f}" for f in sorted(used))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        size = max(tree.leaves()) + 1
        total = np.zeros((3, size))
        for _, b in blocks_of(batches, 65_536):
            leaf = tree.route_columns(b.value, b.n)
            total[0] += np.bincount(leaf, state.response(b), minlength=size)
            total[1] += np.bincount(leaf, minlength=size)
            total[2] += np.bincount(leaf, b.column("w") if weighted else None, minlength=size)
        found = np.nonzero(total[1])[0]
        yield pa.RecordBatch.from_arrays([pa.array(found, pa.int32()), *(pa.array(t[found]) for t in total)], names=["leaf", "l", "n", "w"])

    sums = df.filter("block >= 0").select(*need).mapInArrow(run, "leaf int, l double, n double, w double").groupBy("leaf").agg(*(F.sum(c).alias(c) for c in ("l", "n", "w")))
    return [tuple(r) for r in sums.collect()]


class RowGrower:
    """What growers that work on plain rows need of a training: stored rows, scores, responses."""

    def prepare(self, df: DataFrame) -> DataFrame:
        return materialise(df, "train")

    def advanced(self, df: DataFrame, state: State) -> DataFrame:
        h = F.col("h")
        for t in state.trees:
            h = h + F.lit(state.step) * t.value_column()
        return materialise(df.withColumn("h", h), "train") if state.trees else df

    def with_responses(self, df: DataFrame, state: State, loss) -> DataFrame:  # noqa: ANN001
        work = self.advanced(df, state)
        responses = loss.gradient(work.select("row_id", "query_id", "label", "h")).select("row_id", "r")
        return materialise(work.drop("h").join(responses, "row_id"), "responses")


#: Rows from which exact prefix sums are taken by value ranges.
RANGED_ROWS = 2_000_000


@dataclass
class ExactGrower(RowGrower):
    """Exact splits in Catalyst alone.  ``ranged``: prefix sums by value ranges, for roots that are too large
    for one window group per feature; unless given, from ``RANGED_ROWS`` rows on."""

    max_depth: int = 4
    ranged: bool | None = None
    min_gain: float = 0.0
    missing: str = "right"

    def layer(self, df: DataFrame, tree: Tree) -> DataFrame:
        long = unpivoted(routed(df, tree), ["leaf", "r"])
        ranged = df.count() >= RANGED_ROWS if self.ranged is None else self.ranged
        return splits.best_per_leaf(splits.exact_candidates_ranged(long) if ranged else splits.exact_candidates(long))

    def grow(self, df: DataFrame, state: State = State(), number: int = 0) -> Tree:
        tree, _ = self._grown(responded(df, state), 0)
        return tree

    def _grown(self, df: DataFrame, small: int, first: int = 0) -> tuple[Tree, DataFrame]:
        """Layer by layer, from depth ``first`` on leaving leaves of ``small`` rows or fewer; and the rows with ``r``."""
        if self.ranged is None:
            self = replace(self, ranged=df.count() >= RANGED_ROWS)  # counted once a tree
        tree, rows = Tree(missing=self.missing), df
        for depth in range(self.max_depth):
            if small and depth and depth >= first:  # only the larger leaves go on
                large = [r["leaf"] for r in leaf_values(routed(df, tree)).collect() if r["m"] > small and (r["leaf"] + 1).bit_length() - 1 == depth]
                if not large:
                    break
                rows = routed(df, tree).filter(F.col("leaf").isin(large)).drop("leaf")
            layer = [r for r in self.layer(rows, tree).collect() if (r["leaf"] + 1).bit_length() - 1 == depth and r["gain"] > self.min_gain and (depth < first or r["m_all"] > small)]
            for r in layer:
                tree.split(r["leaf"], r["feature"], r["s"], r["gain"])
                tree.size[r["leaf"]] = r["m_all"]
            if not layer:
                break
        for r in leaf_values(routed(df, tree)).collect():
            tree.value[r["leaf"]], tree.size[r["leaf"]] = r["value"], float(r["m"])
        return tree, df


def responded(df: DataFrame, state: State) -> DataFrame:
    """Rows with ``r``: as given, or the residual of label and h."""
    if "r" in df.columns:
        return df
    h = F.col("h")
    for t in state.trees:
        h = h + F.lit(state.step) * t.value_column()
    return df.withColumn("r", F.col("label") - h)


def exact_best(x: np.ndarray, r: np.ndarray) -> tuple[float, float, float, float, float, float] | None:
    """(s, gain, m, l, m_all, l_all) of the best midpoint between distinct values of one feature in memory."""
    order = np.argsort(x, kind="stable")
    x, l = x[order], np.cumsum(r[order])  # noqa: E741
    cut = np.nonzero(x[1:] > x[:-1])[0]
    if not len(cut):
        return None
    n, total, m = len(x), l[-1], cut + 1.0
    g = l[cut] ** 2 / m + (total - l[cut]) ** 2 / (n - m) - total**2 / n
    k = int(np.argmax(np.round(g, splits.GAIN_DIGITS)))
    return (x[cut[k]] + x[cut[k] + 1]) / 2, g[k], m[k], l[cut[k]], float(n), total


def _columns_best(whole: dict[tuple[int, int], tuple[float, float]]):
    """Distinct values (feature, leaf, x, c, v) sorted by those three, to each leaf's best split of each feature:
    prefix sums run on from batch to batch, so a task holds a batch however long its column."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, last, m0, l0, best, out = None, 0.0, 0.0, 0.0, None, []
        for frame in batches:
            feature, leaf, x, c, v = (frame.column(k).to_numpy(zero_copy_only=False) for k in range(5))
            ends = [0, *(np.nonzero((feature[1:] != feature[:-1]) | (leaf[1:] != leaf[:-1]))[0] + 1), len(x)]
            for i, j in zip(ends, ends[1:]):
                if i == j:
                    continue
                now = (int(leaf[i]), int(feature[i]))
                if now != key:
                    out += [best] * (best is not None)
                    key, m0, l0, best = now, 0.0, 0.0, None
                size, total = whole[key]
                m, l = m0 + np.concatenate([[0.0], np.cumsum(c[i:j])]), l0 + np.concatenate([[0.0], np.cumsum(v[i:j])])  # noqa: E741
                values = np.concatenate([[last], x[i:j]])
                at = slice(0 if m0 else 1, j - i)  # a split before each value but a column's first
                found = _best((values[:-1] + values[1:])[at] / 2, m[:-1][at], l[:-1][at], size, total)
                if found and (best is None or round(found[0], splits.GAIN_DIGITS) > round(best[3], splits.GAIN_DIGITS)):
                    best = (*key, found[1], found[0], found[2], found[3], size, total)
                last, m0, l0 = x[j - 1], m[-1], l[-1]
        out += [best] * (best is not None)
        kinds = [pa.int32(), pa.int32()] + [pa.float64()] * 6
        yield pa.RecordBatch.from_arrays([pa.array([row[k] for row in out], t) for k, t in enumerate(kinds)], names=[c.split()[0] for c in BEST.split(", ")])

    return run


@dataclass
class FeatureParallelGrower(ExactGrower):
    """Earlier way: one task per feature goes through that feature's sorted column; as many tasks as features.  Equal
    values are summed before they are sorted, and the sort may spill."""

    def layer(self, df: DataFrame, tree: Tree) -> DataFrame:
        rows, features = routed(df, tree), feature_columns(df)
        sums = [x for c in features for x in (F.count(c).cast("double").alias(f"m_{c}"), F.sum(F.when(F.col(c).isNotNull(), F.col("r"))).alias(f"l_{c}"))]
        whole = {(t["leaf"], k): (t[f"m_{c}"], t[f"l_{c}"]) for t in rows.groupBy("leaf").agg(*sums).collect() for k, c in enumerate(features)}  # a row a leaf
        each = unpivoted(rows, ["leaf", "r"]).filter("x is not null").groupBy("feature", "leaf", "x").agg(F.count("*").cast("double").alias("c"), F.sum("r").alias("v"))
        dealt = each.repartition("feature").sortWithinPartitions("feature", "leaf", "x")
        return splits.best_per_leaf(dealt.mapInArrow(_columns_best(whole), BEST))


def grow_locally(x: np.ndarray, r: np.ndarray, depth: int, root: int = 0, tree: Tree | None = None) -> Tree:
    """Exact growth of one subtree in memory."""
    tree = Tree() if tree is None else tree
    best = None
    if depth > 0 and len(r) > 1:
        for f in range(x.shape[1]):
            known = ~np.isnan(x[:, f])
            found = exact_best(x[known, f], r[known])
            if found and found[1] > 0 and (best is None or round(found[1], splits.GAIN_DIGITS) > round(best[2], splits.GAIN_DIGITS)):
                best = (f, *found)
    tree.value[root], tree.size[root] = float(r.mean()) if len(r) else 0.0, float(len(r))
    if best is not None:
        tree.split(root, best[0], float(best[1]), float(best[2]))
        left = x[:, best[0]] < best[1]
        grow_locally(x[left], r[left], depth - 1, 2 * root + 1, tree)
        grow_locally(x[~left], r[~left], depth - 1, 2 * root + 2, tree)
    return tree


#: Bytes of a node's rows up to which its subtree is grown in one task.
SUBTREE_BYTES = 64 << 20


@dataclass
class SubtreeParallelGrower(ExactGrower):
    """Earlier way: layers are grown together, then every node's rest in its own task: from ``switch_depth`` on,
    or, with ``switch_rows``, once a node has no more rows than that.  Larger nodes, and those whose rows do not fit a
    task (``SUBTREE_BYTES``), go on by layers."""

    switch_depth: int = 2
    switch_rows: int | None = None

    def grow(self, df: DataFrame, state: State = State(), number: int = 0) -> Tree:
        fits = max(1, SUBTREE_BYTES // (8 * (len(feature_columns(df)) + 1)))
        small, first = (fits, min(self.switch_depth, self.max_depth)) if self.switch_rows is None else (min(self.switch_rows, fits), 0)
        tree, df = ExactGrower(self.max_depth, self.ranged, self.min_gain, self.missing)._grown(responded(df, state), small, first)
        level = lambda v: (v + 1).bit_length() - 1
        open_ = {v for v in tree.leaves() if level(v) < self.max_depth and tree.size.get(v, 0) <= small}
        if not open_:
            return tree
        features, deepest = feature_columns(df), self.max_depth

        def finish(pdf: pd.DataFrame) -> pd.DataFrame:
            leaf = int(pdf["leaf"].iloc[0])
            sub = grow_locally(pdf[features].to_numpy(float), pdf["r"].to_numpy(float), deepest - level(leaf), leaf)
            rows = [(0, v, 0, sub.feature.get(v), sub.threshold.get(v), sub.value.get(v), sub.gain.get(v), sub.size.get(v), v not in sub.feature) for v in sorted(sub.value)]
            return pd.DataFrame(rows, columns=["tree", "node", "depth", "feature", "threshold", "value", "gain", "m", "is_leaf"]).astype({"feature": "Int32"})

        from .tree import NODE_SCHEMA

        rest = routed(df, tree).select("leaf", "r", *features).filter(F.col("leaf").isin(sorted(open_)))
        for r in rest.groupBy("leaf").applyInPandas(finish, NODE_SCHEMA).collect():
            if r["is_leaf"]:
                tree.value[r["node"]] = r["value"]
            else:
                tree.split(r["node"], r["feature"], r["threshold"], r["gain"])
            tree.size[r["node"]] = r["m"]
        return tree


def impurity(counts: np.ndarray, criterion: str) -> np.ndarray:
    """Impurity of class counts (last axis), times their sum."""
    n = counts.sum(axis=-1, keepdims=True)
    p = np.divide(counts, n, out=np.zeros_like(counts, dtype=float), where=n > 0)
    value = 1 - (p**2).sum(axis=-1) if criterion == "gini" else -(p * np.log2(np.where(p > 0, p, 1.0))).sum(axis=-1)
    return value * n[..., 0]


def class_messages(features: int, tree: Tree, leaves: list[int], classes: int, bins: int):
    """The worker role for classes: a histogram of counts per feature, leaf and class; keys are leaf * classes + class."""
    place = np.full(max(tree.leaves()) + 1, -1)
    place[leaves] = range(len(leaves))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker, sums, groups = None, None, len(leaves) * classes
        total = np.zeros((features, groups * CODES))
        for worker, b in one_worker(blocks_of(batches, 16_384)):
            if not isinstance(b, Block):
                sums = b
                continue
            leaf = place[tree.route_columns(b.value, b.n)]
            rows = np.nonzero(leaf >= 0)[0]
            base, codes = (leaf[rows] * classes + b.column("label")[rows].astype(np.int64)) * CODES, b.codes()
            for f in range(features):
                total[f] += np.bincount(base + codes[f][rows], minlength=groups * CODES)
        if worker is None:
            return
        m = total.reshape(features * groups, CODES)[:, :MISSING]
        centre = np.divide(sums[1], sums[0], out=np.zeros_like(sums[1]), where=sums[0] > 0)[:, :MISSING]
        p, m, r, size = shrink_rows(np.repeat(centre, groups, axis=0), m, np.zeros_like(m), bins)
        keys = [v * classes + c for v in leaves for c in range(classes)]
        yield messages(worker, {f: {key: (m[k, :n].sum(), p[k, :n], m[k, :n], r[k, :n]) for j, key in enumerate(keys) if (n := size[k := f * groups + j])} for f in range(features)})

    return run


CLASS_BEST = "leaf int, feature int, s double, gain double"


def _class_scored(bins: int, classes: int, criterion: str):
    """Per leaf and feature: thresholds of equal mass over all classes, the best gain in impurity."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = []
        for feature, _, some in grouped(batches):
            by_leaf: dict[int, list] = {}
            for key, (_, *h) in merged_message(some, bins, "micro").items():
                by_leaf.setdefault(key // classes, []).append(h)
            for leaf, per in by_leaf.items():
                p, m, _ = joined(per, bins)
                s = np.unique(uniform_thresholds(p, m, bins)) if len(p) > 1 else np.zeros(0)
                if len(s):
                    left = np.array([cum_at(*h, s)[0] for h in per]).T
                    total = np.array([h[1].sum() for h in per])
                    gain = impurity(total, criterion) - impurity(left, criterion) - impurity(total - left, criterion)
                    k = int(np.argmax(np.round(gain, splits.GAIN_DIGITS)))
                    out.append((leaf, feature, s[k], gain[k]))
        yield pa.RecordBatch.from_arrays([pa.array([o[k] for o in out], t) for k, t in enumerate((pa.int32(), pa.int32(), pa.float64(), pa.float64()))], names=["leaf", "feature", "s", "gain"])

    return run


@dataclass
class ClassHistogramGrower:
    """The ancestor's trees: histograms of counts per class, splits by Gini or entropy.  ``label`` holds the class,
    0 to ``classes`` - 1; a leaf's value is its most frequent class."""

    max_depth: int = 3
    bins: int = 16
    classes: int = 2
    criterion: str = "gini"
    workers: int | None = None

    def __post_init__(self) -> None:
        if self.criterion not in ("gini", "entropy"):
            raise ValueError(f"criterion {self.criterion!r} is neither gini nor entropy")

    def prepare(self, df: DataFrame) -> DataFrame:
        return HistogramGrower(workers=self.workers, fill=None).prepare(df)

    def layer(self, df: DataFrame, tree: Tree, leaves: list[int]) -> DataFrame:
        n = len(features_of(df))
        found = df.select(*BUCKET, "block", "n", "label", "codes", *(f"v_{f}" for f in sorted(tree.used()))).mapInArrow(class_messages(n, tree, leaves, self.classes, self.bins), SUMMARY)
        dealt = found.repartition("feature").sortWithinPartitions("feature", "worker_id")
        return dealt.mapInArrow(_class_scored(self.bins, self.classes, self.criterion), CLASS_BEST)

    def grow(self, df: DataFrame) -> Tree:
        df, tree, open_ = df if is_blocks(df) else self.prepare(df), Tree(), [0]
        with bucketed_scans(df.sparkSession):
            for _ in range(self.max_depth):
                best = [r for r in splits.best_per_leaf(self.layer(df, tree, open_)).collect() if r["gain"] > 1e-9]  # a row a leaf
                for r in best:
                    tree.split(r["leaf"], r["feature"], r["s"], r["gain"])
                open_ = [2 * r["leaf"] + side for r in best for side in (1, 2)]
                if not open_:
                    break
            for v, counts in class_counts(df, tree, self.classes).items():
                tree.value[v], tree.size[v] = float(np.argmax(counts)), float(counts.sum())
        return tree


def class_counts(df: DataFrame, tree: Tree, classes: int) -> dict[int, np.ndarray]:
    """Rows of each class by leaf."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        size = (max(tree.leaves()) + 1) * classes
        total = np.zeros(size, np.int64)
        for _, b in blocks_of(batches, 65_536):
            total += np.bincount(tree.route_columns(b.value, b.n) * classes + b.column("label").astype(np.int64), minlength=size)
        full = np.nonzero(total)[0]
        yield pa.RecordBatch.from_arrays([pa.array(full, pa.int32()), pa.array(total[full])], names=["key", "n"])

    rows = df.filter("block >= 0").select("worker_id", "block", "n", "label", *(f"v_{f}" for f in sorted(tree.used()))).mapInArrow(run, "key int, n long")
    out: dict[int, np.ndarray] = {}
    for r in rows.groupBy("key").agg(F.sum("n").alias("n")).collect():  # leaves times classes
        out.setdefault(r["key"] // classes, np.zeros(classes))[r["key"] % classes] = r["n"]
    return out


def class_split(df: DataFrame, features: list[str], label: str, bins: int, criterion: str = "gini") -> DataFrame:
    """The ancestor's root split for classes: the best threshold of every feature, (feature, s, gain).  Workers send a
    histogram per feature and class; raw values stay where they are."""
    classes = [r["c"] for r in df.select(F.col(label).alias("c")).filter("c is not null").distinct().orderBy("c").collect()]  # the classes
    number = F.array_position(F.array(*map(F.lit, classes)), F.col(label)) - 1
    rows = df.filter(F.col(label).isNotNull()).select("row_id", "worker_id", number.cast("int").alias("label"), *(F.col(c).cast("double").alias(f"f_{k}") for k, c in enumerate(features)))
    grower = ClassHistogramGrower(1, bins, max(1, len(classes)), criterion)
    blocks = grower.prepare(rows)
    with bucketed_scans(df.sparkSession):
        return materialise(grower.layer(blocks, Tree(), [0]).select("feature", "s", "gain"), "class-splits")


def global_bins(df: DataFrame, edges: np.ndarray) -> DataFrame:
    """K3's start: each feature as the number of its fixed bin, in Catalyst (bin k: edge k - 1 < x <= edge k)."""
    names = feature_columns(df)
    count = lambda c, e: sum((F.when(F.col(c) > F.lit(float(v)), 1).otherwise(0) for v in e), F.lit(0)).cast("int")
    return df.withColumns({f"b_{c[2:]}": count(c, np.unique(edges[k])) for k, c in enumerate(names)})


def global_bin_aggregate(df: DataFrame, keep: list[str]) -> DataFrame:
    """K3's layer: (keep.., feature, bin, m, l) by hash aggregation alone."""
    names = sorted((c for c in df.columns if c.startswith("b_")), key=lambda c: int(c[2:]))
    return df.select(*keep, "r", F.posexplode(F.array(*names)).alias("feature", "bin")).groupBy(*keep, "feature", "bin").agg(F.count("*").cast("double").alias("m"), F.sum("r").alias("l"))


def sibling_by_subtraction(parent: DataFrame, child: DataFrame) -> DataFrame:
    """The other child's fixed bins: parent less child (only for fixed bins: adaptive ones do not subtract)."""
    c = child.select("feature", "bin", F.col("m").alias("cm"), F.col("l").alias("cl"))
    both = parent.join(c, ["feature", "bin"], "left")
    return both.select("feature", "bin", (F.col("m") - F.coalesce("cm", F.lit(0.0))).alias("m"), (F.col("l") - F.coalesce("cl", F.lit(0.0))).alias("l")).filter("m > 0")
