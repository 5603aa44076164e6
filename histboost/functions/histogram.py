"""Adaptive histograms of (centroid p, count m, response sum r): building, merging, and their kernels.

A histogram has at most ``bins`` entries with strictly increasing centroids.  A new value is a bin of
its own (equal centroids coincide); beyond the limit the two nearest neighbours become one bin at
their weighted mean.  Counts and response sums are conserved, only positions are approximate.
"""

from __future__ import annotations

import bisect
import heapq
from collections.abc import Iterable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BIN = "struct<p:double,m:double,r:double>"
HISTOGRAM = f"array<{BIN}>"
Triple = tuple[float, float, float]


class Histogram:
    """K1, the sequential kernel: values one by one, in the order they come."""

    def __init__(self, bins: int, triples: Iterable[Triple] = ()):
        self.bins = bins
        self.p: list[float] = []
        self.m: list[float] = []
        self.r: list[float] = []
        for t in triples:
            self.add(*t)

    def add(self, x: float, weight: float, response: float) -> None:
        at = bisect.bisect_left(self.p, x)
        if at < len(self.p) and self.p[at] == x:
            self.m[at] += weight
            self.r[at] += response
            return
        self.p.insert(at, x)
        self.m.insert(at, weight)
        self.r.insert(at, response)
        if len(self.p) > self.bins:
            self.join(min(range(len(self.p) - 1), key=lambda k: self.p[k + 1] - self.p[k]))

    def join(self, k: int) -> None:
        """Bins k and k + 1 become one."""
        both = self.m[k] + self.m[k + 1]
        self.p[k : k + 2] = [(self.m[k] * self.p[k] + self.m[k + 1] * self.p[k + 1]) / both]
        self.r[k : k + 2] = [self.r[k] + self.r[k + 1]]
        self.m[k : k + 2] = [both]

    def absorb(self, other: Histogram) -> Histogram:
        """Merging: the other's bins are inserted one by one."""
        for t in other.triples():
            self.add(*t)
        return self

    def triples(self) -> list[Triple]:
        return list(zip(self.p, self.m, self.r))


def shrink(p: np.ndarray, m: np.ndarray, r: np.ndarray, bins: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Ordered distinct centroids brought down to ``bins`` by joining nearest neighbours, nearest first.
    A heap over the gaps: the same joins as one at a time, n log n instead of n squared."""
    n = len(p)
    if n <= bins:
        return p, m, r
    p, m, r = p.astype(float).tolist(), m.astype(float).tolist(), r.astype(float).tolist()
    after, before, age = list(range(1, n + 1)), list(range(-1, n - 1)), [0] * n
    heap = [(p[k + 1] - p[k], p[k], k, 0, 0) for k in range(n - 1)]
    heapq.heapify(heap)
    alive = [True] * n
    while n > bins:
        _, _, k, mine, theirs = heapq.heappop(heap)
        nxt = after[k]
        if not alive[k] or nxt >= len(p) or age[k] != mine or age[nxt] != theirs:
            continue
        both = m[k] + m[nxt]
        p[k], m[k], r[k] = (m[k] * p[k] + m[nxt] * p[nxt]) / both, both, r[k] + r[nxt]
        alive[nxt], after[k] = False, after[nxt]
        age[k] += 1
        if after[k] < len(p):
            before[after[k]] = k
            heapq.heappush(heap, (p[after[k]] - p[k], p[k], k, age[k], age[after[k]]))
        if before[k] >= 0:
            heapq.heappush(heap, (p[k] - p[before[k]], p[before[k]], before[k], age[before[k]], age[k]))
        n -= 1
    keep = [k for k in range(len(p)) if alive[k]]
    return np.array([p[k] for k in keep]), np.array([m[k] for k in keep]), np.array([r[k] for k in keep])


def shrink_rows(p: np.ndarray, m: np.ndarray, r: np.ndarray, bins: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Many histograms at once: rows of ascending centroids, empty where the count is 0, each brought down as by
    ``shrink``.  Returns the rows pushed to the left, and the size of each."""
    order = np.argsort(m <= 0, axis=1, kind="stable")
    size = (m > 0).sum(axis=1)
    width = max(int(size.max(initial=0)), 1)
    pad = lambda v: np.concatenate([np.take_along_axis(np.broadcast_to(v, m.shape), order[:, :width], 1).astype(float), np.zeros((len(m), 1))], axis=1)
    p, m, r = pad(p), pad(m), pad(r)
    at = np.arange(width + 1)[None, :]
    after = np.where(at + 1 < size[:, None], at + 1, width)  # the last column stands for "none"
    before = np.where((at > 0) & (at < size[:, None]), at - 1, width)
    alive = at < size[:, None]
    gap = np.where(after < width, np.take_along_axis(p, after, 1) - p, np.inf)
    gap[~alive] = np.inf
    left, live = size.copy(), np.nonzero(size > bins)[0]
    while len(live):
        k = np.argmin(gap if len(live) == len(gap) else gap[live], axis=1)
        n = after[live, k]
        mine, theirs = m[live, k], m[live, n]
        here = (mine * p[live, k] + theirs * p[live, n]) / (mine + theirs)
        p[live, k], m[live, k] = here, mine + theirs
        r[live, k] += r[live, n]
        alive[live, n], gap[live, n] = False, np.inf
        far, back = after[live, n], before[live, k]
        after[live, k], before[live, far] = far, k
        gap[live, k] = np.where(far < width, p[live, far] - here, np.inf)
        gap[live, back] = np.where(back < width, here - p[live, back], np.inf)
        left[live] -= 1
        live = live[left[live] > bins]
    order = np.argsort(~alive, axis=1, kind="stable")[:, : max(1, min(bins, width))]
    return *(np.take_along_axis(v, order, 1) for v in (p, m, r)), left


def batched(x: np.ndarray, r: np.ndarray, bins: int, chunk: int = 4096) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """K4: chunks are sorted in and the excess joined at once; the order inside a chunk does not matter."""
    p, m, s = np.zeros(0), np.zeros(0), np.zeros(0)
    for lo in range(0, len(x), chunk):
        p, m, s = joined([(p, m, s), (x[lo : lo + chunk], np.ones(len(x[lo : lo + chunk])), r[lo : lo + chunk])], bins)
    return p, m, s


def joined(some: list[tuple[np.ndarray, np.ndarray, np.ndarray]], bins: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Histograms (or unit bins) taken together at once and brought down; their order does not matter."""
    p, at = np.unique(np.concatenate([h[0] for h in some]), return_inverse=True)
    return shrink(p, *(np.bincount(at, np.concatenate([h[k] for h in some]), minlength=len(p)) for k in (1, 2)), bins)


def _kernel_rows(kernel: str, bins: int, keys: list[str], value: str, response: str, order: list[str]):
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        key = [pdf[k].iloc[0] for k in keys]
        pdf = pdf.sort_values(order, kind="stable").dropna(subset=[value])
        x, r = pdf[value].to_numpy(float), pdf[response].to_numpy(float)
        if kernel == "batched":
            h = list(zip(*batched(x, r, bins)))
        else:
            h = Histogram(bins, ((a, 1.0, b) for a, b in zip(x, r))).triples()
        return pd.DataFrame([[*key, n, *t] for n, t in enumerate(h)], columns=[*keys, "bin", "p", "m", "r"])

    return run


#: Rows that ``abreast`` takes at a time, and histograms below which it goes on one by one.
ABREAST_ROWS, FEW = 1 << 18, 8


def _insert_abreast(p: np.ndarray, m: np.ndarray, r: np.ndarray, size: np.ndarray, x: np.ndarray, response: np.ndarray) -> None:
    """``Histogram.add`` of one value to each row of centroids (ascending, one column more than bins, ``inf`` where
    there is none), in place and in the same arithmetic."""
    n, width = len(x), p.shape[1]
    at, columns = (p < x[:, None]).sum(axis=1), np.arange(width)[None, :]
    same = (at < size) & (p[np.arange(n), np.minimum(at, width - 1)] == x)
    hit, new = np.nonzero(same)[0], np.nonzero(~same)[0]
    m[hit, at[hit]] += 1.0
    r[hit, at[hit]] += response[hit]
    spread = np.maximum(columns - (columns > at[new, None]), 0)
    p_, m_, r_ = (np.take_along_axis(v[new], spread, 1) for v in (p, m, r))
    here = np.arange(len(new))
    p_[here, at[new]], m_[here, at[new]], r_[here, at[new]] = x[new], 1.0, response[new]
    size[new] += 1
    if len(full := np.nonzero(size[new] == width)[0]):
        fp, fm, fr = p_[full], m_[full], r_[full]
        here, k = np.arange(len(full)), np.argmin(fp[:, 1:] - fp[:, :-1], axis=1)
        both = fm[here, k] + fm[here, k + 1]
        fp[here, k], fr[here, k], fm[here, k] = (fm[here, k] * fp[here, k] + fm[here, k + 1] * fp[here, k + 1]) / both, fr[here, k] + fr[here, k + 1], both
        close = np.minimum(columns + (columns > k[:, None]), width - 1)
        for into, v, empty in ((p_, fp, np.inf), (m_, fm, 0.0), (r_, fr, 0.0)):
            v = np.take_along_axis(v, close, 1)
            v[:, -1] = empty
            into[full] = v
        size[new[full]] -= 1
    p[new], m[new], r[new] = p_, m_, r_


def abreast(x: np.ndarray, response: np.ndarray, starts: np.ndarray, bins: int, first: Histogram) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """The sequential kernel for many keys side by side: key g has the values from ``starts[g]`` to ``starts[g + 1]``, and
    the first key goes on from ``first``.  Every step inserts the next value of all keys.  Returns rows and their sizes."""
    length = np.diff(starts)
    order = np.argsort(-length, kind="stable")
    p, m, r = np.full((len(length), bins + 1), np.inf), np.zeros((len(length), bins + 1)), np.zeros((len(length), bins + 1))
    size, begin, length = np.zeros(len(length), np.int64), starts[:-1][order], length[order]
    zero = int(np.nonzero(order == 0)[0][0])
    n = size[zero] = len(first.p)
    p[zero, :n], m[zero, :n], r[zero, :n] = first.p, first.m, first.r
    step, many = 0, len(length)
    while many := int(np.searchsorted(-length[:many], -step)):
        if many < FEW:
            break
        _insert_abreast(p[:many], m[:many], r[:many], size[:many], x[begin[:many] + step], response[begin[:many] + step])
        step += 1
    for g in range(many):
        h = Histogram(bins)
        h.p, h.m, h.r = (v[g, : size[g]].tolist() for v in (p, m, r))
        for a, b in zip(x[begin[g] + step : begin[g] + length[g]].tolist(), response[begin[g] + step : begin[g] + length[g]].tolist()):
            h.add(a, 1.0, b)
        n = size[g] = len(h.p)
        p[g, :n], m[g, :n], r[g, :n] = h.p, h.m, h.r
    back = np.argsort(order, kind="stable")
    return p[back], m[back], r[back], size[back]


def _abreast_rows(keys: list[str], bins: int):
    """Rows sorted by key and order to histograms; the last key of a chunk goes on in the next from what it has."""

    def changes(column: pa.ChunkedArray) -> np.ndarray:
        codes = column.combine_chunks().dictionary_encode(null_encoding="encode")
        codes = codes.indices.to_numpy(zero_copy_only=False)
        return codes[1:] != codes[:-1]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        open_key, held = None, Histogram(bins)

        def record(table: pa.Table, p: np.ndarray, m: np.ndarray, r: np.ndarray, size: np.ndarray) -> pa.RecordBatch:
            of, at = np.repeat(np.arange(len(size)), size), np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size)
            columns = [table.column(k).take(pa.array(of)).combine_chunks() for k in keys]
            return pa.RecordBatch.from_arrays([*columns, pa.array(at, pa.int32()), *(pa.array(v[of, at]) for v in (p, m, r))], names=[*keys, "bin", "p", "m", "r"])

        def kept() -> pa.RecordBatch:
            return record(open_key, *(np.array([v]) for v in (held.p, held.m, held.r)), np.array([len(held.p)]))

        for table in chunked(batches, ABREAST_ROWS):
            first = table.slice(0, 1).select(keys)
            if open_key is not None and not first.equals(open_key):
                yield kept()
                held = Histogram(bins)
            new = np.zeros(table.num_rows - 1, bool)
            for k in keys:
                new |= changes(table.column(k))
            starts = np.concatenate([[0], np.nonzero(new)[0] + 1, [table.num_rows]])
            x, response = (table.column(c).to_numpy() for c in ("_x", "_r"))
            p, m, r, size = abreast(x, response, starts, bins, held)
            done = len(size) - 1
            if done:
                yield record(table.select(keys).take(pa.array(starts[:done])), p[:done], m[:done], r[:done], size[:done])
            open_key, held = table.slice(int(starts[-2]), 1).select(keys).combine_chunks(), Histogram(bins)
            held.p, held.m, held.r = (v[done, : size[done]].tolist() for v in (p, m, r))
        if open_key is not None:
            yield kept()

    return run


def chunked(batches: Iterable[pa.RecordBatch], rows: int) -> Iterator[pa.Table]:
    """Batches taken together to tables of about ``rows`` rows."""
    some: list[pa.RecordBatch] = []
    for batch in batches:
        some += [batch] * bool(batch.num_rows)
        if sum(b.num_rows for b in some) >= rows:
            yield pa.Table.from_batches(some)
            some = []
    if some:
        yield pa.Table.from_batches(some)


def _key_schema(df: DataFrame, keys: list[str]) -> str:
    return ", ".join(f"{k} {df.schema[k].dataType.simpleString()}" for k in keys)


def build(df: DataFrame, keys: list[str], value: str, response: str, bins: int, order: list[str], kernel: str = "sequential") -> DataFrame:
    """One histogram per key, a row per bin: keys.., bin, p, m, r.  Null values are left out.

    ``sequential`` and ``batched`` see a key's rows in one task (the reference kernels, for groups that
    fit one); ``native`` folds the ordered rows in Catalyst; ``abreast`` is the sequential kernel for many
    keys side by side, streamed over sorted rows in bounded memory.  At scale use the growers' summaries, which
    build per part and merge.
    """
    if kernel == "native":
        rows = F.array_sort(F.collect_list(F.struct(*order, F.col(value).cast("double").alias("_x"), F.col(response).cast("double").alias("_r"))))
        folded = df.filter(F.col(value).isNotNull()).groupBy(*keys).agg(rows.alias("_rows")).select(*keys, fold(F.col("_rows"), bins).alias("h"))
        return exploded(folded, keys)
    schema = f"{_key_schema(df, keys)}, bin int, p double, m double, r double"
    if kernel == "abreast":
        x = F.col(value).cast("double")
        rows = df.filter(x.isNotNull() & ~F.isnan(x)).withColumns({"_x": x, "_r": F.col(response).cast("double")})
        dealt = rows.select(*dict.fromkeys([*keys, *order]), "_x", "_r").repartition(*keys).sortWithinPartitions(*keys, *(F.col(c).asc_nulls_last() for c in order))
        return dealt.select(*keys, "_x", F.coalesce("_r", F.lit(float("nan"))).alias("_r")).mapInArrow(_abreast_rows(keys, bins), schema)
    return df.select(*dict.fromkeys([*keys, value, response, *order])).groupBy(*keys).applyInPandas(_kernel_rows(kernel, bins, keys, value, response, order), schema)


def exploded(df: DataFrame, keys: list[str], column: str = "h") -> DataFrame:
    return df.select(*keys, F.posexplode(column).alias("bin", "_b")).select(*keys, "bin", "_b.p", "_b.m", "_b.r")


def _inserted(h: Column, p: Column, m: Column, r: Column) -> Column:
    same = F.filter(h, lambda b: b["p"] == p)
    own = F.struct(p.alias("p"), (m + F.coalesce(F.get(same, F.lit(0))["m"], F.lit(0.0))).alias("m"), (r + F.coalesce(F.get(same, F.lit(0))["r"], F.lit(0.0))).alias("r"))
    return F.array_sort(F.concat(F.filter(h, lambda b: b["p"] != p), F.array(own)))


def _nearest_joined(h: Column, bins: int) -> Column:
    gaps = F.transform(F.sequence(F.lit(1), F.size(h) - 1), lambda k: F.struct((F.get(h, k)["p"] - F.get(h, k - 1)["p"]).alias("d"), k.alias("k")))
    k = F.array_min(gaps)["k"]
    one, two = F.get(h, k - 1), F.get(h, k)
    both = F.struct(((one["m"] * one["p"] + two["m"] * two["p"]) / (one["m"] + two["m"])).alias("p"), (one["m"] + two["m"]).alias("m"), (one["r"] + two["r"]).alias("r"))
    return F.when(F.size(h) > bins, F.concat(F.slice(h, F.lit(1), k - 1), F.array(both), F.slice(h, k + 2, F.size(h)))).otherwise(h)


def fold(rows: Column, bins: int) -> Column:
    """K1c: the sequential kernel as a Catalyst fold over ordered structs with ``_x`` and ``_r``."""
    empty = F.array().cast(HISTOGRAM)
    grown = lambda h, row: F.struct(_inserted(h, row["_x"], F.lit(1.0), row["_r"]).alias("h"))
    step = lambda h, row: _nearest_joined(grown(h, row)["h"], bins)
    return F.aggregate(rows, empty, step)


def _merged_rows(bins: int, keys: list[str], order: str):
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        key = [pdf[k].iloc[0] for k in keys]
        ordered = pdf.sort_values([order, "bin"], kind="stable")
        h = Histogram(bins, zip(ordered["p"], ordered["m"], ordered["r"])).triples()
        return pd.DataFrame([[*key, n, *t] for n, t in enumerate(h)], columns=[*keys, "bin", "p", "m", "r"])

    return run


def merge(bin_rows: DataFrame, keys: list[str], bins: int, order: str = "worker_id") -> DataFrame:
    """Histograms of several workers (rows of keys, ``order``, bin, p, m, r) merged in worker order."""
    return bin_rows.groupBy(*keys).applyInPandas(_merged_rows(bins, keys, order), f"{_key_schema(bin_rows, keys)}, bin int, p double, m double, r double")


def merge_pairwise(bin_rows: DataFrame, keys: list[str], bins: int, fan_in: int, parts: int, order: str = "worker_id") -> DataFrame:
    """Without a master: neighbours merge ``fan_in`` at a time until one histogram is left per key."""
    while parts > 1:
        merged = merge(bin_rows.withColumn("_up", F.floor(F.col(order) / fan_in).cast("int")), [*keys, "_up"], bins, order)
        bin_rows, parts = merged.withColumnRenamed("_up", order), -(-parts // fan_in)
    return bin_rows.drop(order)


def numeric_builtin(df: DataFrame, keys: list[str], value: str, bins: int) -> DataFrame:
    """K5: Spark's own histogram of the same family, counts only."""
    return df.groupBy(*keys).agg(F.histogram_numeric(F.col(value).cast("double"), F.lit(bins)).alias("h")).select(*keys, F.posexplode("h").alias("bin", "b")).select(*keys, "bin", F.col("b.x").alias("p"), F.col("b.y").alias("m"))


def class_histograms(df: DataFrame, keys: list[str], value: str, label: str, bins: int, order: list[str]) -> DataFrame:
    """The classification form: a histogram of counts per class, the class as one more key."""
    return build(df.withColumn("_one", F.lit(1.0)), [*keys, label], value, "_one", bins, order).drop("r")
