"""The worked example, and what must hold for any histogram."""

import math
from fractions import Fraction

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from histboost.functions import histogram, interp, splits
from histboost.functions.histogram import Histogram, batched, shrink

X = [23, 19, 10, 16, 36, 2, 9, 32, 30, 45]
R = [2, 1, 0, 1, 4, 0, 0, 3, 3, 4]
LAST = [(2, 1, 0), (9.5, 2, 0), (58 / 3, 3, 4), (98 / 3, 3, 10), (45, 1, 4)]
pairs = st.lists(st.tuples(st.integers(-50, 50), st.integers(-5, 5)), min_size=1, max_size=80)


def built(x, r, bins):
    return Histogram(bins, ((float(a), 1.0, float(b)) for a, b in zip(x, r)))


@pytest.mark.parametrize("n,want", [(5, [(10, 1, 0), (16, 1, 1), (19, 1, 1), (23, 1, 2), (36, 1, 4)]), (6, [(2, 1, 0), (10, 1, 0), (17.5, 2, 2), (23, 1, 2), (36, 1, 4)]), (8, [(2, 1, 0), (9.5, 2, 0), (17.5, 2, 2), (23, 1, 2), (34, 2, 7)]), (10, LAST)])
def test_golden_stream(n, want):
    assert np.allclose(built(X[:n], R[:n], 5).triples(), want)


def test_golden_merge_of_two_workers():
    one, two = built(X[:5], R[:5], 5), built(X[5:], R[5:], 5)
    assert np.allclose(one.absorb(two).triples(), LAST)


def test_golden_interpolation_and_gains():
    p, m, r = map(np.array, zip(*LAST))
    count, total = interp.cum_at(p, m, r, np.array([20, 27, 58 / 3, 15, 1, 46]))
    assert np.allclose(count, [4.65, 6.225, 4.5, 22801 / 6962, 0, 10]) and np.allclose(total, [2.2075, 5.291875, 2, 2178 / 3481, 0, 18])
    s = interp.uniform_thresholds(p, m, 5)
    assert np.allclose(s, [9.5, 17.6462000600, 26.0, 34.8512002484])
    count, total = interp.cum_at(p, m, r, s)
    assert np.allclose([splits.gain_value(a, b, 18, 10) for a, b in zip(total, count)], [8.1, 14.1494953618, 15.2510416667, 8.6623763770])


def test_golden_exact_gains(spark):
    rows = spark.createDataFrame([(0, 0, float(x), float(r)) for x, r in zip(X, R)], "leaf int, feature int, x double, r double")
    got = splits.exact_candidates(rows).orderBy("s").collect()
    assert [r["s"] for r in got] == [5.5, 9.5, 13.0, 17.5, 21.0, 26.5, 31.0, 34.0, 40.5]
    assert np.allclose([r["gain"] for r in got], [3.6, 8.1, 13.8857142857, 16.0166666667, 19.6, 19.2666666667, 14.9333333333, 12.1, 5.3777777778])
    assert splits.best_per_leaf(splits.exact_candidates(rows)).first()["s"] == 21.0
    ranged = splits.exact_candidates_ranged(rows).orderBy("s").collect()
    assert [(r["s"], r["m"], r["l"]) for r in ranged] == [(r["s"], r["m"], r["l"]) for r in got]
    costs = {r["s"]: r["cost"] for r in splits.brute_force(rows).collect()}
    whole = np.var(R) * 10
    assert all(whole - costs[r["s"]] == pytest.approx(r["gain"]) for r in got)


@settings(max_examples=80, deadline=None)
@given(pairs, pairs, st.integers(2, 12))
def test_invariants(a, b, bins):
    one, two = built(*zip(*a), bins), built(*zip(*b), bins)
    x, r = zip(*(a + b))
    h = Histogram(bins, one.triples()).absorb(two)
    for t, values in ((one, a), (h, a + b)):
        assert len(t.p) <= bins and all(u < v for u, v in zip(t.p, t.p[1:]))
        assert min(v for v, _ in values) - 1e-9 <= t.p[0] and t.p[-1] <= max(v for v, _ in values) + 1e-9
        assert sum(t.m) == pytest.approx(len(values)) and sum(t.r) == pytest.approx(sum(v for _, v in values), abs=1e-9)
        assert sum(p * m for p, m in zip(t.p, t.m)) == pytest.approx(sum(v for v, _ in values), abs=1e-6)
    if len(set(x)) <= bins:
        assert h.p == sorted({float(v) for v in x}) and h.m == [x.count(int(v)) for v in h.p]
    p, m, s = map(np.array, zip(*h.triples()))
    at = np.linspace(p[0] - 1, p[-1] + 1, 41)
    count, total = interp.cum_at(p, m, s, at)
    assert (np.diff(count) >= -1e-9).all() and count[0] == 0 and total[0] == 0 and count[-1] == pytest.approx(len(x)) and total[-1] == pytest.approx(sum(r), abs=1e-9)
    assert np.allclose(interp.cum_at(p, m, m, at)[1], count)
    for k in (2, 5):
        cut = interp.uniform_thresholds(p, m, k)
        assert len(cut) == k - 1 and (np.diff(cut) >= -1e-9).all()
        inside = (cut > p[0]) & (cut < p[-1])
        assert np.allclose(interp.cum_at(p, m, s, cut)[0][inside], (np.arange(1, k) * len(x) / k)[inside])
    gains = [splits.gain_value(v, c, sum(r), len(x)) for c, v in zip(*map(np.ndarray.tolist, interp.cum_at(p, m, m * (sum(r) / len(x)), at)))]
    assert all(g == pytest.approx(0, abs=1e-6) for g in gains if math.isfinite(g))


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(0, 1000), min_size=1, max_size=60, unique=True), st.integers(1, 10))
def test_shrinking_is_joining_one_pair_at_a_time(x, bins):
    p = np.array(sorted(x), float)
    slow = Histogram(10**9, ((v, 1.0, v) for v in p))
    while len(slow.p) > bins:
        slow.join(min(range(len(slow.p) - 1), key=lambda k: slow.p[k + 1] - slow.p[k]))
    assert np.allclose(list(zip(*shrink(p, np.ones(len(p)), p, bins))), slow.triples())


def test_batched_kernel_conserves_and_ignores_order_inside_a_chunk():
    rng = np.random.default_rng(0)
    x, r = rng.standard_normal(5000), rng.integers(0, 5, 5000).astype(float)
    a = batched(x, r, 20, 10_000)
    order = rng.permutation(5000)
    assert np.allclose(a, batched(x[order], r[order], 20, 10_000)) and a[1].sum() == 5000 and a[2].sum() == pytest.approx(r.sum())


def test_reduced_error_is_the_gain_in_exact_arithmetic():
    x, y = [1, 2, 2, 5, 7], [3, -1, 4, 0, 2]
    for s in (2, 3, 6):
        sides = [[b for a, b in zip(x, y) if a < s], [b for a, b in zip(x, y) if a >= s]]
        sse = lambda v: sum((Fraction(t) - Fraction(sum(v), len(v))) ** 2 for t in v)
        want = sse(y) - sum(sse(v) for v in sides)
        assert splits.gain_value(sum(sides[0]), len(sides[0]), sum(y), len(y)) == pytest.approx(float(want))


@pytest.mark.parametrize("kernel", ["sequential", "native"])
def test_native_fold_is_the_sequential_kernel(spark, kernel):
    rng = np.random.default_rng(1)
    rows = [(k % 3, k, float(v) if v > -40 else None, float(w)) for k, (v, w) in enumerate(zip(rng.integers(-50, 50, 120), rng.integers(-3, 3, 120)))]
    df = spark.createDataFrame(rows, "g int, n int, x double, r double")
    got = {g: [(r["p"], r["m"], r["r"]) for r in part] for g, part in _groups(histogram.build(df, ["g"], "x", "r", 6, ["n"], kernel))}
    for g in range(3):
        want = Histogram(6, ((x, 1.0, r) for k, n, x, r in rows if k == g and x is not None)).triples()
        assert np.allclose(got[g], want)
    assert histogram.build(df.limit(0), ["g"], "x", "r", 6, ["n"], kernel).count() == 0


def _groups(df):
    out = {}
    for r in df.orderBy("g", "bin").collect():
        out.setdefault(r["g"], []).append(r)
    return out.items()


def test_merging_flat_and_pairwise(spark):
    rows = [(k % 4, k, float((k * 37) % 101), float(k % 3)) for k in range(200)]
    df = spark.createDataFrame(rows, "worker_id int, n int, x double, r double").withColumn("g", F.lit(1))
    parts = histogram.build(df, ["g", "worker_id"], "x", "r", 8, ["n"])
    flat, tree = histogram.merge(parts, ["g"], 8), histogram.merge_pairwise(parts, ["g"], 8, 2, 4)
    for h in (flat, tree):
        total = h.agg(F.sum("m").alias("m"), F.sum("r").alias("r"), F.count("*").alias("n")).first()
        assert total["m"] == pytest.approx(200) and total["r"] == pytest.approx(sum(r for *_, r in rows)) and total["n"] <= 8
    lossless = histogram.merge(histogram.build(df, ["g", "worker_id"], "x", "r", 500, ["n"]), ["g"], 500)
    assert lossless.count() == len({x for *_, x, _ in rows})
    assert histogram.merge(histogram.build(df.filter("worker_id = 0"), ["g", "worker_id"], "x", "r", 8, ["n"]), ["g"], 8).exceptAll(histogram.build(df.filter("worker_id = 0"), ["g"], "x", "r", 8, ["n"])).count() == 0


def test_histograms_abreast_are_the_sequential_ones(spark, monkeypatch):
    """Many keys side by side, a few long ones, a key over several chunks, missing keys and values: bit by bit the same."""
    rng = np.random.default_rng(5)
    rows = [(g, n, float(rng.choice([rng.integers(9), rng.normal()])) if n % 7 else None, float(n % 3)) for g, size in [(None, 5), *((g, int(rng.integers(1, 40))) for g in range(60)), (60, 900)] for n in range(size)]
    df = spark.createDataFrame(rows, "g int, n int, x double, r double")
    for chunk in (64, 1 << 18):
        monkeypatch.setattr(histogram, "ABREAST_ROWS", chunk)
        one, other = (histogram.build(df, ["g"], "x", "r", 5, ["n"], k) for k in ("abreast", "native"))
        assert one.count() == other.count() > 200 and one.exceptAll(other).count() == 0
    assert histogram.build(df.limit(0), ["g"], "x", "r", 5, ["n"], "abreast").count() == 0


def test_parts_have_their_histograms_abreast(spark, sf, monkeypatch):
    """The fold in Catalyst takes some ten microseconds a value: the query of all parts must not run on it."""
    from histboost import catalogue

    monkeypatch.setattr(histogram, "fold", lambda *a: (_ for _ in ()).throw(AssertionError("folded in Catalyst")))
    assert catalogue.hist_build_part(spark, sf).agg({"m": "sum"}).first()[0] == spark.read.parquet(f"{sf}/lineitem.parquet").count()
