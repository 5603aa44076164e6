"""Near-duplicate vectors, search and components, against brute force."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from histboost.llm.code_search import code_search, encode, estimate
from histboost.llm.components import connected_components
from histboost.llm.near_vectors import block_plan, near_vectors, rotated_steps

SCHEMA = "vec_id long, embedding array<float>, label int"


def brute(rows, cosine=0.95):
    """(vec_id, n_links, component_id) of rows in order, by rows."""
    x = [np.array(v, float) if v is not None and all(c is not None for c in v) and len(v) else None for _, v in rows]
    ok = [v is not None and np.isfinite(v).all() and (v * v).sum() > 0 for v in x]
    n = len(rows)
    link = [[i != j and ok[i] and ok[j] and len(x[i]) == len(x[j]) and x[i] @ x[j] >= cosine * np.sqrt(x[i] @ x[i]) * np.sqrt(x[j] @ x[j]) for j in range(n)] for i in range(n)]
    label = list(range(n))
    for _ in range(n):
        label = [min([label[i]] + [label[j] for j in range(n) if link[i][j]]) for i in range(n)]
    least = {}
    for k in range(n):
        least[label[k]] = min(least.get(label[k], rows[k][0]), rows[k][0])
    return sorted((rows[k][0], sum(link[k]), least[label[k]]) for k in range(n))


def cases():
    rng = np.random.default_rng(3)
    base = rng.standard_normal((30, 16))
    rows = [(k, (base[k % 30] * rng.uniform(0.5, 2) + rng.standard_normal(16) * rng.choice([0.05, 0.15, 0.3])).tolist()) for k in range(160)]
    rows += [(200, None), (201, [0.0] * 16), (202, [float("nan")] + [1.0] * 15), (203, [None] + [1.0] * 15), (204, [float("inf")] * 16), (205, []), (206, [1.0, 0.0]), (207, [0.9999, 0.001])]
    rows += [(300 + k, rows[0][1]) for k in range(5)] + [(300, rows[0][1])]
    return [(i, None if v is None else [None if c is None else float(np.float32(c)) for c in v]) for i, v in rows]


@pytest.mark.parametrize("tile_rows,grid,block", [(16_384, None, 8), (16, 3, 4), (40, 1, 16)])
def test_near_vectors_match_brute_force(spark, tile_rows, grid, block):
    rows = cases()
    df = spark.createDataFrame([(i, v, 0) for i, v in rows], SCHEMA).withColumn("sid", F.lit(1)).withColumn("digest", F.lit("x"))
    got = near_vectors(df, tile_rows=tile_rows, grid_dims=grid, block_dim=block).collect()
    assert sorted((r["vec_id"], r["n_links"], r["component_id"]) for r in got) == brute(rows)
    assert all(r["kept"] == (r["vec_id"] == r["component_id"]) for r in got)


def test_near_vectors_empty_and_null_ids(spark):
    assert near_vectors(spark.createDataFrame([], SCHEMA)).count() == 0
    got = near_vectors(spark.createDataFrame([(None, [1.0, 0.0], 0), (5, [1.0, 0.0], 0), (None, None, 0)], SCHEMA)).collect()
    assert sorted((r["vec_id"] is None, r["n_links"], r["component_id"] or 0, r["kept"]) for r in got) == [(False, 1, 5, True), (True, 0, 0, True), (True, 1, 5, False)]


def test_pigeonhole_loses_no_link():
    rng = np.random.default_rng(0)
    x = rng.standard_normal((400, 24))
    y = x + rng.standard_normal((400, 24)) * rng.uniform(0.01, 0.4, (400, 1))
    close = (x * y).sum(1) >= 0.95 * np.linalg.norm(x, axis=1) * np.linalg.norm(y, axis=1)
    a, b = rotated_steps(x, 1), rotated_steps(y, 1)
    met = np.zeros(400, bool)
    for lo, hi, reach in block_plan(24, 8, 0.95):
        met |= ((a[:, lo:hi] - b[:, lo:hi]) ** 2).sum(1) <= reach
    assert close.sum() > 50 and met[close].all()


def test_rotation_is_the_same_in_any_batch():
    x = np.random.default_rng(2).standard_normal((50, 64))
    assert np.array_equal(rotated_steps(x, 1)[7:9], rotated_steps(x[7:9], 1))


def test_search_recall_scores_and_order(spark, sf):
    df = spark.read.parquet(f"{sf}/embeddings.parquet")
    pdf = df.toPandas().sort_values("vec_id")
    x, ids = np.array(pdf["embedding"].tolist(), float), pdf["vec_id"].to_numpy()
    for blocks in (32_768, 90):
        got = code_search(df, F.col("vec_id") % 20 == 0, block_rows=blocks).toPandas()
        hit = total = 0
        for q, part in got.groupby("query_id"):
            part = part.sort_values("rank")
            s = x @ x[ids == q][0]
            s[ids == q] = -np.inf
            want = ids[np.lexsort((ids, -s))[:20]]
            hit += len(set(want) & set(part["vec_id"]))
            total += 20
            assert list(part["rank"]) == list(range(1, 21)) and (np.diff(part["score"]) <= 1e-12).all()
            assert np.allclose(part["score"], [x[ids == v][0] @ x[ids == q][0] for v in part["vec_id"]], atol=1e-12)
        assert total == 20 * (ids % 20 == 0).sum() and hit / total >= 0.95


def test_search_edge_cases(spark):
    rows = [(0, [1.0, 0.0], 0), (1, [2.0, 0.0], 0), (2, [2.0, 0.0], 0), (3, None, 0), (4, [0.0, 0.0], 0), (20, [float("nan"), 1.0], 0), (None, [1.0, 1.0], 0), (5, [1.0, 1.0, 1.0], 0), (1, [2.0, 0.0], 0)]
    df = spark.createDataFrame(rows, SCHEMA).withColumn("score", F.lit("clash"))
    got = [(r["query_id"], r["rank"], r["vec_id"], r["score"]) for r in code_search(df, F.col("vec_id") % 20 == 0).orderBy("rank").collect()]
    assert got == [(0, 1, 1, 2.0), (0, 2, 1, 2.0), (0, 3, 2, 2.0)]
    assert code_search(spark.createDataFrame([], SCHEMA), F.col("vec_id") % 20 == 0).count() == 0


def test_estimates_stay_within_their_bounds():
    rng = np.random.default_rng(5)
    x, q = rng.standard_normal((2000, 64)), rng.standard_normal((20, 64))
    q /= np.linalg.norm(q, axis=1)[:, None]
    guess, half = estimate(*encode(x, x.mean(0), 3), q, 3, 3.0)
    assert (np.abs(guess - q @ x.T) <= half[None, :]).mean() > 0.99
    assert abs((guess - q @ x.T).mean()) < 0.02


def test_a_far_centroid_costs_neither_recall_nor_exact_scores(spark):
    rng = np.random.default_rng(8)
    share = []
    for norm in (0.0, 0.5, 0.9):
        x = rng.standard_normal((3000, 48))
        x = x / np.linalg.norm(x, axis=1)[:, None] * np.sqrt(1 - norm**2) + norm * np.eye(48)[0]
        rows = [(k, v.tolist(), 0) for k, v in enumerate(x)]
        rows += rows[:200:20]  # repeated queries
        got = code_search(spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int"), F.col("vec_id") % 60 == 0, block_rows=700, query_rows=20).toPandas()
        hit = 0
        for q, part in got.groupby("query_id"):
            part = part.sort_values("rank")
            assert list(part["rank"]) == list(range(1, 21)) and (part["vec_id"] != q).all()
            every = [(-(x[v] @ x[q]), v) for v, *_ in rows if v != q]
            hit += len(set(v for _, v in sorted(every)[:20]) & set(part["vec_id"]))
        assert got["query_id"].nunique() == 50 and len(got) == 1000 and hit >= 990
        share.append(got.groupby("query_id")["scored"].max().mean())
    assert max(share) <= 1.3 * share[0]


def test_a_repeated_query_is_asked_once(spark):
    rows = [(20, [1.0, 0.0]), (20, [1.0, 0.0]), (40, [0.0, 1.0]), (40, [0.0, 2.0]), (40, [0.5]), *((k, [1.0, k / 100]) for k in range(1, 13)), (13, [2.0])]
    got = code_search(spark.createDataFrame([(i, v, 0) for i, v in rows], SCHEMA), F.col("vec_id") % 20 == 0, k=10).collect()
    mine = {q: [r["vec_id"] for r in sorted(got, key=lambda r: r["rank"]) if r["query_id"] == q] for q in (20, 40)}
    assert mine == {20: list(range(1, 11)), 40: [13]}  # 40 asks with its shortest vector


def test_finite_vectors_of_any_size_take_part(spark):
    rows = [(1, [1e200, 0.0]), (2, [1e200, 1.0]), (3, [3.0, 0.0]), (4, [0.0, 1e-300]), (5, [0.0, 5e-324]), (6, [1e200, 1e200]), (7, [float("inf"), 0.0])]
    df = spark.createDataFrame([(i, v, 0) for i, v in rows], "vec_id long, embedding array<double>, label int")
    got = {r["vec_id"]: (r["n_links"], r["component_id"]) for r in near_vectors(df).collect()}
    assert got == {1: (2, 1), 2: (2, 1), 3: (2, 1), 4: (1, 4), 5: (1, 4), 6: (0, 6), 7: (0, 7)}
    import duckdb
    import pyarrow as pa

    from histboost.llm.catalogue import NEAR_VECTORS_SQL

    con = duckdb.connect()
    con.register("embeddings", pa.table({"vec_id": [i for i, _ in rows], "embedding": pa.array([v for _, v in rows], pa.list_(pa.float64()))}))
    assert {i: (n, c) for i, n, c, _ in con.execute(NEAR_VECTORS_SQL).fetchall()} == got
    found = code_search(df, F.col("vec_id") == 3, k=4).orderBy("rank").collect()
    assert [(r["vec_id"], r["score"]) for r in found] == [(1, 3e200), (2, 3e200), (6, 3e200), (4, 0.0)]


def test_components_match_union_find(spark):
    rng = np.random.default_rng(9)
    edges = [(int(a), int(b)) for a, b in rng.integers(0, 300, (170, 2))] + [(k, k + 1) for k in range(1000, 1040)] + [(5000, k) for k in range(5001, 5060)] + [(7, 7)]
    label = {}

    def find(v):
        while label.setdefault(v, v) != v:
            v = label[v]
        return v

    for a, b in edges:
        a, b = find(a), find(b)
        label[max(a, b)] = min(a, b)
    got = {r["node"]: r["label"] for r in connected_components(spark.createDataFrame(edges, "a long, b long"), "a", "b").collect()}
    assert all(got[v] == find(v) for v in got)
    assert {v for e in edges if e[0] != e[1] for v in e} == set(got)
    assert connected_components(spark.createDataFrame([], "a long, b long"), "a", "b").count() == 0
