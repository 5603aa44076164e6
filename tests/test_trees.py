"""Growers, boosting, metrics, losses, plans, streams."""

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from histboost import plans, streaming
from histboost.functions import losses, metrics
from histboost.operators import baselines, boost, experiments, grow
from histboost.operators.tree import Tree, leaf_values, routed, routed_by_table
from histboost.sources import datasets, from_sparse_text, materialise, to_sparse_text, with_row_id


@pytest.fixture(scope="module")
def lines(spark, sf):
    return materialise(datasets.lines(spark, sf), "lines")


@pytest.fixture(scope="module")
def train(lines):
    return lines.filter("split = 'train'").withColumn("r", F.col("label").cast("double"))


@pytest.fixture(scope="module")
def atoms(spark):
    rng = np.random.default_rng(2)
    x = rng.integers(0, 6, (400, 3)).astype(float)
    y = (x[:, 0] > 2) * 2 + (x[:, 1] > 3) * (x[:, 0] <= 2) + rng.integers(0, 2, 400)
    pdf = pd.DataFrame({"row_id": range(400), "query_id": np.arange(400) // 20, "label": y.astype(int), "worker_id": np.arange(400) % 4, **{f"f_{k}": x[:, k] for k in range(3)}})
    return spark.createDataFrame(pdf).withColumn("r", F.col("label").cast("double"))


def shape(t):
    return {v: (t.feature[v], round(t.threshold[v], 6)) for v in t.feature}


def test_exact_growers_agree(train):
    want = grow.ExactGrower(3).grow(train)
    for g in (grow.ExactGrower(3, ranged=True), grow.FeatureParallelGrower(3), grow.SubtreeParallelGrower(3, switch_depth=1)):
        got = g.grow(train)
        assert shape(got) == shape(want) and all(got.value[v] == pytest.approx(want.value[v]) for v in want.leaves())


def test_exact_tree_matches_local_growth(atoms):
    pdf = atoms.orderBy("row_id").toPandas()
    x, r = pdf[["f_0", "f_1", "f_2"]].to_numpy(), pdf["r"].to_numpy()
    assert shape(grow.grow_locally(x, r, 3)) == shape(grow.ExactGrower(3).grow(atoms))


def test_kernels_without_loss_agree(atoms):
    """With room for every value all kernels and worker counts see the same data: one and the same tree."""
    shapes = [shape(grow.HistogramGrower(2, 50, kernel=k, workers=w).grow(atoms)) for k in ("micro", "sequential", "batched") for w in (1, 5)]
    assert all(s == shapes[0] for s in shapes) and len(shapes[0]) == 3
    exact = grow.ExactGrower(2).grow(atoms)
    assert {f for f, _ in shapes[0].values()} == {f for f, _ in shape(exact).values()}
    for w in (1, 5):  # fixed bins that hold every value score the exact splits: the same rows on either side
        fixed = grow.HistogramGrower(2, 50, kernel="global", workers=w).grow(atoms)
        assert {v: (f, np.floor(s)) for v, (f, s) in shape(fixed).items()} == {v: (f, np.floor(s)) for v, (f, s) in shape(exact).items()}
        assert all(fixed.gain[v] == pytest.approx(exact.gain[v]) and fixed.size[v] == exact.size[v] for v in exact.feature)


def test_fine_bins_match_a_reference(spark):
    """The default kernel against plain arithmetic: fine bins by sorting, nearest bins joined one at a time."""
    rng = np.random.default_rng(11)
    n, fine, bins = 3000, 40, 12
    x, r = np.column_stack([rng.standard_normal(n), rng.integers(0, 9, n).astype(float), rng.exponential(1, n)]), rng.standard_normal(n)
    pdf = pd.DataFrame({"row_id": range(n), "query_id": 0, "worker_id": 0, "r": r + (x[:, 0] > 0.3), **{f"f_{k}": x[:, k] for k in range(3)}})
    g = grow.HistogramGrower(1, bins, workers=3, fine=fine)
    df = spark.createDataFrame(pdf)
    edges = grow.fine_edges(df, ["f_0", "f_1", "f_2"], fine)
    for row in g.summaries(g.prepare(df), Tree()).collect():
        mine = np.arange(n) % 3 == row["worker_id"]
        v, y = x[mine, row["feature"]], pdf["r"].to_numpy()[mine]
        code = np.array([sum(e < a for e in edges[row["feature"]]) for a in v])
        h = [(v[code == c].mean(), (code == c).sum(), y[code == c].sum()) for c in np.unique(code)]
        while len(h) > bins:
            k = min(range(len(h) - 1), key=lambda i: h[i + 1][0] - h[i][0])
            (p, m, s), (q, o, t) = h[k], h[k + 1]
            h[k : k + 2] = [((m * p + o * q) / (m + o), m + o, s + t)]
        assert row["leaf"] == [0] and row["rows"] == [mine.sum()] and row["size"] == [len(h)]
        assert all(row[c] == pytest.approx([b[k] for b in h]) for k, c in enumerate("pmr"))


def test_splits_from_histograms_are_nearly_the_best(train):
    regret = {k: experiments.split_regret(train, grow.HistogramGrower(1, 25, kernel=k, workers=4)).first()["regret"] for k in ("sequential", "micro", "batched", "global")}
    assert all(-1e-9 <= x < 0.06 for x in regret.values())  # thresholds of equal mass do not fall on the best midpoint
    assert max(regret["micro"], regret["batched"]) <= regret["sequential"] + 0.01 and regret["global"] < 0.01


def test_a_worker_is_a_task_however_the_table_is_split(spark, train):
    from histboost.operators.blocks import bucketed_scans, worker_slots

    assert len(set(worker_slots(spark, 37))) == 37
    for size, workers in (("20000", 1), ("20000", 5), ("128m", 1), ("128m", 9), ("128m", 16)):
        spark.conf.set("spark.sql.files.maxPartitionBytes", size)
        try:
            blocks = grow.HistogramGrower(1, 10, workers=workers).prepare(train)
            with bucketed_scans(spark):
                seen = blocks.filter("block >= 0").select("slot", "worker_id", F.spark_partition_id().alias("part")).distinct().collect()
                assert len(seen) == workers == len({r["part"] for r in seen})
            found = {r["worker_id"]: sum(r["m"]) for r in grow.HistogramGrower(1, 10, workers=workers).summaries(blocks, Tree()).filter("feature = 0").collect()}
            assert found == {r["w"]: r["n"] for r in train.groupBy((F.col("row_id") % workers).cast("int").alias("w")).agg(F.count("*").cast("double").alias("n")).collect()}
        finally:
            spark.conf.unset("spark.sql.files.maxPartitionBytes")


def test_responses_return_to_their_blocks_without_moving_features(lines):
    from histboost.operators.blocks import bucketed_scans, unpacked

    df = lines.filter("split = 'train'")
    g, loss = grow.HistogramGrower(3, 25, workers=5, leaf_values="newton"), losses.PairwiseHinge()
    blocks = g.prepare(df.withColumn("h", F.lit(0.5) * F.col("f_0")))
    t = g.grow(g.with_responses(blocks, grow.State(), loss), grow.State())
    state = grow.State((t,), 0.3)
    work = g.with_responses(blocks, state, loss)
    with bucketed_scans(df.sparkSession):
        plans.assert_plan(work, exchanges=0)
        got = {r["row_id"]: (r["r"], r["w"]) for r in unpacked(work, ["r", "w"], lambda b: {"z": b.column("r")}, "z double", []).collect()}
    scored = boost.BoostModel([t], 0.3).predict(df, ["row_id", "query_id", "label", "f_0"]).withColumn("h", F.lit(0.5) * F.col("f_0") + F.col("score"))
    want = {r["row_id"]: (r["r"], r["w"]) for r in loss.second(scored).collect()}
    assert len(got) == len(want) and all(got[k] == pytest.approx(v) for k, v in want.items())
    sums = {}
    tree = g.grow(work)
    rows = {r["row_id"]: r["leaf"] for r in routed(df, tree).select("row_id", "leaf").collect()}
    for k, (a, b) in want.items():
        s = sums.setdefault(rows[k], [0.0, 0.0])
        s[0], s[1] = s[0] + a, s[1] + b
    assert all(tree.value[v] == pytest.approx(a / b if b else 0.0) for v, (a, b) in sums.items())


def test_training_in_one_task_is_the_same_training(lines, monkeypatch):
    df = lines.filter("split = 'train'")
    growers = {
        "plain": grow.HistogramGrower(3, 25, workers=3), "pairwise": grow.HistogramGrower(2, 10, workers=9, merge="tree", fan_in=2), "sampled": grow.HistogramGrower(2, 25, workers=3, feature_fraction=0.5),
        "global": grow.HistogramGrower(2, 25, kernel="global"), "interpolated": grow.HistogramGrower(2, 25, leaf_values="interpolated"), "exact": grow.ExactGrower(3),
    }
    near = experiments.fitted(df, growers, 3, 0.3)
    monkeypatch.setattr(experiments, "IN_TASK_BYTES", 0)
    far = experiments.fitted(df, growers, 3, 0.3)
    for name in growers:
        for a, b in zip(near[name].trees, far[name].trees, strict=True):
            assert shape(a) == shape(b) and all(a.value[v] == pytest.approx(b.value[v]) for v in b.leaves()), name


def test_queries_are_optional(lines):
    df = lines.filter("split = 'train'")
    with_, without = (boost.fit(x, n_trees=2, grower=grow.HistogramGrower(2, 10, workers=2)) for x in (df, df.drop("query_id")))
    assert [shape(t) for t in with_.trees] == [shape(t) for t in without.trees]


def test_unknown_grades_raise(spark):
    df = spark.createDataFrame([(0, 0, 7, 0.0), (0, 1, 1, 0.0)], "query_id long, row_id long, label int, h double")
    for run in (lambda: losses.PairwiseHinge().gradient(df), lambda: metrics.pairwise_loss(df, "h")):
        with pytest.raises(Exception, match="a grade is not one of"):
            run().collect()


def test_pair_measures_without_pairs(spark):
    rng = np.random.default_rng(4)
    rows = [(int(q), k, int(g), float(h)) for k, (q, g, h) in enumerate(zip(rng.integers(0, 5, 90), rng.integers(0, 5, 90), rng.choice([-1.0, 0.0, 0.25, 0.5, 2.0], 90)))]
    df = spark.createDataFrame(rows, "query_id long, row_id long, label int, score double")
    for margin in (0.5, 1.0):
        got, want = metrics.pairwise_loss(df, margin=margin).first(), metrics.pairwise_loss_listed(df, margin=margin).first()
        assert got["pairs"] == want["pairs"] and (got["loss"], got["accuracy"]) == pytest.approx((want["loss"], want["accuracy"]))
    assert metrics.pairwise_loss(df.limit(0)).first()["pairs"] == 0


def test_subtrees_by_rows(train):
    want = grow.ExactGrower(4).grow(train)
    for rows in (0, 200, 10**9):
        got = grow.SubtreeParallelGrower(4, switch_rows=rows).grow(train)
        assert shape(got) == shape(want) and all(got.value[v] == pytest.approx(want.value[v]) for v in want.leaves())


def test_class_trees(spark):
    rng = np.random.default_rng(7)
    x = rng.uniform(0, 1, (2000, 3))
    cls = np.where(x[:, 0] < 0.5, np.where(x[:, 1] < 0.3, 0, 1), 2)
    pdf = pd.DataFrame({"row_id": range(2000), "worker_id": 0, "label": cls, **{f"f_{k}": x[:, k] for k in range(3)}})
    for criterion in ("gini", "entropy"):
        t = grow.ClassHistogramGrower(2, 32, 3, criterion, workers=4).grow(spark.createDataFrame(pdf))
        assert (t.feature[0], t.feature[1]) == (0, 1) and abs(t.threshold[0] - 0.5) < 0.05 and abs(t.threshold[1] - 0.3) < 0.05
        assert np.mean(t.predict(x) == cls) > 0.95 and sum(t.size[v] for v in t.leaves()) == 2000
    with pytest.raises(ValueError, match="twoing"):
        grow.ClassHistogramGrower(criterion="twoing")


@pytest.mark.parametrize("settings", [{}, {"kernel": "sequential", "bins": 10}, {"merge": "tree", "fan_in": 2, "workers": 12}, {"leaf_values": "interpolated"}, {"feature_fraction": 0.5, "workers": 6}, {"missing": "left", "fill": None}])
def test_histogram_trees_are_sound(lines, train, settings):
    df = datasets.inject_missing(train, 37) if settings.get("missing") else train
    g = grow.HistogramGrower(3, **{"bins": 25, **settings})
    t = g.grow(g.prepare(df))
    assert t.depth() <= 3 and len(t.leaves()) <= 8 and all(x > 0 for x in t.gain.values())
    if settings.get("leaf_values") != "interpolated":
        n = train.count()
        assert sum(t.size[v] for v in t.leaves()) == n
        assert sum(t.size[v] * t.value[v] for v in t.leaves()) == pytest.approx(train.agg(F.sum("r")).first()[0])


def test_summaries_do_not_grow_with_rows(train):
    g = grow.HistogramGrower(1, 10, workers=4)
    small = experiments.communication(g.prepare(train.filter("row_id % 3 = 0")), Tree(), g).first()
    large = experiments.communication(g.prepare(train), Tree(), g).first()
    assert (small["histograms"], small["messages"]) == (large["histograms"], large["messages"]) == (14, 56) and large["bytes"] <= 56 * 10 * 24
    two = Tree()
    two.split(0, 0, 20.5, 1.0)
    deep = experiments.communication(g.prepare(train), two, g).first()
    assert deep["messages"] == 56 and deep["histograms"] == 28 and deep["bytes"] > large["bytes"]


def test_routing_three_ways(train):
    t = Tree()
    t.split(0, 0, 20.5, 0.0)
    t.split(2, 9, 25.0, 0.0)
    by_expression = {r["row_id"]: r["leaf"] for r in routed(train, t).select("row_id", "leaf").collect()}
    pdf = train.toPandas()
    assert dict(zip(pdf["row_id"], t.route(pdf[[f"f_{k}" for k in range(14)]].to_numpy(float)))) == by_expression
    spark, names = train.sparkSession, [f"f_{k}" for k in range(14)]
    now = train.withColumn("leaf", F.lit(0))
    for v in (0, 2):
        now = routed_by_table(now, spark.createDataFrame([(v, t.feature[v], t.threshold[v])], "leaf int, feature int, s double"), names)
    assert {r["row_id"]: r["leaf"] for r in now.select("row_id", "leaf").collect()} == by_expression
    assert leaf_values(routed(train, t)).agg(F.sum("m")).first()[0] == len(pdf)


def test_training_error_never_rises_and_checkpoints_change_nothing(lines, tmp_path):
    df = lines.filter("split = 'train'")
    g = grow.HistogramGrower(3, 25, workers=4)
    one = boost.fit(df, n_trees=5, step=0.5, grower=g, checkpoint_every=100)
    two = boost.fit(df, n_trees=5, step=0.5, grower=g, checkpoint_every=2)
    assert [shape(t) for t in one.trees] == [shape(t) for t in two.trees]
    curve = boost.staged_eval(one, df, 1).orderBy("iter").collect()
    assert [r["iter"] for r in curve] == [1, 2, 3, 4, 5] and all(b["rmse"] <= a["rmse"] + 1e-12 for a, b in zip(curve, curve[1:]))
    scored = {r["row_id"]: r["score"] for r in one.predict(df).collect()}
    one.save(df.sparkSession, f"file://{tmp_path}/m")
    again = boost.BoostModel.load(df.sparkSession, f"file://{tmp_path}/m")
    kernel = {r["row_id"]: r["score"] for r in again._scored(df, ["row_id"], None, "double").collect()}
    assert all(kernel[k] == pytest.approx(v) for k, v in scored.items())


def test_learning_beats_trivial_rankers_and_one_more_level_pays(lines):
    sets = {s: lines.filter(F.col("split") == s) for s in ("train", "valid", "test")}
    trivial = {r["ranker"]: r["ndcg"] for r in baselines.trivial(sets["test"]).collect()}
    curve = {(r["config"], r["iter"]): r for r in experiments.compensation(sets, 3, 25, 10).collect()}
    last = {c: r["ndcg"] for (c, k), r in curve.items() if k == 10}
    assert min(last.values()) > trivial["one_feature"] > trivial["constant"] - 0.05
    assert abs(last["hist d=3"] - last["exact d=3"]) <= 0.04 and last["hist d=4"] >= last["exact d=3"] - 0.02
    assert trivial["ideal"] >= max(last.values())


def test_workers_do_not_matter_much(lines):
    sets = {s: lines.filter(F.col("split") == s) for s in ("train", "valid", "test")}
    got = experiments.workers_sweep(sets, (1, 4, 16), 3, 25, 4, 0.3).collect()
    assert max(r["ndcg"] for r in got) - min(r["ndcg"] for r in got) < 0.04 and max(r["ndcg_scaled"] for r in got) == 1.0


def test_metrics_of_a_worked_example(spark):
    rows = [(0, k, g, float(-k)) for k, g in enumerate([3, 4, 0, 1])] + [(1, 9, 0, 1.0)]
    df = spark.createDataFrame(rows, "query_id long, row_id long, label int, score double")
    err = {r["query_id"]: r["err"] for r in metrics.err_by_query(df).collect()}
    assert err[0] == pytest.approx(0.70172119140625) and err[1] == 0
    ndcg = lambda **k: {r["query_id"]: r["ndcg"] for r in metrics.ndcg_by_query(df, **k).collect()}
    assert ndcg()[0] == pytest.approx(0.8482723291) and ndcg(k=2)[0] == pytest.approx(0.8479354820)
    assert ndcg()[1] == 0 and ndcg(empty="one")[1] == 1 and 1 not in ndcg(empty="skip")
    monotone = df.withColumn("score", F.exp(F.col("score") * 3))
    assert metrics.err_by_query(monotone).exceptAll(metrics.err_by_query(df)).count() == 0


def test_losses(spark):
    rng = np.random.default_rng(0)
    rows = [(int(q), k, int(g), float(h)) for k, (q, g, h) in enumerate(zip(rng.integers(0, 4, 60), rng.integers(0, 5, 60), rng.choice([0.0, 0.25, 0.5, 2.0], 60)))]
    df = spark.createDataFrame(rows, "query_id long, row_id long, label int, h double")
    want = dict.fromkeys(range(60), 0.0)
    for q, i, y, h in rows:
        for q2, j, y2, h2 in rows:
            if q == q2 and y > y2:
                slack = max(0.0, 1 - (h - h2))
                want[i] += 2 * slack
                want[j] -= 2 * slack
    for form in ("gradient", "gradient_by_pairs"):
        got = {r["row_id"]: r["r"] for r in getattr(losses.PairwiseHinge(), form)(df).collect()}
        assert all(got[k] == pytest.approx(v, abs=1e-9) for k, v in want.items())
    sums = losses.ListwiseSoftmax().gradient(df).groupBy("query_id").agg(F.sum("r").alias("s")).collect()
    assert all(r["s"] == pytest.approx(0, abs=1e-9) for r in sums)
    own = losses.ArrowLoss(lambda y, h: np.sign(y - h)).gradient(df).filter("r <> signum(label - h)").count()
    assert own == 0 and losses.ordinal_targets(df, 3).filter("label NOT IN (0, 1)").count() == 0


def test_plans(train, spark, sf):
    g = grow.ExactGrower()
    plans.assert_plan(metrics.err_by_query(train.withColumn("score", F.col("f_0"))), exchanges=2)
    wide = spark.read.parquet(f"{sf}/lineitem.parquet").filter("l_quantity < 10").select("l_suppkey")
    plans.assert_plan(wide, exchanges=0, reads={"l_suppkey", "l_quantity"})
    assert any("l_quantity" in f for f in plans.pushed_filters(wide))
    plans.assert_plan(g.layer(train, Tree()), no_cartesian=True)
    small, big = plans.choose_physical(plans.TrainingStats(1000, 10, 4, 3, 25)), plans.choose_physical(plans.TrainingStats(10**11, 700, 100_000, 5, 50))
    assert small.kernel == "sequential" and small.merge == "flat" and big.merge == "tree" and big.kernel == "micro" and 2 <= big.fan_in <= 64
    with pytest.raises(AssertionError):
        plans.assert_plan(wide, reads={"l_suppkey"})


def test_streamed_histograms_equal_batch_ones(spark, sf):
    from histboost.functions import histogram

    stream = streaming.event_stream(spark, sf).withColumn("one", F.lit(1.0)).select("user_id", "event_id", "value", "one")
    got = streaming.run_once(streaming.histograms(stream, ["user_id"], "value", "one", 6, "event_id"), "test_hist", "update")
    batch = histogram.build(spark.read.parquet(f"{sf}/events.parquet").withColumn("one", F.lit(1.0)), ["user_id"], "value", "one", 6, ["event_id"])
    assert got.exceptAll(batch).count() == 0 and got.count() == batch.count()


def test_text_format_and_row_ids(spark, sf):
    df = spark.createDataFrame([(0, 5, 1.5, None), (4, 6, None, -2.0)], "label int, query_id long, f_0 double, f_1 double")
    back = from_sparse_text(to_sparse_text(df, ["f_0", "f_1"]), 2)
    assert back.exceptAll(df).count() == 0 and back.count() == 2
    assert from_sparse_text(spark.createDataFrame([("1 qid:3 2:0.5 # note",), ("",)], "value string"), 2).collect() == [(1, 3, None, 0.5)]
    ids = with_row_id(spark.read.parquet(f"{sf}/orders.parquet"), ["o_totalprice", "o_orderkey"]).orderBy("row_id").toPandas()
    assert list(ids["row_id"]) == list(range(len(ids))) and ids["o_totalprice"].is_monotonic_increasing


@pytest.mark.parametrize("unknown", [{"kernel": "exact"}, {"kernel": "native"}, {"merge": "ring"}, {"leaf_values": "median"}, {"missing": "best"}])
def test_growers_refuse_what_they_do_not_do(unknown):
    with pytest.raises(ValueError, match=next(iter(unknown.values()))):
        grow.HistogramGrower(3, 25, **unknown)


@pytest.mark.parametrize("name", ["class_split_gini", "class_split_entropy"])
def test_class_split_queries_score_all_features(spark, sf, name):
    from histboost import catalogue

    assert sorted(r["feature"] for r in getattr(catalogue, name)(spark, sf).collect()) == list(range(64))


def test_class_splits(spark, sf):
    pdf = pd.DataFrame({"row_id": range(200), "worker_id": np.arange(200) % 3, "cls": (np.arange(200) >= 100).astype(int), "a": np.arange(200.0), "b": np.arange(200.0) % 7})
    for criterion in ("gini", "entropy"):
        got = {r["feature"]: r for r in grow.class_split(spark.createDataFrame(pdf), ["a", "b"], "cls", 20, criterion).collect()}
        assert got[0]["gain"] > 10 * max(got[1]["gain"], 1e-9) and abs(got[0]["s"] - 100) < 12


def test_estimator_and_sql_surface(spark, lines):
    from histboost.estimator import HistBoostRegressor

    model = HistBoostRegressor(maxIter=2, maxDepth=2, maxBins=10).fit(lines.filter("split = 'train'"))
    assert "score" in model.transform(lines.filter("split = 'test'")).columns
    from histboost import udx

    udx.register(spark)
    spark.createDataFrame([(model.model.to_json(),)], "j string").createOrReplaceTempView("models")
    assert spark.sql("SELECT count(*) FROM models, LATERAL tree_nodes(j)").first()[0] == sum(len(t.rows()) for t in model.model.trees)
    h = "array(named_struct('p', 1D, 'm', 2D, 'r', 1D), named_struct('p', 3D, 'm', 2D, 'r', 3D))"
    row = spark.sql(f"SELECT hist_cum({h}, 2D) AS c, hist_uniform({h}, 2) AS u, hist_merge2({h}, {h}, 2) AS m, split_gain(1D, 2D, 4D, 4D) AS g").first()
    assert (row["c"]["m"], row["c"]["l"]) == (2.0, 1.25) and row["u"] == [2.0] and [b["m"] for b in row["m"]] == [4.0, 4.0] and row["g"] == pytest.approx(0.5 + 4.5 - 4)


def test_entry_and_registry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() > 0
    assert set(e.oracle_sql()) <= set(e.queries()) and len(e.queries()) > 120


def test_streams_leave_their_rows_in_the_shared_folder(spark, sf):
    """No row of a stream's result is held by the driver (a table in memory would be): the result is files."""
    from histboost import catalogue_relational as queries

    events = spark.read.parquet(f"{sf}/events.parquet")
    got, want = queries.stream_join_static(spark, sf), events.join(events.groupBy("user_id").agg(F.count("*").alias("n")), "user_id").select("event_id", "n")
    assert got.inputFiles() and got.exceptAll(want).count() == want.exceptAll(got).count() == 0
    stream = streaming.event_stream(spark, sf)
    for mode in ("complete", "update"):
        got = streaming.run_once(stream.groupBy("event_type").agg(F.count("*").alias("n")), "by_type", mode)
        assert got.inputFiles() and sorted(map(tuple, got.collect())) == sorted(map(tuple, events.groupBy("event_type").agg(F.count("*").alias("n")).collect()))
    assert streaming.run_once(stream.filter("false"), "nothing").count() == 0


def test_stream_dedup_leaves_files(spark, sf):
    from histboost import catalogue_relational as queries

    got = queries.stream_dedup(spark, sf)
    assert got.inputFiles() and got.count() == got.distinct().count() == spark.read.parquet(f"{sf}/events.parquet").count()


def test_stream_score_leaves_files(spark, sf):
    from histboost import catalogue_relational as queries

    got, want = queries.stream_score(spark, sf), spark.read.parquet(f"{sf}/events.parquet").select("event_id", F.when(F.col("value") < 50, 0.1).otherwise(0.3))
    assert got.inputFiles() and got.exceptAll(want).count() == want.exceptAll(got).count() == 0


def events_folder(spark, tmp_path) -> str:
    """Events as a folder of files, with missing values, a repeated identifier and a time before 1970."""
    rows = [(1, None, 1, "click", None, "{}"), (2, "1960-01-01", 1, "click", 60.0, "{}"), (3, "2024-01-01", 1, "click", float("nan"), "{}"), (3, "2024-01-09", 1, "click", 49.0, "{}"), (None, "2024-01-01", 1, "click", 50.0, "{}")]
    df = spark.createDataFrame(rows, streaming.EVENTS.replace("timestamp_ntz", "string"))
    df.withColumn("ts", F.col("ts").cast("timestamp_ntz")).repartition(3).write.parquet(f"{tmp_path}/events.parquet")
    return str(tmp_path)


def test_stream_score_of_a_folder_and_missing_values(spark, tmp_path):
    """A table may be a folder of files; a missing value is not below the threshold, as in SQL."""
    from histboost import catalogue_relational as queries

    got = queries.stream_score(spark, events_folder(spark, tmp_path)).collect()
    assert sorted(map(tuple, got), key=str) == sorted([(1, 0.3), (2, 0.3), (3, 0.3), (3, 0.1), (None, 0.3)], key=str)


def test_stream_dedup_of_a_folder_and_old_times(spark, tmp_path):
    """Nothing is late in a run's first batch, and only the identifiers are written."""
    from histboost import catalogue_relational as queries

    got = queries.stream_dedup(spark, events_folder(spark, tmp_path))
    assert sorted((r[0] for r in got.collect()), key=str) == [1, 2, 3, None]
    assert {c for f in got.inputFiles() for c in spark.read.parquet(f).columns} == {"event_id"}


def test_feature_columns_are_streamed(train, monkeypatch):
    """No task holds a column: splits are found over batches, with prefix sums that run on; missing values included."""
    holed = datasets.inject_missing(train, 30)
    monkeypatch.setattr(grow, "exact_best", None)
    train.sparkSession.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")
    try:
        for rows in (train, holed.fillna(-1.0, datasets.feature_columns(train))):
            got, want = (g.grow(rows) for g in (grow.FeatureParallelGrower(2), grow.ExactGrower(2, ranged=False)))
            assert got.feature == want.feature and got.threshold == pytest.approx(want.threshold) and got.gain == pytest.approx(want.gain)
        known = grow.FeatureParallelGrower().layer(holed, Tree()).first()
        assert known["m_all"] < holed.count() and 0 < known["m"] < known["m_all"]
    finally:
        train.sparkSession.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")


def test_subtrees_that_do_not_fit_a_task_go_on_by_layers(train, monkeypatch):
    want, sizes, local = grow.ExactGrower(3).grow(train), [], grow.ExactGrower.layer
    fits = 8 * (len(datasets.feature_columns(train)) + 1) * 900
    monkeypatch.setattr(grow, "SUBTREE_BYTES", fits)
    monkeypatch.setattr(grow.ExactGrower, "layer", lambda self, df, tree: sizes.append(tree.depth()) or local(self, df, tree))
    got = grow.SubtreeParallelGrower(3, switch_depth=1).grow(train)
    assert got.feature == want.feature and got.threshold == want.threshold and [got.value[v] for v in got.leaves()] == pytest.approx([want.value[v] for v in want.leaves()])
    assert sizes == [0, 1, 2] or (sizes == [0, 1] and max(n for v, n in want.size.items() if v > 2) <= 900)


def test_bins_share_a_layout(spark, sf, monkeypatch):
    """The grid of workers and bins lays the rows out once for each number of workers and takes the fine bins once."""
    from histboost import catalogue

    calls = {"packed": 0, "fine_edges": 0}
    for name in calls:
        real = getattr(grow, name)
        monkeypatch.setattr(grow, name, lambda *a, _real=real, _name=name: calls.update({_name: calls[_name] + 1}) or _real(*a))
    assert catalogue.communication_bytes(spark, sf).count() == 27 and calls == {"packed": 3, "fine_edges": 1}


@pytest.mark.parametrize("name", ["join_cross", "leaderboard"])
def test_these_queries_read_their_tables_by_spark(spark, sf, name):
    from histboost import catalogue, catalogue_relational

    got = catalogue_relational.QUERIES[name](spark, sf)
    assert any(f.endswith(("lineitem.parquet", "events.parquet")) for f in got.inputFiles())
    import duckdb

    con = duckdb.connect()
    for t in ("lineitem", "events"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    assert sorted(map(tuple, got.collect())) == sorted(con.execute(catalogue.ORACLES[name]).fetchall())


def test_training_on_ranks_is_the_same_training(lines, monkeypatch):
    df = lines.filter("split = 'train'")
    growers = {"three": grow.HistogramGrower(3, 25, workers=3), "as laid out": grow.HistogramGrower(4, 50), "interpolated": grow.HistogramGrower(2, 10, workers=1, leaf_values="interpolated"), "exact": grow.ExactGrower(3)}
    near = experiments.fitted(df, growers, 3, 0.3)
    monkeypatch.setattr(experiments, "RANKS_BYTES", 0)
    monkeypatch.setattr(experiments, "IN_TASK_BYTES", 0)
    far = experiments.fitted(df, growers, 3, 0.3)
    for name in growers:
        for a, b in zip(near[name].trees, far[name].trees, strict=True):
            assert shape(a) == shape(b) and all(a.value[v] == pytest.approx(b.value[v]) for v in b.leaves()), name


def test_models_are_evaluated_in_one_pass(lines, monkeypatch):
    """Whole queries across chunks, cuts, missing values: the figures of ``staged_eval``, one shuffle for all models."""
    train, test = (lines.filter(f"split = '{s}'") for s in ("train", "test"))
    models = experiments.fitted(train, {"a": grow.HistogramGrower(2, 10), "b": grow.HistogramGrower(3, 25)}, 4, 0.3)
    test = datasets.inject_missing(test, 20)
    for rows in (64, 1 << 16):
        monkeypatch.setattr(experiments, "EVALUATED_ROWS", rows)
        got = {(r["config"], r["iter"]): r for r in experiments.evaluated(models, test, 3, "test").collect()}
        assert sorted(got) == [("a", 3), ("a", 4), ("b", 3), ("b", 4)]
        for name, model in models.items():
            for want in boost.staged_eval(model, test, 3, config=name, split="test").collect():
                assert [got[name, want["iter"]][c] for c in ("err", "ndcg", "rmse")] == pytest.approx([want[c] for c in ("err", "ndcg", "rmse")], rel=1e-9)


@pytest.mark.parametrize("ranges", [1 << 13, 16])
def test_training_by_all_tasks_together_is_the_same_training(lines, monkeypatch, ranges):
    """F1 to F4: sets larger than a task; histograms of several workers, exact splits by values and by ranges of values."""
    from histboost.operators import peers

    df = lines.filter("split = 'train'")
    growers = {"three": grow.HistogramGrower(3, 25, workers=3), "as laid out": grow.HistogramGrower(4, 50), "interpolated": grow.HistogramGrower(2, 10, workers=1, leaf_values="interpolated"), "exact": grow.ExactGrower(3)}
    near, calls = experiments.fitted(df, growers, 3, 0.3), []
    monkeypatch.setattr(experiments, "RANKS_BYTES", 0)
    monkeypatch.setattr(experiments, "IN_TASK_BYTES", 0)
    monkeypatch.setattr(experiments, "trained", lambda *a: calls.append(1) or peers.trained(*a))
    monkeypatch.setattr(peers, "RANGES", ranges)
    monkeypatch.setattr(peers, "COUNT_ROWS", 700)
    together = experiments.fitted(df, growers, 3, 0.3)
    assert calls
    for name in growers:
        for a, b in zip(near[name].trees, together[name].trees, strict=True):
            assert shape(a) == shape(b) and all(a.value[v] == pytest.approx(b.value[v]) and a.size[v] == b.size[v] for v in b.leaves()), name


def test_folds_train_together(spark, sf, monkeypatch):
    """five folds of a large set are read and shuffled once, with the figures of a training per fold."""
    wide, growers = datasets.wide(spark, sf), {"hist": grow.HistogramGrower(3, 25), "exact": grow.ExactGrower(2)}
    want = experiments.folds(wide, growers, 3, 0.3, 5, 2).collect()
    monkeypatch.setattr(experiments, "RANKS_BYTES", 0)
    monkeypatch.setattr(experiments, "_one_fold", None)
    got = {(r["config"], r["fold"]): r for r in experiments.folds(wide, growers, 3, 0.3, 5, 2).collect()}
    assert len(got) == len(want) == 12
    for r in want:
        assert [got[r["config"], r["fold"]][c] for c in ("iter", "err", "ndcg", "rmse")] == pytest.approx([r[c] for c in ("iter", "err", "ndcg", "rmse")])
