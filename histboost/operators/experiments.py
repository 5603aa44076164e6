"""The experiments, re-expressed on the given tables: each returns a table of its figures."""

from __future__ import annotations

import time
from collections.abc import Iterator
from concurrent.futures import ThreadPoolExecutor
from functools import partial, reduce
from itertools import product

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import metrics
from ..functions.histogram import chunked
from ..sources import datasets, materialise
from .blocks import blocks_of, features_of, worker_slots
from .boost import BoostModel, fit
from .grow import ExactGrower, HistogramGrower, State, fine_edges, grow_locally
from .peers import fits, trained
from .ranked import boosted_by_codes, boosted_exactly, read_ranks
from .tree import NODE_SCHEMA, Tree

CURVE = "config string, split string, iter int, err double, ndcg double, rmse double"


def parts(df: DataFrame) -> dict[str, DataFrame]:
    kept = materialise(df, "set")
    return {s: kept.filter(F.col("split") == s) for s in ("train", "valid", "test")}


#: Trainings that are submitted side by side: each by itself leaves cores idle between its layers.
SIDE_BY_SIDE = 6


def together(runs: list) -> list:  # noqa: ANN401
    """Results of independent calls, submitted from as many threads."""
    with ThreadPoolExecutor(SIDE_BY_SIDE) as pool:
        return list(pool.map(lambda f: f(), runs))


def curves(sets: dict[str, DataFrame], growers: dict[str, object], n_trees: int, step: float, every: int, splits: tuple[str, ...] = ("valid", "test")) -> DataFrame:
    """Metric against iteration for each grower; the trainings run side by side."""
    models = fitted(sets["train"], growers, n_trees, step)
    return reduce(DataFrame.unionByName, together([partial(evaluated, models, sets[s], every, s) for s in splits]))


#: Rows of whole queries that ``evaluated`` takes at a time.
EVALUATED_ROWS = 65_536


def evaluated(models: dict[str, BoostModel], df: DataFrame, every: int, split: str, k: int = 10, g_max: int = 4, only: dict[str, int] | None = None) -> DataFrame:
    """``staged_eval`` of many models at once: the rows are shuffled by query once, and every model and cut is scored and
    ranked where the rows are.  A partition sends sums.  ``only``: the fold whose rows a model is evaluated on."""
    features, names = datasets.feature_columns(df), list(models)
    cuts = {n: sorted({*range(every, len(m.trees) + 1, every), len(m.trees)} - {0}) for n, m in models.items()}

    def sums(table: pa.Table) -> list[tuple]:
        if only is None:
            return sums_of(table, list(enumerate(names)))
        fold = table.column("fold").to_numpy()
        return [row for f in np.unique(fold) for row in sums_of(table.filter(pa.array(fold == f)), [(c, name) for c, name in enumerate(names) if only[name] == f])]

    def sums_of(table: pa.Table, some: list[tuple[int, str]]) -> list[tuple]:
        q, y = table.column("query_id").to_numpy(), table.column("label").to_numpy().astype(float)
        n, starts = len(q), np.concatenate([[0], np.nonzero(q[1:] != q[:-1])[0] + 1])
        of = np.repeat(np.arange(len(starts)), np.diff([*starts, n]))
        rank, g = np.arange(n) - starts[of] + 1, 2.0**y - 1
        gained = lambda order: np.bincount(of, np.where(rank <= k, g[order] / np.log2(rank + 1.0), 0.0))
        best, out, columns = gained(np.lexsort((-y, of))), [], {}

        def column(f: int, fill: float | None) -> np.ndarray:
            if (f, fill) not in columns:
                x = table.column(f"f_{f}").to_numpy().astype(float)
                columns[f, fill] = x if fill is None else np.where(np.isnan(x), fill, x)
            return columns[f, fill]

        for c, name in some:
            model, h = models[name], np.zeros(n)
            for t, tree in enumerate(model.trees):
                h = h + model.step * tree.arrays()[2][tree.route_columns(lambda f: column(f, model.fill), n)]  # noqa: B023
                if t + 1 in cuts[name]:
                    order = np.lexsort((-h, of))  # equal scores stay in row order
                    chance = g[order] / 2.0**g_max
                    past = np.cumsum(np.log1p(-chance)) - np.log1p(-chance)
                    err = chance * np.exp(past - past[starts][of]) / rank
                    ndcg = np.divide(gained(order), best, out=np.zeros(len(best)), where=best > 0)
                    out.append((c, t + 1, float(err.sum()), float(ndcg.sum()), float(((h - y) ** 2).sum()), float(len(starts)), float(n)))
        return out

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, total = None, {}

        def add(table: pa.Table) -> None:
            for row in sums(table):
                total[row[:2]] = total.get(row[:2], 0.0) + np.array(row[2:])

        for table in chunked(batches, EVALUATED_ROWS):
            table = table if held is None else pa.concat_tables([held, table])
            q = table.column("query_id").to_numpy()
            last = int(np.searchsorted(q, q[-1]))
            if last:
                add(table.slice(0, last))
            held = table.slice(last).combine_chunks()
        if held is not None:
            add(held)
        rows = [(*key, *v.tolist()) for key, v in total.items()]
        kinds = [pa.int32(), pa.int32()] + [pa.float64()] * 5
        yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], t) for k, t in enumerate(kinds)], names=["c", "iter", "err", "ndcg", "square", "queries", "n"])

    dealt = df.select("query_id", "row_id", "label", *(["fold"] if only else []), *features).repartition("query_id").sortWithinPartitions("query_id", "row_id")
    found = dealt.mapInArrow(run, "c int, iter int, err double, ndcg double, square double, queries double, n double").groupBy("c", "iter").agg(*(F.sum(c).alias(c) for c in ("err", "ndcg", "square", "queries", "n")))
    mean = [(F.col(c) / F.col("queries")).alias(c) for c in ("err", "ndcg")]
    return materialise(found.select(F.get(F.array(*map(F.lit, names)), F.col("c")).alias("config"), F.lit(split).alias("split"), "iter", *mean, F.sqrt(F.col("square") / F.col("n")).alias("rmse")), "curve")


#: Bytes of a training set up to which a configuration trains in one task, and the configurations are what runs in parallel.
IN_TASK_BYTES = 64 << 20


#: Bytes that a training set on ranks may take in one task.
RANKS_BYTES = 200 << 20


def _on_ranks(g: object) -> bool:
    """Can the grower be run on ranks?"""
    return type(g) is ExactGrower or (type(g) is HistogramGrower and (g.kernel, g.merge, g.feature_fraction, g.fill, g.fine) == ("micro", "flat", 1.0, 0.0, 255))


def _on_ranks_in_tasks(train: DataFrame, growers: dict[str, object], n_trees: int, step: float) -> dict[str, BoostModel]:
    """Configurations in a task of their own each, on the ranks of the features: one layout for all, read column by
    column without a shuffle."""
    spark, names = train.sparkSession, datasets.feature_columns(train)
    rows = train.fillna(0.0, names).withColumn("h", F.lit(0.0))
    blocks = HistogramGrower(kernel="sequential").prepare(rows)
    edges = fine_edges(rows, names) if any(isinstance(g, HistogramGrower) for g in growers.values()) else None
    places, ends, at = {}, [], 0
    for w, b, n in blocks.select("worker_id", "block", "n").orderBy("worker_id", "block").collect():  # a row a block, of a set that fits a task
        places[w, b] = (at, at + n)
        while len(ends) <= w:
            ends.append((at, at))
        ends[w], at = (ends[w][0], at + n), at + n

    def one(grower: object) -> BoostModel:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            data = read_ranks(batches, places, ends, len(names))
            if isinstance(grower, HistogramGrower):
                trees = boosted_by_codes(grower, data.dealt(grower.workers) if grower.workers else data, edges, n_trees, step)
            else:
                trees = boosted_exactly(data, n_trees, step, grower.max_depth)
            found = [row for k, t in enumerate(trees) for row in t.rows(k)]
            kinds = (pa.int32(), pa.int32(), pa.int32(), pa.int32(), pa.float64(), pa.float64(), pa.float64(), pa.float64(), pa.bool_())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*found), kinds)], names=[c.split()[0] for c in NODE_SCHEMA.split(", ")])

        columns = [("row_id", -2), ("label", -1), *((f"v_{k}", k) for k in range(len(names)))]
        read = reduce(DataFrame.union, [blocks.select(F.lit(k).alias("feature"), "worker_id", "block", F.col(c).alias("v")) for c, k in columns])
        rows = read.coalesce(1).mapInArrow(run, NODE_SCHEMA).collect()  # the model's nodes
        return BoostModel([Tree.of_rows([r for r in rows if r["tree"] == k]) for k in range(n_trees)], step)

    kept = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "64")  # blocks, not rows
    try:
        return dict(zip(growers, together([partial(one, g) for g in growers.values()])))
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", kept)


def fitted(train: DataFrame, growers: dict[str, object], n_trees: int, step: float) -> dict[str, BoostModel]:
    """A model per configuration, squared loss.  Sets that fit one task are trained there, one configuration a task, by
    the same worker and master roles; larger ones that fit the cluster's memory by all its tasks together, one
    configuration after the other; others from blocks on the whole cluster each, submitted side by side."""
    features, n = datasets.feature_columns(train), train.count()
    if 0 < n * (5 * len(features) + 60) <= RANKS_BYTES and all(map(_on_ranks, growers.values())):
        return _on_ranks_in_tasks(train, growers, n_trees, step)
    if n * len(features) * 9 > IN_TASK_BYTES and all(map(_on_ranks, growers.values())) and fits(train, n, len(features)):
        return {name: BoostModel(trees, step) for name, trees in trained(train, {name: (g, None) for name, g in growers.items()}, n_trees, step).items()}
    if n * len(features) * 9 > IN_TASK_BYTES or not all(type(g) in (HistogramGrower, ExactGrower) for g in growers.values()):
        models = together([partial(fit, train, n_trees=n_trees, step=step, grower=g) for g in growers.values()])
        return dict(zip(growers, models))
    layouts: dict[tuple, list[str]] = {}
    for name, g in growers.items():
        key = (g.workers, g.fine, g.fill, g.kernel in ("micro", "global")) if isinstance(g, HistogramGrower) else (1, 255, 0.0, False)
        layouts.setdefault(key, []).append(name)
    found = together([partial(_in_tasks, train, {n: growers[n] for n in names}, n_trees, step) for names in layouts.values()])
    return {name: model for some in found for name, model in some.items()}


def _in_tasks(train: DataFrame, growers: dict[str, object], n_trees: int, step: float) -> dict[str, BoostModel]:
    """Configurations that read the same blocks, each in a task of its own."""
    spark, names = train.sparkSession, list(growers)
    some = next(iter(growers.values()))
    layout = some if isinstance(some, HistogramGrower) else HistogramGrower(workers=1, kernel="sequential")
    blocks = layout.prepare(train.withColumn("h", F.lit(0.0)))
    features, slots = len(features_of(blocks)), worker_slots(spark, len(names))
    kept = {slot: growers[name] for slot, name in zip(slots, names)}

    def run(key: tuple, table: pa.Table) -> pa.Table:
        grower, slot = kept[key[0].as_py()], key[0].as_py()
        records = table.drop_columns(["run"]).sort_by([("worker_id", "ascending"), ("block", "ascending")]).to_batches(max_chunksize=1)
        if isinstance(grower, HistogramGrower):
            frames: dict[int, list[pa.RecordBatch]] = {}
            for one in records:
                frames.setdefault(one.column("worker_id")[0].as_py(), []).append(one)
            trees = grower.boosted_in_memory(frames, features, n_trees, step)
        else:
            b = next(b for _, b in blocks_of(iter(records), 1 << 62))
            x, h, trees = np.column_stack([b.value(f) for f in range(features)]), np.zeros(b.n), []
            for _ in range(n_trees):
                trees.append(grow_locally(x, b.column("label") - h, grower.max_depth))
                h = h + step * trees[-1].predict(x)
        rows = [(slot, *row) for k, t in enumerate(trees) for row in t.rows(k)]
        return pa.table([pa.array(c, t) for c, t in zip(zip(*rows), (pa.int32(), pa.int32(), pa.int32(), pa.int32(), pa.int32(), pa.float64(), pa.float64(), pa.float64(), pa.float64(), pa.bool_()))], names=["run", *(c.split()[0] for c in NODE_SCHEMA.split(", "))])

    runs = spark.createDataFrame([(s,) for s in slots], "run int")
    dealt = blocks.drop("slot").crossJoin(F.broadcast(runs)).repartition(len(names), "run")  # configurations times a set that fits a task
    rows = dealt.groupBy("run").applyInArrow(run, f"run int, {NODE_SCHEMA}").collect()  # the models: configurations, trees, nodes
    by_tree: dict[tuple[int, int], list] = {}
    for r in rows:
        by_tree.setdefault((r["run"], r["tree"]), []).append(r)
    return {name: BoostModel([Tree.of_rows(by_tree[slot, k]) for k in range(n_trees)], step) for slot, name in zip(slots, names)}


def accuracy_growers(bins: int, depths: tuple[int, ...], exact_depths: tuple[int, ...]) -> dict[str, object]:
    return {f"exact d={d}": ExactGrower(d) for d in exact_depths} | {f"hist d={d} b={bins}": HistogramGrower(d, bins) for d in depths}


def selected(curve: DataFrame, metric: str = "err") -> DataFrame:
    """Test figures of each configuration at the iteration that is best on validation (the earliest of equals)."""
    best = curve.filter("split = 'valid'").groupBy("config").agg(F.max_by("iter", F.struct(F.round(metric, 9), -F.col("iter"))).alias("iter"))
    return curve.filter("split = 'test'").join(best, ["config", "iter"]).select("config", "iter", "err", "ndcg", "rmse")


def select(sets: dict[str, DataFrame], grid: dict[str, list], n_trees: int, step: float, every: int = 5, metric: str = "err") -> DataFrame:
    """Depth and bins by validation, trees by the curve: every configuration's validation and test figures, best first."""
    growers = {f"d={d} b={b}": HistogramGrower(d, b) for d, b in product(grid["depth"], grid["bins"])}
    curve = curves(sets, growers, n_trees, step, every)
    valid = curve.filter("split = 'valid'").select("config", "iter", F.col(metric).alias(f"valid_{metric}"))
    return selected(curve, metric).join(valid, ["config", "iter"]).orderBy(F.desc(f"valid_{metric}"), "config")


def sweep(sets: dict[str, DataFrame], growers: dict[str, object], n_trees: int, step: float, every: int = 5) -> DataFrame:
    """A parameter sweep: each run's test figures at its best validated iteration, and scaled by the best of all."""
    return metrics.scaled_by_best(selected(curves(sets, growers, n_trees, step, every)), ["err", "ndcg"])


def bins_sweep(sets: dict[str, DataFrame], bins: tuple[int, ...] = (5, 10, 15, 20, 25, 50, 100), depth: int = 5, n_trees: int = 10, step: float = 0.05) -> DataFrame:
    return sweep(sets, {f"b={b:03d}": HistogramGrower(depth, b) for b in bins}, n_trees, step)


def workers_sweep(sets: dict[str, DataFrame], workers: tuple[int, ...] = (1, 2, 4, 8, 16, 32), depth: int = 4, bins: int = 25, n_trees: int = 5, step: float = 0.1) -> DataFrame:
    return sweep(sets, {f"P={p:02d}": HistogramGrower(depth, bins, workers=p) for p in workers}, n_trees, step)


def compensation(sets: dict[str, DataFrame], depth: int = 3, bins: int = 25, n_trees: int = 10, step: float = 0.1) -> DataFrame:
    """Is what histograms lose bought back by one more level, or by more trees?"""
    return curves(sets, {f"exact d={depth}": ExactGrower(depth), f"hist d={depth}": HistogramGrower(depth, bins), f"hist d={depth + 1}": HistogramGrower(depth + 1, bins)}, n_trees, step, 5, ("test",))


def folds(df: DataFrame, growers: dict[str, object], n_trees: int, step: float, k: int = 5, every: int = 5) -> DataFrame:
    """Five rotating folds: test figures per fold at the validated iteration, and their mean."""
    kept = materialise(df, "folds")
    df.sparkSession.sparkContext._jvm.System.gc()  # lets Spark delete the shuffle files of what is stored now
    n, features = kept.count(), len(datasets.feature_columns(kept))
    if n * (5 * features + 60) > RANKS_BYTES and all(map(_on_ranks, growers.values())) and fits(kept, n, features):
        out = _folds_together(kept, growers, n_trees, step, k, every)
    else:
        out = materialise(reduce(DataFrame.unionByName, together([partial(_one_fold, kept, f, growers, n_trees, step, k, every) for f in range(k)])), "fold-results")
    mean = out.groupBy("config").agg(F.lit("mean").alias("fold"), *(F.avg(c).alias(c) for c in ("iter", "err", "ndcg", "rmse")))
    return out.withColumn("iter", F.col("iter").cast("double")).unionByName(mean)


def _one_fold(kept: DataFrame, f: int, growers: dict[str, object], n_trees: int, step: float, k: int, every: int) -> DataFrame:
    rotated = datasets.fold_split(kept, f, k)
    return selected(curves({s: rotated.filter(F.col("split") == s) for s in ("train", "valid", "test")}, growers, n_trees, step, every)).withColumn("fold", F.lit(str(f)))


def _folds_together(kept: DataFrame, growers: dict[str, object], n_trees: int, step: float, k: int, every: int) -> DataFrame:
    """All folds on rows that are read once by the tasks that train, and shuffled by query once to be evaluated."""
    trees = trained(kept, {f"{f} {name}": (g, f) for f in range(k) for name, g in growers.items()}, n_trees, step, k)
    runs = [(name, f, split, fold) for f in range(k) for name in growers for split, fold in (("test", f), ("valid", (f + 1) % k))]
    models = {str(i): BoostModel(trees[f"{f} {name}"], step) for i, (name, f, _, _) in enumerate(runs)}
    found = evaluated(models, kept, every, "", only={str(i): fold for i, (_, _, _, fold) in enumerate(runs)})
    of = lambda j: F.get(F.array(*(F.lit(r[j]) for r in runs)), F.col("config").cast("int"))
    named = found.select(of(0).alias("name"), of(1).alias("fold"), of(2).alias("split"), "iter", "err", "ndcg", "rmse").withColumnRenamed("name", "config")
    return reduce(DataFrame.unionByName, [selected(named.filter(F.col("fold") == f).drop("fold")).withColumn("fold", F.lit(str(f))) for f in range(k)])


def timed(spark: SparkSession, train: DataFrame, runs: dict[str, dict]) -> DataFrame:
    """(run, trees, seconds, per_tree) of training each configuration once."""
    rows = []
    for name, settings in runs.items():
        began = time.time()
        model = fit(train, **settings)
        rows.append((name, len(model.trees), time.time() - began))
    return spark.createDataFrame(rows, "run string, trees int, seconds double").withColumn("per_tree", F.col("seconds") / F.col("trees"))


def speedup(runs: DataFrame, base: str) -> DataFrame:
    """Seconds of the base run over each run's."""
    one = runs.filter(F.col("run") == base).select(F.col("seconds").alias("_base"))
    return runs.crossJoin(F.broadcast(one)).withColumn("speedup", F.col("_base") / F.col("seconds")).drop("_base")  # one row


def worker_speedup(spark: SparkSession, train: DataFrame, workers: tuple[int, ...] = (1, 2, 4, 8), depth: int = 5, bins: int = 25, n_trees: int = 2) -> DataFrame:
    """Training time against the number of workers (parts that run in parallel as far as there are cores)."""
    runs = timed(spark, train, {f"P={p:02d}": {"n_trees": n_trees, "grower": HistogramGrower(depth, bins, workers=p)} for p in workers})
    return speedup(runs, f"P={workers[0]:02d}")


def depth_factor(spark: SparkSession, train: DataFrame, depths: tuple[int, ...] = (4, 5, 6), bins: int = 25, n_trees: int = 2) -> DataFrame:
    runs = timed(spark, train, {f"d={d}": {"n_trees": n_trees, "grower": HistogramGrower(d, bins)} for d in depths})
    return speedup(runs, f"d={depths[0]}").withColumn("factor", 1 / F.col("speedup"))


def exact_ratio(spark: SparkSession, train: DataFrame, n_trees: int = 2, bins: int = 25) -> DataFrame:
    """One worker's histograms at depth 5 against the exact grower at depth 4."""
    return timed(spark, train, {"hist d=5 P=1": {"n_trees": n_trees, "grower": HistogramGrower(5, bins, workers=1)}, "exact d=4": {"n_trees": n_trees, "grower": ExactGrower(4)}})


def communication(df: DataFrame, tree: Tree, grower: HistogramGrower) -> DataFrame:
    """(depth, histograms, messages, bins, bytes) of a layer, counted on the records that are shuffled: a message
    per worker and feature holds all its leaves."""
    found = grower.summaries(df, tree, State())
    sent = found.agg(F.count("*").alias("messages"), F.sum(F.size("p")).cast("long").alias("bins"), F.sum(24 * F.size("p")).cast("long").alias("bytes"))
    kinds = found.select("feature", F.explode("leaf").alias("leaf")).distinct()
    return kinds.agg(F.floor(F.log2(F.max("leaf") + 1.0)).cast("int").alias("depth"), F.count("*").alias("histograms")).crossJoin(F.broadcast(sent))  # one row each


def split_regret(df: DataFrame, grower: HistogramGrower) -> DataFrame:
    """(feature, s, approximate, attained, exact, regret) of the root: what the chosen split attains of the exact best."""
    chosen = grower.layer(df, Tree()).select("feature", "s", F.col("gain").alias("approximate"))
    long = datasets.unpivoted(df.withColumn("leaf", F.lit(0)), ["leaf", "r"])
    from ..functions import splits

    exact = materialise(splits.exact_candidates(long), "candidates")
    best = splits.best_per_leaf(exact).select(F.col("gain").alias("exact"))
    # The chosen threshold divides the rows as the first exact midpoint whose left side it contains.
    c = chosen.first()
    x = F.col(f"f_{c['feature']}")
    sums = df.agg(F.sum(F.when(x < c["s"], F.col("r"))).alias("l"), F.sum(F.when(x < c["s"], 1.0).otherwise(0.0)).alias("m"), F.sum("r").alias("l_all"), F.count("*").cast("double").alias("m_all"))
    attained = sums.select(splits.gain(F.col("l"), F.col("m"), F.col("l_all"), F.col("m_all")).alias("attained"))
    return chosen.crossJoin(F.broadcast(attained)).crossJoin(F.broadcast(best)).withColumn("regret", (F.col("exact") - F.col("attained")) / F.col("exact"))  # one row each


def histogram_error(df: DataFrame, feature: str, bins: int, kernel: str = "batched") -> DataFrame:
    """(s, count_error, sum_error) at a histogram's own thresholds, against the true cumulatives.  Built per worker and merged."""
    from ..functions import histogram, interp

    keyed = df.select(F.lit(0).alias("g"), "worker_id", feature, "r", "row_id")
    h = materialise(histogram.merge(histogram.build(keyed, ["g", "worker_id"], feature, "r", bins, ["row_id"], kernel), ["g"], bins), "histogram")
    guess = interp.cum_at_thresholds(h, interp.uniform_threshold_rows(h, ["g"], bins), ["g"])
    true = guess.select("s").distinct().join(keyed.select(F.col(feature).alias("x"), "r"), F.col("x") < F.col("s"), "left").groupBy("s").agg(F.count("x").alias("m"), F.coalesce(F.sum("r"), F.lit(0.0)).alias("l"))
    whole = keyed.agg(F.sum(F.abs("r")).alias("abs_all"), F.count("*").alias("n"))
    return guess.join(true, "s").crossJoin(F.broadcast(whole)).select("s", (F.abs(F.col("m_left") - F.col("m")) / F.col("n")).alias("count_error"), (F.abs(F.col("l_left") - F.col("l")) / F.col("abs_all")).alias("sum_error"))


def gain_weights(model: BoostModel, features: int) -> np.ndarray:
    """Total gain by feature, to weight the sampling of features."""
    out = np.zeros(features)
    for t in model.trees:
        for v, f in t.feature.items():
            out[f] += t.gain.get(v, 0.0)
    return out
