"""Boosting by all cores of the cluster together, for sets that fit their memory but not one task.

The tasks of one barrier stage hold a part of the rows each, on ranks, and keep them for all trees of all trainings.  They
send each other messages: of every layer the counts and sums of the codes, each feature's to the task that has the master
role for it, and from there the best splits to all.  What is sent does not depend on the number of rows.
"""

from __future__ import annotations

import os
from collections.abc import Iterator
from concurrent.futures import ThreadPoolExecutor
from multiprocessing.connection import Client, Listener

import numpy as np
import pyarrow as pa
from pyspark import BarrierTaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import splits
from ..functions.histogram import chunked, shrink_rows
from ..sources import datasets
from .grow import HistogramGrower, _score, bin_centres, left_gain, merged_message
from .tree import NODE_SCHEMA, Tree

#: Rows that are read and encoded at a time, and counted at a time.
READ_ROWS, COUNT_ROWS = 1 << 18, 1 << 17
#: Points of a task's distribution of a feature that are sent, if it has more values.
SUMMARY_POINTS = 1 << 16
#: Value ranges of a feature that exact splits are first looked for in; with no more values than that, a value each.
RANGES = 1 << 13
#: Bytes that a row takes in a task with all features' ranks, codes and ranges, and that a task may take.
ROW_BYTES, TASK_BYTES = 60, 900 << 20


class Peers:
    """Connections between the tasks of a barrier stage."""

    def __init__(self, key: bytes):
        context = BarrierTaskContext.get()
        hosts = [t.address.rsplit(":", 1)[0].strip("[]") for t in context.getTaskInfos()]
        self.me, self.n, self.to = context.partitionId(), len(hosts), {}
        with Listener((hosts[self.me], 0), backlog=self.n, authkey=key) as door:
            ports = context.allGather(str(door.address[1]))
            for k in range(self.me):
                self.to[k] = Client((hosts[k], int(ports[k])), authkey=key)
                self.to[k].send(self.me)
            for _ in range(self.me + 1, self.n):
                one = door.accept()
                self.to[one.recv()] = one
        self.pool = ThreadPoolExecutor(self.n)

    def exchange(self, parts: list) -> list:
        """``parts[k]`` goes to task k; what the tasks have sent here, in their order."""
        sent = [self.pool.submit(self.to[k].send, parts[k]) for k in self.to]
        out = [parts[k] if k == self.me else self.to[k].recv() for k in range(self.n)]
        for s in sent:
            s.result()
        return out

    def everyone(self, x: object) -> list:
        return self.exchange([x] * self.n)

    def to_masters(self, found: dict[int, object]) -> dict[int, list]:
        """Of each feature that has its master here, what all tasks found."""
        got = self.exchange([{f: v for f, v in found.items() if f % self.n == k} for k in range(self.n)])
        return {f: [one[f] for one in got] for f in sorted(found) if f % self.n == self.me}

    def from_masters(self, found: dict[int, object]) -> dict[int, object]:
        return {f: v for one in self.everyone(found) for f, v in one.items()}


def narrow(at: np.ndarray, size: int) -> np.ndarray:
    return at.astype(np.uint8 if size <= 256 else np.uint16 if size <= 65_536 else np.uint32, copy=False)


class Rows:
    """A task's rows by columns: for every feature its sorted distinct values and each row's place among them."""

    def __init__(self, batches: Iterator[pa.RecordBatch], features: int):
        plain: dict[str, list] = {c: [] for c in ("row_id", "worker_id", "label", "fold")}
        parts: list[list[tuple]] = [[] for _ in range(features)]
        for table in chunked(batches, READ_ROWS):
            for c, some in plain.items():
                some.append(table.column(c).to_numpy())
            for f in range(features):
                x = table.column(f"f_{f}").to_numpy()
                values, at = np.unique(x, return_inverse=True)
                parts[f].append((values, narrow(at, len(values))) if 2 * len(values) < len(x) else (x, None))
        self.row_id, worker, self.label, self.fold = (np.concatenate([np.zeros(0, t), *some]).astype(t) for t, some in zip((np.int64, np.int64, float, np.int32), plain.values()))
        if np.array_equal(self.label, self.label.astype(np.int8)):  # grades
            self.label = self.label.astype(np.int8)
        self.worker, self.n = narrow(worker, int(worker.max(initial=0)) + 1), len(self.label)
        self.values, self.at = {}, {}
        for f in range(features):
            v = self.values[f] = np.unique(np.concatenate([np.zeros(0), *(p[0] for p in parts[f])]))
            places = [narrow(np.searchsorted(v, x), len(v)) if at is None else narrow(np.searchsorted(v, x), len(v))[at] for x, at in parts[f]]
            self.at[f], parts[f] = np.concatenate([narrow(np.zeros(0), len(v)), *places]), []

    def coded(self, ends: dict[int, np.ndarray]) -> dict[int, np.ndarray]:
        """Each row's number of the first end that is not below its value, by feature."""
        out = {}
        for f, e in ends.items():
            code = narrow(np.searchsorted(e, self.values[f], side="left"), len(e) + 1)
            out[f] = self.at[f] if np.array_equal(code, np.arange(len(code))) else code[self.at[f]]
        return out


def distributions(peers: Peers, rows: Rows, inside: np.ndarray) -> dict[int, tuple[np.ndarray, np.ndarray, bool]]:
    """(values, counts, whole) of each feature that has its master here: its distribution, all of it where no task has
    more than ``SUMMARY_POINTS`` values, else runs of values by their last one."""
    found = {}
    for f, v in rows.values.items():
        count = np.bincount(rows.at[f][inside], minlength=len(v))
        some = np.nonzero(count)[0]
        whole, upto = len(some) <= SUMMARY_POINTS, np.cumsum(count[some])
        if not whole:
            last = np.unique(np.append(np.searchsorted(upto, np.arange(1, SUMMARY_POINTS) * upto[-1] / SUMMARY_POINTS), len(upto) - 1))
            some, upto = some[last], upto[last]
        found[f] = (v[some], np.diff(upto, prepend=0), whole)
    out = {}
    for f, each in peers.to_masters(found).items():
        values, back = np.unique(np.concatenate([e[0] for e in each]), return_inverse=True)
        out[f] = (values, np.bincount(back, np.concatenate([e[1] for e in each]), minlength=len(values)), all(e[2] for e in each))
    return out


def quantiles(values: np.ndarray, counts: np.ndarray, parts: int) -> np.ndarray:
    """The values at ``parts - 1`` equal steps of the ranks."""
    upto = np.cumsum(counts)
    ranks = np.ceil(np.array([k / parts for k in range(1, parts)]) * (upto[-1] if len(upto) else 0))
    return values[np.searchsorted(upto, ranks)] if len(values) else np.zeros(parts - 1)


class Training:
    """The state of one training: scores, residuals, and the node of every row (-1: not in the set)."""

    def __init__(self, peers: Peers, rows: Rows, inside: np.ndarray, step: float):
        self.peers, self.rows, self.inside, self.step, self.h = peers, rows, inside, step, np.zeros(rows.n)
        self.begin()

    def begin(self) -> None:
        self.node, self.moved, self.known, self.larger = np.where(self.inside, 0, -1).astype(np.int16), set(), {}, {}

    def response(self, part: slice | np.ndarray) -> np.ndarray:
        return self.rows.label[part] - self.h[part]

    def follow(self, tree: Tree) -> None:
        new = sorted(set(tree.feature) - self.moved)
        bounds = [(v, self.rows.at[tree.feature[v]], np.searchsorted(self.rows.values[tree.feature[v]], tree.threshold[v], side="left")) for v in new]
        for a in range(0, self.rows.n if new else 0, COUNT_ROWS):
            node = self.node[a : a + COUNT_ROWS]
            for v, ranks, bound in bounds:
                at = np.nonzero(node == v)[0]
                node[at] = 2 * v + 2 - (ranks[a : a + COUNT_ROWS][at] < bound)
        self.moved.update(new)

    def tallies(self, tree: Tree, open_: list[int], codes: dict[int, np.ndarray], sizes: dict[int, int], groups: np.ndarray | None, n_groups: int, signed: set[int] = frozenset()) -> dict[int, np.ndarray]:
        """Of each feature that has its master here: (count, sum[, positive sum]; group; open leaf; code).  Of two
        siblings the smaller one is counted, the other one is the rest of their parent."""
        self.follow(tree)
        count = [v for v in open_ if self.larger.get(v) is None]
        place = np.full(max(tree.leaves()) + 2, -1)  # the last one: node -1
        place[count] = range(len(count))
        total = {f: np.zeros((3 if f in signed else 2, n_groups * len(count) * k)) for f, k in sizes.items()}
        each = max(COUNT_ROWS, 2 * max(t.shape[1] for t in total.values()))
        for a in range(0, self.rows.n, each):
            part = slice(a, a + each)
            leaf = place[self.node[part]]
            at, r = np.nonzero(leaf >= 0)[0], self.response(part)
            if len(at) < len(leaf):
                leaf, r = leaf[at], r[at]
            else:
                at = slice(None)
            leaf, up = leaf if groups is None else groups[part][at] * np.int64(len(count)) + leaf, np.maximum(r, 0.0)
            for f, t in total.items():
                code, size = leaf * sizes[f] + codes[f][part][at], t.shape[1]
                t[0] += np.bincount(code, minlength=size)
                t[1] += np.bincount(code, r, minlength=size)
                if f in signed:
                    t[2] += np.bincount(code, up, minlength=size)
        found = {f: (t[0].astype(np.uint32), t[1:]) for f, t in total.items()}
        out = {}
        for f, each in self.peers.to_masters(found).items():
            some = np.concatenate([sum(e[0].astype(float) for e in each)[None], sum(e[1] for e in each)]).reshape(-1, n_groups, len(count), sizes[f])
            whole = np.empty((*some.shape[:2], len(open_), sizes[f]))
            for j, v in enumerate(open_):
                if v in count:
                    whole[:, :, j] = some[:, :, count.index(v)]
            for j, v in enumerate(open_):
                if v not in count:
                    before, mine = self.known[f]
                    whole[:, :, j] = mine[:, :, before.index((v - 1) // 2)] - whole[:, :, open_.index(self.larger[v])]
                    whole[1:, :, j][:, whole[0, :, j] == 0] = 0.0
            out[f] = whole
        self.known = {f: (list(open_), m) for f, m in out.items()}
        return out

    def chosen(self, splits_: dict[int, tuple[float, float]]) -> None:
        """leaf -> (rows left, rows): which of its children will be counted."""
        self.larger = {}
        for v, (left, n) in splits_.items():
            small, large = (2 * v + 1, 2 * v + 2) if left <= n - left else (2 * v + 2, 2 * v + 1)
            self.larger[large] = small

    def sums(self, tree: Tree) -> list[tuple[int, float, float, float]]:
        self.follow(tree)
        size, total = max(tree.leaves()) + 1, 0.0
        for a in range(0, self.rows.n, COUNT_ROWS):
            node, r = self.node[a : a + COUNT_ROWS] + np.int64(1), self.response(slice(a, a + COUNT_ROWS))  # 0: not in the set
            total = total + np.stack([np.bincount(node, r, minlength=size + 1), np.bincount(node, minlength=size + 1)])[:, 1:]
        total = sum(self.peers.everyone(total))
        return [(int(v), total[0, v], total[1, v], total[1, v]) for v in np.nonzero(total[1])[0]]

    def finish(self, tree: Tree) -> None:
        self.follow(tree)
        value = np.zeros(max(tree.leaves()) + 2)
        for v, x in tree.value.items():
            value[v] = x
        for a in range(0, self.rows.n, COUNT_ROWS):
            self.h[a : a + COUNT_ROWS] += self.step * value[self.node[a : a + COUNT_ROWS]]
        self.begin()


def boosted_by_histograms(peers: Peers, rows: Rows, grower: HistogramGrower, codes: dict[int, np.ndarray], sizes: dict[int, int], centres: dict, inside: np.ndarray, n_trees: int, step: float) -> list[Tree]:
    """``HistogramGrower`` with fine bins.  The counts of a worker's bins are whole before they are brought down."""
    workers = grower.workers or max(peers.everyone(int(rows.worker.max(initial=0)))) + 1
    groups = narrow(rows.row_id % workers, workers) if grower.workers else rows.worker
    key = (workers, bool(grower.workers))
    sums = {f: np.zeros((2, workers * k)) for f, k in sizes.items()} if key not in centres else {}
    centre = centres.setdefault(key, {})
    for a in range(0, rows.n if sums else 0, COUNT_ROWS):
        part = slice(a, a + COUNT_ROWS)
        some = np.nonzero(inside[part])[0]
        of = groups[part][some].astype(np.int64)
        for f, k in sizes.items():
            code = of * k + codes[f][part][some]
            sums[f] += np.stack([np.bincount(code, w, minlength=workers * k) for w in (None, rows.values[f][rows.at[f][part][some]])])
    for f, each in (peers.to_masters(sums) if sums else {}).items():
        n, x = sum(each).reshape(2, workers, sizes[f])
        centre[f] = bin_centres(n, x)
    training, trees = Training(peers, rows, inside, step), []

    def layer(tree: Tree, open_: list[int]) -> list[tuple]:
        top: dict[int, tuple] = {}
        for f, total in training.tallies(tree, open_, codes, sizes, groups, workers).items():
            m, s = total.reshape(2, workers * len(open_), sizes[f])
            p, m, s, size = shrink_rows(np.repeat(centre[f], len(open_), axis=0), m, s, grower.bins)
            by_worker = [{v: (m[i, : size[i]].sum(), p[i, : size[i]], m[i, : size[i]], s[i, : size[i]]) for j, v in enumerate(open_) for i in [w * len(open_) + j] if size[i]} for w in range(workers)]
            _score(f, merged_message(by_worker, grower.bins, grower.kernel), grower.candidates or grower.bins, grower.kernel, {}, top)
        found = [row for each in peers.everyone(list(top.values())) for row in each]
        best: dict[int, tuple] = {}
        for row in found:
            if row[0] not in best or _order(row) > _order(best[row[0]]):
                best[row[0]] = row
        training.chosen({v: (row[4], row[6]) for v, row in best.items()})
        return found

    for _ in range(n_trees):
        trees.append(grower.assembled(layer, training.sums))
        training.finish(trees[-1])
    return trees


def _order(row) -> tuple[float, int, float]:  # noqa: ANN001
    return round(row[3], splits.GAIN_DIGITS), -row[1], -row[2]


def boosted_by_ranges(peers: Peers, rows: Rows, depth: int, least: float, codes: dict[int, np.ndarray], sizes: dict[int, int], single: dict[int, np.ndarray | None], inside: np.ndarray, n_trees: int, step: float) -> list[Tree]:
    """Exact splits at midpoints of neighbouring values.  Counts and sums by value ranges give the gains at their ends,
    and with their positive and negative sums a bound of the gains inside: the gain is convex in count and sum, so it is
    largest at a corner.  Values are only compared in ranges that may hold the best split."""
    training, trees = Training(peers, rows, inside, step), []
    signed = {f for f in sizes if single[f] is None}
    for _ in range(n_trees):
        tree, open_ = Tree(), [0]
        for _ in range(depth):
            total = {f: t[:, 0] for f, t in training.tallies(tree, open_, codes, sizes, None, 1, signed).items()}
            ends = {f: _ends(t[0], t[1]) for f, t in total.items()}
            least_best = np.max(peers.everyone(np.max([np.full(len(open_), -np.inf), *(e[0].max(axis=1) for e in ends.values())], axis=0)), axis=0)
            asked = peers.from_masters({f: _may_hold(t, *ends[f], least_best) for f, t in total.items() if f in signed})
            lists = peers.to_masters({f: _listed(training, open_, codes[f], sizes[f], f, cells) for f, cells in asked.items()})
            found = []
            for f, t in total.items():
                found += _of_values(f, open_, t, ends[f][0], single[f]) if f not in signed else _of_lists(f, open_, t, asked[f], lists[f])
            best: dict[int, tuple] = {}
            for row in (row for each in peers.everyone(found) for row in each):  # leaf, feature, s, gain, rows left, rows
                if row[0] not in best or _order(row) > _order(best[row[0]]):
                    best[row[0]] = row
            open_ = []
            for v, (_, f, s, gain, _, n) in sorted(best.items()):
                if gain > least:
                    tree.split(v, f, s, gain)
                    tree.size[v] = n
                    open_ += [2 * v + 1, 2 * v + 2]
            training.chosen({v: best[v][4:] for v in best if v in tree.feature})
            if not open_:
                break
        for v, l, n, _ in training.sums(tree):  # noqa: E741
            tree.value[v], tree.size[v] = l / n, n
        training.finish(tree)
        trees.append(tree)
    return trees


def _ends(m: np.ndarray, s: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(gain, count, sum) up to the end of every range, by leaf; ends of empty ranges have no gain."""
    left, total = np.cumsum(m, axis=1), np.cumsum(s, axis=1)
    ok = (m > 0) & (left > 0) & (left < left[:, -1:])
    with np.errstate(divide="ignore", invalid="ignore"):
        gain = left_gain(total, left, total[:, -1:], left[:, -1:])
    return np.where(ok, gain, -np.inf), left, total


def _may_hold(t: np.ndarray, gain: np.ndarray, left: np.ndarray, total: np.ndarray, best: np.ndarray) -> np.ndarray:
    """Cells (leaf * ranges + range) whose values must be compared to find the best split."""
    m, s, up = t
    n, whole = left[:, -1:], total[:, -1:]
    with np.errstate(divide="ignore", invalid="ignore"):
        need = np.where(np.isfinite(best), best - 1e-8 - 1e-10 * np.abs(best) - 1e-13 * whole[:, 0] ** 2 / np.maximum(n[:, 0], 1), -np.inf)[:, None]
        inside = np.full(m.shape, -np.inf)
        for count in (left - m + 1, left - 1):
            for sums in (total - s + (s - up), total - s + up):
                inside = np.maximum(inside, np.where((m > 1) & (count > 0) & (count < n), left_gain(sums, count, whole, n), -np.inf))
    out = inside >= need
    at_end = (gain >= need) & np.isfinite(gain)
    out |= at_end
    for j in range(len(m)):  # the first value after such an end
        some = np.nonzero(m[j] > 0)[0]
        after = some[np.searchsorted(some, np.nonzero(at_end[j])[0], side="right")]
        out[j, after] = True
    return np.nonzero((out & (m > 0)).ravel())[0]


def _listed(training: Training, open_: list[int], code: np.ndarray, size: int, f: int, cells: np.ndarray) -> tuple[np.ndarray, ...]:
    """(cell, value, count, sum) of the rows in ``cells``."""
    rows, node = training.rows, training.node
    place = np.full(max(open_ + [int(node.max(initial=0))]) + 2, len(open_))
    place[open_] = range(len(open_))
    number = np.full((len(open_) + 1) * size, -1, np.int32)
    number[cells] = range(len(cells))
    found = [(np.zeros(0, np.int64), np.zeros(0, np.int64))]
    for a in range(0, rows.n, COUNT_ROWS):
        cell = number[place[node[a : a + COUNT_ROWS]] * size + code[a : a + COUNT_ROWS]]
        at = np.nonzero(cell >= 0)[0]
        found.append((at + a, cell[at].astype(np.int64) * len(rows.values[f]) + rows.at[f][at + a]))
    at, key = (np.concatenate(c) for c in zip(*found))
    key, back = np.unique(key, return_inverse=True)
    values = rows.values[f][key % max(1, len(rows.values[f]))]
    return cells[key // max(1, len(rows.values[f]))], values, np.bincount(back, minlength=len(key)), np.bincount(back, training.response(at), minlength=len(key))


def _of_values(f: int, open_: list[int], t: np.ndarray, gain: np.ndarray, values: np.ndarray) -> list[tuple]:
    """(leaf, feature, s, gain, rows left, rows): a range a value."""
    out = []
    for j, v in enumerate(open_):
        k = int(np.argmax(np.round(gain[j], splits.GAIN_DIGITS)))
        if np.isfinite(gain[j, k]):
            after = k + 1 + int(np.argmax(t[0, j, k + 1 :] > 0))
            out.append((v, f, float((values[k] + values[after]) / 2), float(gain[j, k]), float(t[0, j, : k + 1].sum()), float(t[0, j].sum())))
    return out


def _of_lists(f: int, open_: list[int], t: np.ndarray, cells: np.ndarray, lists: list[tuple]) -> list[tuple]:
    """The same from the values of ``cells``."""
    cell, x, m, s = (np.concatenate([e[k] for e in lists]) for k in range(4))
    order = np.lexsort((x, cell))
    cell, x, m, s = cell[order], x[order], m[order], s[order]
    if not len(cell):
        return []
    starts = np.nonzero(np.concatenate([[True], (cell[1:] != cell[:-1]) | (x[1:] != x[:-1])]))[0]
    cell, x, m, s = cell[starts], x[starts], np.add.reduceat(m, starts).astype(float), np.add.reduceat(s, starts)
    size, out = t.shape[2], []
    for j, v in enumerate(open_):
        mine = slice(*np.searchsorted(cell, [j * size, (j + 1) * size]))
        k, xs, ms, ss = cell[mine] - j * size, x[mine], m[mine], s[mine]
        if len(k) < 2:
            continue
        full = np.nonzero(t[0, j] > 0)[0]
        first = np.searchsorted(k, k)  # where a value's cell begins
        run_m, run_s = np.cumsum(ms), np.cumsum(ss)
        upto_m, upto_s = np.cumsum(t[0, j]), np.cumsum(t[1, j])
        left = (upto_m - t[0, j])[k] + run_m - (run_m - ms)[first]
        total = (upto_s - t[1, j])[k] + run_s - (run_s - ss)[first]
        behind = np.append(full, size)[np.searchsorted(full, k, side="right")]
        ok = np.append((k[1:] == k[:-1]) | (k[1:] == behind[:-1]), False) & (left > 0) & (left < upto_m[-1])
        if ok.any():
            some = np.nonzero(ok)[0]
            gain = left_gain(total[some], left[some], upto_s[-1], upto_m[-1])
            b = int(np.argmax(np.round(gain, splits.GAIN_DIGITS)))
            at = some[b]
            out.append((v, f, float((xs[at] + xs[at + 1]) / 2), float(gain[b]), float(left[at]), float(upto_m[-1])))
    return out


def slots(df: DataFrame) -> int:
    """Tasks that the cluster runs at a time."""
    sc = df.sparkSession.sparkContext._jsc.sc()
    return max(1, sc.maxNumConcurrentTasks(sc.resourceProfileManager().defaultResourceProfile()))


def fits(df: DataFrame, n: int, features: int) -> bool:
    return 0 < n * (ROW_BYTES + 5 * features) <= TASK_BYTES * slots(df)


def trained(df: DataFrame, growers: dict[str, tuple[object, int | None]], n_trees: int, step: float, folds: int = 5) -> dict[str, list[Tree]]:
    """Trees of (grower, fold) by name; with a fold f the rows of the folds f and f + 1 are left out."""
    features, key = datasets.feature_columns(df), os.urandom(16)
    fold = F.col("fold") if "fold" in df.columns and any(k is not None for _, k in growers.values()) else F.lit(0)
    worker = F.col("worker_id") if "worker_id" in df.columns else F.lit(0)
    rows = df.fillna(0.0, features).select(F.col("row_id").cast("long").alias("row_id"), worker.cast("int").alias("worker_id"), F.col("label").cast("double").alias("label"), fold.cast("int").alias("fold"), *(F.col(c).cast("double").alias(f"f_{k}") for k, c in enumerate(features)))
    kinds = (pa.int32(), pa.int32(), pa.int32(), pa.int32(), pa.int32(), pa.float64(), pa.float64(), pa.float64(), pa.float64(), pa.bool_())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, peers = Rows(batches, len(features)), Peers(key)
        pa.default_memory_pool().release_unused()
        found, last = [], object()
        for number, (grower, k) in sorted(enumerate(growers.values()), key=lambda e: (-1 if e[1][1] is None else e[1][1], e[0])):
            if k != last:
                inside, last, known = np.ones(held.n, bool) if k is None else ~np.isin(held.fold, [k, (k + 1) % folds]), k, {}
                spread = distributions(peers, held, inside)
            histograms = isinstance(grower, HistogramGrower)
            if histograms not in known:
                known.clear()  # one set of codes at a time
                codes = None
                if histograms:
                    ends, single = peers.from_masters({f: np.unique(quantiles(v, c, 255)) for f, (v, c, _) in spread.items()}), {}
                else:
                    mine = {f: (v, v) if whole and len(v) <= RANGES else (np.unique(np.append(quantiles(v, c, RANGES), v[-1:])), None) for f, (v, c, whole) in spread.items()}
                    both = peers.from_masters(mine)
                    ends, single = {f: e for f, (e, _) in both.items()}, {f: s for f, (_, s) in both.items()}
                known[histograms] = held.coded(ends), {f: len(e) + 1 for f, e in ends.items()}, single
            codes, sizes, single = known[histograms]
            if histograms:
                trees = boosted_by_histograms(peers, held, grower, codes, sizes, single, inside, n_trees, step)
            else:
                trees = boosted_by_ranges(peers, held, grower.max_depth, grower.min_gain, codes, sizes, single, inside, n_trees, step)
            found += [(number, *row) for t, tree in enumerate(trees) for row in tree.rows(t)]
        if peers.me == 0:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*found), kinds)], names=["run", *(c.split()[0] for c in NODE_SCHEMA.split(", "))])

    dealt = rows.repartition(slots(df))
    got: dict[tuple[int, int], list] = {}
    for r in dealt.mapInArrow(run, f"run int, {NODE_SCHEMA}", barrier=True).collect():  # the models' nodes
        got.setdefault((r["run"], r["tree"]), []).append(r)
    return {name: [Tree.of_rows(got[number, t]) for t in range(n_trees)] for number, name in enumerate(growers)}
