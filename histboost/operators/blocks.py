"""Training rows in blocks: the layout that histogram growers scan.

A worker's rows lie in row order in one bucket of one table, cut into blocks.  A block is one record:
every column of its rows is a run of numbers (a feature's values side by side), so a scan moves whole
arrays and prunes the features that it does not need.  Each value also has a code of one byte, the number
of its fine bin; codes are taken once, every layer of every tree counts them.  Raw values are read only
of the features that split.

Workers are dealt by a number whose hash leads to the worker's own partition, and the table is bucketed
by it: a scan has one task a worker, however large its file, and state that changes is joined block to
block without moving the features.
"""

from __future__ import annotations

import threading
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources import materialise_bucketed

#: Fine bins have codes 0 to 254; a missing value has the last code.
CODES, MISSING = 256, 255
#: Bytes of a block at most, and of the codes that a kernel counts at a time.
BLOCK_BYTES, COUNT_BYTES = 1 << 20, 8 << 20
KEY = "slot int, worker_id int, block int, n int"
#: What a scan must read for a bucket to stay one task.
BUCKET = ["slot", "worker_id"]
#: The block that holds the counts and sums of a worker's fine bins, and the thresholds that end them.
SUMS = -1


_WANTED = {"spark.sql.sources.bucketing.autoBucketedScan.enabled": "false", "spark.sql.requireAllClusterKeysForCoPartition": "false"}
_lock, _inside, _before = threading.Lock(), [], {}


def block_rows(features: int) -> int:
    return max(256, BLOCK_BYTES // (9 * features + 32))


@contextmanager
def bucketed_scans(spark: SparkSession):  # noqa: ANN201
    """Plans made inside keep a bucket in one task and join buckets in place.  Trainings may run side by side: the
    settings go back when the last of them leaves."""
    with _lock:
        if not _before:
            _before.update({k: spark.conf.get(k) for k in _WANTED})
            for k, v in _WANTED.items():
                spark.conf.set(k, v)
        _inside.append(None)
    try:
        yield
    finally:
        with _lock:
            _inside.pop()
            if not _inside:
                for k, v in _before.items():
                    spark.conf.set(k, v)
                _before.clear()


def worker_slots(spark: SparkSession, workers: int) -> list[int]:
    """For each worker the least number whose hash falls into the partition of that number."""
    size, found = 64 + 16 * workers, {}
    while len(found) < workers:
        numbers = spark.range(size).select(F.col("id").cast("int").alias("slot"))
        found = {r["at"]: r["slot"] for r in numbers.groupBy(F.pmod(F.hash("slot"), F.lit(workers)).alias("at")).agg(F.min("slot").alias("slot")).collect()}
        size *= 2
    return [found[w] for w in range(workers)]


def is_blocks(df: DataFrame) -> bool:
    return "slot" in df.columns and "block" in df.columns


def features_of(df: DataFrame) -> list[int]:
    return sorted(int(c[2:]) for c in df.columns if c.startswith("v_"))


def schema_of(features: int, extra: list[str], coded: bool) -> str:
    return ", ".join([KEY, "row_id binary", "query_id binary", *(f"{c} binary" for c in extra), *(["codes binary"] if coded else []), *(f"v_{k} binary" for k in range(features))])


def _pack(features: list[str], edges: np.ndarray | None, extra: list[str]):
    """One worker's rows, in order, to block records; with edges also codes, and at the end the sums of the bins."""
    per, columns = block_rows(len(features)), ["row_id", "query_id", *extra, *features]
    names = [c.split()[0] for c in schema_of(len(features), extra, edges is not None).split(", ")]
    kinds = [pa.int32()] * 4 + [pa.binary()] * (len(names) - 4)

    def record(values: dict[str, object]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array([values.get(c, b"")], t) for c, t in zip(names, kinds)], names=names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums = np.zeros((2, len(features), CODES))
        key: dict[str, int] = {}

        def block_of(number: int, rows: dict[str, np.ndarray]) -> pa.RecordBatch:
            n = len(rows["row_id"])
            values = {**key, "block": number, "n": n} | {c: v.astype("<i8" if c in ("row_id", "query_id") else "<f8").tobytes() for c, v in rows.items() if c not in features}
            values |= {f"v_{k}": rows[c].astype("<f8").tobytes() for k, c in enumerate(features)}
            if edges is not None:
                codes = np.empty((len(features), n), np.uint8)
                for k, c in enumerate(features):
                    x = rows[c].astype(float)
                    codes[k] = np.where(np.isnan(x), MISSING, np.searchsorted(edges[k], x, side="left"))
                    sums[0, k] += np.bincount(codes[k], minlength=CODES)
                    sums[1, k] += np.bincount(codes[k], np.nan_to_num(x), minlength=CODES)
                values["codes"] = codes.tobytes()
            return record(values)

        held, number = {c: np.zeros(0) for c in columns}, 0
        for frame in batches:
            if not frame.num_rows:
                continue
            for name in ("slot", "worker_id"):
                if set(np.unique(column(frame, name)).tolist()) != {key.setdefault(name, int(column(frame, name)[0]))}:
                    raise ValueError("two workers in one partition")
            held = {c: np.concatenate([v, column(frame, c)]) if len(v) else column(frame, c) for c, v in held.items()}
            while len(held["row_id"]) >= per:
                yield block_of(number, {c: v[:per] for c, v in held.items()})
                held, number = {c: v[per:] for c, v in held.items()}, number + 1
        if len(held["row_id"]):
            yield block_of(number, held)
        if key and edges is not None:
            ends = np.full((len(features), CODES), np.inf)
            ends[:, : edges.shape[1]] = np.nextafter(edges, np.inf)
            yield record({**key, "block": SUMS, "n": 0, "codes": np.stack([*sums, ends]).tobytes()})

    return run


def column(frame: pa.RecordBatch, name: str) -> np.ndarray:
    return frame.column(frame.schema.names.index(name)).to_numpy(zero_copy_only=False)


def packed(df: DataFrame, features: list[str], workers: int, edges: np.ndarray | None, extra: list[str]) -> DataFrame:
    """``df`` (row_id, query_id, worker_id, ``extra``, features) as a table of blocks; a worker's number is below ``workers``."""
    spark = df.sparkSession
    slots = F.array(*map(F.lit, worker_slots(spark, workers)))
    rows = df.select(F.get(slots, F.col("worker_id")).alias("slot"), "worker_id", "row_id", "query_id", *(F.col(c).cast("double").alias(c) for c in extra), *features)
    dealt = rows.repartition(workers, "slot").sortWithinPartitions("row_id")
    return materialise_bucketed(dealt.mapInArrow(_pack(features, edges, extra), schema_of(len(features), extra, edges is not None)), "blocks", workers, "slot")


class Block:
    """A run of a worker's rows: one or several records side by side."""

    def __init__(self, worker: int, records: list[dict[str, object]]):
        self.worker, self.records = worker, records
        self.n = sum(r["n"] for r in records)
        self.found: dict[str, np.ndarray] = {}

    def column(self, name: str, kind: str = "<f8") -> np.ndarray:
        if name not in self.found:
            parts = [np.frombuffer(r[name], kind) for r in self.records]
            self.found[name] = parts[0] if len(parts) == 1 else np.concatenate(parts)
        return self.found[name]

    def value(self, feature: int) -> np.ndarray:
        return self.column(f"v_{feature}")

    def codes(self) -> np.ndarray:
        parts = [np.frombuffer(r["codes"], np.uint8).reshape(-1, r["n"]) for r in self.records]
        return parts[0] if len(parts) == 1 else np.concatenate(parts, axis=1)


def blocks_of(batches: Iterator[pa.RecordBatch], rows: int = 1) -> Iterator[tuple[int, Block | np.ndarray]]:
    """(worker, block or sums of the bins) of a scan; blocks of at least ``rows`` rows while the worker has them."""
    held: list[dict[str, object]] = []
    for frame in batches:
        for k in range(frame.num_rows):
            one = {c: frame.column(i)[k].as_py() for i, c in enumerate(frame.schema.names)}
            if one["block"] == SUMS:
                yield one["worker_id"], np.frombuffer(one["codes"]).reshape(3, -1, CODES)
                continue
            if held and held[0]["worker_id"] != one["worker_id"]:
                yield held[0]["worker_id"], Block(held[0]["worker_id"], held)
                held = []
            held.append(one)
            if sum(r["n"] for r in held) >= rows:
                yield one["worker_id"], Block(one["worker_id"], held)
                held = []
    if held:
        yield held[0]["worker_id"], Block(held[0]["worker_id"], held)


def one_worker(found: Iterator[tuple[int, Block | np.ndarray]]) -> Iterator[tuple[int, Block | np.ndarray]]:
    """``blocks_of``, refused if a task sees two workers: their summaries must not run into one another."""
    first = None
    for worker, b in found:
        if first not in (None, worker):
            raise ValueError(f"workers {first} and {worker} in one task")
        first = worker
        yield worker, b


def unpacked(df: DataFrame, columns: list[str], make: Callable[[Block], dict[str, np.ndarray]], schema: str, needs: list[str]) -> DataFrame:
    """Narrow rows (worker_id, slot, block, at, row_id, query_id, ``columns``) of a table of blocks; ``make`` adds
    the columns of ``schema`` from those that it ``needs``."""
    out = f"worker_id int, slot int, block int, at int, row_id long, query_id long, {', '.join(f'{c} double' for c in columns)}, {schema}"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for worker, b in blocks_of(batches):
            r = b.records[0]
            fields = {"worker_id": np.full(b.n, worker, np.int32), "slot": np.full(b.n, r["slot"], np.int32), "block": np.full(b.n, r["block"], np.int32), "at": np.arange(b.n, dtype=np.int32)}
            fields |= {c: b.column(c, "<i8") for c in ("row_id", "query_id")} | {c: b.column(c) for c in columns} | make(b)
            yield pa.RecordBatch.from_pydict({k: pa.array(v) for k, v in fields.items()})

    return df.filter(F.col("block") >= 0).select("slot", "worker_id", "block", "n", "row_id", "query_id", *columns, *needs).mapInArrow(run, out)


def with_column(df: DataFrame, rows: DataFrame, name: str, workers: int) -> DataFrame:
    """The blocks with a column from narrow ``rows`` (slot, block, at, name), which alone are shuffled."""
    run = F.transform(F.array_sort(F.collect_list(F.struct("at", F.col(name).alias("x")))), lambda x: x["x"])
    arrays = rows.groupBy("slot", "block").agg(run.alias(name)).repartition(workers, "slot")

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for frame in batches:
            raw = [np.asarray(x, "<f8").tobytes() for x in frame.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([frame.column(0), frame.column(1), pa.array(raw, pa.binary())], names=["slot", "block", name])

    state = materialise_bucketed(arrays.mapInArrow(pack, f"slot int, block int, {name} binary"), name, workers, "slot")
    # Bucketed alike: no exchange; hashed on the narrow side, so the features are neither moved nor sorted.
    return df.drop(name).join(state.hint("shuffle_hash"), ["slot", "block"], "left")
