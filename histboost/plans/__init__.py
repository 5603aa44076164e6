"""Physical choices from sizes, and assertions on plans."""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import DataFrame

#: Bytes of one histogram bin in a summary (three doubles).
BIN_BYTES = 24


@dataclass(frozen=True)
class TrainingStats:
    rows: int
    features: int
    parts: int
    depth: int
    bins: int


@dataclass(frozen=True)
class PhysicalChoice:
    kernel: str
    merge: str
    fan_in: int
    layout: str
    routing: str
    layer_bytes: int


def layer_bytes(stats: TrainingStats) -> int:
    """Most bytes of a layer's summaries: parts x features x leaves x bins; independent of the rows."""
    return stats.parts * stats.features * 2 ** max(0, stats.depth - 1) * stats.bins * BIN_BYTES


def choose_physical(stats: TrainingStats, reducer_bytes: int = 256 << 20, flat_parts: int = 256) -> PhysicalChoice:
    """How to run one training.

    Summaries of few parts are merged at once; of many parts in rounds, with a fan-in that keeps what one
    reducer reads for a (leaf, feature) within ``reducer_bytes``.  The adaptive kernel is replaced by fixed
    global bins when even merged rounds would move more than the rows themselves hold.
    """
    volume = layer_bytes(stats)
    data = stats.rows * stats.features * 8
    kernel = "sequential" if stats.rows * stats.features <= 1_000_000 else "micro" if volume <= data else "global"
    per_key = max(1, stats.bins * BIN_BYTES)
    fan_in = int(max(2, min(64, reducer_bytes // per_key, max(2, round(stats.parts**0.5)))))
    return PhysicalChoice(kernel, "flat" if stats.parts <= flat_parts else "tree", fan_in, "wide" if stats.features <= 1000 else "vector", "expression" if stats.depth <= 10 else "join", volume)


def formatted(df: DataFrame) -> str:
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def count_nodes(df: DataFrame, name: str) -> int:
    """Occurrences of a physical operator in the tree part of the plan."""
    tree = formatted(df).split("\n\n\n")[0].split("\n\n")[0]
    return len(re.findall(rf"(?:^|[-+* ]){name}\b", tree, re.M))


def pushed_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[([^\]]*)\]", formatted(df))


def read_columns(df: DataFrame) -> list[str]:
    """Columns that the scans read."""
    return [c.split(":")[0] for s in re.findall(r"ReadSchema: struct<([^\n]*)>", formatted(df)) for c in re.split(r",(?![^<]*>)", s) if c]


def assert_plan(df: DataFrame, exchanges: int | None = None, no_cartesian: bool = True, reads: set[str] | None = None) -> None:
    """Fails if a plan shuffles more often than it should, multiplies tables, or reads columns it does not need."""
    text = formatted(df)
    if no_cartesian and "CartesianProduct" in text:
        raise AssertionError("a cartesian product")
    if exchanges is not None and (n := count_nodes(df, "Exchange")) > exchanges:
        raise AssertionError(f"{n} exchanges, {exchanges} allowed\n{text}")
    if reads is not None and (extra := set(read_columns(df)) - reads):
        raise AssertionError(f"reads {sorted(extra)}")
