"""Shared helpers: scratch tables in the shared folder, Arrow column access, small statistics."""

from __future__ import annotations

import atexit
import tempfile
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_scratch: list[tuple[SparkSession, str]] = []


def shared_dir(spark: SparkSession) -> str:
    """The cluster's shared folder (``spark.checkpoint.dir``).  Where it is unset, a local one in local mode, as in
    tests; an error on a cluster."""
    path = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not path and not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir names no shared folder")
    return (path or f"file://{tempfile.gettempdir()}/histboost-scratch").rstrip("/")


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` once to a table in the shared folder and read it back: a lineage cut that
    survives lost executors.  The tables go when the driver's Python process ends."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    if not _scratch:
        atexit.register(clean_scratch)
    _scratch.append((spark, path))
    return spark.read.schema(df.schema).parquet(path)


def drop_materialised(df: DataFrame) -> None:
    """Delete the table behind a frame that ``materialise`` made; no later action may read it."""
    for file in df.inputFiles()[:1]:
        for k, (spark, path) in enumerate(_scratch):
            if path.split("/")[-1] == file.split("/")[-2]:
                _delete(spark, path)
                _scratch.pop(k)
                return


def clean_scratch() -> None:
    while _scratch:
        spark, path = _scratch.pop()
        try:
            _delete(spark, path)
        except Exception:  # the session is already gone: the shared folder's own clean-up has to do
            continue


def _delete(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


#: Bits of the filter before a join of wide rows with a set of keys: four megabytes, whatever the number of keys.
FILTER_BITS = 1 << 25


def matching(df: DataFrame, key: str, keys: DataFrame, anti: bool = False) -> DataFrame:
    """The rows of ``df`` whose ``key`` is in ``keys`` (one column of that name, stored; ``anti``: the others).

    Hashed keys set bits of a fixed number of bits, which is broadcast; only rows whose bit is set are shuffled to
    the keys, which settle them exactly.  The more keys, the less the bits hold back; the rows stay the same.  A
    null key is in no set."""
    slot = lambda c: F.pmod(F.xxhash64(c), F.lit(FILTER_BITS))
    bits = keys.filter(F.col(key).isNotNull()).select(slot(key).alias("_slot")).groupBy(F.floor(F.col("_slot") / 32_768).alias("_range")).agg(F.bitmap_construct_agg(F.col("_slot") % 32_768).alias("_bits"))
    spot = F.col("_slot") % 32_768
    byte = F.conv(F.hex(F.substring(F.col("_bits"), F.floor(spot / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
    placed = df.withColumn("_slot", slot(key)).withColumn("_range", F.floor(F.col("_slot") / 32_768)).join(F.broadcast(bits), "_range", "left")
    hit = F.col(key).isNotNull() & F.coalesce(F.call_function("shiftright", byte, (spot % 8).cast("int")).bitwiseAND(F.lit(1)) == 1, F.lit(False))
    placed = placed.withColumn("_hit", hit).drop("_range", "_slot", "_bits")
    near = placed.filter("_hit").drop("_hit").join(keys.hint("merge"), key, "left_anti" if anti else "left_semi")
    return placed.filter("not _hit").drop("_hit").unionByName(near) if anti else near


def texts_of(batch: pa.RecordBatch, column: str = "text") -> list[str]:
    """The texts of a batch, null as the empty text."""
    return [x or "" for x in batch.column(batch.schema.get_field_index(column)).to_pylist()]


def small(batches: Iterator[pa.RecordBatch], rows: int = 512) -> Iterator[pa.RecordBatch]:
    """The batches in slices, so that only a few texts at a time are Python objects.  At the end Arrow's pool gives
    back what it kept: the worker process lives on and serves other stages."""
    for batch in batches:
        for at in range(0, max(1, batch.num_rows), rows):
            yield batch.slice(at, rows)
        del batch
    pa.default_memory_pool().release_unused()


def column_of(batch: pa.RecordBatch, column: str) -> pa.Array:
    return batch.column(batch.schema.get_field_index(column))
