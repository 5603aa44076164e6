"""Scans, row identity, layouts and text formats."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Columns that the engine relies on, by table.
EXPECTED = {
    "lineitem": ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"),
    "events": ("event_id", "user_id", "ts", "event_type", "value", "props"),
    "embeddings": ("vec_id", "embedding", "label"),
    "documents": ("doc_id", "text", "lang", "source", "n_chars"),
    "labels": ("doc_id", "quality", "toxic"),
}


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table as Parquet, refused if columns that the engine uses are missing."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    if missing := set(EXPECTED.get(name, ())) - set(df.columns):
        raise ValueError(f"{name}: no columns {sorted(missing)}")
    return df


def register_views(spark: SparkSession, sf_dir: str, names: list[str]) -> None:
    for name in names:
        load(spark, sf_dir, name).createOrReplaceTempView(name)


def with_row_id(df: DataFrame, order: list[str], name: str = "row_id") -> DataFrame:
    """0-based consecutive numbers in a stated total order, without sorting in one task: a range
    partitioning, the sizes of the ranges, then numbers inside each range."""
    parts = df.repartitionByRange(*order).withColumn("_range", F.spark_partition_id())
    inside = Window.partitionBy("_range").orderBy(*order)
    parts = materialise(parts.withColumn("_at", F.row_number().over(inside) - 1), "ranges")
    before = Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)  # one row per range
    base = parts.groupBy("_range").count().select("_range", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("_base"))
    return parts.join(F.broadcast(base), "_range").withColumn(name, F.col("_base") + F.col("_at")).drop("_range", "_at", "_base")


def shared_dir(spark: SparkSession) -> str:
    """The session's shared folder.  Where none is set, a local one in local mode, as in tests; an error on a cluster."""
    path = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not path and not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir names no shared folder")
    return (path or f"file://{tempfile.gettempdir()}/histboost-tables").rstrip("/")


_written: list[tuple[SparkSession, str]] = []


def _remove_written() -> None:
    for spark, path in _written:
        try:
            at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)
        except Exception:  # the session is gone: the shared folder's own clean-up has to do
            return


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Lineage cut: written once to the shared folder and read back; removed when the driver's process ends."""
    path = f"{shared_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    remember(df.sparkSession, path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def remember(spark: SparkSession, path: str) -> None:
    if not _written:
        atexit.register(_remove_written)
    _written.append((spark, path))


def write_layout(df: DataFrame, path: str, parts: int) -> None:
    """Prepared training layout: a directory per split, each worker's rows together and in row order."""
    df.repartition(parts, "worker_id").sortWithinPartitions("worker_id", "row_id").write.mode("overwrite").partitionBy("split").parquet(path)


def materialise_bucketed(df: DataFrame, name: str, buckets: int, key: str) -> DataFrame:
    """``materialise`` to a table bucketed by ``key``, so that tables of as many buckets join without an exchange."""
    spark, table = df.sparkSession, f"{name}_{uuid.uuid4().hex}"
    path = f"{shared_dir(spark)}/{table}"
    df.write.format("parquet").bucketBy(buckets, key).option("path", path).saveAsTable(table)
    remember(spark, path)
    return spark.table(table)


def to_sparse_text(df: DataFrame, features: list[str]) -> DataFrame:
    """Public ranking text format: ``label qid:Q 1:v1 2:v2 ...``, nulls left out."""
    pairs = [F.when(F.col(c).isNotNull(), F.concat(F.lit(f"{k + 1}:"), F.col(c).cast("string"))) for k, c in enumerate(features)]
    return df.select(F.concat_ws(" ", F.col("label").cast("string"), F.concat(F.lit("qid:"), F.col("query_id").cast("string")), *pairs).alias("value"))


def from_sparse_text(lines: DataFrame, n_features: int) -> DataFrame:
    """(label, query_id, f_0 ..) of the text format; comments after ``#`` and absent features are tolerated."""
    parts = F.split(F.trim(F.regexp_replace("value", "#.*$", "")), r"\s+")
    entries = F.transform(F.slice(parts, 3, n_features), lambda p: F.struct(F.substring_index(p, ":", 1).cast("int").alias("k"), F.substring_index(p, ":", -1).cast("double").alias("v")))
    rows = lines.filter(F.length(F.trim("value")) > 0).select(F.get(parts, 0).cast("int").alias("label"), F.substring_index(F.get(parts, 1), ":", -1).cast("long").alias("query_id"), F.map_from_entries(entries).alias("m"))
    return rows.select("label", "query_id", *(F.try_element_at("m", F.lit(k + 1)).alias(f"f_{k}") for k in range(n_features)))


def as_utc(column: str) -> Column:
    """Zone-less timestamps as UTC instants, for watermarks."""
    return F.col(column).cast(T.TimestampType())
