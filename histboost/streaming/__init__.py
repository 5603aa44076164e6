"""Histograms, windows and scoring over streams.

Histograms are built in one pass and merge, so a stream can feed them: each micro-batch is a part, its
histogram is absorbed by the key's state.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.histogram import Histogram
from ..sources import remember, shared_dir

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a file stream, with UTC instants.  The pattern is for Spark, which streams a single file only
    where its path is a pattern; it fits a file and a folder of files alike."""
    stream = spark.readStream.schema(EVENTS).parquet(f"{sf_dir}/[e]vents.parquet")
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def run_once(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """All there is now, into files of the shared folder, with the stream's progress and state beside them: nothing
    is collected.  ``complete`` gives the last batch's result, ``update`` the rows of all batches."""
    spark, path = stream.sparkSession, f"{shared_dir(stream.sparkSession)}/{name}-{uuid.uuid4().hex}"
    remember(spark, path)
    writer, batches = stream.writeStream.option("checkpointLocation", f"{path}/progress").outputMode(mode).trigger(availableNow=True), []

    def write(df: DataFrame, number: int) -> None:
        df.write.mode("overwrite").parquet(f"{path}/batch-{number}")  # a batch that is run again replaces itself
        batches.append(f"{path}/batch-{number}")

    query = writer.format("parquet").option("path", f"{path}/rows").start() if mode == "append" else writer.foreachBatch(write).start()
    query.awaitTermination()
    found = [f"{path}/rows"] if mode == "append" else sorted(set(batches)) if mode == "update" else batches[-1:]
    if not found or (mode == "append" and query.lastProgress is None):
        return spark.createDataFrame([], stream.schema)
    return spark.read.schema(stream.schema).parquet(*found)


def histograms(stream: DataFrame, keys: list[str], value: str, response: str, bins: int, order: str) -> DataFrame:
    """keys.., bin, p, m, r after each micro-batch; the state of a key is one histogram, however many rows it saw."""
    schema = ", ".join(f"{k} {stream.schema[k].dataType.simpleString()}" for k in keys) + ", bin int, p double, m double, r double"

    def update(key: tuple, rows: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        h = Histogram(bins, zip(*state.get) if state.exists else ())
        batch = pd.concat(rows).dropna(subset=[value]).sort_values(order, kind="stable")
        for x, r in zip(batch[value], batch[response]):
            h.add(float(x), 1.0, float(r))
        state.update((h.p, h.m, h.r))
        yield pd.DataFrame([[*key, n, *t] for n, t in enumerate(h.triples())], columns=[*keys, "bin", "p", "m", "r"])

    return stream.groupBy(*keys).applyInPandasWithState(update, schema, "p array<double>, m array<double>, r array<double>", "update", GroupStateTimeout.NoTimeout)


def tumbling(stream: DataFrame, width: str, delay: str = "1 day") -> DataFrame:
    out = stream.withWatermark("ts", delay).groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total"))
    return out.select(F.col("w.start").alias("start"), "event_type", "n", "total")


def sliding(stream: DataFrame, width: str, slide: str, delay: str = "1 day") -> DataFrame:
    out = stream.withWatermark("ts", delay).groupBy(F.window("ts", width, slide).alias("w")).agg(F.count("*").alias("n"))
    return out.select(F.col("w.start").alias("start"), "n")


def sessions(stream: DataFrame, gap: str, delay: str = "1 day") -> DataFrame:
    out = stream.withWatermark("ts", delay).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))
    return out.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def deduplicated(stream: DataFrame, delay: str = "1 day") -> DataFrame:
    """A watermark begins at 1970, and what is older counts as late and is dropped: such times are taken as just after it."""
    at = F.greatest("ts", F.timestamp_micros(F.lit(1)))
    return stream.withColumn("_at", at).withWatermark("_at", delay).dropDuplicatesWithinWatermark(["event_id"]).drop("_at")


def late_counted(stream: DataFrame, delay: str, width: str) -> DataFrame:
    """Windowed counts whose metrics tell how many rows came in; rows behind the watermark are dropped."""
    return stream.observe("arrived", F.count("*").alias("rows")).withWatermark("ts", delay).groupBy(F.window("ts", width).alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")


def scored(stream: DataFrame, predict: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """Stateless scoring: a model's expression runs on a stream as on a table."""
    return predict(stream)


def with_static(stream: DataFrame, static: DataFrame, key: str) -> DataFrame:
    return stream.join(static, key)


def clicks_before_purchases(stream: DataFrame, within: str = "1 hour", delay: str = "1 day") -> DataFrame:
    """Stream-stream join: clicks of a user in the hour before a purchase of the same user."""
    side = lambda kind, p: stream.filter(F.col("event_type") == kind).select(F.col("event_id").alias(f"{p}_id"), F.col("user_id").alias(f"{p}_user"), F.col("ts").alias(f"{p}_ts")).withWatermark(f"{p}_ts", delay)
    click, buy = side("click", "c"), side("purchase", "p")
    return click.join(buy, F.expr(f"c_user = p_user AND c_ts <= p_ts AND c_ts >= p_ts - INTERVAL {within}")).select("c_id", "p_id")


def rank_batches(stream: DataFrame, predict: Callable[[DataFrame], DataFrame], k: int, sink: Callable[[DataFrame, int], None]):  # noqa: ANN201
    """Top k per query of each micro-batch, handed to ``sink`` (see ``foreachBatch``)."""
    from ..functions.metrics import top_k

    return stream.writeStream.foreachBatch(lambda df, n: sink(top_k(predict(df), k), n)).trigger(availableNow=True)
