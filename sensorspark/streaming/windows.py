"""Windowed streams, joins, duplicates, upserts and late data."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def sliding_stream(stream: DataFrame, size: str, slide: str, keys: list[str], value: str, late: str) -> DataFrame:
    """(start, keys, mean, inputs) of windows the watermark has passed. ``stream`` has a timestamp column ``valid``."""
    w = F.window("valid", size, slide)
    out = stream.withWatermark("valid", late).groupBy(w, *keys).agg(F.avg(value).alias("mean"), F.count("*").alias("inputs"))
    return out.select(F.unix_micros("window.start").alias("start"), *keys, "mean", "inputs")


def enrich_stream(stream: DataFrame, register: DataFrame, key: str) -> DataFrame:
    """Stream rows with a static register; the register may be of any size (Spark picks the join)."""
    return stream.join(register, key, "left")


def interval_stream(views: DataFrame, buys: DataFrame, key: str, within: str, late: str) -> DataFrame:
    """(v, b): buys of the same key within an interval after a view. Each side: id, ``at`` timestamp and key."""
    v = views.select(F.col("id").alias("v"), F.col("at").alias("v_at"), F.col(key).alias("v_key")).withWatermark("v_at", late)
    b = buys.select(F.col("id").alias("b"), F.col("at").alias("b_at"), F.col(key).alias("b_key")).withWatermark("b_at", late)
    return v.join(b, F.expr(f"v_key = b_key AND b_at >= v_at AND b_at <= v_at + INTERVAL {within}")).select("v", "b")


def dedup_stream(stream: DataFrame, keys: list[str], at: str, late: str) -> DataFrame:
    return stream.withWatermark(at, late).dropDuplicatesWithinWatermark(keys)


def upsert_writer(folder: str, key: str) -> Callable[[DataFrame, int], None]:
    """foreachBatch sink that appends each batch's changes to a log of versions; tx_to follows from the log when read."""

    def write(batch: DataFrame, number: int) -> None:
        batch.withColumn("batch", F.lit(number)).write.mode("overwrite").parquet(f"{folder}/batch={number}")

    return write


def read_upserts(spark: SparkSession, folder: str, key: str) -> DataFrame:
    from ..operators.bitemporal import close_versions

    log = spark.read.option("basePath", folder).parquet(f"{folder}/batch=*")
    return close_versions(log.drop("batch"), [key], ["tx_from"])


def split_late(folder: str, seconds: int) -> Callable[[DataFrame, int], None]:
    """foreachBatch sink: rows that arrived more than ``seconds`` after their valid time go to a side table."""

    def write(batch: DataFrame, number: int) -> None:
        delay = (F.col("tx_from") - F.col("valid")) / 1_000_000
        batch.where(delay <= seconds).write.mode("overwrite").parquet(f"{folder}/main/batch={number}")
        batch.where(delay > seconds).write.mode("overwrite").parquet(f"{folder}/late/batch={number}")

    return write


def moments_writer(folder: str, width: float) -> Callable[[DataFrame, int], None]:
    """foreachBatch sink: the value summaries of each batch of cell readings; parts add up when read."""
    from ..operators.impute import node_moments

    def write(batch: DataFrame, number: int) -> None:
        node_moments(batch, width).write.mode("overwrite").parquet(f"{folder}/batch={number}")

    return write


def read_moments(spark: SparkSession, folder: str) -> DataFrame:
    rows = spark.read.option("basePath", folder).parquet(f"{folder}/batch=*")
    return rows.groupBy("cluster", "q", "r", "vc").agg(*[F.sum(c).alias(c) for c in ("n", "s1", "s2", "s3", "s4")])


def run_now(out: DataFrame, name: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Run a stream over all files that are there and return its memory table."""
    q = out.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return out.sparkSession.table(name)


def run_batches(stream: DataFrame, writer: Callable[[DataFrame, int], None], checkpoint: str) -> None:
    stream.writeStream.foreachBatch(writer).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
