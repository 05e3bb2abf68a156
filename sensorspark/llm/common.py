"""Shared plumbing: checkpoints in the cluster's folder, Arrow batch maps, skew-safe ranks."""

from __future__ import annotations

import ctypes
import gc
import tempfile
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType, _parse_datatype_string

from ..session import share_package


def ensure_checkpoint_dir(spark: SparkSession) -> None:
    """Use the folder of spark.checkpoint.dir. Without that setting a local folder serves where all runs in one process (tests); elsewhere it is an error."""
    sc = spark.sparkContext
    if sc._jsc.sc().getCheckpointDir().isDefined():
        return
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder and not sc._jsc.sc().isLocal():
        raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
    sc.setCheckpointDir(folder or tempfile.mkdtemp(prefix="sensorspark-ckpt-"))


def cut(df: DataFrame, files: int | None = None) -> DataFrame:
    """Write ``df`` to the checkpoint folder and go on from there: no recomputation, safe against lost executors.

    ``files``: into how many files at most, for frames of few rows in many partitions.
    """
    ensure_checkpoint_dir(df.sparkSession)
    return (df.coalesce(files) if files else df).checkpoint(eager=True)


def files_for(rows: int, each: int = 20_000) -> int:
    return max(1, -(-rows // each))


def release(spark: SparkSession) -> None:
    """Let Spark delete shuffle files that no live frame needs any more; it only does so when the driver collects garbage."""
    gc.collect()
    spark._jvm.System.gc()


def give_back() -> None:
    """Return memory that a Python worker no longer uses to the system, as workers are kept between tasks."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # where the C library has it
    if trim:
        trim(0)


def local_frame(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    """A few rows of the driver as a frame; through Arrow, which starts no Python workers."""
    struct: StructType = _parse_datatype_string(schema)
    arrow = to_arrow_schema(struct)
    columns = list(zip(*rows)) or [()] * len(arrow)
    return spark.createDataFrame(pa.table([pa.array(c, f.type) for c, f in zip(columns, arrow)], schema=arrow))


def arrow_map(df: DataFrame, schema: str, make: Callable[[], Callable[[pa.RecordBatch], dict]]) -> DataFrame:
    """mapInArrow where ``make()`` runs once a task and returns a function from batch to named columns."""
    share_package(df.sparkSession)
    struct: StructType = _parse_datatype_string(schema)
    arrow = to_arrow_schema(struct)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        step = make()
        for batch in batches:
            if batch.num_rows:
                columns = step(batch)
                yield pa.RecordBatch.from_arrays([pa.array(columns[f.name], type=f.type) for f in arrow], schema=arrow)
                del batch, columns
        del step
        give_back()

    return df.mapInArrow(run, struct)


def spread_join(many: DataFrame, few: DataFrame, key: str, per_bucket: int = 5_000) -> DataFrame:
    """``many`` joined to ``few`` (one row a key) on ``key``; keys that hold a thousandth of all rows or more are dealt into buckets.

    At most a thousand keys can be as hot as that, which bounds the broadcast of their numbers of buckets.
    """
    counts = cut(many.groupBy(F.col(key).alias("__hot")).agg(F.count("*").alias("__n")))
    total = counts.agg(F.coalesce(F.sum("__n"), F.lit(0))).first()[0]
    hot = counts.where(F.col("__n") > max(per_bucket, total // 1000)).select("__hot", F.ceil(F.col("__n") / per_bucket).cast("int").alias("__nb"))
    if hot.isEmpty():
        return many.join(few, key)
    dealt = many.join(F.broadcast(hot), F.col(key) == F.col("__hot"), "left").withColumn("__b", F.coalesce(F.pmod(F.monotonically_increasing_id(), F.col("__nb")).cast("int"), F.lit(0))).drop("__hot", "__nb")
    copied = few.join(F.broadcast(hot), F.col(key) == F.col("__hot"), "left").withColumn("__b", F.explode(F.sequence(F.lit(0), F.coalesce("__nb", F.lit(1)) - 1))).drop("__hot", "__nb")
    return dealt.join(copied, [key, "__b"]).drop("__b")


def spread_rank(df: DataFrame, key: list[str], order: list[str | Column], rank: str, per_bucket: int = 5_000) -> DataFrame:
    """Zero-based gapless rank of each row within ``key``, without one task holding a hot key.

    Rows of a key are dealt into hash buckets of about ``per_bucket`` rows; bucket counts become
    offsets through a window over the (small) count table; rows are numbered inside their bucket.
    The numbering is deterministic for rows that differ in ``order``.
    """
    names = [f"__k{i}" for i in range(len(key))]
    keyed = df.select("*", *(F.col(k).alias(n) for k, n in zip(key, names)))
    totals = keyed.groupBy(*names).agg(F.greatest(F.lit(1), F.ceil(F.count("*") / per_bucket)).cast("long").alias("__nb"))
    on = None
    for n in names:
        test = F.col(f"l.{n}").eqNullSafe(F.col(f"r.{n}"))
        on = test if on is None else on & test
    dealt = (
        keyed.alias("l").join(totals.alias("r"), on)
        .select("l.*", F.pmod(F.xxhash64(*order), F.col("__nb")).alias("__b"))
    )
    counts = dealt.groupBy(*names, "__b").agg(F.count("*").alias("__n"))
    before = Window.partitionBy(*names).orderBy("__b").rowsBetween(Window.unboundedPreceding, -1)
    counts = counts.select(*names, "__b", F.coalesce(F.sum("__n").over(before), F.lit(0)).alias("__base"))
    on = F.col("l.__b") == F.col("r.__b")
    for n in names:
        on = on & F.col(f"l.{n}").eqNullSafe(F.col(f"r.{n}"))
    inside = Window.partitionBy(*names, "__b").orderBy(*order)
    return (
        dealt.alias("l").join(counts.alias("r"), on)
        .select("l.*", F.col("r.__base"))
        .withColumn(rank, F.col("__base") + F.row_number().over(inside) - 1)
        .drop(*names, "__b", "__base")
    )
