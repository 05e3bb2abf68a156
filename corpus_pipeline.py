"""Corpus pipeline: quality, near-duplicates, secrets, mixture, packing. Each stage takes all that its predecessor kept."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sensorspark.llm import cotrain, mixing, near_copies, packing, queries, secret_scan
from sensorspark.llm.common import ensure_checkpoint_dir


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejected documents go; columns as before."""
    model = cotrain.fit(docs, queries.load(spark, sf_dir, "labels"))
    return docs.where(cotrain.quality(docs, model) >= 0.5)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates stays; columns as before."""
    return near_copies.keep_one(docs)


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Found secrets are replaced in the text, n_chars follows; columns as before."""
    return secret_scan.redact(docs)


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document comes as often as its source's rate asks, or not at all; columns as before."""
    return mixing.take_copies(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of at most 4096 ids with their place in training sequences."""
    # Workers have run four stages before and share their memory with those: fewer words are remembered than in op1_packing.
    return packing.pack(docs, queries.tokenizer_path(), capacity=4096, end_id=2, cache_entries=200_000)


STAGES = [("quality", quality), ("near_duplicates", near_duplicates), ("secrets", secrets), ("mixture", mixture), ("packing", pack)]

#: Learned classifiers, fingerprints and packing are beyond SQL; tests compare run() with a plain version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages in turn over the documents; each result is written to the checkpoint folder and read by the next."""
    ensure_checkpoint_dir(spark)
    run_id = uuid.uuid4().hex
    folder = spark.sparkContext._jsc.sc().getCheckpointDir().get()
    docs, held = queries.load(spark, sf_dir, "documents"), ""
    for k, (name, stage) in enumerate(STAGES):
        out = f"{folder}/pipeline-{run_id}-{k}-{name}"
        stage(spark, docs, sf_dir).write.mode("overwrite").parquet(out)
        docs = spark.read.parquet(out)
        if k:
            drop(spark, held)
        held = out
    return docs


def drop(spark: SparkSession, folder: str) -> None:
    """Remove a folder that no later stage reads."""
    path = spark._jvm.org.apache.hadoop.fs.Path(folder)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
