"""Session helpers that change no setting fixed at start."""

from __future__ import annotations

import os
from pathlib import Path

from pyspark.sql import SparkSession

ROOT = str(Path(__file__).resolve().parents[1])


def share_package(spark: SparkSession) -> SparkSession:
    """Let Python workers import this package where it lies on a path they share with the driver (local runs, network homes).

    On other clusters ship it with --py-files; then this is without effect.
    """
    env = spark.sparkContext.environment
    paths = [p for p in env.get("PYTHONPATH", "").split(os.pathsep) if p]
    if ROOT not in paths:
        env["PYTHONPATH"] = os.pathsep.join([ROOT, *paths])
    return spark
