"""Tables, methods and functions by name in Spark SQL."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from ..functions.mathx import ERFC
from ..session import share_package
from ..sources.io import SCHEMAS, load
from ..sources.network import NetworkSource


def erfc_body(x: str) -> str:
    from functools import reduce

    t = f"(1D / (1D + 0.5D * abs({x})))"
    poly = reduce(lambda acc, c: f"({acc} * {t} + ({c}D))", reversed(ERFC[:-1]), f"({ERFC[-1]}D)")
    tail = f"({t} * exp(-{x} * {x} + {poly}))"
    return f"CASE WHEN {x} >= 0 THEN {tail} ELSE 2D - {tail} END"


@udtf(returnType="level int, node_id long")
class PathNodes:
    """path_nodes(leaf, fanout, height): the nodes from the server to a leaf."""

    def eval(self, leaf: int, fanout: int, height: int):
        for k in range(1, height + 1):
            yield k, k * 1_000_000_000 + leaf // fanout ** (height - k)


@udtf(returnType="start long")
class WindowStarts:
    """window_starts(at, size, slide): starts of all windows that hold a time."""

    def eval(self, at: int, size: int, slide: int):
        for k in range((at - size) // slide + 1, at // slide + 1):
            yield (k * slide,)


def register(spark: SparkSession, sf_dir: str | None = None) -> None:
    """Temporary views of the tables, functions erfc and angle_gap, table functions path_nodes and window_starts, source sensor_tree."""
    share_package(spark)
    if sf_dir is not None:
        for name in SCHEMAS:
            load(spark, sf_dir, name).createOrReplaceTempView(name)
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION erfc(x DOUBLE) RETURNS DOUBLE RETURN {erfc_body('x')}")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION angle_gap(a DOUBLE, b DOUBLE) RETURNS DOUBLE RETURN abs(atan(a) - atan(b))")
    spark.udtf.register("path_nodes", PathNodes)
    spark.udtf.register("window_starts", WindowStarts)
    spark.dataSource.register(NetworkSource)


def trust_view(spark: SparkSession, sf_dir: str, name: str = "trusted_items") -> None:
    """The scored items of one cycle as a view."""
    from ..operators.trust import trust_cycle
    from ..workloads.trust import items

    scored, _ = trust_cycle(items(spark, sf_dir))
    scored.select("event_key", "item_id", "value", F.col("next").alias("trust")).createOrReplaceTempView(name)
