"""Connected components by alternating star contraction, all on joins and partial aggregates."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, files_for


def _signature(edges: DataFrame) -> tuple:
    row = edges.agg(F.count("*").alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("h")).first()
    return row["n"], row["h"]


def connected_components(edges: DataFrame, a: str = "a", b: str = "b", files: int | None = None) -> DataFrame:
    """(node, component) for every node of ``edges``; component is the smallest node id reachable.

    Self links and repeated links are allowed, null ends are ignored, an empty table gives an empty
    result. A hub's rows are only ever aggregated map-side or joined (Spark may split the join), never
    gathered. Each round is checkpointed, so a lost executor costs one round; ``files``: into how many files the first goes.
    """
    pairs = edges.select(F.col(a).cast("long").alias("x"), F.col(b).cast("long").alias("y")).where("x is not null and y is not null")
    current = cut(pairs.where("x <> y").select(F.greatest("x", "y").alias("a"), F.least("x", "y").alias("b")).distinct(), files)
    seen = _signature(current)
    while seen[0]:
        both = current.union(current.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
        large = both.join(low, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a").select(
            F.when(F.col("b") == F.col("m"), F.col("a")).otherwise(F.col("b")).alias("a"), F.col("m").alias("b")
        )
        current = cut(small.where("a <> b").distinct(), files_for(seen[0], 200_000))
        now = _signature(current)
        if now == seen:
            break
        seen = now
    found = current.groupBy("a").agg(F.min("b").alias("component")).select(F.col("a").alias("node"), "component")
    return found.union(current.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct())
