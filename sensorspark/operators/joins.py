"""Joins that Spark has no operator for: ranges, bands, as-of and pairs within a key."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..checkpoint import cut


def bins(lo: Column, hi: Column, width: int | float) -> Column:
    """Numbers of all bins of ``width`` that [lo, hi] touches."""
    return F.sequence(F.floor(lo / width), F.floor(hi / width))


def range_join(left: DataFrame, right: DataFrame, lo: str, hi: str, at: str, width: int | float, keys: list[str] = (), how: str = "inner") -> DataFrame:
    """Rows of ``left`` with rows of ``right`` whose ``at`` lies in [lo, hi], on equal ``keys``.

    Each left row is copied to the bins its interval touches (two at most if it is no longer than
    ``width``); a right row lies in one bin, so each match appears once. The join is an equality on keys and
    bin with the interval as residual, which Spark can split when a bin is hot. ``how`` may be inner,
    left_semi or left_anti; the last two ask for a unique ``__row`` in ``left``.
    """
    spread = left.withColumn("__bin", F.explode(bins(F.col(lo), F.col(hi), width)))
    placed = right.withColumn("__rbin", F.floor(F.col(at) / width))
    for k in keys:
        placed = placed.withColumnRenamed(k, f"__r_{k}")
    cond = (F.col("__bin") == F.col("__rbin")) & (F.col(at) >= F.col(lo)) & (F.col(at) <= F.col(hi))
    for k in keys:
        cond = cond & (F.col(k) == F.col(f"__r_{k}"))
    if how == "inner":
        return spread.join(placed, cond).drop("__bin", "__rbin", *[f"__r_{k}" for k in keys])
    hits = spread.join(placed, cond, "left_semi").select("__row").distinct()
    return left.join(hits, "__row", how)


def last_before(rows: DataFrame, key: list[str], order: list[str], flag: str, value: str, out: str) -> DataFrame:
    """Adds ``out``: ``value`` of the latest earlier row of ``key`` where ``flag`` is true; null without one.

    Rows are cut into ranges of (key, order), so a hot key and even a crowd of equal times is dealt to many
    tasks; each range's last value is carried to the next ranges of its key through a window over the
    table of ranges, which has a row per key and range. Only rows equal in key and order stay together.
    """
    ends_at = [f"__k{i}" for i in range(len(key))]
    ranged = rows.repartitionByRange(*[F.col(c) for c in [*key, *order]]).withColumn("__b", F.spark_partition_id())
    ranged = cut(ranged)  # the number of a range must not change between its two uses
    picked = F.when(F.col(flag), F.struct(F.lit(1).alias("there"), F.col(value).alias("v")))
    place = F.when(F.col(flag), F.struct(*order))
    ends = ranged.groupBy(*[F.col(k).alias(n) for k, n in zip(key, ends_at)], F.col("__b").alias("__bb")).agg(F.max_by(picked, place).alias("__end"))
    carried = Window.partitionBy(*ends_at).orderBy("__bb").rowsBetween(Window.unboundedPreceding, -1)
    ends = ends.withColumn("__carry", F.last("__end", ignorenulls=True).over(carried)).where("__carry is not null").drop("__end")
    same = F.col("__b") == F.col("__bb")
    for k, n in zip(key, ends_at):
        same = same & F.col(k).eqNullSafe(F.col(n))
    inside = Window.partitionBy(*key, "__b").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    near = ranged.withColumn("__near", F.last(picked, ignorenulls=True).over(inside))
    return near.join(ends, same, "left").withColumn(out, F.coalesce("__near", "__carry")["v"]).drop("__b", "__bb", "__near", "__carry", *ends_at)


def asof_join(left: DataFrame, right: DataFrame, key: str, left_time: str, right_time: str, values: list[str], strict: bool = False, order: list[str] = ()) -> DataFrame:
    """``left`` with ``values`` of the latest right row of its key at or before (``strict``: before) its time.

    Both sides are united and the last right row is carried along (see last_before): no range join, and no
    task holds a hot key whole. ``order`` breaks ties among right rows.
    """
    packed = F.struct(*[F.col(v) for v in values])
    columns = left.columns
    kind = lambda df, c: df.select(c.alias("x")).schema["x"].dataType
    ties = F.struct(*[F.col(o) for o in order]) if order else F.struct(F.lit(0).alias("z"))
    none = lambda c: F.lit(None).cast(kind(right, c))
    a = left.select(F.col(key).alias("__k"), F.col(left_time).alias("__t"), F.lit(0 if strict else 1).alias("__side"), none(ties).alias("__o"), F.struct(*columns).alias("__l"), none(packed).alias("__r"))
    b = right.select(F.col(key).alias("__k"), F.col(right_time).alias("__t"), F.lit(1 if strict else 0).alias("__side"), ties.alias("__o"), F.lit(None).cast(kind(a, F.col("__l"))).alias("__l"), packed.alias("__r"))
    both = a.unionByName(b).withColumn("__right", F.col("__l").isNull())
    found = last_before(both, ["__k"], ["__t", "__side", "__o"], "__right", "__r", "__found").where("__l is not null")
    return found.select("__l.*", *[F.col(f"__found.{v}").alias(v) for v in values])


def pairs_within(rows: DataFrame, keys: list[str], row_id: str) -> DataFrame:
    """Unordered pairs (columns ``a_*``, ``b_*``) of rows with equal keys; callers bound the group (window, cluster bucket)."""
    a = rows.select(*[F.col(c).alias(f"a_{c}") for c in rows.columns])
    b = rows.select(*[F.col(c).alias(f"b_{c}") for c in rows.columns])
    cond = F.col(f"a_{row_id}") < F.col(f"b_{row_id}")
    for k in keys:
        cond = cond & (F.col(f"a_{k}") == F.col(f"b_{k}"))
    return a.join(b, cond)


def band_pairs(rows: DataFrame, keys: list[str], row_id: str, value: str, band: float) -> DataFrame:
    """Unordered pairs of rows with equal keys and values no more than ``band`` apart, by buckets of that width."""
    wide = rows.withColumn("__b", F.floor(F.col(value) / band))
    a = wide.select(*[F.col(c).alias(f"a_{c}") for c in rows.columns], F.explode(F.array(F.col("__b"), F.col("__b") + 1)).alias("__bin"), F.col("__b").alias("__ab"))
    b = wide.select(*[F.col(c).alias(f"b_{c}") for c in rows.columns], F.col("__b").alias("__bb"))
    cond = (F.col("__bin") == F.col("__bb")) & (F.abs(F.col(f"a_{value}") - F.col(f"b_{value}")) <= band)
    cond = cond & ((F.col("__ab") < F.col("__bb")) | (F.col(f"a_{row_id}") < F.col(f"b_{row_id}")))
    for k in keys:
        cond = cond & (F.col(f"a_{k}") == F.col(f"b_{k}"))
    return a.join(b, cond).drop("__bin", "__ab", "__bb")
