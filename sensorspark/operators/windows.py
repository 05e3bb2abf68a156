"""Count windows, rounds and sample windows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def latest_window(rows: DataFrame, key: list[str], order: list[Column], omega: int, rank: str = "rn") -> DataFrame:
    """The ``omega`` first rows of each key in ``order``; Spark drops the others before the shuffle (group limit)."""
    w = Window.partitionBy(*key).orderBy(*order)
    return rows.withColumn(rank, F.row_number().over(w)).where(F.col(rank) <= omega)


def rounds(rows: DataFrame, key: list[str], order: list[Column], omega: int) -> DataFrame:
    """Adds ``round``: successive count windows of ``omega`` rows."""
    w = Window.partitionBy(*key).orderBy(*order)
    return rows.withColumn("rn", F.row_number().over(w)).withColumn("round", F.floor((F.col("rn") - 1) / omega).cast("int"))


def numbered(rows: DataFrame, key: str, order: list[str], name: str = "epoch") -> DataFrame:
    """Zero-based epoch of each row of a key."""
    return rows.withColumn(name, (F.row_number().over(Window.partitionBy(key).orderBy(*order)) - 1).cast("long"))


def disjoint_windows(samples: DataFrame, w: int, mote: str = "mote", epoch: str = "epoch") -> DataFrame:
    """Adds ``win`` and place ``i`` in it; windows of fewer than ``w`` samples are dropped."""
    out = samples.withColumn("win", F.floor(F.col(epoch) / w).cast("long")).withColumn("i", (F.col(epoch) % w).cast("long"))
    size = F.count("*").over(Window.partitionBy(mote, "win"))
    return out.withColumn("__n", size).where(F.col("__n") == w).drop("__n")


def sliding_fit(samples: DataFrame, w: int, value: str = "y", mote: str = "mote", epoch: str = "epoch") -> DataFrame:
    """Least-squares slope and intercept of the latest ``w`` samples at every epoch, from running sums."""
    win = Window.partitionBy(mote).orderBy(epoch).rowsBetween(-(w - 1), 0)
    y, e = F.col(value), F.col(epoch).cast("double")
    n = F.count("*").over(win)
    sy, sey = F.sum(y).over(win), F.sum(e * y).over(win)
    first = F.col(epoch) - (w - 1)
    st, stt = w * (w - 1) / 2.0, (w - 1) * w * (2 * w - 1) / 6.0
    sty = sey - first * sy
    slope = (w * sty - st * sy) / (w * stt - st * st)
    out = samples.withColumn("__n", n).withColumn("slope", slope).withColumn("intercept", (sy - slope * st) / w)
    return out.where(F.col("__n") == w).drop("__n")
