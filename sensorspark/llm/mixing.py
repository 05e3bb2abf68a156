"""Mixing sources to target weights by entropy balancing.

Rates are exp(sum of multipliers of the document's constraint values); the multipliers solve the convex
dual of "stay as close as possible to one copy of every token, but meet these token totals" by Newton
steps whose sums are taken over a distributed table of constraint cells.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import share_package
from .common import cut, local_frame, spread_rank

WORD = r"[^\x20\x09-\x0D]+"
MOST_VALUES, MOST_MEETING = 1_000_000, 5_000  #: constraint values that the driver takes, in one column and in several


def share_by_weight(sizes: list[float], weights: list[float], cap: float = 3.0) -> list[float]:
    """Share sum(sizes) by weight; no target above cap x its size; what is cut off is shared again by weight."""
    targets, open_ = [0.0] * len(sizes), set(range(len(sizes)))
    rest = float(sum(sizes))
    while open_:
        total = sum(weights[i] for i in open_)
        full = [i for i in open_ if rest * weights[i] / total > cap * sizes[i]]
        if not full:
            for i in open_:
                targets[i] = rest * weights[i] / total
            break
        for i in full:
            targets[i] = cap * sizes[i]
        open_ -= set(full)
        rest = sum(sizes) - sum(targets[i] for i in range(len(sizes)) if i not in open_)
    return targets


def balance(cells: DataFrame, mass: str, targets: dict[str, dict], steps: int = 60, tolerance: float = 1e-12) -> dict[str, dict]:
    """Multipliers by constraint column and value for which the tilted mass meets every target.

    ``cells`` has one row per combination of constraint values. Values without mass or with target 0 get
    the rate 0 (multiplier -inf). The driver holds one number per constraint value and, with two or more
    constraint columns, the second derivatives between their values; constraint values are labels such as
    sources or languages, and more than ``MOST_VALUES`` (``MOST_MEETING`` in two or more columns) are refused.
    Inconsistent targets end after ``steps`` at the closest rates found.
    """
    most = MOST_VALUES if len(targets) == 1 else MOST_MEETING
    if sum(map(len, targets.values())) > most:
        raise ValueError(f"more than {most} constraint values; give sources in fewer groups")
    columns = list(targets)
    mult = {c: {v: (0.0 if t > 0 else -math.inf) for v, t in targets[c].items()} for c in columns}
    index = {(c, v): i for i, (c, v) in enumerate((c, v) for c in columns for v in targets[c] if targets[c][v] > 0)}
    want = np.array([targets[c][v] for c, v in index])
    spark, kinds = cells.sparkSession, {c: cells.schema[c].dataType.simpleString() for c in columns}
    if not index:
        return mult
    for _ in range(steps):
        tilted = cells.withColumn("__log", F.lit(0.0))
        for c in columns:
            table = local_frame(spark, [(v, float(m)) for v, m in mult[c].items()], f"__v {kinds[c]}, __m double")
            tilted = tilted.join(table, F.col(c).eqNullSafe(F.col("__v")), "left").withColumn("__log", F.col("__log") + F.coalesce("__m", F.lit(0.0))).drop("__v", "__m")
        tilted = tilted.withColumn("__w", F.col(mass) * F.exp("__log"))
        if len(columns) == 1:
            mass_at = {r[0]: r[1] for r in tilted.groupBy(columns[0]).agg(F.sum("__w")).collect()}  # MOST_VALUES rows at most
            now = np.array([mass_at.get(v) or 0.0 for _, v in index])
            gap = want - now
            if np.all(np.abs(gap) <= tolerance * want):
                break
            step = np.divide(gap, now, out=np.zeros_like(gap), where=now > 0)
            step *= min(1.0, 1.0 / max(1e-300, np.abs(step).max()))
            for (c, v), i in index.items():
                mult[c][v] += step[i]
            continue
        hess = np.zeros((len(index), len(index)))
        for a, c in enumerate(columns):
            for d in columns[a:]:
                for r in tilted.groupBy(*dict.fromkeys((c, d))).agg(F.sum("__w").alias("__s")).collect():
                    i, j = index.get((c, r[c])), index.get((d, r[d]))
                    if i is not None and j is not None:
                        hess[i, j] = hess[j, i] = r["__s"]
        gap = want - np.diag(hess)
        if np.all(np.abs(gap) <= tolerance * want):
            break
        step = np.linalg.lstsq(hess + np.eye(len(index)) * 1e-12 * max(1.0, hess.max()), gap, rcond=None)[0]
        step *= min(1.0, 1.0 / max(1e-300, np.abs(step).max()))
        for (c, v), i in index.items():
            mult[c][v] += step[i]
    return mult


def round_to_copies(rated: DataFrame, group: str, per_bucket: int = 5_000, cap: float = 3.0) -> DataFrame:
    """Adds ``copies``: floor or ceiling of each rate so that words taken follow words expected.

    ``rated`` has id, size, rate and ``group``. Documents of a group are dealt by hash of the id into
    buckets of about ``per_bucket``; in a bucket they are taken largest first, and each is rounded to the
    side that leaves the running total nearest to what is expected, so small documents even out what
    large ones leave. Reruns agree.
    """
    share_package(rated.sparkSession)
    counts = rated.groupBy(group).agg(F.ceil(F.count("*") / per_bucket).cast("long").alias("__nb")).withColumnRenamed(group, "__g")
    dealt = rated.join(counts, rated[group].eqNullSafe(F.col("__g"))).drop("__g")
    dealt = dealt.withColumn("__b", F.pmod(F.xxhash64("id"), F.col("__nb"))).drop("__nb")

    def one(part: pd.DataFrame) -> pd.DataFrame:
        part = part.sort_values(["size", "id"], ascending=[False, True], kind="stable").reset_index(drop=True)
        out, gone = np.zeros(len(part), dtype=np.int64), 0.0
        for k, (size, rate) in enumerate(zip(part["size"].tolist(), part["rate"].tolist())):
            rate = min(rate, cap)
            low = math.floor(rate + 1e-9)
            up = low + 1 if rate - low > 1e-9 else low
            gone += rate * size
            n = up if abs(gone - up * size) < abs(gone - low * size) else low
            gone -= n * size
            out[k] = n
        part["copies"] = out
        return part.drop(columns="__b")

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rated.schema)
    return dealt.groupBy(group, "__b").applyInPandas(one, f"{schema}, copies long")


def mix_sources(
    docs: DataFrame, weights: tuple[float, ...] = (5, 2, 1), cap: float = 3.0, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source"
) -> DataFrame:
    """(id, size, source, source_size, target, rate, copies, taken) for every row of ``docs``.

    Size counts words between ASCII white space (null text: 0). Sources in code-point order, null last,
    take ``weights`` in turn and share the total size; a target stops at ``cap`` x its source's size.
    A source without words has target 0 and rate 0. Repeated rows are documents of their own; an empty
    table gives an empty result; other columns are ignored.
    """
    sized = docs.select(
        F.col(id_col).cast("long").alias("id"),
        F.coalesce(F.regexp_count(F.col(text_col).cast("string"), F.lit(WORD)), F.lit(0)).cast("long").alias("size"),
        F.col(source_col).cast("string").alias("source"),
    )
    sized = cut(sized)
    cells = cut(sized.groupBy("source").agg(F.sum("size").cast("double").alias("mass")))
    rows = sorted(cells.collect(), key=lambda r: (r["source"] is None, (r["source"] or "").encode("utf-8", "surrogatepass")))  # one row a source
    sizes = [r["mass"] for r in rows]
    goals = share_by_weight(sizes, [weights[i % len(weights)] for i in range(len(rows))], cap)
    target = {r["source"]: t for r, t in zip(rows, goals)}
    mult = balance(cells, "mass", {"source": target})["source"] if rows else {}
    table = local_frame(
        sized.sparkSession,
        [(r["source"], int(r["mass"]), target[r["source"]], math.exp(mult[r["source"]])) for r in rows],
        "__s string, source_size long, target double, rate double",
    )
    rated = sized.join(table, F.col("source").eqNullSafe(F.col("__s"))).drop("__s")
    return round_to_copies(rated, "source", cap=cap).withColumn("taken", F.col("size") * F.col("copies"))


def take_copies(docs: DataFrame, weights: tuple[float, ...] = (5, 2, 1), cap: float = 3.0, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """``docs`` with each row repeated as often as ``mix_sources`` decides, columns as before.

    Rows that agree in id, source and size share their copies as evenly as they can.
    """
    mixed = mix_sources(docs, weights, cap, id_col, text_col, source_col)
    shares = cut(mixed.groupBy("id", "source", "size").agg(F.sum("copies").alias("total"), F.count("*").alias("rows")).where("total > 0"))
    own = docs.toDF(*(f"c{k}" for k in range(len(docs.columns))))  # no helper's name can clash with a column's
    at = lambda c: F.col(f"c{docs.columns.index(c)}")
    size = F.coalesce(F.regexp_count(at(text_col).cast("string"), F.lit(WORD)), F.lit(0)).cast("long")
    same = at(id_col).cast("long").eqNullSafe(F.col("id")) & at(source_col).cast("string").eqNullSafe(F.col("source")) & (size == F.col("size"))
    joined = own.join(shares.hint("shuffle_hash"), same)
    taken = joined.where("rows = 1").select(*own.columns, F.col("total").alias("copies"))
    if not shares.where("rows > 1").isEmpty():
        tied = spread_rank(joined.where("rows > 1"), ["id", "source", "size"], [F.xxhash64(at(text_col))], "nth")
        copies = F.floor(F.col("total") / F.col("rows")) + (F.col("nth") < F.col("total") % F.col("rows")).cast("long")
        taken = taken.union(tied.select(*own.columns, copies.alias("copies")).where("copies > 0"))
    return taken.withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int")))).select(*own.columns).toDF(*docs.columns)
