"""Outlier attribution by trend similarity: exact, bucketed and with suppressed messages."""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import permutations

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.mathx import col, cosine_angle
from ..checkpoint import cut
from ..session import share_package
from .joins import pairs_within
from .windows import disjoint_windows

HALF_PI = math.pi / 2
PACKET = 16  #: bytes
SIDES = {True: 500_000, False: 4096}  #: windows that one side of a task holds, with and without a trend: angles are sorted, vectors multiplied
CLOSE = 1e-9  #: cosines this near the limit are summed again in order


@dataclass(frozen=True)
class OutlierQuery:
    """Declarative query: sampling, tests, checks outside the cluster, window type and suppression."""

    interval: float = 1.0
    w: int = 16
    p: float = 0.75
    theta: float = math.radians(20)
    min_sup: int | float = 4
    checks: tuple[tuple[int, int], ...] = ()
    window: str = "disjoint"
    eps: float = 0.0
    fit: str = "ols"

    def __post_init__(self):
        if self.window not in ("disjoint", "sliding") or self.fit not in ("ols", "published_closed_form"):
            raise ValueError("window is disjoint or sliding, fit is ols or published_closed_form")


def fit_trend(samples: DataFrame, e: float = 1.0, fit: str = "ols", w: int = 16) -> DataFrame:
    """(cluster, mote, win, slope, intercept, r2, angle, vec) of whole windows; a flat line fits perfectly."""
    t = F.col("i") * e
    y = F.col("y")
    flat = F.var_pop("y") == 0
    vec = F.transform(F.array_sort(F.collect_list(F.struct("i", "y"))), lambda s: s["y"]).alias("vec")
    if fit == "ols":
        slope, intercept = F.regr_slope(y, t), F.regr_intercept(y, t)
    else:
        slope = 12 * (F.sum(t * y) - e * w * (w - 2) / (2 * (w - 1)) * F.sum(y)) / (e * e * w * (w * w + 2))
        intercept = F.avg(y) - slope * (e * w / 2)
    out = samples.groupBy("cluster", "mote", "win").agg(slope.alias("slope"), intercept.alias("intercept"), F.when(flat, 1.0).otherwise(F.regr_r2(y, t)).alias("r2"), vec)
    return out.withColumn("angle", F.atan("slope"))


def split_linear(fits: DataFrame, p: float) -> DataFrame:
    return fits.withColumn("linear", F.col("r2") >= p)


def similar_trend(fits: DataFrame, theta: float, keys: tuple[str, ...] = ("win", "cluster")) -> DataFrame:
    """Pairs (win, a, b) of linear windows with angles no more than ``theta`` apart, by angle bins of that width."""
    rows = fits.where("linear").select(*dict.fromkeys((*keys, "win", "mote", "angle")))
    from .joins import band_pairs

    pairs = band_pairs(rows, list(keys), "mote", "angle", theta)
    return pairs.select(F.col("a_win").alias("win"), F.least("a_mote", "b_mote").alias("a"), F.greatest("a_mote", "b_mote").alias("b"))


def similar_vector(fits: DataFrame, theta: float, keys: tuple[str, ...] = ("win", "cluster")) -> DataFrame:
    """Pairs (win, a, b) of windows without a trend whose vectors are no more than ``theta`` apart."""
    rows = fits.where("not linear").select(*dict.fromkeys((*keys, "win", "mote", "vec")))
    pairs = pairs_within(rows, list(keys), "mote")
    return pairs.where(cosine_angle("a_vec", "b_vec") <= theta).select(F.col("a_win").alias("win"), F.col("a_mote").alias("a"), F.col("b_mote").alias("b"))


def near_counts(a: np.ndarray, b: np.ndarray, theta: float) -> np.ndarray:
    """For each of ``a`` how many of ``b`` are no more than ``theta`` apart: two places in the sorted ``b``, set right by the very test."""
    b = np.sort(b)
    lo, hi = np.searchsorted(b, a - theta, "left"), np.searchsorted(b, a + theta, "right")
    for at, step, wrong in (
        (lo, -1, lambda k: (k > 0) & (a - b[np.maximum(k - 1, 0)] <= theta)),
        (lo, 1, lambda k: (k < len(b)) & (a - b[np.minimum(k, len(b) - 1)] > theta)),
        (hi, 1, lambda k: (k < len(b)) & (b[np.minimum(k, len(b) - 1)] - a <= theta)),
        (hi, -1, lambda k: (k > 0) & (b[np.maximum(k - 1, 0)] - a > theta)),
    ):
        while len(b) and (move := wrong(at)).any():
            at[move] += step
    return hi - lo


def near_in_groups(rows: DataFrame, keys: list[str], row_id: str, values: list[str], theta: float) -> DataFrame:
    """(keys, id, a count for each of ``values``): how many others of equal keys are no more than ``theta`` apart, in groups of two rows or more.

    A group is one task, which sorts it; it holds a number a row for each value.
    """
    share_package(rows.sparkSession)

    def run(table: pa.Table) -> pa.Table:
        if len(table) < 2:
            return pa.table({c: table[c].slice(0, 0) if c not in values else pa.array([], pa.int64()) for c in table.column_names})
        numbers = {c: table[c].to_numpy() for c in values}
        return pa.table({c: pa.array(near_counts(numbers[c], numbers[c], theta) - 1, pa.int64()) if c in values else table[c] for c in table.column_names})

    kept = rows.select(*keys, row_id, *[F.col(c).cast("double").alias(c) for c in values])
    return kept.groupBy(*keys).applyInArrow(run, ", ".join(f"`{f.name}` {'long' if f.name in values else f.dataType.simpleString()}" for f in kept.schema))


def near_vectors(a: np.ndarray, b: np.ndarray, theta: float) -> np.ndarray:
    """Matrix of the tests of ``cosine_angle``; zero vectors and vectors with a missing value pass none."""
    limit = math.cos(theta) if theta < math.pi else -2.0
    size = lambda m: np.sqrt((m * m).sum(1))
    na, nb = size(a), size(b)
    with np.errstate(invalid="ignore", divide="ignore"):
        cosine = (a @ b.T) / (na[:, None] * nb[None])
        near = cosine >= limit
        for i, j in zip(*np.nonzero(np.abs(cosine - limit) < CLOSE)):
            dot = lambda x, y: sum((u * v for u, v in zip(x.tolist(), y.tolist())), 0.0)
            exact = dot(a[i], b[j]) / (math.sqrt(dot(a[i], a[i])) * math.sqrt(dot(b[j], b[j])))
            near[i, j] = math.acos(max(-1.0, min(1.0, exact))) <= theta
    near[~(na > 0)] = False
    near[:, ~(nb > 0)] = False
    return near


def forest(near: np.ndarray) -> list[tuple[int, int]]:
    """Links (row, column) of ``near`` that join all that its links join, without a ring."""
    found, rows, cols = [], np.ones(near.shape[0], bool), np.ones(near.shape[1], bool)
    for start in range(near.shape[0]):
        if not rows[start]:
            continue
        rows[start], todo = False, [start]
        while todo:
            r = todo.pop()
            fresh = np.flatnonzero(near[r] & cols)
            cols[fresh] = False
            for c in fresh.tolist():
                found.append((r, c))
                more = np.flatnonzero(near[:, c] & rows)
                rows[more] = False
                todo += more.tolist()
                found += [(m, c) for m in more.tolist()]
    return found


def similar_links(fits: DataFrame, theta: float, keys: tuple[str, ...] = ("win", "cluster"), checks: tuple[tuple[int, int], ...] = (), links: bool = False) -> DataFrame:
    """(first key, mote, similar): how many similar windows each window has in its keys and in clusters of ``checks``; no row for none.

    Pairs are tested and counted inside tasks and never become rows. Each group is cut into blocks of ``SIDES``
    windows, every two blocks meet in a task: angles by their places in sorted ones, vectors by products of matrices.
    With ``links`` (without trend only) also rows with ``other`` instead of ``similar``, enough to join what is linked.
    """
    names, first = list(keys), keys[0]
    kind = F.when(F.col("linear"), -1).otherwise(F.size("vec"))
    rows = fits.where("linear is not null").select(*[F.col(k).alias(f"__{k}") for k in names], F.col("mote"), kind.alias("dim"), F.when(F.col("linear"), F.array(F.col("angle").cast("double"))).otherwise(F.col("vec").cast("array<double>")).alias("v"))
    keys_ = [f"__{k}" for k in names]
    side = F.when(F.col("dim") < 0, SIDES[True]).otherwise(SIDES[False])
    sizes = rows.groupBy(*keys_, "dim").agg(F.count("*").alias("n")).withColumn("nb", F.ceil(F.col("n") / side).cast("int")).drop("n")
    placed = rows.alias("r").join(F.broadcast(sizes).alias("s"), [F.col(f"r.{k}") == F.col(f"s.{k}") for k in (*keys_, "dim")]).select("r.*", "nb")
    placed = placed.withColumn("blk", F.pmod(F.xxhash64("mote"), F.col("nb")).cast("int"))
    k, nb = F.col("blk"), F.col("nb")
    pair = lambda g, i, j, left: F.struct(g.cast("string").alias("g"), i.cast("int").alias("i"), j.cast("int").alias("j"), left.alias("left"))
    group = F.concat(F.lit("in "), *[F.coalesce(F.col(c).cast("string"), F.lit("")) for c in keys_[1:]]) if keys_[1:] else F.lit("in")
    inside = F.transform(F.sequence(F.lit(0), nb - 1), lambda j: pair(group, F.least(k, j), F.greatest(k, j), k <= j))
    dealt = placed.withColumn("p", F.explode(inside)).select(F.col(f"__{first}").alias("__g"), "mote", "dim", "v", "p.*")
    for x, y in {(min(c), max(c)) for c in checks if c[0] != c[1]}:
        cluster = f"__{names[-1]}"
        for me, it, left in ((x, y, True), (y, x, False)):
            theirs = sizes.where(F.col(cluster) == it).select(*keys_[:-1], "dim", F.col("nb").alias("its"))
            met = placed.where(F.col(cluster) == me).join(F.broadcast(theirs), [*keys_[:-1], "dim"]).withColumn("j", F.explode(F.sequence(F.lit(0), F.col("its") - 1)))
            at = pair(F.lit(f"{x} {y}"), F.col("blk") if left else F.col("j"), F.col("j") if left else F.col("blk"), F.lit(left))
            dealt = dealt.unionByName(met.select(F.col(f"__{first}").alias("__g"), "mote", "dim", "v", at.alias("p")).select("__g", "mote", "dim", "v", "p.*"))
    share_package(fits.sparkSession)
    out_type = f"`{first}` {fits.schema[first].dataType.simpleString()}, mote {fits.schema['mote'].dataType.simpleString()}, similar long, other {fits.schema['mote'].dataType.simpleString()}"

    def run(table: pa.Table) -> pa.Table:
        table = table.combine_chunks()
        dim, within = table["dim"][0].as_py(), table["g"][0].as_py().startswith("in") and table["i"][0].as_py() == table["j"][0].as_py()
        motes = table["mote"]
        flat = pc.list_flatten(table["v"]).to_numpy(zero_copy_only=False).astype("float64")
        v = flat.reshape(len(table), -1) if dim else np.zeros((len(table), 0))
        left = table["left"].to_numpy(zero_copy_only=False).astype(bool)
        a, b = np.flatnonzero(left), np.flatnonzero(left if within else ~left)
        n, pairs = np.zeros(len(table), dtype=np.int64), []
        if dim < 0:
            n[a] += near_counts(v[a, 0], v[b, 0], theta) - (1 if within else 0)
            if not within:
                n[b] += near_counts(v[b, 0], v[a, 0], theta)
        elif len(a) and len(b):
            near = near_vectors(v[a], v[b], theta)
            if within:
                np.fill_diagonal(near, False)
            n[a] += near.sum(1)
            if not within:
                n[b] += near.sum(0)
            pairs = [(int(a[i]), int(b[j])) for i, j in forest(near)] if links else []
        some = np.flatnonzero(n)
        ends, others = some.tolist() + [i for i, _ in pairs], [None] * len(some) + [j for _, j in pairs]
        return pa.table({
            first: pa.array([table["__g"][0].as_py()] * len(ends), type=table["__g"].type),
            "mote": motes.take(pa.array(ends, type=pa.int64())),
            "similar": pa.array(n[some].tolist() + [None] * len(pairs), type=pa.int64()),
            "other": motes.take(pa.array(others, type=pa.int64())),
        })

    whole = dealt.where(F.col("v").isNotNull() & ~F.exists("v", lambda x: x.isNull()))
    found = whole.groupBy("__g", "g", "dim", "i", "j").applyInArrow(run, out_type)
    if links:
        return found
    return found.groupBy(first, "mote").agg(F.sum("similar").alias("similar"))


def similar_classes(fits: DataFrame, theta: float, keys: tuple[str, ...] = ("win", "cluster")) -> DataFrame:
    """(win, mote, n_links, component) of windows without a trend: how many others in its keys are similar, and the smallest mote that links reach.

    The linked pairs themselves grow with the square of a group and never become rows; see ``similar_links``.
    """
    from ..llm.components import connected_components

    rows = fits.where("not linear")
    found = cut(similar_links(rows, theta, keys, links=True))
    counts = found.groupBy("win", "mote").agg(F.sum("similar").alias("n_links"))
    span = 1 << 20  # windows are fewer
    node = lambda c: F.col(c) * span + F.col("win")
    joined = connected_components(found.where("other is not null").select(node("mote").alias("a"), node("other").alias("b")))
    of = joined.select((F.col("node") % span).alias("win"), F.floor(F.col("node") / span).alias("mote"), F.floor(F.col("component") / span).alias("component"))
    out = rows.select("win", "mote").join(counts, ["win", "mote"], "left").join(of, ["win", "mote"], "left")
    return out.select("win", "mote", F.coalesce("n_links", F.lit(0)).alias("n_links"), F.coalesce("component", "mote").alias("component"))


def support(fits: DataFrame, similar: DataFrame) -> DataFrame:
    """``fits`` with the number of similar motes, 0 for none."""
    return fits.join(similar, ["win", "mote"], "left").withColumn("support", F.coalesce("similar", F.lit(0))).drop("similar")


def least_support(min_sup: int | float, fits: DataFrame) -> Column:
    """An absolute number, or a share of the motes of the cluster and window."""
    if isinstance(min_sup, int):
        return F.lit(min_sup)
    return F.ceil(F.lit(min_sup) * F.count("*").over(Window.partitionBy("win", "cluster")))


def intra_cluster(fits: DataFrame, q: OutlierQuery) -> DataFrame:
    """``fits`` with support inside the cluster and ``potential``."""
    return support(fits, similar_links(fits, q.theta)).withColumn("potential", F.col("support") < least_support(q.min_sup, fits))


def inter_cluster(judged: DataFrame, q: OutlierQuery) -> DataFrame:
    """Potential outliers after witnesses from other clusters that ``q.checks`` allows: columns support and outlier.

    The potential outliers are few; they meet the windows of allowed clusters by window and an angle bin.
    """
    if not q.checks:
        return judged.where("potential").withColumn("outlier", F.lit(True))
    spark = judged.sparkSession
    allowed = sorted({(a, b) for a, b in q.checks} | {(b, a) for a, b in q.checks})
    allow = F.broadcast(spark.createDataFrame(allowed, "cluster int, other int"))  # one row a pair of clusters named in the query
    few = judged.where("potential").join(allow, "cluster")
    peers = judged.select(F.col("win").alias("w2"), F.col("cluster").alias("c2"), F.col("mote").alias("m2"), F.col("linear").alias("l2"), F.col("angle").alias("a2"), F.col("vec").alias("v2"))
    base = (F.col("win") == F.col("w2")) & (F.col("other") == F.col("c2")) & (F.col("linear") == F.col("l2"))
    near = F.when(F.col("linear"), F.abs(F.col("angle") - F.col("a2")) <= q.theta).otherwise(cosine_angle("vec", "v2") <= q.theta)
    more = few.join(peers, base & near).groupBy("win", "mote").agg(F.count("*").alias("__more"))
    out = judged.where("potential").join(more, ["win", "mote"], "left").withColumn("support", F.col("support") + F.coalesce("__more", F.lit(0))).drop("__more")
    return out.withColumn("outlier", F.col("support") < least_support(q.min_sup, judged))


def route_clusters(judged: DataFrame, q: OutlierQuery, route: list[int]) -> DataFrame:
    """(win, cluster, mote, support, dropped_at) of potential outliers along ``route``: a list goes from head to head.

    Each head that the query allows adds its witnesses; a mote with enough support leaves the list there
    (``dropped_at``) and goes no further. Who is left at the end are the outliers, whatever the order.
    """
    allowed = {(a, b) for a, b in q.checks} | {(b, a) for a, b in q.checks}
    least = least_support(q.min_sup, judged)
    judged = cut(judged.withColumn("least", least))  # read again at every head
    open_ = judged.where("potential").withColumn("dropped_at", F.lit(None).cast("int"))
    peers = judged.select(F.col("win").alias("w2"), F.col("cluster").alias("c2"), F.col("linear").alias("l2"), F.col("angle").alias("a2"), F.col("vec").alias("v2"))
    for head in route:
        meets = F.col("cluster").isin(*[a for a, b in allowed if b == head]) if any(b == head for _, b in allowed) else F.lit(False)
        near = F.when(F.col("linear"), F.abs(F.col("angle") - F.col("a2")) <= q.theta).otherwise(cosine_angle("vec", "v2") <= q.theta)
        here = open_.where(meets & F.col("dropped_at").isNull())
        more = here.join(peers.where(F.col("c2") == head), (F.col("win") == F.col("w2")) & (F.col("linear") == F.col("l2")) & near).groupBy("win", "mote").agg(F.count("*").alias("more"))
        open_ = open_.join(more, ["win", "mote"], "left").withColumn("support", F.col("support") + F.coalesce("more", F.lit(0))).drop("more")
        open_ = open_.withColumn("dropped_at", F.coalesce("dropped_at", F.when(F.col("support") >= F.col("least"), F.lit(head))))
    return open_.select("win", "cluster", "mote", "support", "dropped_at")


def tour(heads: list[tuple[int, float, float]], base: tuple[float, float], start: int) -> list[int]:
    """Cluster heads in the order of a short path from ``start`` to the base: exact up to eight heads, 2-opt beyond."""
    at = {h: (x, y) for h, x, y in heads}
    rest = [h for h in at if h != start]
    length = lambda order: sum(math.dist(a, b) for a, b in zip([at[h] for h in order], [at[h] for h in order[1:]] + [base]))
    if len(rest) <= 7:
        return min(([start, *o] for o in permutations(rest)), key=length)
    order = [start]
    while rest:
        order.append(min(rest, key=lambda h: math.dist(at[order[-1]], at[h])))
        rest.remove(order[-1])
    better = True
    while better:
        better = False
        for i in range(1, len(order) - 1):
            for j in range(i + 1, len(order)):
                new = order[:i] + order[i : j + 1][::-1] + order[j + 1 :]
                if length(new) < length(order) - 1e-9:
                    order, better = new, True
    return order


def find_outliers(samples: DataFrame, q: OutlierQuery) -> DataFrame:
    """(win, cluster, mote, support) of outliers in disjoint windows. ``samples``: cluster, mote, epoch, y."""
    fits = split_linear(fit_trend(disjoint_windows(samples, q.w), q.interval, q.fit, q.w), q.p)
    found = inter_cluster(intra_cluster(fits, q), q)
    return found.where("outlier").select("win", "cluster", "mote", "support")


def central_outliers(samples: DataFrame, q: OutlierQuery) -> DataFrame:
    """The same outliers found at the base from all samples: every allowed pair tested in one place."""
    fits = split_linear(fit_trend(disjoint_windows(samples, q.w), q.interval, q.fit, q.w), q.p)
    similar = similar_links(fits, q.theta, checks=q.checks)
    return support(fits, similar).where(F.col("support") < least_support(q.min_sup, fits)).select("win", "cluster", "mote", "support")


# --- buckets ---------------------------------------------------------------------------------------------


def choose_buckets(theta: float, size: int) -> int:
    """Largest number of buckets that keeps copies to two and needs no more motes than the cluster has."""
    most = math.ceil(math.pi / theta) - 1
    return max(1, min(most, size))


def bucket(angle: str | Column, b: int, edges: list[float] | None = None) -> Column:
    """Bucket of an angle: equal ranges over (-pi/2, pi/2), or the given inner edges."""
    a = col(angle)
    if edges is None:
        return F.greatest(F.lit(0), F.least(F.lit(b - 1), F.floor((a + HALF_PI) / (math.pi / b)))).cast("int")
    return sum((F.when(a >= x, 1).otherwise(0) for x in edges), F.lit(0)).cast("int")


def assign_buckets(fits: DataFrame, theta: float, b: int, one_sided: bool = True, edges: list[float] | None = None) -> DataFrame:
    """One row per bucket a mote sends to; motes without a trend go to bucket -1. ``own`` is the bucket of the angle itself."""
    low = F.greatest(F.col("angle") - theta, F.lit(-HALF_PI))
    high = F.col("angle") if one_sided else F.least(F.col("angle") + theta, F.lit(HALF_PI))
    span = F.sequence(bucket(low, b, edges), bucket(high, b, edges))
    out = fits.withColumn("own", F.when(F.col("linear"), bucket("angle", b, edges)).otherwise(-1))
    return out.withColumn("bucket", F.explode(F.when(F.col("linear"), span).otherwise(F.array(F.lit(-1)))))


def bucket_tests(assigned: DataFrame) -> DataFrame:
    """Pairs that share a bucket, each in its lowest common bucket only: (win, cluster, bucket, a_*, b_*)."""
    least = assigned.groupBy("win", "cluster", "mote").agg(F.min("bucket").alias("low"))
    rows = assigned.select("win", "cluster", "mote", "bucket", "angle", "vec").join(least, ["win", "cluster", "mote"])
    pairs = pairs_within(rows, ["win", "cluster", "bucket"], "mote")
    return pairs.where(F.col("a_bucket") == F.greatest("a_low", "b_low"))


def bucket_pairs(assigned: DataFrame, theta: float) -> DataFrame:
    tests = bucket_tests(assigned)
    near = F.when(F.col("a_bucket") >= 0, F.abs(F.col("a_angle") - F.col("b_angle")) <= theta).otherwise(cosine_angle("a_vec", "b_vec") <= theta)
    return tests.where(near).select(F.col("a_win").alias("win"), F.col("a_cluster").alias("cluster"), F.col("a_bucket").alias("bucket"), F.col("a_mote").alias("a"), F.col("b_mote").alias("b"))


def combine_reports(assigned: DataFrame, theta: float, min_sup: int) -> DataFrame:
    """(win, cluster, mote, support) of motes that every bucket they were sent to reports and whose summed support is too low."""
    pairs = bucket_pairs(assigned, theta)
    counts = pairs.select("win", "bucket", F.explode(F.array("a", "b")).alias("mote")).groupBy("win", "bucket", "mote").agg(F.count("*").alias("s"))
    held = assigned.select("win", "cluster", "mote", "bucket").join(counts, ["win", "bucket", "mote"], "left").withColumn("s", F.coalesce("s", F.lit(0)))
    report = held.withColumn("reported", F.col("s") < min_sup)
    total = report.groupBy("win", "cluster", "mote").agg(F.sum("s").alias("support"), F.min("reported").alias("every"))
    return total.where(F.col("every") & (F.col("support") < min_sup)).select("win", "cluster", "mote", "support")


def bucket_stats(fits: DataFrame, theta: float, b: int) -> DataFrame:
    """(win, comparisons, comparisons_per_bucket, multi_sends, hashes_per_bucket) over b buckets and one for motes without a trend."""
    assigned = assign_buckets(fits, theta, b)
    tests = bucket_tests(assigned).groupBy(F.col("a_win").alias("win")).agg(F.count("*").alias("c"))
    sends = assigned.groupBy("win", "cluster", "mote").agg(F.count("*").alias("k")).groupBy("win").agg(F.sum("k").alias("hashes"), F.sum(F.col("k") - 1).alias("multi_sends"))
    out = sends.join(tests, "win", "left").withColumn("comparisons", F.coalesce("c", F.lit(0)))
    return out.select("win", "comparisons", (F.col("comparisons") / (b + 1)).alias("comparisons_per_bucket"), "multi_sends", (F.col("hashes") / (b + 1)).alias("hashes_per_bucket"))


def angle_histogram(fits: DataFrame, bins: int) -> DataFrame:
    """(bin, n) over equal widths of (-pi/2, pi/2)."""
    slot = F.least(F.lit(bins - 1), F.floor((F.col("angle") + HALF_PI) / (math.pi / bins)))
    return fits.where("linear").groupBy(slot.cast("int").alias("bin")).agg(F.count("*").alias("n"))


def rebalance_ranges(hist: DataFrame, b: int, bins: int) -> DataFrame:
    """(bucket, edge): inner edges at bin borders, so that buckets hold about equal counts. ``hist`` has at most ``bins`` rows."""
    w = Window.orderBy("bin").rowsBetween(Window.unboundedPreceding, 0)
    cum = hist.withColumn("c", F.sum("n").over(w)).withColumn("t", F.sum("n").over(Window.partitionBy()))
    inner = cum.withColumn("bucket", F.explode(F.sequence(F.lit(1), F.lit(b - 1)))).where(F.col("c") * b >= F.col("t") * F.col("bucket"))
    return inner.groupBy("bucket").agg(F.min("bin").alias("bin")).select("bucket", (-HALF_PI + (F.col("bin") + 1) * math.pi / bins).alias("edge"))


def rebalance_every(fits: DataFrame, b: int, bins: int, m: int) -> DataFrame:
    """(period, bucket, edge): new inner edges for each run of ``m`` windows, from the angles of the run before it.

    The first run has equal ranges. A period's histogram has at most ``bins`` rows.
    """
    slot = F.least(F.lit(bins - 1), F.floor((F.col("angle") + HALF_PI) / (math.pi / bins))).cast("int")
    hist = fits.where("linear").groupBy((F.floor(F.col("win") / m) + 1).cast("long").alias("period"), slot.alias("bin")).agg(F.count("*").alias("n"))
    w = Window.partitionBy("period")
    cum = hist.withColumn("c", F.sum("n").over(w.orderBy("bin").rowsBetween(Window.unboundedPreceding, 0))).withColumn("t", F.sum("n").over(w))
    inner = cum.withColumn("bucket", F.explode(F.sequence(F.lit(1), F.lit(b - 1)))).where(F.col("c") * b >= F.col("t") * F.col("bucket"))
    edges = inner.groupBy("period", "bucket").agg((-HALF_PI + (F.min("bin") + 1) * math.pi / bins).alias("edge"))
    first = fits.sparkSession.createDataFrame([(k, -HALF_PI + k * math.pi / b) for k in range(1, b)], "bucket int, edge double")
    start = fits.agg(F.floor(F.min("win") / m).cast("long").alias("period")).crossJoin(first)
    return start.unionByName(edges)


def neighbour_hops(fits: DataFrame, b: int, edges: DataFrame) -> DataFrame:
    """(win, motes, hops): what it costs if buckets shift their ranges among themselves and motes are not told.

    A mote sends to its old bucket of equal ranges, which passes the angle on from neighbour to neighbour until it
    is in the bucket that holds it now; ``edges``: bucket, edge. This is the naive way that a broadcast of new ranges spares.
    """
    held = F.broadcast(edges.agg(F.sort_array(F.collect_list("edge")).alias("edges")))  # b - 1 numbers
    now = F.size(F.filter("edges", lambda x: x <= F.col("angle")))
    moved = fits.where("linear").join(held).withColumn("hop", F.abs(now - bucket("angle", b)))
    return moved.groupBy("win").agg(F.count("*").alias("motes"), F.sum("hop").alias("hops"))


# --- suppression -----------------------------------------------------------------------------------------------


def suppress(angles: DataFrame, eps: float | str, mote: str = "mote", at: str = "epoch", angle: str = "angle") -> DataFrame:
    """(mote, at, angle, sent, last_sent): a mote sends only if the angle left last_sent +- eps; a fold in time order.

    ``eps`` may be a column (each mote's own). Rows pass in order of mote and time and only the last angle
    sent is carried from row to row, so a mote's history may be of any length.
    """
    e = (F.col(eps) if isinstance(eps, str) else F.lit(float(eps))).cast("double")
    rows = angles.select(F.col(mote).alias("m"), F.col(at).cast("long").alias("t"), F.col(angle).cast("double").alias("a"), e.alias("e"))
    rows = rows.repartition("m").sortWithinPartitions("m", "t", "a")
    share_package(angles.sparkSession)

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        owner, last = None, None
        for part in parts:
            sent, kept = [], []
            for m, a, width in zip(part["m"].tolist(), part["a"].tolist(), part["e"].tolist()):
                if m != owner:
                    owner, last = m, None
                go = last is None or abs(a - last) > width
                last = a if go else last
                sent.append(go)
                kept.append(last)
            yield pd.DataFrame({mote: part["m"], at: part["t"], angle: part["a"], "sent": sent, "last_sent": kept})

    return rows.mapInPandas(run, f"`{mote}` {angles.schema[mote].dataType.simpleString()}, `{at}` long, `{angle}` double, sent boolean, last_sent double")


def verdict_certainty(gap: Column, sent_a: Column, sent_b: Column, eps: float, theta: float) -> Column:
    """Whether the test on last sent angles must be right: both sent; or too far apart for what suppression can hide."""
    return F.when(sent_a & sent_b, True).when(sent_a | sent_b, gap > eps + theta).otherwise(gap > 2 * eps + theta)


# --- cost and accuracy ------------------------------------------------------------------------------------------------


def packet_bits(size: Column | int) -> Column:
    size = F.lit(size) if isinstance(size, int) else size
    return F.ceil(size / PACKET) * PACKET * 8


def bits(judged: DataFrame, method: str, w: int) -> DataFrame:
    """(win, bits) sent in a window. Ids, values, angles and counts take four bytes each.

    central: every mote's samples over two hops. in_network: an angle or the samples to the cluster head, and
    potential outliers with their support on to the base. latest: the newest value of each mote over two hops.
    """
    if method == "central":
        return judged.groupBy("win").agg(F.sum(2 * packet_bits(4 + 4 * w)).cast("long").alias("bits"))
    if method == "latest":
        return judged.groupBy("win").agg(F.sum(2 * packet_bits(8)).cast("long").alias("bits"))
    payload = F.when(F.col("linear"), 4).otherwise(4 * w)
    onward = F.when(F.col("potential"), packet_bits(8 + payload)).otherwise(0)
    return judged.groupBy("win").agg(F.sum(packet_bits(4 + payload) + onward).cast("long").alias("bits"))


def f_measure(found: DataFrame, truth: DataFrame, keys: list[str]) -> DataFrame:
    """One row: precision, recall, f1; a measure without anything to measure is 1."""
    hit = found.select(*keys).distinct().withColumn("f", F.lit(1)).join(truth.select(*keys).distinct().withColumn("t", F.lit(1)), keys, "full_outer")
    n = hit.agg(F.coalesce(F.sum(F.col("f") * F.col("t")), F.lit(0)).alias("b"), F.count("f").alias("f"), F.count("t").alias("t"))
    n = n.select(F.when(F.col("f") > 0, F.col("b") / F.col("f")).otherwise(1.0).alias("precision"), F.when(F.col("t") > 0, F.col("b") / F.col("t")).otherwise(1.0).alias("recall"))
    both = (F.col("precision") > 0) & (F.col("recall") > 0)
    return n.withColumn("f1", F.when(both, 2 / (1 / F.when(both, F.col("precision")) + 1 / F.when(both, F.col("recall")))).otherwise(0.0))


def f_measure_of_flags(rows: DataFrame, found: str, truth: str) -> DataFrame:
    """One row: precision, recall, f1 of two flags in one pass over rows that are each there once; a measure without anything to measure is not a number."""
    n = rows.agg(*[F.sum(c.cast("double")).alias(k) for k, c in {"b": F.col(found) & F.col(truth), "f": F.col(found), "t": F.col(truth)}.items()])
    b, f, t, nan = F.col("b"), F.col("f"), F.col("t"), F.lit(float("nan"))
    share = lambda of: F.when(of > 0, b / of).when(of == 0, nan)
    f1 = F.when(b > 0, 2 / (f / b + t / b)).when((f > 0) & (t > 0), 0.0).when(b == 0, nan)
    return n.select(share(f).alias("precision"), share(t).alias("recall"), f1.alias("f1"))


def aggregate_without(samples: DataFrame, outliers: DataFrame, w: int, op: str = "max") -> DataFrame:
    """(epoch, value): the aggregate over motes at each epoch without those that are outliers in its window."""
    wide = samples.withColumn("win", F.floor(F.col("epoch") / w).cast("long"))
    return wide.join(outliers.select("win", "mote"), ["win", "mote"], "left_anti").groupBy("epoch").agg(getattr(F, op)("y").alias("value"))


def make_noisy(samples: DataFrame, event: str = "event_id", mote: str = "mote") -> DataFrame:
    """Dirty motes climb by 1 an epoch to 100 with up to 15 % noise; a few readings jump anywhere in 0..100; all by integer arithmetic."""
    dirty = (F.pmod(F.col(mote) * 31, F.lit(100)) < 6) & (F.col("epoch") >= F.pmod(F.col(mote) * 17, F.lit(40)))
    climb = F.least(F.lit(100.0), F.col("y") + F.col("epoch") - F.pmod(F.col(mote) * 17, F.lit(40)) + 1)
    shaken = climb * (1 + (F.pmod(F.col(event) * 53, F.lit(31)) - 15) / 100)
    spike = F.pmod(F.col(event) * 7919, F.lit(1000)) < 4
    return samples.withColumn("y", F.when(spike, F.pmod(F.col(event) * 104_729, F.lit(101)).cast("double")).when(dirty, shaken).otherwise(F.col("y")))
