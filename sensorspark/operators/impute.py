"""Missing readings of moving sensors, estimated on fixed virtual cells.

Readings are mapped to hexagons that act as fixed sensors. History between cells of a cluster gives rules
from antecedent cells to the missing one; antecedents are added one by one, each widened around its current
value until the rule has support, until the rule is certain enough.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from ..functions.geometry import HEX_SIDES, hex_cell, hex_center, hex_distance
from ..session import share_package


MOST_CELLS = 2_000  #: that one task clusters


@dataclass(frozen=True)
class ImputeParams:
    radius: float = 60.0
    value_width: float = 10.0
    min_support: int = 4
    min_confidence: float = 0.6
    margin: float = 4.0
    z: float = 1.96
    antecedents: int | None = None  #: at most so many; None: until the rule holds or the cluster has no more active cells
    block: int = 3


def with_cell(readings: DataFrame, radius: float) -> DataFrame:
    q, r = hex_cell(F.col("x"), F.col("y"), radius)
    return readings.withColumn("q", q).withColumn("r", r)


def cluster_of_block(block: int):
    """Cluster of a cell by square blocks of axial coordinates: what regions are at scale, before any merging."""
    return F.concat_ws("/", F.floor(F.col("q") / block).cast("string"), F.floor(F.col("r") / block).cast("string"))


def hex_neighbors(cells: DataFrame) -> DataFrame:
    """(q, r, nq, nr) of present cells that share an edge."""
    sides = F.array(*[F.struct(F.lit(a).alias("a"), F.lit(b).alias("b")) for a, b in HEX_SIDES])
    near = cells.select("q", "r", F.explode(sides).alias("s")).select("q", "r", (F.col("q") + F.col("s.a")).alias("nq"), (F.col("r") + F.col("s.b")).alias("nr"))
    return near.join(cells.select(F.col("q").alias("nq"), F.col("r").alias("nr")), ["nq", "nr"], "left_semi").select("q", "r", "nq", "nr")


def to_virtual(readings: DataFrame) -> DataFrame:
    """(round, q, r, v): mean known reading of each cell and round. ``readings``: sensor, round, q, r, value, missing."""
    return readings.where("not missing").groupBy("round", "q", "r").agg(F.avg("value").alias("v"))


def virtual_status(readings: DataFrame) -> DataFrame:
    """(round, q, r, status, v) of every cell and round: active if anything is known, else missing if a sensor is there, else inactive.

    Rounds times cells is the size of the answer; cells are bounded by the area.
    """
    seen = readings.groupBy("round", "q", "r").agg(F.avg(F.when(~F.col("missing"), F.col("value"))).alias("v"), F.max(F.col("missing").cast("int")).alias("m"))
    grid = readings.select("round").distinct().crossJoin(readings.select("q", "r").distinct())
    full = grid.join(seen, ["round", "q", "r"], "left")
    return full.select("round", "q", "r", F.when(F.col("v").isNotNull(), "active").when(F.col("m") == 1, "missing").otherwise("inactive").alias("status"), "v")


def cluster_cells(cells: DataFrame, k: int, radius: float, linkage: str = "average") -> DataFrame:
    """(q, r, cluster): agglomerative clustering of cell centres in one task.

    Cells are bounded by the area, not by the readings; more than ``MOST_CELLS`` are refused, as the work grows with their cube.
    """
    if linkage not in ("average", "single", "complete"):
        raise ValueError(linkage)
    if len(cells.select("q", "r").distinct().take(MOST_CELLS + 1)) > MOST_CELLS:
        raise ValueError(f"more than {MOST_CELLS} cells: use larger cells or cluster parts of the area")
    x, y = hex_center(F.col("q"), F.col("r"), radius)
    share_package(cells.sparkSession)

    def run(part: pd.DataFrame) -> pd.DataFrame:
        part = part.sort_values(["q", "r"]).reset_index(drop=True)
        at = part[["x", "y"]].to_numpy()
        dist = np.sqrt(((at[:, None] - at[None]) ** 2).sum(-1))
        groups = {i: [i] for i in range(len(part))}
        join = {"average": np.mean, "single": np.min, "complete": np.max}[linkage]
        while len(groups) > k:
            names = sorted(groups)
            _, a, b = min((join(dist[np.ix_(groups[a], groups[b])]), a, b) for i, a in enumerate(names) for b in names[i + 1 :])
            groups[a] += groups.pop(b)
        part["cluster"] = 0
        for c, (_, members) in enumerate(sorted(groups.items())):
            part.loc[members, "cluster"] = c
        return part[["q", "r", "cluster"]]

    return cells.select("q", "r").distinct().withColumn("x", x).withColumn("y", y).withColumn("__all", F.lit(0)).groupBy("__all").applyInPandas(run, "q int, r int, cluster int")


# --- trajectories ------------------------------------------------------------------------------------------


def trajectories(readings: DataFrame, history: int = 2) -> DataFrame:
    """(sensor, round, cell, back1..): each step with the cells before it."""
    w = Window.partitionBy("sensor").orderBy("round")
    cell = F.concat_ws("/", F.col("q").cast("string"), F.col("r").cast("string"))
    steps = readings.select("sensor", "round", cell.alias("cell"))
    return steps.select("*", *[F.lag("cell", k).over(w).alias(f"back{k}") for k in range(1, history + 1)])


def mine_paths(steps: DataFrame, history: int = 2, min_sup: int = 2) -> DataFrame:
    """(prefix, next, n): how often a cell follows a sequence of up to ``history`` cells; the pattern tree as rows, shared by all sensors."""
    out = None
    for k in range(1, history + 1):
        prefix = F.concat_ws(">", *[F.col(f"back{i}") for i in range(k, 0, -1)])
        part = steps.where(F.col(f"back{k}").isNotNull()).groupBy(prefix.alias("prefix"), F.col("cell").alias("next")).agg(F.count("*").alias("n"))
        out = part if out is None else out.unionByName(part)
    return out.where(F.col("n") >= min_sup)


def predict_cell(asked: DataFrame, paths: DataFrame, history: int = 2, min_conf: float = 0.3) -> DataFrame:
    """(sensor, round, predicted): the cell that follows the longest known suffix of the last cells, by confidence, then count, then name."""
    total = Window.partitionBy("prefix")
    rules = paths.withColumn("conf", F.col("n") / F.sum("n").over(total)).where(F.col("conf") >= min_conf)
    suffixes = F.array(*[F.when(F.col(f"back{k}").isNotNull(), F.struct(F.lit(k).alias("len"), F.concat_ws(">", *[F.col(f"back{i}") for i in range(k, 0, -1)]).alias("prefix"))) for k in range(1, history + 1)])
    tries = asked.select("sensor", "round", F.explode(suffixes).alias("s")).where("s is not null").select("sensor", "round", "s.len", "s.prefix")
    w = Window.partitionBy("sensor", "round").orderBy(F.col("len").desc(), F.col("conf").desc(), F.col("n").desc(), "next")
    best = tries.join(rules, "prefix").withColumn("k", F.row_number().over(w)).where("k = 1")
    return best.select("sensor", "round", F.col("next").alias("predicted"))


def last_cell(readings: DataFrame) -> DataFrame:
    """(sensor, round, predicted): the last cell that was reported before."""
    w = Window.partitionBy("sensor").orderBy("round").rowsBetween(Window.unboundedPreceding, -1)
    cell = F.when(~F.col("missing"), F.concat_ws("/", F.col("q").cast("string"), F.col("r").cast("string")))
    return readings.withColumn("predicted", F.last(cell, ignorenulls=True).over(w)).where("missing").select("sensor", "round", "predicted")


# --- summaries -----------------------------------------------------------------------------------------------


def value_cell(v, width: float):
    return F.floor(v / width).cast("long")


def node_moments(virtual: DataFrame, width: float) -> DataFrame:
    """(cluster, q, r, vc, n, s1..s4): counts and power sums about the middle of each value cell; sums of parts add up."""
    vc = value_cell(F.col("v"), width)
    d = F.col("v") - (vc + 0.5) * width
    return virtual.groupBy("cluster", "q", "r", vc.alias("vc")).agg(F.count("*").alias("n"), *[F.sum(F.pow(d, F.lit(k))).alias(f"s{k}") for k in (1, 2, 3, 4)])


def merge_moments(spark: SparkSession):
    """Grouped aggregate over (n, s1, s2, s3, s4): array of their sums. ``update_moments`` is the native form."""
    share_package(spark)

    @pandas_udf("array<double>")
    def merge(n: pd.Series, s1: pd.Series, s2: pd.Series, s3: pd.Series, s4: pd.Series) -> list:
        return [float(x.sum()) for x in (n, s1, s2, s3, s4)]

    return merge


def update_moments(old: DataFrame, new: DataFrame) -> DataFrame:
    sums = [F.sum(c).alias(c) for c in ("n", "s1", "s2", "s3", "s4")]
    return old.unionByName(new).groupBy("cluster", "q", "r", "vc").agg(*sums)


def from_moments(moments: DataFrame, width: float) -> DataFrame:
    """Adds mean, variance, skewness and kurtosis of each value cell; null where the spread is zero."""
    n = F.col("n")
    m1, m2, m3, m4 = (F.col(f"s{k}") / n for k in (1, 2, 3, 4))
    var = m2 - m1 * m1
    sd = F.when(var > 1e-12, F.sqrt(var))
    third = m3 - 3 * m1 * m2 + 2 * m1 * m1 * m1
    fourth = m4 - 4 * m1 * m3 + 6 * m1 * m1 * m2 - 3 * m1 * m1 * m1 * m1
    return moments.withColumn("mean", (F.col("vc") + 0.5) * width + m1).withColumn("variance", var).withColumn("skewness", third / (sd * sd * sd)).withColumn("kurtosis", fourth / (sd * sd * sd * sd))


def link_moments(virtual: DataFrame, width: float) -> DataFrame:
    """(cluster, aq, ar, avc, cq, cr, n, s1, s2): moments of a cell given the value cell of another in the same round and cluster."""
    a = virtual.select("cluster", "round", F.col("q").alias("aq"), F.col("r").alias("ar"), value_cell(F.col("v"), width).alias("avc"))
    c = virtual.select("cluster", "round", F.col("q").alias("cq"), F.col("r").alias("cr"), F.col("v").alias("cv"))
    pairs = a.join(c, ["cluster", "round"]).where("aq <> cq or ar <> cr")
    return pairs.groupBy("cluster", "aq", "ar", "avc", "cq", "cr").agg(F.count("*").alias("n"), F.sum("cv").alias("s1"), F.sum(F.col("cv") * F.col("cv")).alias("s2"))


def rule_metrics(rows: DataFrame, keys: list[str], value: str, p: ImputeParams) -> DataFrame:
    """(keys, n, expected, margin, confidence) of a rule's consequent readings.

    margin: half width of the mean's interval; confidence: share of readings within the allowed margin of the mean.
    """
    w = Window.partitionBy(*keys)
    near = (F.abs(F.col(value) - F.avg(value).over(w)) <= p.margin).cast("int")
    m = rows.withColumn("__near", near).groupBy(*keys).agg(F.count("*").alias("n"), F.avg(value).alias("expected"), F.stddev_pop(value).alias("__sd"), F.avg("__near").alias("confidence"))
    return m.withColumn("margin", p.z * F.col("__sd") / F.sqrt("n")).drop("__sd")


def holds(p: ImputeParams):
    return (F.col("n") >= p.min_support) & (F.col("confidence") >= p.min_confidence) & (F.col("margin") <= p.margin)


# --- estimation -------------------------------------------------------------------------------------------------


def asked_cells(readings: DataFrame) -> DataFrame:
    """(m, sensor, round, cluster, q, r): one row per missing reading."""
    return readings.where("missing").select(F.concat_ws("#", F.col("sensor").cast("string"), F.col("round").cast("string")).alias("m"), "sensor", "round", "cluster", "q", "r")


def prior_rows(asked: DataFrame, virtual: DataFrame) -> DataFrame:
    """(m, hist, cv): history of the missing cell in all other rounds."""
    h = virtual.select("cluster", "q", "r", F.col("round").alias("hist"), F.col("v").alias("cv"))
    return asked.join(h, ["cluster", "q", "r"]).where("hist <> round").select("m", "hist", "cv")


def estimate_prior(asked: DataFrame, virtual: DataFrame, p: ImputeParams) -> DataFrame:
    return rule_metrics(prior_rows(asked, virtual), ["m"], "cv", p)


def antecedents(asked: DataFrame, virtual: DataFrame, p: ImputeParams) -> DataFrame:
    """(m, k, aq, ar, avc): active cells of the cluster in the missing round, strongest correlation with the missing cell first, then nearest, then by id."""
    v = virtual.select("cluster", "round", F.col("q").alias("aq"), F.col("r").alias("ar"), F.col("v").alias("av"))
    pairs = v.join(virtual.select("cluster", "round", "q", "r", "v"), ["cluster", "round"]).where("aq <> q or ar <> r")
    spread = F.stddev_pop("av") * F.stddev_pop("v")
    strength = pairs.groupBy("cluster", "q", "r", "aq", "ar").agg(F.coalesce(F.abs(F.covar_pop("av", "v")) / F.when(spread > 1e-12, spread), F.lit(0.0)).alias("strength"))
    live = asked.join(v, ["cluster", "round"]).where("aq <> q or ar <> r").join(strength, ["cluster", "q", "r", "aq", "ar"])
    order = Window.partitionBy("m").orderBy(F.round("strength", 9).desc(), hex_distance(F.col("q"), F.col("r"), F.col("aq"), F.col("ar")), "aq", "ar")
    ranked = live.withColumn("k", F.row_number().over(order))
    if p.antecedents is not None:
        ranked = ranked.where(F.col("k") <= p.antecedents)
    return ranked.select("m", "cluster", "k", "aq", "ar", value_cell(F.col("av"), p.value_width).alias("avc"))


def widen(rows: DataFrame, chosen: DataFrame, virtual: DataFrame, p: ImputeParams) -> DataFrame:
    """Rows of the rule after one more antecedent, its range widened ring by ring until the support is met; unchanged where even the full range fails."""
    h = virtual.select("cluster", F.col("q").alias("aq"), F.col("r").alias("ar"), F.col("round").alias("hist"), value_cell(F.col("v"), p.value_width).alias("hvc"))
    hit = chosen.join(h, ["cluster", "aq", "ar"]).select("m", "hist", F.abs(F.col("hvc") - F.col("avc")).alias("ring"))
    both = rows.join(hit, ["m", "hist"])
    counts = both.groupBy("m", "ring").agg(F.count("*").alias("c"))
    cum = counts.withColumn("c", F.sum("c").over(Window.partitionBy("m").orderBy("ring").rowsBetween(Window.unboundedPreceding, 0)))
    enough = cum.where(F.col("c") >= p.min_support).groupBy("m").agg(F.min("ring").alias("reach"))
    kept = both.join(enough, "m").where("ring <= reach").select("m", "hist", "cv")
    return kept.unionByName(rows.join(enough, "m", "left_anti").select("m", "hist", "cv"))


def estimate(readings: DataFrame, p: ImputeParams = ImputeParams()) -> DataFrame:
    """(sensor, round, expected, n, margin, confidence, used): all missing readings at once, antecedent by antecedent.

    ``readings``: sensor, round, cluster, q, r, value, missing. Rows whose rule holds leave the loop, and
    so do rows without another active cell in their cluster, with their last estimate; ``p.antecedents`` may bound it
    earlier. A cell without history falls back to the round's mean, one without that to null.
    """
    from ..checkpoint import cut

    known = readings.where("not missing")
    virtual = cut(known.groupBy("cluster", "round", "q", "r").agg(F.avg("value").alias("v")))
    asked = cut(asked_cells(readings))
    options = cut(antecedents(asked, virtual, p))
    rows = prior_rows(asked, virtual)
    rules = rule_metrics(rows, ["m"], "cv", p).withColumn("used", F.lit(0))
    done = rules.where(holds(p))
    open_ = rules.where(~holds(p))
    most = p.antecedents if p.antecedents is not None else options.agg(F.max("k")).first()[0] or 0
    for k in range(1, most + 1):
        open_ = cut(open_)
        if p.antecedents is None:
            more = options.where(F.col("k") == k).select("m")
            done = done.unionByName(open_.join(more, "m", "left_anti"))
            open_ = open_.join(more, "m", "left_semi")
            if open_.isEmpty():
                break
        rows = cut(widen(rows.join(open_.select("m"), "m", "left_semi"), options.where(F.col("k") == k), virtual, p))
        rules = rule_metrics(rows, ["m"], "cv", p).withColumn("used", F.lit(k))
        done = done.unionByName(rules.where(holds(p)))
        open_ = rules.where(~holds(p))
    got = done.unionByName(open_)
    mean = known.groupBy("round").agg(F.avg("value").alias("__round"))
    out = asked.join(got, "m", "left").join(mean, "round", "left")
    return out.select("sensor", "round", F.coalesce("expected", "__round").alias("expected"), F.coalesce("n", F.lit(0)).alias("n"), "margin", "confidence", F.coalesce("used", F.lit(-1)).alias("used"))


def impute(readings: DataFrame, p: ImputeParams = ImputeParams()) -> DataFrame:
    """``readings`` with ``filled``: the value where known, else the estimate."""
    e = estimate(readings, p).select("sensor", "round", "expected")
    return readings.join(e, ["sensor", "round"], "left").withColumn("filled", F.when(F.col("missing"), F.col("expected")).otherwise(F.col("value"))).drop("expected")


# --- baselines and measure ------------------------------------------------------------------------------------------


def impute_round_mean(readings: DataFrame) -> DataFrame:
    mean = readings.where("not missing").groupBy("round").agg(F.avg("value").alias("expected"))  # summed before it is shuffled
    return readings.where("missing").join(mean, "round", "left").select("sensor", "round", "expected")


def impute_group_mean(readings: DataFrame) -> DataFrame:
    """Mean of the cluster's known readings this round, else of the whole round."""
    sums = readings.where("not missing").groupBy("round", "cluster").agg(F.sum("value").alias("s"), F.count("value").alias("n"))
    whole = sums.groupBy("round").agg((F.sum("s") / F.sum("n")).alias("every"))
    own = sums.select("round", "cluster", (F.col("s") / F.col("n")).alias("own"))
    asked = readings.where("missing").join(own, ["round", "cluster"], "left").join(whole, "round", "left")
    return asked.select("sensor", "round", F.coalesce("own", "every").alias("expected"))


def drop_missing(readings: DataFrame) -> DataFrame:
    return readings.where("not missing")


def impute_tracking(readings: DataFrame, group, hidden: int = 2, forget: float = 0.96) -> DataFrame:
    """Hidden-variable tracking per sensor group: each round updates the participation weights with what is known and rebuilds the missing.

    One group of sensors is one task and goes through its rounds in order; its state is sensors x hidden numbers. The
    method is sequential in time: rounds of a group cannot be dealt to several tasks.
    """
    share_package(readings.sparkSession)

    def run(part: pd.DataFrame) -> pd.DataFrame:
        table = part.pivot_table(index="round", columns="sensor", values="value", aggfunc="first", dropna=False).sort_index()
        gone = part[part["missing"]]
        lost = {(int(s), int(r)) for s, r in zip(gone["sensor"], gone["round"])}
        names = list(table.columns)
        n = len(names)
        k = min(hidden, n)
        weights, energy = np.eye(n)[:k].copy(), np.full(k, 1e-3)
        mean, seen = np.zeros(n), np.zeros(n)
        out = []
        for rnd, raw in zip(table.index, table.to_numpy(dtype=float)):
            known = np.array([not np.isnan(v) and (int(s), int(rnd)) not in lost for s, v in zip(names, raw)])
            level = raw[known].mean() if known.any() else 0.0
            base = np.where(seen > 0, mean / np.maximum(seen, 1e-9), level)
            x = np.where(known, raw, base) - base
            w = weights[:, known]
            y = np.linalg.lstsq(w.T @ np.eye(k), x[known], rcond=None)[0] if known.any() else np.zeros(k)
            rebuilt = base + weights.T @ y
            out += [(int(s), int(rnd), float(rebuilt[i])) for i, s in enumerate(names) if (int(s), int(rnd)) in lost]
            x = np.where(known, raw, rebuilt) - base
            rest = x.copy()
            for j in range(k):
                proj = weights[j] @ rest
                energy[j] = forget * energy[j] + proj * proj
                weights[j] += (rest - proj * weights[j]) * proj / energy[j]
                rest = rest - proj * weights[j]
            mean = forget * mean + np.where(known, raw, 0)
            seen = forget * seen + known
        return pd.DataFrame(out, columns=["sensor", "round", "expected"])

    return readings.withColumn("__g", group).groupBy("__g").applyInPandas(lambda d: run(d), "sensor long, round long, expected double")


def mae(estimates: DataFrame, truth: DataFrame) -> DataFrame:
    j = estimates.join(truth, ["sensor", "round"])
    return j.agg(F.avg(F.abs(F.col("expected") - F.col("truth"))).alias("mae"), F.count("expected").alias("n"))


def mae_by_rounds(estimates: DataFrame, truth: DataFrame) -> DataFrame:
    """(rounds, mae): error over all missing readings of the first rounds."""
    e = estimates.join(truth, ["sensor", "round"]).withColumn("e", F.abs(F.col("expected") - F.col("truth")))
    per = e.groupBy("round").agg(F.sum("e").alias("s"), F.count("e").alias("c"))
    w = Window.orderBy("round").rowsBetween(Window.unboundedPreceding, 0)
    return per.select((F.col("round") + 1).alias("rounds"), (F.sum("s").over(w) / F.sum("c").over(w)).alias("mae"))


def heat_field(loads: DataFrame, rounds: int, size: int = 20) -> DataFrame:
    """(round, cx, cy, value): a cold-edged floor of ``size`` x ``size`` cells with three hot machines, ten explicit diffusion steps a round.

    ``loads``: round, machine (0 to 2), load; a machine's heat in a round is 100 times its share of the largest load.
    The floor is a model of fixed size: a number for each round and machine goes in, one for each round and cell comes out.
    """
    load = {(r["round"], r["machine"]): float(r["load"]) for r in loads.collect()}
    most = max(load.values(), default=1.0) or 1.0
    floor, hot, rows = np.zeros((size, size)), [(5, 5), (14, 8), (8, 15)], []
    for rnd in range(rounds):
        for _ in range(10):
            for i, (x, y) in enumerate(hot):
                if (rnd // 8 + i) % 2 == 0:
                    floor[x, y] = 100.0 * load.get((rnd, i), 0.0) / most
            new = floor.copy()
            new[1:-1, 1:-1] += 0.2 * (floor[2:, 1:-1] + floor[:-2, 1:-1] + floor[1:-1, 2:] + floor[1:-1, :-2] - 4 * floor[1:-1, 1:-1])
            floor = new
        rows += [(rnd, x, y, float(floor[x, y])) for x in range(size) for y in range(size)]
    return loads.sparkSession.createDataFrame(rows, "round long, cx long, cy long, value double")


SQRT3 = math.sqrt(3.0)
