"""Cyclic trust scores of data items and network nodes.

Items of one event in the current window are scored by how near their value lies to the others, moved
by how alike the paths are on which similar and dissimilar values came in, and blended with the scores
of the nodes on their path; nodes are then scored by their items.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass, replace

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from ..functions.mathx import col, tail_score
from ..session import share_package
from .joins import pairs_within

LEVEL = 1_000_000_000  #: node_id = level * LEVEL + position; the server is level 1


@dataclass(frozen=True)
class TrustParams:
    """Defaults as published: height, fanout, window, blend constants, effect of provenance, near and far shares."""

    height: int = 5
    fanout: int = 8
    omega: int = 20
    c_d: float = 0.5
    c_n: float = 0.5
    c_p: float = 0.2
    near: float = 0.2
    far: float = 0.8
    combine: str = "min"
    gap: str = "absolute"
    distribution: str = "normal"

    def but(self, **changes) -> "TrustParams":
        return replace(self, **changes)


# --- network ----------------------------------------------------------------------------------------


def complete_tree(spark: SparkSession, fanout: int, height: int) -> DataFrame:
    """(node_id, level, pos, parent_id) of a complete tree; the server's parent is null."""
    out = None
    for k in range(1, height + 1):
        parent = F.lit(None).cast("long") if k == 1 else (k - 1) * LEVEL + F.floor(F.col("id") / fanout)
        level = spark.range(fanout ** (k - 1)).select((k * LEVEL + F.col("id")).alias("node_id"), F.lit(k).alias("level"), F.col("id").alias("pos"), parent.cast("long").alias("parent_id"))
        out = level if out is None else out.unionByName(level)
    return out


def dimension_tree(supplier: DataFrame, nation: DataFrame, region: DataFrame) -> DataFrame:
    """Server, regions, nations and suppliers as the same shape."""
    spark = supplier.sparkSession
    node = lambda level, pos: (level * LEVEL + col(pos)).cast("long")
    server = spark.range(1).select(node(1, F.lit(0)).alias("node_id"), F.lit(1).alias("level"), F.col("id").alias("pos"), F.lit(None).cast("long").alias("parent_id"))
    r = region.select(node(2, "r_regionkey").alias("node_id"), F.lit(2).alias("level"), F.col("r_regionkey").cast("long").alias("pos"), node(1, F.lit(0)).alias("parent_id"))
    n = nation.select(node(3, "n_nationkey").alias("node_id"), F.lit(3).alias("level"), F.col("n_nationkey").cast("long").alias("pos"), node(2, "n_regionkey").alias("parent_id"))
    s = supplier.select(node(4, "s_suppkey").alias("node_id"), F.lit(4).alias("level"), F.col("s_suppkey").cast("long").alias("pos"), node(3, "s_nationkey").alias("parent_id"))
    return server.unionByName(r).unionByName(n).unionByName(s)


def classify_nodes(nodes: DataFrame) -> DataFrame:
    """(node_id, children, role): terminal, simple (one child), aggregate (more), or server (no parent)."""
    kids = nodes.where("parent_id is not null").groupBy(F.col("parent_id").alias("__p")).agg(F.count("*").alias("__c"))
    out = nodes.join(kids, F.col("node_id") == F.col("__p"), "left").withColumn("children", F.coalesce("__c", F.lit(0)))
    role = F.when(F.col("parent_id").isNull(), "server").when(F.col("children") == 0, "terminal").when(F.col("children") == 1, "simple").otherwise("aggregate")
    return out.select("node_id", "children", role.alias("role"))


def path_of(leaf: str | Column, fanout: int, height: int) -> Column:
    """Node ids from the server to the leaf; ancestors come from integer division, without a join."""
    leaf = col(leaf).cast("long")
    return F.array(*[k * LEVEL + F.floor(leaf / fanout ** (height - k)) for k in range(1, height + 1)]).cast("array<long>")


def attach_path(items: DataFrame, fanout: int, height: int, leaf: str = "leaf") -> DataFrame:
    return items.withColumn("path", path_of(leaf, fanout, height))


def aggregate_items(items: DataFrame, fanout: int, height: int, level: int, op: str = "avg") -> DataFrame:
    """Items of an event merged where their paths meet at ``level``: (event_key, node_id, value, members)."""
    if op not in ("avg", "min", "max", "sum", "count"):
        raise ValueError(op)
    node = (level * LEVEL + F.floor(F.col("leaf") / fanout ** (height - level))).cast("long")
    return items.groupBy("event_key", node.alias("node_id")).agg(getattr(F, op)("value").cast("double").alias("value"), F.count("*").alias("members"))


def provenance_edges(items: DataFrame, fanout: int, height: int) -> DataFrame:
    """(item_id, node, parent) of each item's path."""
    steps = F.array(*[F.struct((k * LEVEL + F.floor(F.col("leaf") / fanout ** (height - k))).cast("long").alias("node"), ((k - 1) * LEVEL + F.floor(F.col("leaf") / fanout ** (height - k + 1))).cast("long").alias("parent")) for k in range(2, height + 1)])
    return items.select("item_id", F.explode(steps).alias("s")).select("item_id", "s.node", "s.parent")


def validate_provenance(prov: DataFrame, nodes: DataFrame) -> DataFrame:
    """(item_id, problem): edges outside the network, nodes with two parents, more or fewer than one root, a root that is not the server."""
    real = nodes.where("parent_id is not null").select(F.col("node_id").alias("node"), F.col("parent_id").alias("parent"))
    foreign = prov.join(real, ["node", "parent"], "left_anti").select("item_id", F.lit("edge not in network").alias("problem"))
    forked = prov.groupBy("item_id", "node").count().where("count > 1").select("item_id", F.lit("two parents").alias("problem"))
    tops = prov.select("item_id", F.col("parent").alias("node")).distinct().join(prov.select("item_id", "node").distinct(), ["item_id", "node"], "left_anti")
    roots = prov.select("item_id").distinct().join(tops.groupBy("item_id").agg(F.count("*").alias("n"), F.min("node").alias("top")), "item_id", "left")
    server = nodes.where("parent_id is null").select(F.col("node_id").alias("__s"))
    single = roots.where(F.coalesce("n", F.lit(0)) != 1).select("item_id", F.lit("not one root").alias("problem"))
    wrong = roots.where("n = 1").join(F.broadcast(server), F.col("top") == F.col("__s"), "left_anti").select("item_id", F.lit("root is not the server").alias("problem"))
    return foreign.union(forked).union(single).union(wrong).distinct()


def graph_similarity(*_):
    """Similarity of provenance graphs with cycles is not offered: the problem is NP-hard."""
    raise NotImplementedError("provenance must be a path or a tree; graph edit similarity is NP-hard")


# --- provenance similarity ---------------------------------------------------------------------------


def path_similarity(a: str | Column, b: str | Column, fanout: int, height: int, gap: str = "absolute") -> Column:
    """1 minus the mean share of nodes that lie between the two paths on each level; ``a``, ``b`` are leaf positions."""
    a, b = col(a).cast("long"), col(b).cast("long")
    total = F.lit(0.0)
    for k in range(1, height + 1):
        apart = F.abs(F.floor(a / fanout ** (height - k)) - F.floor(b / fanout ** (height - k)))
        if gap == "strictly_between":
            apart = F.greatest(apart - 1, F.lit(0))
        total = total + apart / float(fanout ** (k - 1))
    return 1.0 - total / height


def materialise_similarity(items: DataFrame, fanout: int, height: int, gap: str = "absolute") -> DataFrame:
    """(leaf_a, leaf_b, sim) for all pairs of distinct leaves that share an event: what the cycle can ask for, and no more."""
    leaves = items.select("event_key", "leaf").distinct()
    a, b = (leaves.select("event_key", F.col("leaf").alias(n)) for n in ("leaf_a", "leaf_b"))
    pairs = a.join(b, "event_key").where("leaf_a <= leaf_b").select("leaf_a", "leaf_b").distinct()
    return pairs.withColumn("sim", path_similarity("leaf_a", "leaf_b", fanout, height, gap))


def tree_distance(a: list[tuple[str, int]], b: list[tuple[str, int]]) -> int:
    """Edit distance of ordered labelled trees given as (label, parent index) in pre-order; unit costs."""

    def prepare(tree):
        kids = [[] for _ in tree]
        for i, (_, p) in enumerate(tree):
            if p >= 0:
                kids[p].append(i)
        order, left = [], {}

        def visit(i):
            first = None
            for c in kids[i]:
                got = visit(c)
                first = got if first is None else first
            order.append(i)
            left[i] = len(order) - 1 if first is None else first
            return left[i]

        if tree:
            visit(0)
        labels, lefts = [tree[i][0] for i in order], [left[i] for i in order]
        keys = sorted({lft: k for k, lft in enumerate(lefts)}.values())
        return labels, lefts, keys

    la, fa, ka = prepare(a)
    lb, fb, kb = prepare(b)
    if not la or not lb:
        return len(la) + len(lb)
    dist = [[0] * len(lb) for _ in la]
    for x in ka:
        for y in kb:
            rows, cols = x - fa[x] + 2, y - fb[y] + 2
            grid = [[i + j if not i or not j else 0 for j in range(cols)] for i in range(rows)]
            for i in range(1, rows):
                for j in range(1, cols):
                    p, q = fa[x] + i - 1, fb[y] + j - 1
                    edge = min(grid[i - 1][j], grid[i][j - 1]) + 1
                    if fa[p] == fa[x] and fb[q] == fb[y]:
                        grid[i][j] = dist[p][q] = min(edge, grid[i - 1][j - 1] + (la[p] != lb[q]))
                    else:
                        grid[i][j] = min(edge, grid[fa[p] - fa[x]][fb[q] - fb[y]] + dist[p][q])
    return dist[-1][-1]


def tree_edit_similarity(spark: SparkSession, a: str | Column, b: str | Column) -> Column:
    """1 - edit distance / larger size, of trees as array<struct<label string, parent int>>; use it on distinct pairs only."""
    share_package(spark)

    @pandas_udf("double")
    def similarity(parts: Iterator[tuple[pd.Series, pd.Series]]) -> Iterator[pd.Series]:
        for left, right in parts:
            out = []
            for s, t in zip(left, right):
                s, t = ([(n["label"], n["parent"]) for n in x] for x in (s, t))
                out.append(1.0 - tree_distance(s, t) / max(1, len(s), len(t)))
            yield pd.Series(out, dtype="float64")

    return similarity(col(a), col(b))


# --- item scores ---------------------------------------------------------------------------------------


def current_score(items: DataFrame, state: DataFrame, p: TrustParams, weights: list[float] | None = None) -> DataFrame:
    """(item_id, cur): minimum, mean or level-weighted mean of the node scores on the path; nodes without a score count as 1.

    The path is exploded and joined to the state on the node, so neither side needs to be small.
    """
    steps = items.select("item_id", F.posexplode(path_of("leaf", p.fanout, p.height)).alias("k", "node_id"))
    scored = steps.join(state, "node_id", "left").withColumn("s", F.coalesce("cur", F.lit(1.0)))
    if p.combine == "min":
        return scored.groupBy("item_id").agg(F.min("s").alias("cur"))
    if p.combine == "mean":
        return scored.groupBy("item_id").agg(F.avg("s").alias("cur"))
    w = F.element_at(F.array(*[F.lit(float(x)) for x in weights or range(1, p.height + 1)]), F.col("k") + 1)
    return scored.groupBy("item_id").agg((F.sum(w * F.col("s")) / F.sum(w)).alias("cur"))


def current_score_tree(nodes: DataFrame, depth: int, child_op: str = "mean") -> DataFrame:
    """(item_id, node, cur) of the root of each aggregate provenance.

    ``nodes``: item_id, node, parent (null at the root), level, score and, for argmin and argmax, value. From
    the deepest level up, a node takes the smaller of its own score and the mean of its children's, or the
    score of the child that gave the extreme value.
    """
    carry = None
    for level in range(depth, 0, -1):
        here = nodes.where(F.col("level") == level)
        if carry is not None:
            here = here.join(carry, ["item_id", "node"], "left").withColumn("cur", F.least("score", F.coalesce("below", "score"))).drop("below")
        else:
            here = here.withColumn("cur", F.col("score"))
        if level == 1:
            return here.select("item_id", "node", "cur")
        pick = {"mean": F.avg("cur"), "argmin": F.min_by("cur", "value"), "argmax": F.max_by("cur", "value")}[child_op]
        carry = here.groupBy("item_id", F.col("parent").alias("node")).agg(pick.alias("below"))
    raise ValueError("depth must be 1 or more")


def value_score(items: DataFrame, p: TrustParams = TrustParams(), by: list[str] = ("event_key",)) -> DataFrame:
    """Adds mu, sigma (population), z = distance from the mean, and inter0, the score before provenance counts."""
    w = Window.partitionBy(*by)
    out = items.withColumn("mu", F.avg("value").over(w)).withColumn("sigma", F.stddev_pop("value").over(w)).withColumn("z", F.abs(F.col("value") - F.col("mu")))
    if p.distribution == "normal":
        score = tail_score(F.col("z"), F.col("sigma"))
    elif p.distribution == "laplace":
        spread = F.avg("z").over(w)
        score = F.when(spread > 0, F.exp(-F.col("z") / spread)).otherwise(1.0)
    elif p.distribution == "empirical":
        score = 1.0 - F.percent_rank().over(Window.partitionBy(*by).orderBy("z"))
    else:
        raise ValueError(p.distribution)
    return out.withColumn("inter0", score)


def distance_thresholds(items: DataFrame, p: TrustParams = TrustParams()) -> DataFrame:
    """(event_key, mean_dist, near, far): shares of the mean distance over all pairs of the event.

    The mean absolute difference comes from ranks, sum((2k - n - 1) v_k), so no pairs are built.
    """
    order = Window.partitionBy("event_key").orderBy("value", "item_id")
    n = F.count("*").over(Window.partitionBy("event_key"))
    ranked = items.withColumn("__k", F.row_number().over(order)).withColumn("__n", n)
    sums = ranked.groupBy("event_key").agg(F.sum((2 * F.col("__k") - F.col("__n") - 1) * F.col("value")).alias("s"), F.first("__n").alias("n"))
    mean = F.when(F.col("n") > 1, F.col("s") / (F.col("n") * (F.col("n") - 1) / 2)).otherwise(0.0)
    return sums.select("event_key", mean.alias("mean_dist"), (p.near * mean).alias("near"), (p.far * mean).alias("far"))


def pair_effect(items: DataFrame, p: TrustParams = TrustParams()) -> DataFrame:
    """(event_key, a_item_id, b_item_id, dist, sim, rho) of unordered pairs in an event; windows bound the group."""
    few = items.select("event_key", "item_id", "value", "leaf")
    limits = distance_thresholds(items, p)
    pairs = pairs_within(few, ["event_key"], "item_id").withColumnRenamed("a_event_key", "event_key").drop("b_event_key")
    pairs = pairs.join(limits.select("event_key", "near", "far"), "event_key")
    pairs = pairs.withColumn("dist", F.abs(F.col("a_value") - F.col("b_value"))).withColumn("sim", path_similarity("a_leaf", "b_leaf", p.fanout, p.height, p.gap))
    rho = F.when(F.col("dist") < F.col("near"), 1 - F.col("sim")).when(F.col("dist") > F.col("far"), -F.col("sim")).otherwise(0.0)
    return pairs.select("event_key", "a_item_id", "b_item_id", "dist", "sim", rho.alias("rho"))


def group_effect(items: DataFrame, p: TrustParams = TrustParams()) -> DataFrame:
    """(event_key, item_id, rho, rho_norm): summed effects, stretched to [-1, 1] within the event; 0 if all are equal."""
    pairs = pair_effect(items, p)
    both = pairs.select("event_key", F.explode(F.array("a_item_id", "b_item_id")).alias("item_id"), "rho")
    sums = both.groupBy("event_key", "item_id").agg(F.sum("rho").alias("rho"))
    full = items.select("event_key", "item_id").join(sums, ["event_key", "item_id"], "left").withColumn("rho", F.coalesce("rho", F.lit(0.0)))
    w = Window.partitionBy("event_key")
    low, high = F.min("rho").over(w), F.max("rho").over(w)
    return full.withColumn("rho_norm", F.when(high > low, 2 * (F.col("rho") - low) / (high - low) - 1).otherwise(0.0))


def intermediate_score(items: DataFrame, p: TrustParams = TrustParams()) -> DataFrame:
    """Adds rho_norm, z_adj and inter: the value score after provenance moved the value toward or away from the mean."""
    scored = value_score(items, p)
    if p.c_p == 0:
        return scored.withColumn("rho_norm", F.lit(0.0)).withColumn("z_adj", F.col("z")).withColumn("inter", F.col("inter0"))
    effect = group_effect(items, p).drop("rho")
    out = scored.join(effect, ["event_key", "item_id"])
    out = out.withColumn("z_adj", F.greatest(F.col("z") - F.col("rho_norm") * p.c_p * F.col("sigma"), F.lit(0.0)))
    return out.withColumn("inter", tail_score(F.col("z_adj"), F.col("sigma")))


def blend(current: Column, inter: Column, c: float) -> Column:
    return c * current + (1 - c) * inter


# --- cycle -----------------------------------------------------------------------------------------------


def node_intermediate(items: DataFrame, p: TrustParams, scope: str = "all") -> DataFrame:
    """(node_id[, event_key], inter): mean next score of the items that passed the node."""
    keys = ["node_id"] + (["event_key"] if scope == "event" else [])
    steps = items.select("event_key", "next", F.explode(path_of("leaf", p.fanout, p.height)).alias("node_id"))
    return steps.groupBy(*keys).agg(F.avg("next").alias("inter"))


def node_next(inter: DataFrame, state: DataFrame, c_n: float) -> DataFrame:
    """(node_id, cur): blended scores; a node without items keeps its score, a new one starts from 1."""
    both = state.join(inter, "node_id", "full_outer")
    return both.select("node_id", F.when(F.col("inter").isNull(), F.col("cur")).otherwise(blend(F.coalesce("cur", F.lit(1.0)), F.col("inter"), c_n)).alias("cur"))


def empty_state(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([], "node_id long, cur double")


def trust_cycle(items: DataFrame, state: DataFrame | None = None, p: TrustParams = TrustParams()) -> tuple[DataFrame, DataFrame]:
    """One cycle: (items with cur, inter, next; new node state). ``items``: event_key, item_id, value, leaf."""
    state = empty_state(items.sparkSession) if state is None else state
    scored = intermediate_score(items, p).join(current_score(items, state, p), "item_id")
    scored = scored.withColumn("next", blend(F.col("cur"), F.col("inter"), p.c_d))
    return scored, node_next(node_intermediate(scored, p), state, p.c_n)


def trust_evolve(items: DataFrame, p: TrustParams, rounds: int, every: int = 1) -> tuple[DataFrame, DataFrame]:
    """(history, state) over ``rounds`` rounds of ``items`` (column ``round`` from 0); state is checkpointed each ``every`` rounds.

    What does not depend on the nodes' scores, the intermediate scores of all rounds, is computed once.
    """
    from ..checkpoint import cut

    own = items.where(F.col("round") < rounds).withColumn("__event", F.col("event_key")).withColumn("event_key", F.struct("event_key", "round"))
    judged = intermediate_score(own, p).withColumn("event_key", F.col("__event"))
    judged = cut(judged.select("round", "event_key", "item_id", "leaf", "value", "inter"))
    state, history = empty_state(items.sparkSession), None
    for k in range(rounds):
        now = judged.where(F.col("round") == k)
        scored = now.join(current_score(now, state, p), "item_id").withColumn("next", blend(F.col("cur"), F.col("inter"), p.c_d))
        scored = cut(scored.select("round", "event_key", "item_id", "leaf", "value", "cur", "inter", "next"))
        state = node_next(node_intermediate(scored, p), state, p.c_n)
        if (k + 1) % every == 0:
            state = cut(state)
        history = scored if history is None else history.unionByName(scored)
    return history, state


def explain_low_score(scored: DataFrame, threshold: float = 0.1) -> DataFrame:
    """(item_id, reason) of items below the threshold, and of sole observations whatever their score."""
    n = F.count("*").over(Window.partitionBy("event_key"))
    reason = F.when(F.col("__n") == 1, "sole observation").when(F.col("inter0") < threshold, "deviates from other observations")
    return scored.withColumn("__n", n).select("item_id", reason.alias("reason")).where("reason is not null")


def rank_items(scored: DataFrame, score: str = "next") -> DataFrame:
    """Rank within the event, best first; equal scores share a rank."""
    return scored.withColumn("trust_rank", F.rank().over(Window.partitionBy("event_key").orderBy(F.col(score).desc())))


def select_trusted(scored: DataFrame, least: float, score: str = "next") -> DataFrame:
    return scored.where(F.col(score) >= least)


def combine_factors(scored: DataFrame, weights: dict[str, float]) -> Column:
    """Weighted mean of the trust score and other factors in [0, 1]."""
    total = sum(weights.values())
    return sum((F.lit(w / total) * F.col(c) for c, w in weights.items()), F.lit(0.0))


def trust_multi(items: DataFrame, attributes: list[str], p: TrustParams = TrustParams()) -> DataFrame:
    """Value scores of several attributes, each on its own: (item_id, event_key, attribute, value, inter0)."""
    long = items.unpivot(["item_id", "event_key"], attributes, "attribute", "value")
    return value_score(long, p, ["event_key", "attribute"])


# --- generators and measures --------------------------------------------------------------------------------


def assign_leaves(items: DataFrame, p: TrustParams, interleave: int, base: str = "event_key", place: str = "rn") -> DataFrame:
    """Adjacent leaves for an event's items, ``interleave`` leaves apart."""
    leaves = p.fanout ** (p.height - 1)
    start = F.col(base) * 41
    return items.withColumn("leaf", F.pmod(start + (F.col(place) - 1) * (1 + interleave), F.lit(leaves)).cast("long"))


def inject_wrong(items: DataFrame, events: int) -> DataFrame:
    """In each round one event and one of its nodes send a random value instead (by integer arithmetic on the round)."""
    r = F.col("round")
    hit = (F.col("event_key") == F.pmod(r * 7919, F.lit(events))) & (F.col("rn") == F.pmod(r, F.lit(5)) + 1)
    return items.withColumn("injected", hit).withColumn("value", F.when(hit, F.pmod(r * 104729, F.lit(1000)).cast("double")).otherwise(F.col("value")))


def score_trend(history: DataFrame, where: Column) -> DataFrame:
    """(round, mean_cur, mean_inter, mean_next) of the items that ``where`` picks."""
    means = [F.avg(c).alias(f"mean_{c}") for c in ("cur", "inter", "next")]
    return history.where(where).groupBy("round").agg(*means)
