"""Query-driven data collection: data is carried and forwarded so that it stays near the path on which it would be fetched."""

from __future__ import annotations

import heapq
import math
import re
from collections.abc import Iterator
from dataclasses import asdict, dataclass, replace

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from ..functions.geometry import circle_segment_entry, distance, point_segment_distance
from ..session import share_package

BASE_X, BASE_Y = 300.0, 0.0


@dataclass(frozen=True)
class FieldParams:
    """Field 600 x 600, collector twice as fast as sensors, 2 Mbps, 100 queries are as published; the rest are our defaults."""

    sensors: int = 60
    speed: float = 5.0
    sense_every: float = 60.0
    object_kb: float = 100.0
    query_every: float = 120.0
    range: float = 50.0
    cover: float = 30.0
    side: float = 600.0
    mbps: float = 2.0
    queries: int = 100
    max_age: float = 900.0
    tick: float = 10.0
    policy: str = "directed"
    caching: bool = True
    prioritise: bool = True
    seed: int = 11

    def but(self, **changes) -> "FieldParams":
        return replace(self, **changes)


# --- motion ------------------------------------------------------------------------------------------------


def segments(waypoints: DataFrame) -> DataFrame:
    """(node, t0, t1, x0, y0, x1, y1) between successive waypoints (node, t, x, y) of a node."""
    w = Window.partitionBy("node").orderBy("t")
    nxt = {c: F.lead(c).over(w) for c in ("t", "x", "y")}
    return waypoints.select("node", F.col("t").alias("t0"), nxt["t"].alias("t1"), F.col("x").alias("x0"), F.col("y").alias("y0"), nxt["x"].alias("x1"), nxt["y"].alias("y1")).where("t1 is not null")


def position_at(segs: DataFrame, every: int) -> DataFrame:
    """(node, t, x, y) at all multiples of ``every``, interpolated; ticks of a segment come from its own bounds, without a range join."""
    lo, hi = F.ceil(F.col("t0") / every), F.ceil(F.col("t1") / every) - 1
    out = segs.where(lo <= hi).withColumn("k", F.explode(F.sequence(lo, hi))).withColumn("t", F.col("k") * every)
    share = (F.col("t") - F.col("t0")) / (F.col("t1") - F.col("t0"))
    return out.select("node", F.col("t").cast("long").alias("t"), (F.col("x0") + share * (F.col("x1") - F.col("x0"))).alias("x"), (F.col("y0") + share * (F.col("y1") - F.col("y0"))).alias("y"))


def with_ticks_around(positions: DataFrame, every: int, ahead: int) -> DataFrame:
    """Adds a node's places one tick before (x_0, y_0) and 1 to ``ahead`` ticks after (x_1, y_1, ...), null where it has none then."""
    w = Window.partitionBy("node").orderBy("t")
    for k, at in enumerate([F.lag, *[F.lead] * ahead]):
        hit = at("t", max(k, 1)).over(w) == F.col("t") + every * (k or -1)
        positions = positions.withColumns({f"{c}_{k}": F.when(hit, at(c, max(k, 1)).over(w)) for c in ("x", "y")})
    return positions


def contacts(positions: DataFrame, r: float) -> DataFrame:
    """(t, a, b, d, ax, ay, bx, by), a < b: nodes within ``r`` at the same tick and their places, by grid cells of that size.

    Columns that ``with_ticks_around`` added come along: ax_0, bx_0, ...; then pairs come once, in either order, as only half of
    the cells around are looked at.
    """
    more = [c for c in positions.columns if re.fullmatch(r"[xy]_\d+", c)]
    also = lambda n: [F.col(c).alias(f"{n}{c}") for c in more]
    cell = positions.withColumn("cx", F.floor(F.col("x") / r)).withColumn("cy", F.floor(F.col("y") / r))
    around = [(i, j) for i in (-1, 0, 1) for j in (-1, 0, 1) if not more or (i, j) >= (0, 0)]
    shifts = F.array(*[F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i, j in around])
    apart = [((F.col("s.i") != 0) | (F.col("s.j") != 0)).alias("apart")] if more else []
    a = cell.select("t", F.col("node").alias("a"), F.col("x").alias("ax"), F.col("y").alias("ay"), *also("a"), "cx", "cy", F.explode(shifts).alias("s"))
    a = a.select("t", "a", "ax", "ay", *[f"a{c}" for c in more], *apart, (F.col("cx") + F.col("s.i")).alias("cx"), (F.col("cy") + F.col("s.j")).alias("cy"))
    b = cell.select("t", F.col("node").alias("b"), F.col("x").alias("bx"), F.col("y").alias("by"), *also("b"), "cx", "cy")
    if more:  # far more is made of these rows than is read: all tasks take part
        b = b.repartition(int(b.sparkSession.conf.get("spark.sql.shuffle.partitions")), "t", "cx", "cy")
    d = distance(F.col("ax"), F.col("ay"), F.col("bx"), F.col("by"))
    met = a.join(b, ["t", "cx", "cy"]).where("apart or a < b" if more else "a < b").withColumn("d", d).where(F.col("d") <= r)
    return met.select("t", "a", "b", "d", "ax", "ay", "bx", "by", *[f"{n}{c}" for c in more for n in "ab"])


def ticks_for(objects: int, mbps: float, object_kb: float) -> int:
    """Ticks of contact in which so many objects go over."""
    return math.ceil(objects * object_kb * 8e3 / (mbps * 1e6))


def contact_budget(meets: DataFrame, every: int, mbps: float, object_kb: float, r: float | None = None) -> DataFrame:
    """(a, b, start, ticks, budget): runs of successive ticks in contact and the objects that fit into their time (seconds per tick).

    Where ``meets`` come with the places of ticks around them, contact within ``r`` is looked up there and no meeting is
    shuffled; ticks are then counted as far as these places reach, and ax, ay, bx, by at the start come along.
    """
    if "ax_0" in meets.columns:
        near = lambda k: F.coalesce(distance(*[F.col(f"{n}_{k}") for n in ("ax", "ay", "bx", "by")]) <= r, F.lit(False))
        ticks, ahead = F.lit(1), sum(c.startswith("ax_") for c in meets.columns) - 1
        for k in range(ahead, 0, -1):
            ticks = F.when(near(k), ticks + 1).otherwise(1)
        budget = F.floor(ticks * (mbps * 1e6) / (object_kb * 8e3))
        return meets.where(~near(0)).select("a", "b", F.col("t").alias("start"), ticks.cast("long").alias("ticks"), budget.alias("budget"), "ax", "ay", "bx", "by")
    w = Window.partitionBy("a", "b").orderBy("t")
    run = meets.withColumn("g", F.expr(f"t div {every}") - F.row_number().over(w))
    runs = run.groupBy("a", "b", "g").agg(F.min("t").alias("start"), F.count("*").alias("ticks"))
    return runs.select("a", "b", "start", "ticks", F.floor(F.col("ticks") * (mbps * 1e6) / (object_kb * 8e3)).alias("budget"))


def acquire(waypoints: DataFrame, every: int, r: float) -> DataFrame:
    """(obj, node, t, x, y, radius): an object at each multiple of ``every`` while a node moves."""
    p = position_at(segments(waypoints), every)
    return p.select(F.concat_ws("@", F.col("node").cast("string"), F.col("t").cast("string")).alias("obj"), "node", "t", "x", "y", F.lit(r).alias("radius"))


# --- paths and regions -------------------------------------------------------------------------------------------


def path_length(ox: Column, oy: Column) -> Column:
    return distance(ox, oy, F.lit(BASE_X), F.lit(BASE_Y))


def polyline_length(points: Column) -> Column:
    """Length of array<struct<x, y>>."""
    zero = F.struct(F.lit(0.0).alias("s"), points[0].alias("p"))
    return F.aggregate(points, zero, lambda a, p: F.struct((a["s"] + distance(a["p"]["x"], a["p"]["y"], p["x"], p["y"])).alias("s"), p.alias("p")), lambda a: a["s"])


def region_gap(px: Column, py: Column, ox: Column, oy: Column) -> Column:
    return point_segment_distance(px, py, F.lit(BASE_X), F.lit(BASE_Y), ox, oy)


def in_region(px: Column, py: Column, ox: Column, oy: Column, r: float) -> Column:
    return region_gap(px, py, ox, oy) < r


def region_distance(px: Column, py: Column, ox: Column, oy: Column, r: float) -> Column:
    return F.greatest(region_gap(px, py, ox, oy) - r, F.lit(0.0))


def collection_distance(px: Column, py: Column, ox: Column, oy: Column, r: float) -> Column:
    """How far the collector would go before it meets the carrier's circle; the whole path if it misses it."""
    entry = circle_segment_entry(px, py, F.lit(r), F.lit(BASE_X), F.lit(BASE_Y), ox, oy)
    return F.coalesce(entry, path_length(ox, oy))


def obstacle_path(spark: SparkSession, obstacles: list[list[tuple[float, float]]], ax: Column, ay: Column, bx: Column, by: Column) -> Column:
    """Length of the shortest path that crosses no polygon: visibility graph over corners, then the shortest way. Obstacles are a map, not data."""
    share_package(spark)
    corners = [p for o in obstacles for p in o]
    edges = [(o[i], o[(i + 1) % len(o)]) for o in obstacles for i in range(len(o))]

    def turn(p, q, s):
        return (q[0] - p[0]) * (s[1] - p[1]) - (q[1] - p[1]) * (s[0] - p[0])

    def inside(p, o):
        hit = False
        for i in range(len(o)):
            (x1, y1), (x2, y2) = o[i], o[(i + 1) % len(o)]
            if (y1 > p[1]) != (y2 > p[1]) and p[0] < (x2 - x1) * (p[1] - y1) / (y2 - y1) + x1:
                hit = not hit
        return hit

    def clear(p, q):
        if p == q:
            return True
        for u, v in edges:
            if turn(p, q, u) * turn(p, q, v) < -1e-9 and turn(u, v, p) * turn(u, v, q) < -1e-9:
                return False
        mid = ((p[0] + q[0]) / 2, (p[1] + q[1]) / 2)
        return not any(inside(mid, o) and p in o and q in o for o in obstacles)

    between = {i: [j for j in range(len(corners)) if j != i and clear(corners[i], corners[j])] for i in range(len(corners))}

    def shortest(a, b):
        if clear(a, b):
            return math.dist(a, b)
        cost = {i: math.dist(a, c) for i, c in enumerate(corners) if clear(a, c)}
        heap = [(d, i) for i, d in cost.items()]
        heapq.heapify(heap)
        best = math.inf
        while heap:
            d, i = heapq.heappop(heap)
            if d > cost.get(i, math.inf) or d >= best:
                continue
            if clear(corners[i], b):
                best = min(best, d + math.dist(corners[i], b))
            for j in between[i]:
                nd = d + math.dist(corners[i], corners[j])
                if nd < cost.get(j, math.inf):
                    cost[j] = nd
                    heapq.heappush(heap, (nd, j))
        return best

    @pandas_udf("double")
    def length(parts: Iterator[tuple[pd.Series, pd.Series, pd.Series, pd.Series]]) -> Iterator[pd.Series]:
        for a, b, c, d in parts:
            yield pd.Series([shortest((w, x), (y, z)) for w, x, y, z in zip(a, b, c, d)], dtype="float64")

    return length(ax, ay, bx, by)


# --- forwarding -------------------------------------------------------------------------------------------------------


def measured(carried: DataFrame, r: float, of: str = "") -> DataFrame:
    """Adds both ends' region gap, distance to the base and collection distance. ``carried``: obj, ox, oy, a, ax, ay, b, bx, by (a carries, b is met); ``of``: ending of the object's columns and the measures."""
    c = lambda name: F.col(f"{name}{of}")

    def step(out: DataFrame, **columns: Column) -> DataFrame:
        return out.withColumns({f"{k}{of}": v for k, v in columns.items()})

    # The formulas of region_gap and collection_distance in small steps: nothing is worked out twice, and the code of a step is short enough to be compiled.
    out = step(carried, _dx=c("ox") - BASE_X, _dy=c("oy") - BASE_Y)
    out = step(out, _size=c("_dx") * c("_dx") + c("_dy") * c("_dy")).withColumns({f"_{n}{k}{of}": F.col(f"{n}{k}") - at for n in "ab" for k, at in (("x", BASE_X), ("y", BASE_Y))})
    out = step(out, _length=F.sqrt(c("_size")))
    for n in ("a", "b"):
        ux, uy, dot, far, share, along, gap, disc, root = (c(f"_{n}{k}") for k in ("x", "y", "dot", "far", "share", "along", "gap", "disc", "root"))
        out = step(out, **{f"_{n}dot": ux * c("_dx") + uy * c("_dy"), f"_{n}far": ux * ux + uy * uy})
        out = step(out, **{f"_{n}share": F.greatest(F.lit(0.0), F.least(F.lit(1.0), F.when(c("_size") > 0, dot / c("_size")).otherwise(0.0))), f"_{n}along": dot / F.when(c("_length") > 0, c("_length"))})
        nearest = distance(F.col(f"{n}x"), F.col(f"{n}y"), BASE_X + share * c("_dx"), BASE_Y + share * c("_dy"))
        out = step(out, **{f"_{n}gap": nearest, f"_{n}disc": along * along - (far - r * r)})
        out = step(out, **{f"_{n}root": along - F.sqrt(F.when(disc >= 0, disc))})
        entry = F.when(far <= r * r, 0.0).when((root >= 0) & (root <= c("_length")), root).otherwise(c("_length"))
        out = step(out, **{f"{n}_in": gap < r, f"{n}_gap": F.greatest(gap - r, F.lit(0.0)), f"{n}_base": F.sqrt(far), f"{n}_cd": entry})
    out = step(out, delta=c("a_cd") - c("b_cd"))
    return out.drop(*[x for x in out.columns if x.startswith("_") and x not in carried.columns])


def choose_next_hop(carried: DataFrame, r: float, policy: str = "directed") -> DataFrame:
    """(t, obj, a, b): the neighbour each object goes to, if any.

    directed: a carrier in the region hands on to a neighbour in it and nearer the base; one outside to a neighbour
    in the region, else to one nearer the region. greedy: to the neighbour nearest the base, if nearer.
    """
    best = _preferred(carried, r, policy, ["t", "obj"], ["b", "a"])
    return best.select("t", "obj", F.col("best.a").alias("a"), F.col("best.b").alias("b"))


def _preferred(carried: DataFrame, r: float, policy: str, keys: list[str], last: list[str]) -> DataFrame:
    """(keys, best): the met node that comes first by tier, distance and ``last``, where there is any."""
    m = measured(carried, r)
    if policy == "greedy":
        tier = F.when(F.col("b_base") < F.col("a_base"), 0)
    else:
        inside = F.col("a_in") & F.col("b_in") & (F.col("b_base") < F.col("a_base"))
        enter = ~F.col("a_in") & F.col("b_in")
        nearer = ~F.col("a_in") & ~F.col("b_in") & (F.col("b_gap") < F.col("a_gap"))
        tier = F.when(inside | enter, 0).when(nearer, 1)
    m = m.withColumn("tier", tier).withColumn("rankby", F.when(F.col("tier") == 0, F.col("b_base")).otherwise(F.col("b_gap")))
    return m.where("tier is not null").groupBy(*keys).agg(F.min(F.struct("tier", "rankby", *last)).alias("best"))


def next_hop_by_places(positions: DataFrame, objects: DataFrame, r: float, policy: str = "directed", where: Column | None = None) -> DataFrame:
    """What ``choose_next_hop`` gives for all meetings of ``positions`` (t, node, x, y), without a row for each of them.

    The choice hangs on places alone, and of the nodes at one place the smallest comes first; nobody hands on to its
    own place. So places meet, each with its smallest node, and a choice is made once for all carriers of a place whose
    objects lie at one place. ``objects``: (node, obj, ox, oy); ``where``: on ax, ay, ox, oy.
    """
    spot = ["t", "ax", "ay"] + (["ox", "oy"] if policy != "greedy" or where is not None else [])
    m = contacts(positions.groupBy("t", "x", "y").agg(F.min("node").alias("node")), r)
    turn = {"ax": "bx", "ay": "by", "bx": "ax", "by": "ay", "b": "a"}
    meets = m.select("t", "ax", "ay", "b", "bx", "by").union(m.select("t", *[F.col(turn[c]).alias(c) for c in ("ax", "ay", "b", "bx", "by")]))
    carriers = positions.select("t", F.col("node").alias("a"), F.col("x").alias("ax"), F.col("y").alias("ay")).join(objects.withColumnRenamed("node", "a"), "a")
    carriers = carriers if where is None else carriers.where(where)
    places = carriers.select(*spot).distinct().join(meets, ["t", "ax", "ay"])
    if "ox" not in spot:
        places = places.withColumn("ox", F.lit(BASE_X)).withColumn("oy", F.lit(BASE_Y))  # not looked at
    best = _preferred(places, r, policy, spot, ["b"])
    return carriers.join(best, spot).select("t", "obj", "a", F.col("best.b").alias("b"))


def measured_by_places(positions: DataFrame, objects: DataFrame, r: float, columns: list[Column]) -> DataFrame:
    """(t, obj, a, b, columns): what ``measured`` gives for every meeting of ``positions`` (t, node, x, y) in either direction and object of its carrier.

    Measures hang on places alone, so they are taken once for the carriers at one place whose objects lie at one place
    and for the nodes at another (or the same) place; both lists are then written out. ``objects``: (node, obj, ox, oy).
    """
    here = positions.groupBy("t", "x", "y").agg(F.min("node").alias("node"), F.collect_list("node").alias("nodes"))
    turn = {"ax": "bx", "ay": "by", "bx": "ax", "by": "ay"}
    spot = ["t", "ax", "ay", "bx", "by"]
    m = contacts(here.select("t", "node", "x", "y"), r)
    same = here.select("t", *[F.col(c[1]).alias(c) for c in spot[1:]])
    meets = m.select(*spot).union(m.select("t", *[F.col(turn[c]).alias(c) for c in spot[1:]])).union(same)
    meets = meets.join(here.select("t", F.col("x").alias("bx"), F.col("y").alias("by"), "nodes"), ["t", "bx", "by"])
    carriers = positions.join(objects, "node").groupBy("t", F.col("x").alias("ax"), F.col("y").alias("ay"), "ox", "oy")
    carriers = carriers.agg(F.collect_list(F.struct(F.col("node").alias("a"), "obj")).alias("carriers"))
    out = measured(carriers.join(meets, ["t", "ax", "ay"]), r).select("t", "carriers", "nodes", *columns)
    kept = [c for c in out.columns if c not in ("t", "carriers", "nodes")]
    out = out.select("t", F.explode("carriers").alias("c"), "nodes", *kept).select("t", "c", F.explode("nodes").alias("b"), *kept)
    return out.where("c.a <> b").select("t", "c.obj", "c.a", "b", *kept)


def forward_priority(carried: DataFrame, r: float) -> DataFrame:
    """(t, a, b, obj, place): objects in sending order, cut at the contact's ``budget``; positive gains in collection distance first, then equal ones that come nearer their region.

    ``carried``: a row for each contact and direction with all objects of the carrier beside each other (obj_0, ox_0, oy_0,
    obj_1, ...), so that they are put in order where they are.
    """
    slots = [c.removeprefix("obj") for c in carried.columns if re.fullmatch(r"obj_\d+", c)]
    m, keys = carried, []
    for s in slots:
        m = measured(m, r, s)
        delta, gap = F.col(f"delta{s}"), F.col(f"b_gap{s}")
        closer = (F.abs(delta) <= 1e-9) & ~F.col(f"a_in{s}") & (gap < F.col(f"a_gap{s}"))
        tier = F.when(F.col(f"obj{s}").isNull(), 2).when(delta > 1e-9, 0).when(closer, 1).otherwise(2)  # 2: stays
        keys.append(F.struct(tier.alias("tier"), (-F.round(delta, 9)).alias("loss"), F.round(gap, 9).alias("near"), F.col(f"obj{s}").alias("obj")))
    ranked = m.select("t", "a", "b", "budget", F.posexplode(F.sort_array(F.array(*keys))).alias("before", "o"))
    return ranked.where("before < budget and o.tier < 2").select("t", "a", "b", "o.obj", (F.col("before") + 1).alias("place"))


def to_collector_priority(carried: DataFrame) -> DataFrame:
    """(t, a, obj, place): objects for the collector, longest path first, cut at ``budget``."""
    w = Window.partitionBy("t", "a").orderBy(F.round(path_length(F.col("ox"), F.col("oy")), 9).desc(), "obj")
    return carried.withColumn("place", F.row_number().over(w)).where(F.col("place") <= F.col("budget")).select("t", "a", "obj", "place")


# --- missions -----------------------------------------------------------------------------------------------------------


def covers(ox: Column, oy: Column, radius: Column, qx: Column, qy: Column) -> Column:
    return distance(ox, oy, qx, qy) <= radius


def run_mission(queries: DataFrame, held: DataFrame, r: float, speed: float) -> DataFrame:
    """(query_id, seconds, source) with standing carriers: the first carrier on the path that has an answer, else the place itself.

    ``held``: obj, ox, oy, radius, x, y (carrier's place). Queries and objects meet by grid cells of the largest radius.
    """
    size = 60.0
    q = queries.withColumn("cx", F.floor(F.col("qx") / size)).withColumn("cy", F.floor(F.col("qy") / size))
    shifts = F.array(*[F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i in (-1, 0, 1) for j in (-1, 0, 1)])
    q9 = q.withColumn("s", F.explode(shifts)).withColumn("cx", F.col("cx") + F.col("s.i")).withColumn("cy", F.col("cy") + F.col("s.j"))
    h = held.withColumn("cx", F.floor(F.col("ox") / size)).withColumn("cy", F.floor(F.col("oy") / size))
    hit = q9.join(h, ["cx", "cy"]).where(covers(F.col("ox"), F.col("oy"), F.col("radius"), F.col("qx"), F.col("qy")))
    entry = circle_segment_entry(F.col("x"), F.col("y"), F.lit(r), F.lit(BASE_X), F.lit(BASE_Y), F.col("qx"), F.col("qy"))
    met = hit.withColumn("entry", entry).where("entry is not null").groupBy("query_id").agg(F.min(F.struct("entry", "obj")).alias("m"))
    full = path_length(F.col("qx"), F.col("qy"))
    out = queries.join(met, "query_id", "left")
    return out.select("query_id", (2 * F.coalesce(F.col("m.entry"), full) / (2 * speed)).alias("seconds"), F.coalesce(F.col("m.obj"), F.lit("self")).alias("source"))


def mission_bound(qx: Column, qy: Column, speed: float) -> Column:
    return 2 * path_length(qx, qy) / (2 * speed)


def answered_at_base(queries: DataFrame, received: DataFrame) -> DataFrame:
    """Queries that an object received by their time covers."""
    near = covers(F.col("ox"), F.col("oy"), F.col("radius"), F.col("qx"), F.col("qy")) & (F.col("received") <= F.col("t_issue"))
    size = 60.0
    q = queries.withColumn("cx", F.floor(F.col("qx") / size)).withColumn("cy", F.floor(F.col("qy") / size))
    shifts = F.array(*[F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i in (-1, 0, 1) for j in (-1, 0, 1)])
    o9 = received.withColumn("s", F.explode(shifts)).withColumn("cx", F.floor(F.col("ox") / size) + F.col("s.i")).withColumn("cy", F.floor(F.col("oy") / size) + F.col("s.j"))
    o9 = o9.withColumnRenamed("cx", "ocx").withColumnRenamed("cy", "ocy")
    return q.join(o9, (F.col("cx") == F.col("ocx")) & (F.col("cy") == F.col("ocy")) & near, "left_semi").drop("cx", "cy")


def mean_response(log: DataFrame) -> DataFrame:
    """Over all queries, those answered at once included."""
    return log.agg(F.avg("seconds").alias("mean_seconds"), F.count("*").alias("queries"))


# --- simulation -----------------------------------------------------------------------------------------------------------


def _simulate(p: FieldParams, trace: list | None = None, routes: list[np.ndarray] | None = None, places: np.ndarray | None = None) -> list[tuple[int, float, str]]:
    """(query, seconds, source) of one run: moving sensors, one collector, one query at a time.

    ``routes``: each sensor's waypoints, driven in a ring, ``places``: where queries are about; both are random without them.

    source: base, carried (by a met sensor), copy (a met sensor forwarded it and kept a copy), cargo (the collector
    took it on the way) or self (acquired at the place).
    ``trace`` takes (time, objects forwarded, sender's copies, ages of these) of each meeting.
    """
    rng = np.random.default_rng(p.seed)
    base, n = np.array([BASE_X, BASE_Y]), p.sensors
    at, goal = rng.uniform(0, p.side, (n, 2)), rng.uniform(0, p.side, (n, 2))
    asked = rng.uniform(0, p.side, (p.queries, 2))
    asked = asked if places is None else places
    leg = np.ones(n, dtype=int)
    if routes is not None:
        at, goal = (np.array([r[k % len(r)] for r in routes]) for k in (0, 1))
    ox, born, carrier = np.zeros((0, 2)), np.zeros(0), np.zeros(0, dtype=int)
    cached: list[set[int]] = [set() for _ in range(n)]
    at_base: list[tuple[float, int]] = []
    budget = max(1, int(p.mbps * 1e6 * p.tick / (p.object_kb * 8e3)))
    mdc, cargo, waiting, mission, log = base.copy(), [], [], None, []
    roam = rng.uniform(0, p.side, 2)
    outward, now, next_sense, issued = True, 0.0, 0.0, 0

    def gap(points, objs):
        d = objs - base
        size = (d * d).sum(1)
        t = np.clip(((points - base) * d).sum(1) / np.maximum(size, 1e-9), 0, 1)
        return np.sqrt(((points - (base + t[:, None] * d)) ** 2).sum(1))

    def cd(point, objs):
        d = objs - base
        length = np.sqrt((d * d).sum(1))
        f = base - point
        if f @ f <= p.range**2:
            return np.zeros(len(objs))
        b = (d @ f) / np.maximum(length, 1e-9)
        disc = b * b - (f @ f - p.range**2)
        root = -b - np.sqrt(np.maximum(disc, 0))
        return np.where((disc >= 0) & (root >= 0) & (root <= length), root, length)

    while len(log) < p.queries and now < p.queries * p.query_every * 4:
        now += p.tick
        step = goal - at
        far = np.sqrt((step * step).sum(1))
        move = np.minimum(far, p.speed * p.tick)
        at = at + step / np.maximum(far, 1e-9)[:, None] * move[:, None]
        arrived = far <= p.speed * p.tick
        if routes is None:
            goal[arrived] = rng.uniform(0, p.side, (int(arrived.sum()), 2))
        else:
            leg[arrived] += 1
            for i in np.flatnonzero(arrived):
                goal[i] = routes[i][leg[i] % len(routes[i])]
        if now >= next_sense:
            ox, born, carrier = np.vstack([ox, at]), np.append(born, np.full(n, now)), np.append(carrier, np.arange(n))
            next_sense += p.sense_every
            cached = [{k for k in c if now - born[k] <= p.max_age} for c in cached]
        fresh = now - born <= p.max_age
        own = [np.flatnonzero((carrier == i) & fresh) for i in range(n)]
        apart = np.sqrt(((at[:, None] - at[None]) ** 2).sum(-1))
        for i, j in zip(*np.nonzero(np.triu(apart <= p.range, 1))):
            for a, b in ((i, j), (j, i)):
                objs = own[a]
                if not len(objs):
                    continue
                nearer = np.linalg.norm(at[b] - base) < np.linalg.norm(at[a] - base)
                if p.policy == "greedy":
                    pick = objs[:budget] if nearer else objs[:0]
                else:
                    ga, gb = (gap(np.repeat(at[x][None], len(objs), 0), ox[objs]) for x in (a, b))
                    ok = np.where(ga < p.range, (gb < p.range) & nearer, (gb < p.range) | (gb < ga))
                    delta = cd(at[a], ox[objs]) - cd(at[b], ox[objs])
                    ok &= delta > -1e-9
                    order = np.argsort(-delta, kind="stable") if p.prioritise else np.arange(len(objs))
                    pick = objs[order][ok[order]][:budget]
                carrier[pick] = b
                own[a], own[b] = np.setdiff1d(objs, pick), np.append(own[b], pick)
                if p.caching and p.policy != "greedy":
                    cached[a].update(pick.tolist())  # for the collector only: own[a] no longer has them
                if trace is not None:
                    trace.append((now, set(pick.tolist()), set(cached[a]), [now - born[k] for k in cached[a]]))
        for i in np.flatnonzero(np.sqrt(((at - base) ** 2).sum(1)) <= p.range):
            pick = own[i][:budget]
            at_base += [(now, int(k)) for k in pick]
            carrier[pick] = -1
            own[i] = own[i][budget:]
        while issued < p.queries and issued * p.query_every <= now:
            waiting.append(issued)
            issued += 1
        met = np.flatnonzero(np.sqrt(((at - mdc) ** 2).sum(1)) <= p.range)
        for i in met:
            length = np.sqrt(((ox[own[i]] - base) ** 2).sum(1)) if len(own[i]) else np.zeros(0)
            pick = own[i][np.argsort(-length, kind="stable")[:budget]] if p.policy != "greedy" else own[i][:budget]
            cargo += pick.tolist()
            carrier[pick] = -2
            own[i] = np.setdiff1d(own[i], pick)
        if mission is None and waiting and np.linalg.norm(mdc - base) < 1e-6:
            q = waiting.pop(0)
            have = [k for _, k in at_base if now - born[k] <= p.max_age]
            if have and (np.sqrt(((ox[have] - asked[q]) ** 2).sum(1)) <= p.cover).any():
                log.append((q, max(0.0, now - q * p.query_every), "base"))
            else:
                mission = [q, False, "self"]
        pace = 2 * p.speed * p.tick
        if mission is not None:
            q, back, source = mission
            if not back:
                places = (("carried", [k for i in met for k in own[i].tolist()]), ("copy", [k for i in met for k in cached[i] if p.caching]), ("cargo", cargo))
                hold = [(name, k) for name, ks in places for k in ks if now - born[k] <= p.max_age]
                near = np.flatnonzero(np.sqrt(((ox[[k for _, k in hold]] - asked[q]) ** 2).sum(1)) <= p.cover) if hold else ()
                if len(near):
                    mission[1], mission[2] = True, hold[near[0]][0]  # what the met sensors carry, their copies, what the collector has
                else:
                    way = asked[q] - mdc
                    size = np.linalg.norm(way)
                    mdc = asked[q].copy() if size <= pace else mdc + way / size * pace
                    mission[1] = size <= pace
            else:
                way = base - mdc
                size = np.linalg.norm(way)
                mdc = base.copy() if size <= pace else mdc + way / size * pace
                if size <= pace:
                    log.append((q, now - q * p.query_every, source))
                    at_base += [(now, int(k)) for k in cargo]
                    cargo, mission = [], None
        else:
            target = base if waiting or not outward else roam
            way = target - mdc
            size = np.linalg.norm(way)
            if size <= pace:
                mdc = target.copy()
                if outward and not waiting:
                    outward = False
                elif np.linalg.norm(mdc - base) < 1e-6:
                    at_base += [(now, int(k)) for k in cargo]
                    cargo, outward, roam = [], True, rng.uniform(0, p.side, 2)
            else:
                mdc = mdc + way / size * pace
        at_base = [(t, k) for t, k in at_base if now - born[k] <= p.max_age]
    return log


def simulate(configs: list[FieldParams], waypoints: DataFrame, asked: DataFrame) -> DataFrame:
    """(config columns, run, query, seconds, source) of each configuration on the routes and queries of its seed.

    ``waypoints``: seed, id, node, t, x, y. A sensor stands for all nodes that are equal modulo the number of sensors; it
    drives through all their waypoints in time order, and again from the first. A number without nodes is no sensor.
    ``asked``: seed, query_id, qx, qy; in order of the number. Runs of one seed and number of sensors share a task, which
    holds 16 bytes a waypoint of the seed.
    """
    spark = share_package(waypoints.sparkSession)
    names = [k for k in asdict(configs[0])]
    rows = [(i, *asdict(c).values()) for i, c in enumerate(configs)]
    table = spark.createDataFrame(pd.DataFrame(rows, columns=["run", *names]))
    sizes = F.broadcast(table.select("seed", "sensors").distinct())
    routes = waypoints.join(sizes, "seed").select("seed", "sensors", F.pmod("node", "sensors").alias("sensor"), "t", "id", F.col("x").cast("double").alias("x"), F.col("y").cast("double").alias("y"))
    places = asked.join(sizes, "seed").select("seed", "sensors", F.lit(-1).cast("long").alias("sensor"), F.col("query_id").cast("long").alias("t"), F.lit(0).cast("long").alias("id"), F.col("qx").cast("double").alias("x"), F.col("qy").cast("double").alias("y"))
    both = routes.union(places)

    def one(key, part):
        part = part.sort_values(["sensor", "t", "id"])
        xy, sensor = part[["x", "y"]].to_numpy(), part["sensor"].to_numpy()
        drive = [xy[lo:hi] for lo, hi in zip(*(np.searchsorted(sensor, np.unique(sensor[sensor >= 0]), side) for side in ("left", "right")))]
        about, log = xy[sensor < 0], []
        for i, c in enumerate(configs):
            if (c.seed, c.sensors) == tuple(map(int, key)) and drive and len(about):
                p = c.but(sensors=len(drive), queries=min(c.queries, len(about)))
                log += [(i, q, s, w) for q, s, w in _simulate(p, None, drive, about)]
        return pd.DataFrame(log, columns=["run", "query", "seconds", "source"])

    log = both.groupBy("seed", "sensors").applyInPandas(one, "run long, query long, seconds double, source string")
    return log.join(F.broadcast(table), "run")
