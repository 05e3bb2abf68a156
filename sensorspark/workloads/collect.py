"""Collection queries: sensors are users on their daily routes, objects and queries come from events and orders."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.mathx import round6, round6_sql
from ..operators import collect as C
from ..queries import query
from ..sources.io import load, micros
from . import impute as E

R, SPEED, HOUR = 50.0, 5.0, 3_600_000_000
OBJECTS = 2  #: of each sensor
BX, BY = C.BASE_X, C.BASE_Y


def r6(c: str, name: str) -> str:
    return f"{round6_sql(c)} AS {name}"


def positions(spark, sf_dir) -> DataFrame:
    """(t, node, x, y): one position per sensor and day."""
    return E.base(spark, sf_dir).select(F.col("round").alias("t"), F.col("sensor").alias("node"), "x", "y")


POS = f"{E.base_sql()}, po AS (SELECT round AS t, sensor AS node, x, y FROM rd)"


def waypoints(spark, sf_dir) -> DataFrame:
    ev = load(spark, sf_dir, "events")
    x = F.pmod(F.col("event_id") * 7919, F.lit(6000)) / 10
    y = F.pmod(F.col("event_id") * 104_729, F.lit(6000)) / 10
    return ev.select("event_id", F.col("user_id").alias("node"), micros("ts").alias("t"), x.alias("x"), y.alias("y"))


WAY = "wp AS (SELECT event_id, user_id AS node, epoch_us(ts) AS t, ((event_id * 7919) % 6000) / 10.0 AS x, ((event_id * 104729) % 6000) / 10.0 AS y FROM events)"
SEG = f"{WAY}, sg AS (SELECT * FROM (SELECT node, t AS t0, lead(t) OVER w AS t1, x AS x0, y AS y0, lead(x) OVER w AS x1, lead(y) OVER w AS y1 FROM wp WINDOW w AS (PARTITION BY node ORDER BY t)) WHERE t1 IS NOT NULL)"
STEP = 6 * HOUR
PA = f"{SEG}, pa AS (SELECT node, k * {STEP} AS t, x0 + (k * {STEP} - t0) / CAST(t1 - t0 AS DOUBLE) * (x1 - x0) AS x, y0 + (k * {STEP} - t0) / CAST(t1 - t0 AS DOUBLE) * (y1 - y0) AS y FROM (SELECT *, unnest(range(CAST(ceil(t0 / {STEP}) AS BIGINT), CAST(ceil(t1 / {STEP}) AS BIGINT))) AS k FROM sg))"


def queries_(spark, sf_dir) -> DataFrame:
    """(query_id, qx, qy, t_issue): the first hundred orders by key."""
    o = load(spark, sf_dir, "orders").select("o_orderkey").distinct().orderBy("o_orderkey").limit(100)
    k = F.col("o_orderkey")
    return o.select(k.alias("query_id"), (F.pmod(k * 613, F.lit(6000)) / 10).alias("qx"), (F.pmod(k * 4099, F.lit(6000)) / 10).alias("qy"), (k * 120).alias("t_issue"))


QS = "qs AS (SELECT k AS query_id, ((k * 613) % 6000) / 10.0 AS qx, ((k * 4099) % 6000) / 10.0 AS qy, k * 120 AS t_issue FROM (SELECT DISTINCT o_orderkey AS k FROM orders ORDER BY 1 LIMIT 100))"


@query("col_segments", f"WITH {SEG} SELECT node, t0, t1, x0, y0, x1, y1 FROM sg")
def col_segments(spark, sf_dir):
    return C.segments(waypoints(spark, sf_dir))


@query("col_position", f"WITH {PA} SELECT node, t, {r6('x', 'x')}, {r6('y', 'y')} FROM pa")
def col_position(spark, sf_dir):
    p = C.position_at(C.segments(waypoints(spark, sf_dir)), STEP)
    return p.select("node", "t", round6("x").alias("x"), round6("y").alias("y"))


MEET = f"mt AS (SELECT a.t, a.node AS a, b.node AS b, sqrt((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y)) AS d FROM po a JOIN po b ON a.t = b.t AND a.node < b.node WHERE sqrt((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y)) <= {R})"


@query("col_contacts", f"WITH {POS}, {MEET} SELECT t, a, b, {r6('d', 'd')} FROM mt")
def col_contacts(spark, sf_dir):
    return C.contacts(positions(spark, sf_dir), R).select("t", "a", "b", round6("d").alias("d"))


@query("col_budget", f"WITH {POS}, {MEET} SELECT a, b, min(t) AS start, count(*) AS ticks, CAST(floor(count(*) * 2e6 / 8e5) AS BIGINT) AS budget FROM (SELECT *, t - row_number() OVER (PARTITION BY a, b ORDER BY t) AS g FROM mt) GROUP BY a, b, g")
def col_budget(spark, sf_dir):
    return C.contact_budget(C.contacts(positions(spark, sf_dir), R), 1, 2.0, 100.0)


@query("col_objects", f"WITH {PA} SELECT node || '@' || t AS obj, {r6('x', 'x')}, {r6('y', 'y')} FROM pa")
def col_objects(spark, sf_dir):
    o = C.acquire(waypoints(spark, sf_dir), STEP, 30.0)
    return o.select("obj", round6("x").alias("x"), round6("y").alias("y"))


def carried(spark, sf_dir) -> DataFrame:
    """(t, obj, ox, oy, a, ax, ay, b, bx, by, budget): every meeting in either direction with the carrier's objects, two a sensor."""
    return with_objects(C.contacts(positions(spark, sf_dir), R))


def with_objects(m: DataFrame) -> DataFrame:
    other = {"a": "b", "ax": "bx", "ay": "by", "b": "a", "bx": "ax", "by": "ay"}
    turned = m.select(*[F.col(other.get(c, c)).alias(c) for c in m.columns])
    out = m.unionByName(turned).select("*", F.explode(F.array(F.lit(0), F.lit(1))).alias("i"))
    budget = F.col("budget") if "budget" in m.columns else F.lit(1)
    return out.select("t", *object_of("a"), "a", "ax", "ay", "b", "bx", "by", budget.alias("budget"))


def object_of(node: str, i: F.Column | None = None, of: str = "") -> list[F.Column]:
    """(obj, ox, oy) of a sensor's object ``i``; ``of``: ending of these names."""
    key = F.col(node) * 2 + (F.col("i") if i is None else i)
    return [key.alias(f"obj{of}"), F.pmod(key * 211, F.lit(600)).cast("double").alias(f"ox{of}"), F.pmod(key * 467, F.lit(600)).cast("double").alias(f"oy{of}")]


def beside(m: DataFrame) -> DataFrame:
    """What ``with_objects`` gives, in a row for each meeting and direction: obj_0, ox_0, oy_0, obj_1, ..."""
    ends = [F.struct(*[F.col(f"{n}{c}").alias(f"{to}{c}") for n, to in ((one, "a"), (other, "b")) for c in ("", "x", "y")]) for one, other in ("ab", "ba")]
    out = m.select("t", "budget", F.explode(F.array(*ends)).alias("e")).select("t", "budget", "e.*")
    return out.select("*", *[c for i in range(OBJECTS) for c in object_of("a", F.lit(i), f"_{i}")])


def objects(p: DataFrame) -> DataFrame:
    """(node, obj, ox, oy): two objects of every sensor."""
    return p.select("node").distinct().select("node", F.explode(F.array(F.lit(0), F.lit(1))).alias("i")).select("node", *object_of("node"))


def seg_sql(px: str, py: str) -> str:
    t = f"greatest(0.0, least(1.0, CASE WHEN (ox - {BX}) * (ox - {BX}) + (oy - {BY}) * (oy - {BY}) > 0 THEN (({px} - {BX}) * (ox - {BX}) + ({py} - {BY}) * (oy - {BY})) / ((ox - {BX}) * (ox - {BX}) + (oy - {BY}) * (oy - {BY})) ELSE 0.0 END))"
    return f"sqrt(({px} - ({BX} + {t} * (ox - {BX}))) ** 2 + ({py} - ({BY} + {t} * (oy - {BY}))) ** 2)"


def cd_sql(px: str, py: str, ox: str = "ox", oy: str = "oy", miss: str | None = None) -> str:
    length = f"sqrt(({ox} - {BX}) ** 2 + ({oy} - {BY}) ** 2)"
    ff = f"(({BX} - {px}) ** 2 + ({BY} - {py}) ** 2)"
    b = f"((({BX} - {px}) * ({ox} - {BX}) + ({BY} - {py}) * ({oy} - {BY})) / CASE WHEN {length} > 0 THEN {length} END)"
    disc = f"({b} * {b} - ({ff} - {R * R}))"
    root = f"(-{b} - sqrt(CASE WHEN {disc} >= 0 THEN {disc} END))"
    return f"CASE WHEN {ff} <= {R * R} THEN 0.0 WHEN {root} >= 0 AND {root} <= {length} THEN {root} ELSE {miss or length} END"


CARRY = f"""cr AS (SELECT t, a * 2 + i AS obj, CAST(((a * 2 + i) * 211) % 600 AS DOUBLE) AS ox, CAST(((a * 2 + i) * 467) % 600 AS DOUBLE) AS oy, a, ax, ay, b, bx, by_ FROM (
  SELECT m.t, m.a, m.b, p.x AS ax, p.y AS ay, q.x AS bx, q.y AS by_, unnest([0, 1]) AS i FROM (SELECT t, a, b FROM mt UNION ALL SELECT t, b, a FROM mt) m JOIN po p ON p.t = m.t AND p.node = m.a JOIN po q ON q.t = m.t AND q.node = m.b)),
ms AS (SELECT *, ga < {R} AS a_in, gb < {R} AS b_in, greatest(ga - {R}, 0.0) AS a_gap, greatest(gb - {R}, 0.0) AS b_gap, a_cd - b_cd AS delta FROM (SELECT *, {seg_sql('ax', 'ay')} AS ga, {seg_sql('bx', 'by_')} AS gb,
  sqrt((ax - {BX}) ** 2 + (ay - {BY}) ** 2) AS a_base, sqrt((bx - {BX}) ** 2 + (by_ - {BY}) ** 2) AS b_base, {cd_sql('ax', 'ay')} AS a_cd, {cd_sql('bx', 'by_')} AS b_cd FROM cr))"""
FULL = f"WITH {POS}, {MEET}, {CARRY}"


@query("col_path_len", f"{FULL} SELECT DISTINCT obj, {r6(f'sqrt((ox - {BX}) ** 2 + (oy - {BY}) ** 2)', 'length')} FROM ms")
def col_path_len(spark, sf_dir):
    return carried(spark, sf_dir).select("obj", round6(C.path_length(F.col("ox"), F.col("oy"))).alias("length")).distinct()


def _measure(name: str, select: str, columns: list[str]):
    def run(spark, sf_dir):
        p = positions(spark, sf_dir)
        return C.measured_by_places(p, objects(p), R, [F.col(c) if c.endswith("_in") else round6(c).alias(c) for c in columns])

    query(name, f"{FULL} SELECT t, obj, a, b, {select} FROM ms")(run)


_measure("col_region", "a_in, b_in", ["a_in", "b_in"])
_measure("col_region_dist", f"{r6('a_gap', 'a_gap')}, {r6('b_gap', 'b_gap')}", ["a_gap", "b_gap"])
_measure("col_cd", f"{r6('a_cd', 'a_cd')}, {r6('b_cd', 'b_cd')}", ["a_cd", "b_cd"])
_measure("col_delta", r6("delta", "delta"), ["delta"])

HOP = """SELECT t, obj, a, b FROM (SELECT *, row_number() OVER (PARTITION BY t, obj ORDER BY tier, CASE WHEN tier = 0 THEN b_base ELSE b_gap END, b) AS k FROM (
  SELECT *, CASE WHEN (a_in AND b_in AND b_base < a_base) OR (NOT a_in AND b_in) THEN 0 WHEN NOT a_in AND NOT b_in AND b_gap < a_gap THEN 1 END AS tier FROM ms{0}) WHERE tier IS NOT NULL) WHERE k = 1"""


def in_own_region() -> F.Column:
    return C.in_region(F.col("ax"), F.col("ay"), F.col("ox"), F.col("oy"), R)


@query("col_next_hop", f"{FULL} {HOP.format(' WHERE a_in')}")
def col_next_hop(spark, sf_dir):
    """Carriers inside the region of their object."""
    p = positions(spark, sf_dir)
    return C.next_hop_by_places(p, objects(p), R, where=in_own_region())


@query("col_next_hop_out", f"{FULL} {HOP.format(' WHERE NOT a_in')}")
def col_next_hop_out(spark, sf_dir):
    """Carriers outside the region of their object."""
    p = positions(spark, sf_dir)
    return C.next_hop_by_places(p, objects(p), R, where=~in_own_region())


@query("col_next_hop_greedy", f"{FULL} SELECT t, obj, a, b FROM (SELECT *, row_number() OVER (PARTITION BY t, obj ORDER BY b_base, b) AS k FROM ms WHERE b_base < a_base) WHERE k = 1")
def col_next_hop_greedy(spark, sf_dir):
    p = positions(spark, sf_dir)
    return C.next_hop_by_places(p, objects(p), R, "greedy")


RUNS = "bg AS (SELECT a, b, min(t) AS t, CAST(floor(count(*) * 2e6 / 3.2e6) AS BIGINT) AS budget FROM (SELECT *, t - row_number() OVER (PARTITION BY a, b ORDER BY t) AS g FROM mt) GROUP BY a, b, g)"


@query("col_priority", f"""{FULL}, {RUNS} SELECT t, a, b, obj, place FROM (SELECT ms.*, budget, row_number() OVER (PARTITION BY t, ms.a, ms.b ORDER BY CASE WHEN delta > 1e-9 THEN 0 ELSE 1 END, round(delta, 9) DESC, round(b_gap, 9), obj) AS place
  FROM ms JOIN (SELECT t, a, b, budget FROM bg UNION ALL SELECT t, b, a, budget FROM bg) USING (t, a, b)
  WHERE delta > 1e-9 OR (abs(delta) <= 1e-9 AND NOT a_in AND b_gap < a_gap)) WHERE place <= budget""")
def col_priority(spark, sf_dir):
    """What goes over at the start of each contact: as many objects of 400 KB as its time allows, by priority."""
    # A carrier has two objects: ticks count as far as these need, so a contact is known from the places around its start.
    p = C.with_ticks_around(positions(spark, sf_dir), 1, C.ticks_for(OBJECTS, 2.0, 400.0) - 1)
    runs = C.contact_budget(C.contacts(p, R), 1, 2.0, 400.0, R).where("budget > 0").withColumnRenamed("start", "t")
    return C.forward_priority(beside(runs), R)


@query("col_mdc_priority", f"{FULL}, u AS (SELECT DISTINCT t, a, obj, ox, oy FROM ms) SELECT t, a, obj, place FROM (SELECT *, row_number() OVER (PARTITION BY t, a ORDER BY round(sqrt((ox - {BX}) ** 2 + (oy - {BY}) ** 2), 9) DESC, obj) AS place FROM u) WHERE place <= 1")
def col_mdc_priority(spark, sf_dir):
    return C.to_collector_priority(carried(spark, sf_dir).select("t", "a", "obj", "ox", "oy", "budget").distinct())


def held(spark, sf_dir) -> DataFrame:
    """(obj, ox, oy, radius, x, y, received): an object of every event, each with a standing carrier and an arrival time."""
    return carriers(waypoints(spark, sf_dir))


def carriers(w: DataFrame) -> DataFrame:
    cx, cy = F.pmod(F.col("event_id") * 31, F.lit(600)).cast("double"), F.pmod(F.col("event_id") * 17, F.lit(300)).cast("double")
    return w.select(F.col("event_id").cast("string").alias("obj"), F.col("x").alias("ox"), F.col("y").alias("oy"), F.lit(30.0).alias("radius"), cx.alias("x"), cy.alias("y"), (F.col("event_id") * 3).alias("received"))


HELD = f"{WAY}, hd AS (SELECT CAST(event_id AS VARCHAR) AS obj, x AS ox, y AS oy, 30.0 AS radius, CAST((event_id * 31) % 600 AS DOUBLE) AS x, CAST((event_id * 17) % 300 AS DOUBLE) AS y, event_id * 3 AS received FROM wp), {QS}"
NEAR = "sqrt((ox - qx) ** 2 + (oy - qy) ** 2) <= radius"
MISSION = f"""{HELD}, en AS (SELECT query_id, {cd_sql('x', 'y', 'qx', 'qy', 'NULL')} AS entry, obj FROM qs JOIN hd ON {NEAR}),
mi AS (SELECT query_id, min(entry) AS entry, arg_min(obj, (entry, obj)) AS obj FROM en WHERE entry IS NOT NULL GROUP BY 1),
lg AS (SELECT qs.query_id, 2 * coalesce(entry, sqrt((qx - {BX}) ** 2 + (qy - {BY}) ** 2)) / {2 * SPEED} AS seconds, coalesce(obj, 'self') AS source FROM qs LEFT JOIN mi USING (query_id))"""


@query("col_mission", f"WITH {MISSION} SELECT query_id, {r6('seconds', 'seconds')}, source FROM lg")
def col_mission(spark, sf_dir):
    return C.run_mission(queries_(spark, sf_dir), held(spark, sf_dir), R, SPEED).withColumn("seconds", round6("seconds"))


@query("col_covers", f"WITH {HELD} SELECT query_id, count(*) AS n FROM qs JOIN hd ON {NEAR} GROUP BY 1")
def col_covers(spark, sf_dir):
    """A hundred queries, broadcast, against all objects."""
    return covering(queries_(spark, sf_dir), held(spark, sf_dir))


def covering(q: DataFrame, h: DataFrame) -> DataFrame:
    near = C.covers(F.col("ox"), F.col("oy"), F.col("radius"), F.col("qx"), F.col("qy"))
    return h.join(F.broadcast(q), near).groupBy("query_id").agg(F.count("*").alias("n"))


@query("col_answer_now", f"WITH {HELD} SELECT query_id FROM qs WHERE EXISTS (SELECT 1 FROM hd WHERE {NEAR} AND received <= t_issue)")
def col_answer_now(spark, sf_dir):
    return C.answered_at_base(queries_(spark, sf_dir), held(spark, sf_dir)).select("query_id")


@query("col_response", f"WITH {MISSION}, nw AS (SELECT query_id FROM qs WHERE EXISTS (SELECT 1 FROM hd WHERE {NEAR} AND received <= t_issue)) SELECT {r6('avg(CASE WHEN nw.query_id IS NULL THEN seconds ELSE 0 END)', 'mean_seconds')}, count(*) AS queries FROM lg LEFT JOIN nw USING (query_id)")
def col_response(spark, sf_dir):
    return response(queries_(spark, sf_dir), held(spark, sf_dir))


def response(q: DataFrame, h: DataFrame) -> DataFrame:
    now = C.answered_at_base(q, h).select("query_id", F.lit(True).alias("now"))
    log = C.run_mission(q, h, R, SPEED).join(now, "query_id", "left").withColumn("seconds", F.when(F.col("now"), 0.0).otherwise(F.col("seconds")))
    return C.mean_response(log).withColumn("mean_seconds", round6("mean_seconds"))


@query("col_bound", f"WITH {QS} SELECT query_id, {r6(f'2 * sqrt((qx - {BX}) ** 2 + (qy - {BY}) ** 2) / {2 * SPEED}', 'most')} FROM qs")
def col_bound(spark, sf_dir):
    return queries_(spark, sf_dir).select("query_id", round6(C.mission_bound(F.col("qx"), F.col("qy"), SPEED)).alias("most"))


@query("col_obstacles")
def col_obstacles(spark, sf_dir):
    """Path lengths from the base round a wall and a block."""
    wall = [(200.0, 150.0), (400.0, 150.0), (400.0, 170.0), (200.0, 170.0)]
    block = [(100.0, 300.0), (180.0, 300.0), (180.0, 420.0), (100.0, 420.0)]
    q = queries_(spark, sf_dir)
    length = C.obstacle_path(spark, [wall, block], F.lit(BX), F.lit(BY), F.col("qx"), F.col("qy"))
    return q.select("query_id", round6(length).alias("length"), round6(C.path_length(F.col("qx"), F.col("qy"))).alias("straight"))


SEEDS = range(11, 16)


def _measured(spark, sf_dir, configs: list[C.FieldParams], columns: list[str]) -> DataFrame:
    """Mean response of each setting over ``SEEDS`` of 100 queries, how far seeds spread, and what share of queries the base answered.

    All events are waypoints, dealt to the seeds by id; a seed asks about the places of its first hundred orders.
    """
    seed = lambda c: (F.pmod(F.col(c), F.lit(len(SEEDS))) + SEEDS[0]).cast("int").alias("seed")
    w = waypoints(spark, sf_dir).select(seed("event_id"), F.col("event_id").alias("id"), "node", "t", "x", "y")
    k = F.col("o_orderkey")
    first = Window.partitionBy("seed").orderBy(k)
    o = load(spark, sf_dir, "orders").select(seed("o_orderkey"), k).distinct().withColumn("n", F.row_number().over(first)).where(F.col("n") <= C.FieldParams.queries)
    asked = o.select("seed", k.alias("query_id"), (F.pmod(k * 613, F.lit(6000)) / 10).alias("qx"), (F.pmod(k * 4099, F.lit(6000)) / 10).alias("qy"))
    log = C.simulate([c.but(seed=s) for c in configs for s in SEEDS], w, asked)
    at_base = F.avg((F.col("source") == "base").cast("double"))
    per_seed = log.groupBy(*columns, "seed").agg(F.sum("seconds").alias("s"), F.count("*").alias("n"), F.avg("seconds").alias("mean"), at_base.alias("b"))
    measures = [round6(F.sum("s") / F.sum("n")).alias("mean_seconds"), round6(F.stddev_samp("mean")).alias("seed_spread"), F.sum("n").alias("queries"), round6(F.sum(F.col("b") * F.col("n")) / F.sum("n")).alias("at_base")]
    return per_seed.groupBy(*columns).agg(*measures)


def _sweep(name: str, column: str, values: list):
    def run(spark, sf_dir):
        base = C.FieldParams()
        return _measured(spark, sf_dir, [base.but(**{column: v, "policy": policy}) for v in values for policy in ("directed", "greedy")], [column, "policy"])

    query(name)(run)


_sweep("col_wl_n", "sensors", [20, 60, 100])
_sweep("col_wl_speed", "speed", [2.5, 5.0, 10.0])
_sweep("col_wl_size", "object_kb", [50.0, 100.0, 400.0])
_sweep("col_wl_range", "range", [30.0, 50.0, 80.0])
_sweep("col_wl_sense", "sense_every", [30.0, 60.0, 120.0])
_sweep("col_wl_qint", "query_every", [60.0, 120.0, 240.0])


@query("col_ablations")
def col_ablations(spark, sf_dir):
    """Directed forwarding without caching and without priorities."""
    base = C.FieldParams()
    return _measured(spark, sf_dir, [base, base.but(caching=False), base.but(prioritise=False), base.but(policy="greedy")], ["policy", "caching", "prioritise"])
