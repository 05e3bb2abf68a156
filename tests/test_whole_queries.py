"""Queries take all of their input."""

import math
from pathlib import Path

import pytest
from pyspark.sql import functions as F

from sensorspark import workloads
from sensorspark.operators import bitemporal as B
from sensorspark.operators import collect as C
from sensorspark.operators import impute as I
from sensorspark.sources.io import load
from sensorspark.workloads.bitemporal import IN, S2, SIZE, SLIDE, packets
from sensorspark.workloads.collect import held, queries_, waypoints
from sensorspark.workloads.impute import base

SF = "/root/testdata/sf0.01"


def test_collected_paths_hold_every_event(spark):
    out = workloads.QUERIES["agg_collect"](spark, SF)
    assert out.select(F.sum(F.size(F.split("path", ">")))).first()[0] == load(spark, SF, "events").count()


def test_lineage_of_every_device(spark, small):
    p = packets(spark, small)
    out = B.sliding_query(B.known_by(p, S2), SIZE, SLIDE, ["device"], "signal").where(IN)
    got = workloads.QUERIES["bt_infer_prov"](spark, small)
    assert got.select("start", "device").distinct().count() == out.select("start", "device").distinct().count()
    want = B.explicit_provenance(B.known_by(p, S2), SIZE, SLIDE, ["device"], "event_id").where(IN)
    assert B.check_consistency(got.select("start", "device", "in_id"), want.select("start", "device", "in_id")).count() == 0


def test_one_object_for_every_event(spark, small):
    w = waypoints(spark, small)
    assert held(spark, small).count() == w.count()
    q = queries_(spark, small).crossJoin(w.select("event_id", "x", "y"))
    near = q.where((F.col("x") - F.col("qx")) ** 2 + (F.col("y") - F.col("qy")) ** 2 <= 30.0**2)
    got = {r["query_id"]: r["n"] for r in workloads.QUERIES["col_covers"](spark, small).collect()}
    assert got == {r["query_id"]: r["count"] for r in near.groupBy("query_id").count().collect()}


def test_antecedents_until_none_is_left(spark):
    """A reading whose rule does not hold has used every other active cell of its cluster in its round."""
    b = base(spark, SF)
    e = I.estimate(b)
    assert e.count() == b.where("missing").count() and e.agg(F.max("used")).first()[0] > 3
    v = b.where("not missing").groupBy("cluster", "round", "q", "r").agg(F.avg("value").alias("v"))
    options = I.antecedents(I.asked_cells(b), v, I.ImputeParams()).groupBy("m").agg(F.max("k").alias("k"))
    failed = e.where(F.col("n") > 0).where(~I.holds(I.ImputeParams()))
    failed = failed.withColumn("m", F.concat_ws("#", "sensor", "round")).join(options, "m", "left").fillna(0, ["k"])
    assert failed.count() > 0 and failed.where("used <> k").count() == 0


def test_senders_keep_what_they_forward():
    """Copies stay with the sender, are things it has forwarded, and go by age alone; none are kept without caching."""
    p = C.FieldParams(queries=10, sensors=40)
    trace = []
    C._simulate(p, trace)
    forwarded = set().union(*(f for _, f, _, _ in trace))
    assert forwarded and all(f <= held and held <= forwarded for _, f, held, _ in trace)
    assert all(a <= p.max_age + p.sense_every for _, _, _, ages in trace for a in ages)
    off = []
    C._simulate(p.but(caching=False), off)
    assert off and not any(held for _, _, held, _ in off)


def test_answers_come_from_carried_copied_or_collected_objects():
    """Copies only answer with caching; without them those missions take another source."""
    sources = lambda **how: {w for kb in (100.0, 800.0) for _, _, w in C._simulate(C.FieldParams(queries=60, sensors=60, object_kb=kb, **how))}
    with_copies, without = sources(), sources(caching=False)
    assert {"carried", "copy", "self"} <= with_copies <= {"base", "carried", "copy", "cargo", "self"} and "copy" not in without


def test_forwarding_releases_the_senders_object():
    """One carrier per object: what was forwarded is with the receiver, and the sender can only hold a copy of it."""
    trace = []
    C._simulate(C.FieldParams(queries=10, sensors=40, caching=False), trace)
    assert any(gone for _, gone, _, _ in trace) and all(not copies for _, _, copies, _ in trace)


def test_estimates_equal_all_subsets_of_antecedents(spark):
    """Every subset of the other four cells as antecedents, in plain Python: the estimate is the entry of the subset it used."""
    import random
    from itertools import combinations

    random.seed(5)
    cells = [(0, 0), (1, 0), (0, 1), (1, 1), (2, 0)]
    rows = []
    for t in range(40):
        wave = random.random() * 20
        for k, (q, r) in enumerate(cells):
            gone = random.random() < 0.08
            rows.append((k, t, "c", q, r, None if gone else wave * (1 + k / 4) + random.random() * 6, gone))
    readings = spark.createDataFrame(rows, "sensor int, round int, cluster string, q int, r int, value double, missing boolean")
    p = I.ImputeParams()
    got = {(r["sensor"], r["round"]): r for r in I.estimate(readings, p).collect()}
    values = {(t, k): v for k, t, _, _, _, v, _ in rows if v is not None}
    virtual = readings.where("not missing").groupBy("cluster", "round", "q", "r").agg(F.avg("value").alias("v"))
    order = {}
    for a in sorted(I.antecedents(I.asked_cells(readings), virtual, p).collect(), key=lambda a: a["k"]):
        order.setdefault(a["m"], []).append(cells.index((a["aq"], a["ar"])))
    cell = lambda v: math.floor(v / p.value_width)
    for k, t, _, _, _, _, gone in rows:
        if not gone:
            continue
        names, table = order.get(f"{k}#{t}", []), {}
        for size in range(len(names) + 1):
            for chosen in combinations(names, size):
                history = [h for h in range(40) if h != t and (h, k) in values]
                for a in chosen:
                    rings = {h: abs(cell(values[h, a]) - cell(values[t, a])) for h in history if (h, a) in values}
                    reach = next((x for x in sorted(set(rings.values())) if sum(y <= x for y in rings.values()) >= p.min_support), None)
                    history = history if reach is None else [h for h, y in rings.items() if y <= reach]
                table[chosen] = sum(values[h, k] for h in history) / len(history)
        used = got[k, t]["used"]
        assert len(table) == 2 ** len(names) and abs(got[k, t]["expected"] - table[tuple(names[:used])]) < 1e-9


def _tables_of(df):
    return {Path(f).parent.name if not f.endswith(".parquet") or "part-" in f else Path(f).stem for f in df.inputFiles()}


@pytest.mark.parametrize("name", ["col_wl_n", "col_wl_speed", "col_wl_size", "col_wl_range", "col_wl_sense", "col_wl_qint", "col_ablations", "bt_catalog"])
def test_simulations_and_the_catalog_read_given_tables(spark, small, name):
    assert _tables_of(workloads.QUERIES[name](spark, small)) == {"events", "orders"}


def test_the_floor_is_that_of_the_line_items(spark, small):
    from sensorspark.workloads.impute import floor

    f = floor(spark, small)
    pairs = spark.read.parquet(f"{small}/lineitem.parquet").selectExpr("l_suppkey", "pmod(datediff(l_shipdate, DATE'1970-01-01'), 30) r").distinct().count()
    assert f.count() == pairs and f.selectExpr("max(value) > min(value)").first()[0]


def test_runs_drive_the_given_routes(spark):
    """Two seeds and two policies; three of four nodes share two sensors, in order of time and then of id."""
    import numpy as np

    way = [(s, 100 * s + i, i % 4, (i * 7) % 5, float((i * 97 * s) % 600), float((i * 41 + s) % 600)) for s in (1, 2) for i in range(24)]
    ask = [(s, q, float((q * 131 + s) % 600), float((q * 67) % 600)) for s in (1, 2) for q in range(6)]
    w = spark.createDataFrame(way, "seed int, id long, node long, t long, x double, y double")
    q = spark.createDataFrame(ask, "seed int, query_id long, qx double, qy double")
    configs = [C.FieldParams(sensors=2, queries=6, seed=s, policy=p) for s in (1, 2) for p in ("directed", "greedy")]
    got = sorted(tuple(r) for r in C.simulate(configs, w, q).select("run", "query", "seconds", "source").collect())
    want = []
    for i, c in enumerate(configs):
        routes = [np.array([r[4:] for r in sorted((r for r in way if r[0] == c.seed and r[2] % 2 == k), key=lambda r: (r[3], r[1]))]) for k in (0, 1)]
        want += [(i, *r) for r in C._simulate(c, None, routes, np.array([r[2:] for r in ask if r[0] == c.seed]))]
    assert got == sorted(want) and len(got) == 24
