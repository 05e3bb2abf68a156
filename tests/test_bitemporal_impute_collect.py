import math

import pytest
from pyspark.sql import functions as F

from sensorspark.operators import bitemporal as B
from sensorspark.operators import collect as C
from sensorspark.operators import impute as I
from sensorspark.workloads.bitemporal import SIZE, SLIDE, WINDOW_RECORD, packets
from sensorspark.workloads.impute import base, virtual

S = 1_000_000


def test_five_packets(spark):
    """Delays of the published example."""
    rows = [(i, i * S, (i + d) * S) for i, d in enumerate((6, 8, 7, 10, 4))]
    df = spark.createDataFrame(rows, "id long, valid long, tx_from long")
    assert [r["delay_s"] for r in B.propagation_delay(df).orderBy("id").collect()] == [6.0, 8.0, 7.0, 10.0, 4.0]


def test_localisation_cost(spark):
    """Eight receivers, a window of thirty readings each: 240 inputs, 242 pointers for one output."""
    o = spark.createDataFrame([(240,)], "inputs long")
    cost = {r["method"]: r["bytes"] for r in B.storage_cost(o, spark.range(1)).collect()}
    assert cost["explicit"] == 242 * 8 and cost["relation"] == 24 and cost["versions"] == 12


def test_versions_life(spark):
    t = spark.createDataFrame([(1, "a", 10 * S, 11 * S, None)], "k long, v string, valid long, tx_from long, tx_to long")
    new = spark.createDataFrame([(1, "b")], "k long, v string")
    r = B.bt_rectify(t, new, "k", 20 * S)
    assert [x["v"] for x in B.as_of(r, 15 * S).collect()] == ["a"] and [x["v"] for x in B.as_of(r, 20 * S).collect()] == ["b"]
    assert {x["valid"] for x in r.collect()} == {10 * S}
    c = B.bt_change(t, new.withColumn("valid", F.lit(18 * S)), "k", 20 * S)
    assert sorted(x["valid"] for x in c.collect()) == [10 * S, 18 * S]
    assert B.as_of(B.bt_delete(t, new, "k", 20 * S), 30 * S).count() == 0


def test_inferred_equals_explicit(spark, small):
    p = packets(spark, small)
    out = B.sliding_query(p, SIZE, SLIDE, ["device"], "signal")
    a = B.infer_provenance(out, p, WINDOW_RECORD).select("start", "device", "in_id")
    b = B.explicit_provenance(p, SIZE, SLIDE, ["device"], "event_id").select("start", "device", "in_id")
    assert B.check_consistency(a, b).count() == 0 and a.count() > 0


def test_pipeline_with_query_time(spark, small):
    p = B.Pipeline(spark).source("packets", packets(spark, small))
    p.view("means", ["packets"], lambda x: x.groupBy("device").agg(F.count("*").alias("n")), keys=["device"])
    early = packets(spark, small).agg(F.expr("percentile(tx_from, 0.5)")).first()[0]
    assert p.sink("means", int(early)).agg(F.sum("n")).first()[0] < p.sink("means").agg(F.sum("n")).first()[0]
    assert p.catalog.of("means")["inputs"] == ["packets"]


def test_hexagons_tile_the_plane(spark):
    pts = spark.range(4000).select((F.pmod(F.col("id") * 37, F.lit(500)) / 1.7).alias("x"), (F.pmod(F.col("id") * 91, F.lit(700)) / 2.3).alias("y"))
    c = I.with_cell(pts, 40.0)
    cx, cy = I.hex_center(F.col("q"), F.col("r"), 40.0)
    for r in c.select("x", "y", cx.alias("cx"), cy.alias("cy")).collect():
        assert math.dist((r["x"], r["y"]), (r["cx"], r["cy"])) <= 40.0 + 1e-9


def test_moments_incremental_and_range(spark, small):
    v = virtual(spark, small)
    whole = I.node_moments(v, 10.0)
    parts = I.update_moments(I.node_moments(v.where("round < 9"), 10.0), I.node_moments(v.where("round >= 9"), 10.0))
    assert whole.agg(F.sum("n")).first()[0] == parts.agg(F.sum("n")).first()[0] == v.count()
    b = base(spark, small)
    lo, hi = b.agg(F.min("truth"), F.max("truth")).first()
    e = I.estimate(b).collect()
    assert len(e) == b.where("missing").count()
    assert all(r["expected"] is None or lo - 1e-9 <= r["expected"] <= hi + 1e-9 for r in e)


def test_rules_beat_baselines(spark):
    b = base(spark, "/root/testdata/sf0.01")
    truth = b.select("sensor", "round", "truth")
    err = lambda e: I.mae(e, truth).first()["mae"]
    rules, mean, group = err(I.estimate(b)), err(I.impute_round_mean(b)), err(I.impute_group_mean(b))
    assert rules < group < mean


def one(spark, column):
    return spark.range(1).select(column.alias("x")).first()["x"]


def test_collection_distance(spark):
    lit = lambda *v: [F.lit(float(x)) for x in v]
    assert one(spark, C.collection_distance(*lit(0, 500), *lit(300, 400), 50.0)) == 400.0
    assert math.isclose(one(spark, C.collection_distance(*lit(300, 200), *lit(300, 400), 50.0)), 150.0)
    assert one(spark, C.collection_distance(*lit(320, 10), *lit(300, 400), 50.0)) == 0.0
    assert one(spark, C.in_region(*lit(340, 200), *lit(300, 400), 50.0)) and not one(spark, C.in_region(*lit(351, 200), *lit(300, 400), 50.0))


def test_obstacle_path(spark):
    square = [(250.0, 100.0), (350.0, 100.0), (350.0, 200.0), (250.0, 200.0)]
    lit = lambda v: F.lit(float(v))
    got = one(spark, C.obstacle_path(spark, [square], lit(300), lit(0), lit(300), lit(300)))
    assert math.isclose(got, 100 + 2 * math.hypot(50, 100), rel_tol=1e-9)
    assert math.isclose(one(spark, C.obstacle_path(spark, [square], lit(300), lit(0), lit(500), lit(0))), 200.0)


def test_polyline(spark):
    pts = F.array(*[F.struct(F.lit(float(x)).alias("x"), F.lit(float(y)).alias("y")) for x, y in ((0, 0), (3, 4), (3, 10))])
    assert one(spark, C.polyline_length(pts)) == 11.0


def test_simulation_answers_all_queries():
    log = C._simulate(C.FieldParams(queries=10, sensors=20))
    assert sorted(q for q, _, _ in log) == list(range(10)) and all(s >= 0 for _, s, _ in log)


@pytest.mark.parametrize("policy", ["directed", "greedy"])
def test_next_hops_by_places_are_those_of_all_meetings(spark, policy):
    """Crowded places, a node alone, ties of distance: the same choices, from one row for each pair of places."""
    import random

    random.seed(4)
    spots = [(float(x), float(y)) for x in (260, 290, 340) for y in (0, 40, 80)] + [(900.0, 900.0)]
    p = spark.createDataFrame([(t, n, *random.choice(spots)) for t in range(3) for n in range(60)] + [(9, 1, 300.0, 40.0)], "t long, node long, x double, y double")
    o = spark.createDataFrame([(n, n * 2 + i, float(n * 37 % 600), float(n * 91 % 600)) for n in range(60) for i in (0, 1)], "node long, obj long, ox double, oy double")
    m = C.contacts(p, 50.0)
    other = {"a": "b", "ax": "bx", "ay": "by", "b": "a", "bx": "ax", "by": "ay"}
    both = m.unionByName(m.select(*[F.col(other.get(c, c)).alias(c) for c in m.columns])).join(o.withColumnRenamed("node", "a"), "a")
    rows = lambda df: sorted(tuple(r) for r in df.select("t", "obj", "a", "b").collect())
    want = rows(C.choose_next_hop(both, 50.0, policy))
    assert rows(C.next_hop_by_places(p, o, 50.0, policy)) == want != []
    far = F.col("ay") + F.col("oy") > 300
    assert rows(C.next_hop_by_places(p, o, 50.0, policy, far)) == rows(C.choose_next_hop(both.where(far), 50.0, policy))


def test_contacts_without_time_get_no_rows_of_objects(spark, monkeypatch):
    from sensorspark.operators import collect
    from sensorspark.workloads import QUERIES

    seen, rank = [], collect.forward_priority

    def watched(carried, r):
        seen.append((carried.count(), carried.where("budget < 1").count()))
        return rank(carried, r)

    monkeypatch.setattr(collect, "forward_priority", watched)
    QUERIES["col_priority"](spark, "/root/testdata/sf0.01")
    assert seen[0][0] > 0 and seen[0][1] == 0


def test_measures_by_places_are_those_of_all_meetings(spark):
    """Crowded places, nodes at one place, a node alone: the same rows, while pairs of places are joined and not pairs of nodes."""
    import random

    random.seed(5)
    spots = [(float(x), float(y)) for x in (260, 290, 340) for y in (0, 40, 80)] + [(900.0, 900.0)]
    p = spark.createDataFrame([(t, n, *random.choice(spots)) for t in range(3) for n in range(60)] + [(9, 1, 300.0, 40.0)], "t long, node long, x double, y double")
    o = spark.createDataFrame([(n, n * 2 + i, float(n * 37 % 600), float(n * 91 % 600)) for n in range(60) for i in (0, 1)], "node long, obj long, ox double, oy double")
    m = C.contacts(p, 50.0)
    other = {"a": "b", "ax": "bx", "ay": "by", "b": "a", "bx": "ax", "by": "ay"}
    both = m.unionByName(m.select(*[F.col(other.get(c, c)).alias(c) for c in m.columns])).join(o.withColumnRenamed("node", "a"), "a")
    names = ["a_in", "b_in", "a_gap", "b_gap", "a_cd", "b_cd", "delta"]
    rows = lambda df: sorted(tuple(r) for r in df.select("t", "obj", "a", "b", *names).collect())
    got = C.measured_by_places(p, o, 50.0, [F.col(c) for c in names])
    assert rows(got) == rows(C.measured(both, 50.0)) != []
    ends = got._jdf.queryExecution().optimizedPlan().toString().splitlines()
    assert max(i for i, x in enumerate(ends) if "Generate explode(nodes" in x) < min(i for i, x in enumerate(ends) if "Join" in x)


def test_contacts_are_known_from_the_places_around_their_start(spark):
    """Sensors with lost ticks, at one place and moving: budgets as from all meetings, and nothing made of meetings is shuffled."""
    import random

    from sensorspark.workloads import QUERIES

    random.seed(9)
    rows = [(t, n, random.choice((0.0, 45.0, 95.0, 260.0)), random.choice((0.0, 20.0, 51.0))) for n in range(25) for t in range(12) if random.random() < 0.8]
    p = spark.createDataFrame(rows, "t long, node long, x double, y double")
    assert C.ticks_for(2, 2.0, 400.0) == 4
    got = C.contact_budget(C.contacts(C.with_ticks_around(p, 1, 3), 50.0), 1, 2.0, 400.0, 50.0)
    want = C.contact_budget(C.contacts(p, 50.0), 1, 2.0, 400.0)
    found = sorted((min(r.a, r.b), max(r.a, r.b), r.start, r.ticks, r.budget) for r in got.collect())
    assert found == sorted((r.a, r.b, r.start, min(r.ticks, 4), min(r.budget, 2)) for r in want.collect()) and {r[4] for r in found} == {0, 1, 2}
    plan = QUERIES["col_priority"](spark, "/root/testdata/sf0.001")._jdf.queryExecution().executedPlan().toString()
    above = plan[: plan.index("Join")]
    assert "Exchange" not in above and "Window" not in above and "Sort " not in above
