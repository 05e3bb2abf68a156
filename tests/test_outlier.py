import math

import pytest
from pyspark.sql import functions as F

from sensorspark.operators import outlier as O
from sensorspark.operators.windows import disjoint_windows
from sensorspark.workloads import outlier as OW
from sensorspark.workloads.outlier import fits, readings, sliding_angles


def series(spark, rows):
    return spark.createDataFrame([(0, m, i, float(y)) for m, ys in rows.items() for i, y in enumerate(ys)], "cluster int, mote long, epoch long, y double")


def test_fit_exact_line_and_flat(spark):
    s = series(spark, {1: [3 + 2 * t for t in range(16)], 2: [5] * 16})
    got = {r["mote"]: r for r in O.fit_trend(disjoint_windows(s, 16)).collect()}
    assert math.isclose(got[1]["slope"], 2) and math.isclose(got[1]["r2"], 1)
    assert got[2]["slope"] == 0 and got[2]["r2"] == 1
    printed = {r["mote"]: r for r in O.fit_trend(disjoint_windows(s, 16), fit="published_closed_form").collect()}
    assert abs(printed[2]["slope"] - 0.0078) < 1e-4 and abs(printed[2]["intercept"] - 4.938) < 1e-3
    assert abs(printed[1]["slope"] - 2.00465) < 1e-4


def test_zero_vectors_are_never_similar(spark):
    s = spark.createDataFrame([(0, 0, 1, False, 0.0, [0.0, 0.0]), (0, 0, 2, False, 0.0, [0.0, 0.0])], "win long, cluster int, mote long, linear boolean, angle double, vec array<double>")
    assert O.similar_vector(s, 3.2).count() == 0


@pytest.mark.parametrize("b", [1, 2, 3, 4, 6])
def test_bucket_pairs_equal_band_pairs(spark, small, b):
    theta = math.radians(20)
    f = fits(spark, small)
    want = {tuple(r) for r in O.similar_trend(f, theta).collect()}
    got = [tuple(r) for r in O.bucket_pairs(O.assign_buckets(f, theta, b), theta).where("bucket >= 0").select("win", "a", "b").collect()]
    assert len(got) == len(set(got)) and set(got) == want
    most = O.assign_buckets(f, theta, b).groupBy("win", "mote").count().agg(F.max("count")).first()[0]
    assert most <= 2 or b >= math.pi / theta


def test_no_suppression_is_exact(spark, small):
    s = O.suppress(sliding_angles(spark, small), 0.0)
    assert s.where("not sent and angle <> last_sent").count() == 0


def test_certain_verdicts_are_right(spark, small):
    from sensorspark.workloads.outlier import sent_pairs

    assert sent_pairs(spark, small, math.radians(5), math.radians(20)).where("certain and similar <> exact").count() == 0


def test_tour_ends_and_exactness():
    heads = [(i, float(i % 3), float(i // 3)) for i in range(6)]
    assert O.tour(heads, (0.0, 0.0), 5)[0] == 5 and sorted(O.tour(heads, (0.0, 0.0), 5)) == list(range(6))
    many = [(i, math.cos(i), math.sin(i)) for i in range(12)]
    assert sorted(O.tour(many, (0.0, 0.0), 3)) == list(range(12))


def test_choose_buckets():
    assert O.choose_buckets(math.radians(20), 48) == 8 and O.choose_buckets(math.radians(20), 3) == 3


def test_query_object_refuses():
    with pytest.raises(ValueError):
        O.OutlierQuery(window="hopping")


def test_hash_identity(spark, small):
    """Hashes per bucket are cluster size and copies over all buckets."""
    f = fits(spark, small)
    n = {r["win"]: r["count"] for r in f.groupBy("win").count().collect()}
    for r in O.bucket_stats(f, math.radians(10), 4).collect():
        assert math.isclose(r["hashes_per_bucket"], (n[r["win"]] + r["multi_sends"]) / 5)


def test_noise_reaches_readings(spark, small):
    assert readings(spark, small, "R2", noisy=True).exceptAll(readings(spark, small, "R2")).count() > 0


def test_routes_drop_early_and_end_alike(spark, small):
    """Any order of heads leaves the same outliers; who is dropped had enough witnesses at that head, not before."""
    q = OW.ROUTED
    judged = O.intra_cluster(OW.fits(spark, small), q)
    want = {(r["win"], r["mote"]) for r in O.inter_cluster(judged, q).where("outlier").collect()}
    for route in ([0, 1, 2, 3], [3, 1, 2, 0], [2, 0, 3, 1]):
        rows = O.route_clusters(judged, q, route).collect()
        assert {(r["win"], r["mote"]) for r in rows if r["dropped_at"] is None} == want
        assert all((r["support"] >= q.min_sup) == (r["dropped_at"] is not None) for r in rows)


def test_ranges_follow_the_windows_before(spark):
    """Equal ranges first, then those that halve the angles of the run before; neighbours pass on what moved."""
    rows = [(0, k, win, True, -1.2 + 0.02 * k if win < 2 else 1.2 - 0.02 * k) for win in range(4) for k in range(20)]
    f = spark.createDataFrame(rows, "cluster int, mote int, win long, linear boolean, angle double")
    edges = {(r["period"], r["bucket"]): r["edge"] for r in O.rebalance_every(f, 2, 64, 2).collect()}
    assert abs(edges[0, 1]) < 1e-9 and -1.1 < edges[1, 1] < -0.9 and 0.9 < edges[2, 1] < 1.1
    hops = {r["win"]: r["hops"] for r in O.neighbour_hops(f, 2, spark.createDataFrame([(1, -1.0)], "bucket int, edge double")).collect()}
    assert hops[0] == sum(-1.2 + 0.02 * k >= -1.0 for k in range(20)) and hops[2] == 0


def test_counts_inside_tasks_are_those_of_all_pairs(spark, monkeypatch):
    """Blocks of 7, two clusters that check each other and one alone, equal and zero vectors, angles exactly theta apart."""
    import random

    monkeypatch.setattr(O, "SIDES", {True: 7, False: 7})
    random.seed(5)
    theta = 0.25
    rows = []
    for m in range(90):
        vec = [0.0, 0.0, 0.0] if m % 31 == 0 else [float(random.randint(-2, 2)) for _ in range(3)]
        rows.append((m % 2, m % 3, m, m % 4 < 2, random.randint(-6, 6) * 0.125, vec))
    f = spark.createDataFrame(rows, "win long, cluster int, mote long, linear boolean, angle double, vec array<double>")

    def near(a, b):
        if a[3] != b[3] or a[0] != b[0] or a[2] == b[2]:
            return False
        if a[3]:
            return abs(a[4] - b[4]) <= theta
        na, nb = (math.sqrt(sum(x * x for x in r[5])) for r in (a, b))
        return na > 0 and nb > 0 and math.acos(max(-1.0, min(1.0, sum(x * y for x, y in zip(a[5], b[5])) / (na * nb)))) <= theta

    for checks in ((), ((0, 1),)):
        meets = lambda a, b: a[1] == b[1] or (min(a[1], b[1]), max(a[1], b[1])) in checks
        want = {(a[0], a[2]): sum(near(a, b) and meets(a, b) for b in rows) for a in rows}
        got = {(r["win"], r["mote"]): r["similar"] for r in O.similar_links(f, theta, checks=checks).collect()}
        assert got == {k: n for k, n in want.items() if n}
    classes = {(r["win"], r["mote"]): (r["n_links"], r["component"]) for r in O.similar_classes(f, theta).collect()}
    assert set(classes) == {(r[0], r[2]) for r in rows if not r[3]}
    for a in (r for r in rows if not r[3]):
        seen, todo = {a[2]}, [a]
        while todo:
            x = todo.pop()
            for b in rows:
                if not b[3] and b[1] == x[1] and near(x, b) and b[2] not in seen:
                    seen.add(b[2])
                    todo.append(b)
        assert classes[a[0], a[2]] == (sum(near(a, b) and a[1] == b[1] for b in rows), min(seen))


def test_near_in_groups_counts_others(spark):
    rows = [(e, c, m, (m * 37 % 11) * 0.1, (m * 5 % 7) * 0.1) for e in range(2) for c in range(2) for m in range(25)] + [(9, 0, 1, 0.0, 0.0)]
    s = spark.createDataFrame(rows, "epoch long, cluster int, mote long, last_sent double, angle double")
    got = {tuple(r) for r in O.near_in_groups(s, ["epoch", "cluster"], "mote", ["last_sent", "angle"], 0.2).collect()}
    count = lambda r, k: sum(x[:2] == r[:2] and x[2] != r[2] and abs(x[k] - r[k]) <= 0.2 for x in rows)
    assert got == {(*r[:3], count(r, 3), count(r, 4)) for r in rows if r[0] != 9}


def test_similar_pairs_include_windows_without_a_trend(spark, tmp_path):
    """Each user twice in its cluster: a window without a trend has one similar to it."""
    import duckdb

    from sensorspark import workloads

    ev = spark.read.parquet("/root/testdata/sf0.01/events.parquet").withColumn("value", (F.col("event_id") * 7919 % 2001 - 1000).cast("double"))
    twin = ev.withColumn("event_id", F.col("event_id") + 1_000_000).withColumn("user_id", F.col("user_id") + 84_000)
    ev.union(twin).coalesce(1).write.parquet(str(tmp_path / "events.parquet"))
    con = duckdb.connect()
    con.execute("SET TimeZone='UTC'")
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet/*.parquet'")
    got = {tuple(r) for r in workloads.QUERIES["out_sim_trend"](spark, str(tmp_path)).select("win", "a", "b").collect()}
    assert got == set(con.execute(workloads.ORACLES["out_sim_trend"]).fetchall())
    assert len(got) > O.similar_trend(fits(spark, str(tmp_path)), OW.THETA).count()


def test_f1_without_anything_to_find(spark, tmp_path):
    """Ten motes of one cluster that never differ: nothing is found and nothing is true, which the SQL measures as not a number."""
    import datetime

    import duckdb

    from sensorspark import workloads

    day = datetime.datetime(2024, 1, 1)
    rows = [(u * 100 + i, day + datetime.timedelta(minutes=i), u * 4, "view", 0.0, '{"k": 1}') for u in range(10) for i in range(20)]
    ev = spark.createDataFrame(rows, "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string")
    ev.coalesce(1).write.parquet(str(tmp_path / "events.parquet"))
    con = duckdb.connect()
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet/*.parquet'")
    got = tuple(workloads.QUERIES["out_f1"](spark, str(tmp_path)).select("precision", "recall", "f1").first())
    want = con.sql(workloads.ORACLES["out_f1"]).select("precision, recall, f1").fetchall()[0]
    assert [str(x) for x in got] == [str(x) for x in want] == ["nan"] * 3


@pytest.mark.parametrize("b,f,t", [(2, 3, 1), (0, 2, 3), (0, 0, 2), (0, 2, 0), (0, 0, 0)])
def test_f_measure_of_flags(spark, b, f, t):
    """Rows that are both, found only, true only, and neither."""
    rows = [(True, True)] * b + [(True, False)] * f + [(False, True)] * t + [(False, False)]
    got = O.f_measure_of_flags(spark.createDataFrame(rows, "found boolean, truth boolean"), "found", "truth").first()
    nan, (f, t) = math.nan, (f + b, t + b)
    want = (b / f if f else nan, b / t if t else nan, (2 * b / (f + t) if f and t else nan))
    assert all(math.isclose(x, y) or (math.isnan(x) and math.isnan(y)) for x, y in zip(got, want))
