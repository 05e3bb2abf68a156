import math

import pytest
from pyspark.sql import functions as F

from sensorspark.functions.mathx import erfc_col
from sensorspark.operators import trust as T
from sensorspark.workloads import QUERIES
from sensorspark.workloads.trust import P, items, round_items


def plain_cycle(rows, p):
    """One first cycle in plain Python: (event, id) -> (inter, next)."""
    out = {}
    groups = {}
    for r in rows:
        groups.setdefault(r["event_key"], []).append(r)
    for group in groups.values():
        n = len(group)
        mu = sum(r["value"] for r in group) / n
        sd = math.sqrt(sum((r["value"] - mu) ** 2 for r in group) / n)
        dist = {(a["item_id"], b["item_id"]): abs(a["value"] - b["value"]) for a in group for b in group if a["item_id"] < b["item_id"]}
        mean = sum(dist.values()) / len(dist) if dist else 0
        rho = {r["item_id"]: 0.0 for r in group}
        leaf = {r["item_id"]: r["leaf"] for r in group}
        for (i, j), d in dist.items():
            sim = 1 - sum(abs(leaf[i] // p.fanout ** (p.height - k) - leaf[j] // p.fanout ** (p.height - k)) / p.fanout ** (k - 1) for k in range(1, p.height + 1)) / p.height
            e = 1 - sim if d < p.near * mean else -sim if d > p.far * mean else 0.0
            rho[i] += e
            rho[j] += e
        lo, hi = min(rho.values()), max(rho.values())
        for r in group:
            norm = 2 * (rho[r["item_id"]] - lo) / (hi - lo) - 1 if hi > lo else 0.0
            z = max(abs(r["value"] - mu) - norm * p.c_p * sd, 0.0)
            inter = math.erfc(z / (sd * math.sqrt(2))) if sd > 0 else float(z <= 0)
            out[r["item_id"]] = (inter, p.c_d + (1 - p.c_d) * inter)
    return out


def test_cycle_equals_plain_python(spark, small):
    its = items(spark, small)
    scored, state = T.trust_cycle(its)
    ref = plain_cycle([r.asDict() for r in its.collect()], P)
    got = scored.collect()
    assert len(got) == len(ref)
    for r in got:
        inter, nxt = ref[r["item_id"]]
        assert abs(r["inter"] - inter) < 1e-5 and abs(r["next"] - nxt) < 1e-5
        assert 0 <= r["next"] <= 1
    server = state.where(f"node_id = {T.LEVEL}").first()["cur"]
    assert abs(server - (0.5 + 0.5 * sum(v[1] for v in ref.values()) / len(ref))) < 1e-5


def test_erfc_against_library(spark):
    for r in spark.range(-400, 401).select((F.col("id") / 100).alias("x")).select("x", erfc_col("x").alias("y")).collect():
        assert abs(r["y"] - math.erfc(r["x"])) < 3e-7


def test_constants_and_single_items(spark):
    df = spark.createDataFrame([(1, 1, 5.0, 0), (2, 2, 3.0, 1), (2, 3, 3.0, 2)], "event_key long, item_id long, value double, leaf long")
    scored, _ = T.trust_cycle(df)
    assert {r["next"] for r in scored.collect()} == {1.0}
    assert T.explain_low_score(scored).collect()[0]["reason"] == "sole observation"


def test_empty_items(spark):
    df = spark.createDataFrame([], "event_key long, item_id long, value double, leaf long")
    scored, state = T.trust_cycle(df)
    assert scored.count() == 0 and state.count() == 0


def test_wrong_items_fall_faster_when_paths_are_alike(spark):
    rows = QUERIES["trust_wl_inject"](spark, "/root/testdata/sf0.01").collect()
    trend = {(r["interleave"], r["round"]): r["mean_next"] for r in rows}
    assert trend[0, 0] > 0.5 and trend[0, 10] < 0.1 and max(r["round"] for r in rows) == 10
    assert all(trend[1, k] < trend[3, k] < trend[7, k] for k in range(4, 11))


def test_rounds_equal_cycles_one_after_another(spark, small):
    """Scores computed for all rounds at once against a cycle a round."""
    its = round_items(spark, small)
    history, last = T.trust_evolve(its, P, 3)
    state = None
    for k in range(3):
        scored, state = T.trust_cycle(its.where(F.col("round") == k), state, P)
        want = {r["item_id"]: r["next"] for r in scored.collect()}
        got = {r["item_id"]: r["next"] for r in history.where(F.col("round") == k).collect()}
        assert got.keys() == want.keys() and all(abs(got[i] - want[i]) < 1e-9 for i in got)
        state = spark.createDataFrame(state.collect(), "node_id long, cur double")
    assert {r["node_id"]: round(r["cur"], 9) for r in last.collect()} == {r["node_id"]: round(r["cur"], 9) for r in state.collect()}


def test_isolated_true_observation_rises(spark):
    """A sole observation is far from the rest of its event until others send alike: then its score rises."""
    alone = [(1, k, float(v), k * 300) for k, v in enumerate([10.0, 10.2, 9.9, 10.1, 30.0])]
    joined = alone + [(1, 10 + k, v, 100 + k * 300) for k, v in enumerate([29.8, 30.1, 30.2, 29.9, 30.0, 30.1])]
    score = lambda rows: {r["item_id"]: r["inter"] for r in T.intermediate_score(spark.createDataFrame(rows, "event_key long, item_id long, value double, leaf long"), P).collect()}[4]
    assert score(joined) > score(alone) + 0.2
    reasons = {r["item_id"]: r["reason"] for r in T.explain_low_score(T.value_score(spark.createDataFrame([(7, 70, 5.0, 1)], "event_key long, item_id long, value double, leaf long"))).collect()}
    assert reasons == {70: "sole observation"}


@pytest.mark.parametrize("a,b,d", [([("a", -1)], [("a", -1)], 0), ([("a", -1), ("b", 0)], [("a", -1)], 1), ([("a", -1), ("b", 0), ("c", 0)], [("a", -1), ("c", 0), ("b", 0)], 2), ([], [("a", -1)], 1)])
def test_tree_distance(a, b, d):
    assert T.tree_distance(a, b) == d


def test_graph_provenance_is_refused():
    with pytest.raises(NotImplementedError):
        T.graph_similarity(None, None)


def test_provenance_checks(spark):
    nodes = T.complete_tree(spark, 2, 3)
    its = spark.createDataFrame([(1, 3)], "item_id long, leaf long")
    good = T.provenance_edges(its, 2, 3)
    assert T.validate_provenance(good, nodes).count() == 0
    bad = spark.createDataFrame([(2, 3 * T.LEVEL, 2 * T.LEVEL + 1)], "item_id long, node long, parent long")
    assert {r["problem"] for r in T.validate_provenance(bad, nodes).collect()} == {"edge not in network", "root is not the server"}
