import pytest
from pyspark.sql import functions as F

from sensorspark.operators.joins import asof_join
from sensorspark.plans import sql_surface
from sensorspark.sources.io import load, sink_csv, sink_html
from sensorspark.workloads import QUERIES, relational
from sensorspark.workloads.patterns import stream, window_of
from sensorspark.plans.patterns import Pattern, Prim, Seq, match


def plan(df):
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def test_filters_and_columns_reach_the_scan(spark, small):
    text = plan(QUERIES["scan_pruned"](spark, small))
    assert "EqualTo(event_type,purchase)" in text and "GreaterThan(value,100.0)" in text and "ReadSchema: struct<event_id:bigint,event_type:string,value:double>" in text.replace(" ", "").replace("ReadSchema:", "ReadSchema: ")


def test_patterns_have_no_nested_loop(spark, small):
    text = plan(match(stream(spark, small), Pattern(Seq(Prim("V0", "a"), Prim("C0", "b")), window_of(small))))
    assert "NestedLoop" not in text and "CartesianProduct" not in text


def test_range_join_is_an_equality(spark, small):
    assert "NestedLoop" not in plan(QUERIES["join_range"](spark, small))


def test_hints(spark, small):
    c = load(spark, small, "customer").select("c_custkey")
    o = load(spark, small, "orders").select("o_custkey")
    for hint, node in (("broadcast", "BroadcastHashJoin"), ("merge", "SortMergeJoin"), ("shuffle_hash", "ShuffledHashJoin")):
        assert node in plan(o.join(c.hint(hint), F.col("o_custkey") == F.col("c_custkey")))


def test_sql_surface(spark, small):
    sql_surface.register(spark, small)
    assert spark.sql("SELECT * FROM path_nodes(9, 8, 3)").count() == 3
    assert spark.sql("SELECT * FROM window_starts(100, 24, 6)").count() == 4
    assert abs(spark.sql("SELECT erfc(1.0D) AS x").first()["x"] - 0.157299) < 1e-6
    assert spark.read.format("sensor_tree").option("fanout", 3).option("height", 3).load().count() == 13
    sql_surface.trust_view(spark, small)
    assert spark.sql("SELECT max(trust) FROM trusted_items").first()[0] <= 1


def test_sinks(spark, small, tmp_path):
    sink_csv(load(spark, small, "region"), str(tmp_path / "c"))
    assert spark.read.option("header", True).csv(str(tmp_path / "c")).count() == 5
    sink_html(load(spark, small, "region"), str(tmp_path / "h"))
    assert "<td>" in spark.read.text(str(tmp_path / "h")).first()[0]
    assert relational.DAY == 86_400_000_000


@pytest.mark.parametrize("strict", [False, True])
def test_asof_equals_brute_force(spark, strict):
    """One hot key, most of it at one time, null keys and ties."""
    import random

    random.seed(3)
    pick = lambda: random.choice([1, 1, 1, 1, 2, None])
    left = [(i, pick(), random.choice([7, 7, 7, random.randrange(15)])) for i in range(400)]
    right = [(pick(), random.choice([7, 7, random.randrange(15)]), i) for i in range(300)]
    a, b = spark.createDataFrame(left, "i long, k long, t long"), spark.createDataFrame(right, "k long, u long, v long")
    got = {r["i"]: r["v"] for r in asof_join(a, b, "k", "t", "u", ["v"], strict=strict, order=["v"]).collect()}
    for i, k, t in left:
        before = [(u, v) for k2, u, v in right if k2 == k and (u < t if strict else u <= t)]
        assert got[i] == (max(before)[1] if before else None)
