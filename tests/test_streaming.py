"""Streams over files give what the batch operators give."""

import pytest
from pyspark.sql import functions as F

from sensorspark.operators import impute as I
from sensorspark.operators import outlier as O
from sensorspark.operators.bitemporal import as_of
from sensorspark.plans.patterns import And, Not, Or, Pattern, Prim, Seq, match
from sensorspark.plans.patterns.ast import variables
from sensorspark.plans.patterns.memory import Matcher
from sensorspark.sources.io import read_stream
from sensorspark.streaming import stateful, windows
from sensorspark.workloads import trust as WT
from sensorspark.workloads.bitemporal import packets
from sensorspark.workloads.impute import virtual
from sensorspark.workloads.outlier import sliding_angles
from sensorspark.workloads.patterns import stream, window_of

A, B, C = Prim("V0", "a"), Prim("C0", "b"), Prim("S0", "c")


def files(df, folder, order, n=3):
    """Write ``df`` as n files in order, so that each is one micro-batch."""
    lo, hi = df.agg(F.min(order), F.max(order)).first()
    for i in range(n):
        a, b = lo + (hi - lo) * i // n, lo + (hi - lo) * (i + 1) // n
        part = df.where((F.col(order) >= a) & ((F.col(order) < b) | (F.lit(i == n - 1))))
        part.coalesce(1).write.mode("append").parquet(str(folder))
    return df.schema.simpleString().removeprefix("struct<").removesuffix(">").replace(":", " ")


def opened(spark, df, folder, order):
    files(df, folder, order)
    return spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(str(folder))


@pytest.mark.parametrize("expr", [Seq(A, B, C), Seq(A, Not(B), C), Seq(A, Seq(B, Not(C)), Prim("P0", "d")), And(A, B), Or(Seq(A, B), Seq(C, Prim("P0", "d"))), Seq(A, Not(Seq(B, C)), Prim("P0", "d")), Seq(Not(C), A, B), Seq(A, B, Not(C))])
def test_memory_matcher_equals_joins(spark, small, expr):
    ev = stream(spark, small)
    w = window_of(small) // 2
    rows = sorted((r.asDict() for r in ev.collect()), key=lambda r: r["ts"])
    names = variables(expr)
    got = sorted(str([f.bind[v]["event_id"] if v in f.bind else None for v in names]) for f in Matcher(Pattern(expr, w)).all(rows))
    ref = sorted(str([r[f"{v}_event_id"] for v in names]) for r in match(ev, Pattern(expr, w)).collect())
    assert got == ref and got


def test_cache_gives_the_same_with_less_work():
    """The published interval example: window 30, triggers at 26, 30 and 34."""
    inner, d = Seq(Prim("B", "b"), Prim("C", "c")), Prim("D", "d")
    p = Pattern(Seq(Prim("A", "a"), inner, d), 30)
    events = [{"event_id": i, "ts": t, "type": k, "user_id": 1, "k": 0} for i, (k, t) in enumerate([("A", 1), ("B", 3), ("C", 5), ("A", 6), ("B", 8), ("C", 20), ("D", 26), ("D", 30), ("B", 31), ("C", 33), ("D", 34)])]
    cached, plain, work = Matcher(p, True), Matcher(p), 0
    for now in (26, 30, 34):
        buf = [e for e in events if now - 30 <= e["ts"] <= now]
        key = lambda fs: sorted(str(sorted((v, e["event_id"]) for v, e in f.bind.items())) for f in fs)
        assert key(cached.all(buf)) == key(plain.all(buf))
        work += len(plain.compute(inner, buf))
    assert cached.computed < work


def settled(df, w):
    """``df`` and one event of another key far behind all windows, so that the watermark settles everything."""
    end = df.agg(F.max("ts")).first()[0]
    return df.unionByName(df.sparkSession.createDataFrame([(-1, end + 5 * w, "none", -1, 0)], df.schema))


@pytest.mark.parametrize("expr", [Seq(A, B), Seq(A, Not(C), B), Seq(A, B, Not(C)), Seq(Not(C), A, B), And(A, B)])
def test_match_stream(spark, small, tmp_path, expr):
    ev = stream(spark, small)
    w = 3 * window_of(small)
    s = opened(spark, settled(ev, w), tmp_path / "in", "ts")
    name = f"matched{abs(hash(str(expr)))}"
    got = windows.run_now(stateful.match_stream(s, Pattern(expr, w), "user_id"), name, str(tmp_path / "ck"))
    ref = match(ev, Pattern(expr, w, "user_id"))
    names = [f"{v}_event_id" for v in variables(expr)]
    assert sorted(map(str, (r["ids"] for r in got.collect()))) == sorted(str([r[n] for n in names]) for r in ref.collect())


@pytest.mark.parametrize("expr, want", [(Seq(A, B), [[1, 2], [1, 3], [1, 4]]), (Seq(A, B, Not(C)), [[1, 2], [1, 3], [1, 4]]), (Seq(A, Not(C), B), [[1, 2], [1, 3], [1, 4]])])
def test_match_stream_on_ties_and_silent_keys(spark, tmp_path, expr, want):
    """Equal times within a batch and across batches give each match once; a key that falls silent is settled by the watermark."""
    rows = [(1, 1_000_000, "V0", 7, 0), (2, 2_000_000, "C0", 7, 0), (3, 2_000_000, "C0", 7, 0)], [(4, 2_000_000, "C0", 7, 0), (5, 2_000_000, "S0", 8, 0)], [(9, 90_000_000, "none", 9, 0)], [(10, 99_000_000, "none", 9, 0)]
    for k, part in enumerate(rows):
        spark.createDataFrame(part, "event_id long, ts long, type string, user_id long, k long").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    s = spark.readStream.schema("event_id long, ts long, type string, user_id long, k long").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    got = windows.run_now(stateful.match_stream(s, Pattern(expr, 5_000_000), "user_id"), f"tied{abs(hash(str(expr)))}", str(tmp_path / "ck"))
    assert sorted(r["ids"] for r in got.collect()) == want


def test_suppress_stream(spark, small, tmp_path):
    a = sliding_angles(spark, small).select("mote", "epoch", "angle")
    s = opened(spark, a, tmp_path / "in", "epoch")
    got = windows.run_now(stateful.suppress_stream(s, 0.05), "suppressed", str(tmp_path / "ck"))
    ref = O.suppress(a, 0.05)
    assert got.select("mote", "epoch", "sent").exceptAll(ref.select("mote", "epoch", "sent")).count() == 0 and got.count() == ref.count()


def test_trust_stream_runs_per_item(spark, small, tmp_path):
    its = WT.items(spark, small).where("event_key <= 20").withColumn("ts", F.col("rn"))
    s = opened(spark, its.select("event_key", "item_id", "ts", "value", "leaf"), tmp_path / "in", "ts")
    got = windows.run_now(stateful.trust_stream(s), "trusted", str(tmp_path / "ck"))
    assert got.count() == its.count()
    assert got.where("not (next between 0 and 1)").count() == 0
    first = got.join(its.where("rn = 1").select("item_id"), "item_id").collect()
    assert first and all(r["next"] == 1.0 for r in first)


def test_sliding_stream(spark, small, tmp_path):
    p = packets(spark, small).withColumn("valid", F.timestamp_micros("valid"))
    files(packets(spark, small), tmp_path / "in", "valid")
    raw = spark.readStream.schema(packets(spark, small).schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    out = windows.sliding_stream(raw.withColumn("valid", F.timestamp_micros("valid")), "24 hours", "6 hours", ["device"], "signal", "1 hour")
    got = windows.run_now(out, "slid", str(tmp_path / "ck"))
    w = F.window("valid", "24 hours", "6 hours")
    ref = p.groupBy(w, "device").agg(F.count("*").alias("inputs")).select(F.unix_micros("window.start").alias("start"), "device", "inputs")
    assert got.select("start", "device", "inputs").exceptAll(ref).count() == 0 and got.count() > 0.8 * ref.count()


def test_batches_side_table_upserts_and_moments(spark, small, tmp_path):
    p = packets(spark, small)
    s = opened(spark, p, tmp_path / "in", "tx_from")
    windows.run_batches(s, windows.split_late(str(tmp_path / "split"), 900), str(tmp_path / "ck1"))
    late = spark.read.parquet(str(tmp_path / "split/late")).count()
    assert late == p.where("tx_from - valid > 900000000").count() and late + spark.read.parquet(str(tmp_path / "split/main")).count() == p.count()
    s = spark.readStream.schema(p.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    windows.run_batches(s, windows.upsert_writer(str(tmp_path / "up"), "device"), str(tmp_path / "ck2"))
    v = windows.read_upserts(spark, str(tmp_path / "up"), "device")
    end = p.agg(F.max("tx_from")).first()[0]
    assert as_of(v, end).count() == p.select("device").distinct().count()
    cells = virtual(spark, small)
    s = opened(spark, cells, tmp_path / "cells", "round")
    windows.run_batches(s, windows.moments_writer(str(tmp_path / "mo"), 10.0), str(tmp_path / "ck3"))
    a, b = windows.read_moments(spark, str(tmp_path / "mo")), I.node_moments(cells, 10.0)
    keys = ["cluster", "q", "r", "vc", "n"]
    assert a.select(*keys).exceptAll(b.select(*keys)).count() == 0 and a.count() == b.count()


def test_joins_and_duplicates(spark, small, tmp_path):
    ev = stream(spark, small).select(F.col("event_id").alias("id"), F.timestamp_micros("ts").alias("at"), "user_id", "type", "ts")
    s = opened(spark, ev.union(ev.where("id % 10 = 0")), tmp_path / "in", "ts")
    got = windows.run_now(windows.dedup_stream(s, ["id"], "at", "1 hour").select("id"), "deduped", str(tmp_path / "ck1"))
    assert got.count() == ev.count()
    again = lambda: spark.readStream.schema(ev.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    j = windows.interval_stream(again().where("type = 'V0'"), again().where("type = 'P0'"), "user_id", "2 DAYS", "1 hour")
    got = windows.run_now(j, "joined", str(tmp_path / "ck2")).distinct()
    v, b = ev.where("type = 'V0'"), ev.where("type = 'P0'")
    ref = v.alias("v").join(b.alias("b"), F.expr("v.user_id = b.user_id and b.at >= v.at and b.at <= v.at + interval 2 days")).select("v.id", "b.id")
    assert got.count() == ref.count()
    e = windows.enrich_stream(again(), spark.range(5).select(F.col("id").alias("user_id"), F.lit(1).alias("known")), "user_id")
    assert windows.run_now(e.select("id", "known"), "enriched", str(tmp_path / "ck3")).count() == ev.union(ev.where("id % 10 = 0")).count()


def test_read_stream(spark, small, tmp_path):
    packets(spark, small).coalesce(1).write.parquet(str(tmp_path / "p"))
    s = read_stream(spark, str(tmp_path / "p"), "event_id long, device long")
    assert windows.run_now(s, "plainread", str(tmp_path / "ck")).count() == packets(spark, small).count()
