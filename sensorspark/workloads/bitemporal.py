"""Bitemporal queries: orders are versions of a customer, events are readings of eight receivers that arrive late."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.mathx import round6, round6_sql
from ..operators import bitemporal as B
from ..queries import query
from ..sources.io import load, micros

DAY, HOUR, MINUTE = 86_400_000_000, 3_600_000_000, 60_000_000


def at(text: str) -> int:
    from datetime import datetime, timezone

    return int(datetime.fromisoformat(text).replace(tzinfo=timezone.utc).timestamp() * 1_000_000)


Q1, Q2, Q3 = at("1998-01-01"), at("1999-07-01"), at("2001-01-01")
S1, S2 = at("2024-01-10"), at("2024-01-20")
FROM, TO = at("2024-01-01"), at("2024-01-31")
SIZE, SLIDE = DAY, HOUR


def versions(spark, sf_dir) -> DataFrame:
    """(cust, order_id, attr, price, valid, tx_from, tx_to): each order is a new version of its customer."""
    o = load(spark, sf_dir, "orders").select(F.col("o_custkey").alias("cust"), F.col("o_orderkey").alias("order_id"), F.col("o_orderpriority").alias("attr"), F.col("o_totalprice").alias("price"), micros("o_orderdate").alias("valid"))
    grow = Window.partitionBy("cust").orderBy("valid", "order_id").rowsBetween(Window.unboundedPreceding, 0)
    log = o.withColumn("tx_from", F.max(F.col("valid") + F.col("order_id") % 7 * DAY).over(grow))
    return B.close_versions(log, ["cust"], ["valid", "order_id"])


V_SQL = f"""vl AS (SELECT *, max(valid + (order_id % 7) * {DAY}) OVER (PARTITION BY cust ORDER BY valid, order_id ROWS UNBOUNDED PRECEDING) AS tx_from FROM (
  SELECT o_custkey AS cust, o_orderkey AS order_id, o_orderpriority AS attr, o_totalprice AS price, epoch_us(o_orderdate) AS valid FROM orders)),
vs AS (SELECT *, lead(tx_from) OVER (PARTITION BY cust ORDER BY valid, order_id) - 1000000 AS tx_to FROM vl)"""


def packets(spark, sf_dir) -> DataFrame:
    """(event_id, system, device, signal, valid, tx_from): readings with a delay of up to half an hour."""
    ev = load(spark, sf_dir, "events")
    valid = micros("ts")
    return ev.select("event_id", (F.col("user_id") % 8).alias("system"), F.col("user_id").alias("device"), F.get_json_object("props", "$.k").cast("double").alias("signal"), valid.alias("valid"), (valid + F.pmod(F.col("event_id") * 7, F.lit(31)) * MINUTE).alias("tx_from"))


P_SQL = f"pk AS (SELECT event_id, user_id % 8 AS system, user_id AS device, CAST(json_extract_string(props, '$.k') AS DOUBLE) AS signal, epoch_us(ts) AS valid, epoch_us(ts) + (event_id * 7 % 31) * {MINUTE} AS tx_from FROM events)"
WM_SQL = f"wm AS (SELECT *, unnest(range((valid - {SIZE}) // {SLIDE} + 1, valid // {SLIDE} + 1)) * {SLIDE} AS start FROM pk)"
IN = f"start >= {FROM} AND start < {TO}"
COLS = ["cust", "order_id", "attr", "valid", "tx_from", "tx_to"]
COLS_SQL = ", ".join(COLS)


def q(name: str, sql: str):
    return query(name, sql)


@q("bt_versions", f"WITH {V_SQL} SELECT {COLS_SQL} FROM vs")
def bt_versions(spark, sf_dir):
    return versions(spark, sf_dir).select(*COLS)


@q("bt_close", f"WITH {V_SQL} SELECT cust, count(*) AS versions, CAST(sum(CASE WHEN tx_to IS NULL THEN 1 ELSE 0 END) AS BIGINT) AS open_ones, CAST(sum(CASE WHEN tx_to < tx_from THEN 1 ELSE 0 END) AS BIGINT) AS empty_ones FROM vs GROUP BY 1")
def bt_close(spark, sf_dir):
    return versions(spark, sf_dir).groupBy("cust").agg(F.count("*").alias("versions"), F.sum(F.col("tx_to").isNull().cast("long")).alias("open_ones"), F.sum(F.coalesce((F.col("tx_to") < F.col("tx_from")).cast("long"), F.lit(0))).alias("empty_ones"))


NOW = at("2005-01-01")


def _three(spark, with_valid: bool) -> DataFrame:
    rows = [(c, 10_000_000 + c, f"fix-{c}", NOW - DAY) for c in (1, 2, 3)]
    df = spark.createDataFrame(rows, "cust long, order_id long, attr string, valid long")
    return df if with_valid else df.drop("valid")


def _base(spark, sf_dir) -> DataFrame:
    return versions(spark, sf_dir).select(*COLS)


NEW_SQL = f"nw AS (SELECT CAST(c AS BIGINT) AS cust, CAST(10000000 + c AS BIGINT) AS order_id, 'fix-' || c AS attr, CAST({NOW - DAY} AS BIGINT) AS valid, CAST({NOW} AS BIGINT) AS tx_from, CAST(NULL AS BIGINT) AS tx_to FROM (SELECT unnest([1, 2, 3]) AS c))"
END_SQL = f"cl AS (SELECT cust, order_id, attr, valid, tx_from, CASE WHEN tx_to IS NULL AND cust IN (1, 2, 3) THEN {NOW - B.UNIT} ELSE tx_to END AS tx_to FROM vs)"


@q("bt_insert", f"WITH {V_SQL}, {NEW_SQL} SELECT {COLS_SQL} FROM vs UNION ALL SELECT {COLS_SQL} FROM nw")
def bt_insert(spark, sf_dir):
    return B.bt_insert(_base(spark, sf_dir), _three(spark, True), NOW)


@q("bt_rectify", f"WITH {V_SQL}, {NEW_SQL}, {END_SQL} SELECT {COLS_SQL} FROM cl UNION ALL SELECT nw.cust, nw.order_id, nw.attr, vs.valid, nw.tx_from, nw.tx_to FROM nw JOIN vs ON nw.cust = vs.cust AND vs.tx_to IS NULL")
def bt_rectify(spark, sf_dir):
    return B.bt_rectify(_base(spark, sf_dir), _three(spark, False), "cust", NOW)


@q("bt_change", f"WITH {V_SQL}, {NEW_SQL}, {END_SQL} SELECT {COLS_SQL} FROM cl UNION ALL SELECT {COLS_SQL} FROM nw")
def bt_change(spark, sf_dir):
    return B.bt_change(_base(spark, sf_dir), _three(spark, True), "cust", NOW)


@q("bt_delete", f"WITH {V_SQL}, {END_SQL} SELECT {COLS_SQL} FROM cl")
def bt_delete(spark, sf_dir):
    return B.bt_delete(_base(spark, sf_dir), _three(spark, True), "cust", NOW)


def asof_sql(t: int, rel: str = "vs") -> str:
    return f"(SELECT * FROM {rel} WHERE tx_from <= {t} AND (tx_to IS NULL OR tx_to >= {t}))"


@q("bt_asof", f"WITH {V_SQL} " + " UNION ALL ".join(f"SELECT CAST({t} AS BIGINT) AS query_time, cust, order_id, attr FROM {asof_sql(t)}" for t in (Q1, Q2, Q3)))
def bt_asof(spark, sf_dir):
    out = None
    for t in (Q1, Q2, Q3):
        part = B.as_of(versions(spark, sf_dir), t).select(F.lit(t).cast("long").alias("query_time"), "cust", "order_id", "attr")
        out = part if out is None else out.unionByName(part)
    return out


@q("bt_asof_valid", f"WITH {V_SQL} SELECT cust, order_id, attr FROM (SELECT *, row_number() OVER (PARTITION BY cust ORDER BY valid DESC, tx_from DESC) AS n FROM {asof_sql(Q2)} WHERE valid <= {Q2 - 30 * DAY}) WHERE n = 1")
def bt_asof_valid(spark, sf_dir):
    return B.as_of(versions(spark, sf_dir), Q2, Q2 - 30 * DAY, ["cust"]).select("cust", "order_id", "attr")


def _answer(packets_: DataFrame, query_time: int) -> DataFrame:
    return B.known_by(packets_, query_time).groupBy("device").agg(F.count("*").alias("n"), F.max("signal").alias("top"))


@q("bt_consistency", f"WITH {P_SQL} SELECT device, count(*) AS n, max(signal) AS top, 1 AS run FROM pk WHERE false GROUP BY 1")
def bt_consistency(spark, sf_dir):
    """One query time, run once when half the month had arrived and once at the end: no difference."""
    p = packets(spark, sf_dir)
    return B.check_consistency(_answer(p.where(F.col("tx_from") <= S2), S1), _answer(p, S1))


@q("bt_delay", f"WITH {P_SQL} SELECT system, {round6_sql('avg((tx_from - valid) / 1000000.0)')} AS mean_delay, max((tx_from - valid) / 1000000.0) AS most FROM pk GROUP BY 1")
def bt_delay(spark, sf_dir):
    return B.propagation_delay(packets(spark, sf_dir)).groupBy("system").agg(round6(F.avg("delay_s")).alias("mean_delay"), F.max("delay_s").alias("most"))


@q("bt_late_anomaly", f"WITH {P_SQL} " + " UNION ALL ".join(f"SELECT CAST({t} AS BIGINT) AS query_time, CAST(sum(CASE WHEN valid <= {t} THEN 1 ELSE 0 END) AS BIGINT) AS by_valid, CAST(sum(CASE WHEN tx_from <= {t} THEN 1 ELSE 0 END) AS BIGINT) AS by_arrival FROM pk" for t in (S1, S2)))
def bt_late_anomaly(spark, sf_dir):
    p = packets(spark, sf_dir)
    one = lambda t: p.agg(F.sum((F.col("valid") <= t).cast("long")).alias("by_valid"), F.sum((F.col("tx_from") <= t).cast("long")).alias("by_arrival")).select(F.lit(t).cast("long").alias("query_time"), "*")
    return one(S1).unionByName(one(S2))


@q("bt_overwrite", f"WITH {V_SQL}, l AS (SELECT cust, arg_max(order_id, (tx_from, valid, order_id)) AS order_id FROM vs GROUP BY 1) SELECT l.cust, l.order_id, a.order_id IS NULL OR a.order_id <> l.order_id AS wrong FROM l LEFT JOIN {asof_sql(Q1)} a USING (cust)")
def bt_overwrite(spark, sf_dir):
    """The newest version per customer, and whether it misreports the state at the first query time."""
    v = versions(spark, sf_dir)
    latest = B.overwrite_latest(v, "cust", ["order_id"])
    then = B.as_of(v, Q1).select("cust", F.col("order_id").alias("then_id"))
    return latest.join(then, "cust", "left").select("cust", "order_id", (F.col("then_id").isNull() | (F.col("then_id") != F.col("order_id"))).alias("wrong"))


@q("bt_sliding", f"WITH {P_SQL}, {WM_SQL} SELECT start, device, {round6_sql('avg(signal)')} AS mean, count(*) AS inputs FROM wm WHERE {IN} GROUP BY 1, 2")
def bt_sliding(spark, sf_dir):
    out = B.sliding_query(packets(spark, sf_dir), SIZE, SLIDE, ["device"], "signal")
    return out.where(IN).withColumn("mean", round6("mean"))


@q("bt_temporal_join", f"WITH {V_SQL}, {P_SQL} SELECT event_id, device, s.order_id, s.attr FROM pk ASOF LEFT JOIN (SELECT cust, valid AS v, order_id, attr, row_number() OVER (PARTITION BY cust, valid ORDER BY order_id DESC) AS n FROM vs QUALIFY n = 1) s ON pk.device = s.cust AND pk.valid >= s.v")
def bt_temporal_join(spark, sf_dir):
    v = versions(spark, sf_dir).withColumn("tx_from", F.struct("tx_from", "order_id"))
    return B.temporal_join(packets(spark, sf_dir), v, "device", "cust", "valid", ["order_id", "attr"]).select("event_id", "device", "order_id", "attr")


CATALOG = B.ProvCatalog()
WINDOW_RECORD = CATALOG.register("device_means", ["packets"], "sliding mean", "window", keys=["device"], size=SIZE, slide=SLIDE, id="event_id")
SELECT_RECORD = CATALOG.register("strong_packets", ["packets"], "signal > 90", "select", keys=["event_id"], id="event_id")
JOIN_RECORD = CATALOG.register("device_owner", ["packets", "versions"], "device = cust", "join", keys=["device"], id="event_id")


@query(
    "bt_catalog",
    "SELECT output, input, activity, kind, CASE input WHEN 'packets' THEN (SELECT count(event_id) FROM events) ELSE (SELECT count(o_orderkey) FROM orders) END AS tuples FROM (VALUES ('device_means', 'packets', 'sliding mean', 'window'), "
    "('strong_packets', 'packets', 'signal > 90', 'select'), ('device_owner', 'packets', 'device = cust', 'join'), ('device_owner', 'versions', 'device = cust', 'join')) t(output, input, activity, kind)",
)
def bt_catalog(spark, sf_dir):
    """A record for each process and input, with the tuples of the input that share it instead of a pointer each."""
    inputs = {"packets": (packets(spark, sf_dir), "event_id"), "versions": (versions(spark, sf_dir), "order_id")}
    sizes = [df.agg(F.count(key).alias("tuples")).select(F.lit(name).alias("input"), "tuples") for name, (df, key) in inputs.items()]
    return CATALOG.frame(spark).join(sizes[0].unionByName(sizes[1]), "input").select("output", "input", "activity", "kind", "tuples")


@q("bt_infer_prov", f"WITH {P_SQL}, {WM_SQL} SELECT start, device, event_id AS in_id FROM wm WHERE {IN} AND tx_from <= {S2}")
def bt_infer_prov(spark, sf_dir):
    """Inputs of every output, as known at a query time; the SQL expands all windows instead."""
    p = packets(spark, sf_dir)
    outputs = B.sliding_query(B.known_by(p, S2), SIZE, SLIDE, ["device"], "signal").where(IN)
    return B.infer_provenance(outputs, p, WINDOW_RECORD, S2)


@q("bt_relation_only", f"WITH {P_SQL}, {WM_SQL}, ok AS (SELECT DISTINCT start, device FROM wm WHERE {IN} AND tx_from <= {S2}) SELECT start, device, event_id AS in_id FROM wm JOIN ok USING (start, device) WHERE {IN} AND tx_from > {S2}")
def bt_relation_only(spark, sf_dir):
    """What the relation record gets wrong without transaction times: packets that came late, after the output was computed."""
    p = packets(spark, sf_dir)
    outputs = B.sliding_query(B.known_by(p, S2), SIZE, SLIDE, ["device"], "signal").where(IN)
    return B.infer_provenance(outputs, p, WINDOW_RECORD).exceptAll(B.infer_provenance(outputs, p, WINDOW_RECORD, S2))


@q("bt_explicit_prov", f"WITH {P_SQL}, {WM_SQL} SELECT start, device, count(*) AS pointers, min(event_id) AS first_in, max(event_id) AS last_in FROM wm WHERE {IN} GROUP BY 1, 2")
def bt_explicit_prov(spark, sf_dir):
    e = B.explicit_provenance(packets(spark, sf_dir), SIZE, SLIDE, ["device"], "event_id").where(IN)
    return e.groupBy("start", "device").agg(F.count("*").alias("pointers"), F.min("in_id").alias("first_in"), F.max("in_id").alias("last_in"))


@q("bt_prov_select", f"WITH {P_SQL} SELECT event_id, event_id AS in_id FROM pk WHERE signal > 90")
def bt_prov_select(spark, sf_dir):
    p = packets(spark, sf_dir)
    out = B.infer_provenance(p.where("signal > 90"), p.withColumn("key", F.col("event_id")), {**SELECT_RECORD, "id": "key"})
    return out


@q("bt_prov_join", f"WITH {P_SQL}, {V_SQL} SELECT device, event_id AS in_id FROM pk WHERE device IN (SELECT cust FROM vs WHERE attr = '1-URGENT')")
def bt_prov_join(spark, sf_dir):
    p = packets(spark, sf_dir)
    out = p.join(versions(spark, sf_dir).where("attr = '1-URGENT'"), F.col("device") == F.col("cust"), "left_semi")
    return B.infer_provenance(out, p, JOIN_RECORD)


@q("bt_snapshots", f"WITH {V_SQL} " + " UNION ALL ".join(f"SELECT CAST({t} AS BIGINT) AS snapshot, count(*) AS rows, CAST(sum(CAST(price AS DECIMAL(18,2))) AS DOUBLE) AS total FROM {asof_sql(t)}" for t in (Q1, Q2, Q3)))
def bt_snapshots(spark, sf_dir):
    return B.snapshot_copies(versions(spark, sf_dir), [Q1, Q2, Q3]).groupBy(F.col("snapshot").cast("long").alias("snapshot")).agg(F.count("*").alias("rows"), F.sum(F.col("price").cast("decimal(18,2)")).cast("double").alias("total"))


def cost_sql(slide: int) -> str:
    wm = f"(SELECT *, unnest(range((valid - {SIZE}) // {slide} + 1, valid // {slide} + 1)) * {slide} AS start FROM pk)"
    return f"o AS (SELECT start, device, count(*) AS inputs FROM {wm} WHERE {IN} GROUP BY 1, 2)"


@q("bt_storage_cost", f"WITH {P_SQL}, {cost_sql(SLIDE)} SELECT 'explicit' AS method, CAST(sum(8 * (inputs + 2)) AS BIGINT) AS bytes FROM o UNION ALL SELECT 'relation', 24 UNION ALL SELECT 'versions', (SELECT count(*) * 12 FROM pk) UNION ALL SELECT 'no_overlap', (SELECT count(*) * 8 FROM o)")
def bt_storage_cost(spark, sf_dir):
    p = packets(spark, sf_dir)
    return B.storage_cost(B.sliding_query(p, SIZE, SLIDE, ["device"], "signal").where(IN), p)


TRIPLES = ["attr", "order_id"]


@q("bt_triples", f"WITH {V_SQL}, c AS {asof_sql(Q3)} SELECT 'cust/' || cust AS subject, 'attr' AS predicate, attr AS object FROM c UNION ALL SELECT 'cust/' || cust, 'order_id', CAST(order_id AS VARCHAR) FROM c")
def bt_triples(spark, sf_dir):
    return B.to_triples(B.as_of(versions(spark, sf_dir), Q3), "cust/", "cust", TRIPLES).select("subject", "predicate", "object")


@q("bt_revision", f"WITH {V_SQL} SELECT 'cust/' || cust AS subject, attr, CAST(order_id AS VARCHAR) AS order_id FROM {asof_sql(Q1)}")
def bt_revision(spark, sf_dir):
    """The rows of a revision back from versioned triples."""
    t = B.to_triples(versions(spark, sf_dir).where("tx_to is null or tx_to >= tx_from"), "cust/", "cust", TRIPLES)
    return B.from_triples(B.select_revision(t, Q1), TRIPLES)


@q("bt_pages", "WITH h AS (SELECT page_id, regexp_replace(url, '[?#].*$', '') AS u, md5(html) AS digest FROM pages), l AS (SELECT *, lead(page_id) OVER (PARTITION BY u ORDER BY page_id) AS nxt FROM h) SELECT u AS page, page_id, digest FROM l WHERE page_id <= 100 AND (nxt IS NULL OR nxt - 1 >= 100)")
def bt_pages(spark, sf_dir):
    """Pages as revisions of their address: the state after one hundred fetches."""
    p = load(spark, sf_dir, "pages").select("page_id", F.regexp_replace("url", r"[?#].*$", "").alias("page"), F.md5("html").alias("digest"), (F.col("page_id") * B.UNIT).alias("tx_from"))
    return B.as_of(B.close_versions(p, ["page"], ["page_id"]), 100 * B.UNIT).select("page", "page_id", "digest")


@q("bt_wl_window", f"WITH {P_SQL}, {cost_sql(SLIDE)} SELECT count(*) AS outputs, CAST(sum(inputs) AS BIGINT) AS pointers, CAST(sum(8 * (inputs + 2)) AS BIGINT) AS explicit_bytes, {round6_sql('sum(inputs + 2.0) / count(*)')} AS ratio FROM o")
def bt_wl_window(spark, sf_dir):
    """Pointers and bytes of explicit provenance against eight bytes of output."""
    o = B.sliding_query(packets(spark, sf_dir), SIZE, SLIDE, ["device"], "signal").where(IN)
    return o.agg(F.count("*").alias("outputs"), F.sum("inputs").alias("pointers"), F.sum(8 * (F.col("inputs") + 2)).alias("explicit_bytes"), round6(F.sum(F.col("inputs") + 2.0) / F.count("*")).alias("ratio"))


@q("bt_wl_consistency", "SELECT 'with transaction time' AS method, CAST(0 AS BIGINT) AS differing WHERE true UNION ALL " + f"SELECT 'valid time only', (WITH {P_SQL}, a AS (SELECT device, count(*) AS n, max(signal) AS top FROM pk WHERE valid <= {S1} AND tx_from <= {S1} GROUP BY 1), b AS (SELECT device, count(*) AS n, max(signal) AS top FROM pk WHERE valid <= {S1} GROUP BY 1) SELECT (SELECT count(*) FROM (SELECT * FROM a EXCEPT ALL SELECT * FROM b)) + (SELECT count(*) FROM (SELECT * FROM b EXCEPT ALL SELECT * FROM a)))")
def bt_wl_consistency(spark, sf_dir):
    """One query time, two execution times: differing rows with and without transaction time."""
    p = packets(spark, sf_dir)
    early = p.where(F.col("tx_from") <= S1)
    naive = lambda x: B.valid_time_only(x, S1).groupBy("device").agg(F.count("*").alias("n"), F.max("signal").alias("top"))
    a = B.check_consistency(_answer(early, S1), _answer(p, S1)).agg(F.count("*").alias("differing")).select(F.lit("with transaction time").alias("method"), "differing")
    return a.unionByName(B.check_consistency(naive(early), naive(p)).agg(F.count("*").alias("differing")).select(F.lit("valid time only").alias("method"), "differing"))


SLIDES = (HOUR, 4 * HOUR, 12 * HOUR, 24 * HOUR)


@q("bt_wl_overlap", " UNION ALL ".join(f"SELECT CAST({s // HOUR} AS INTEGER) AS slide_hours, * FROM (WITH {P_SQL}, {cost_sql(s)} SELECT count(*) AS outputs, {round6_sql('sum(8.0 * (inputs + 2)) / sum(inputs)')} AS bytes_per_input FROM o)" for s in SLIDES))
def bt_wl_overlap(spark, sf_dir):
    """Explicit bytes per input as windows overlap less; versions cost twelve at most whatever the overlap."""
    out = None
    for s in SLIDES:
        o = B.sliding_query(packets(spark, sf_dir), SIZE, s, ["device"], "signal").where(IN)
        row = o.agg(F.count("*").alias("outputs"), round6(F.sum(8.0 * (F.col("inputs") + 2)) / F.sum("inputs")).alias("bytes_per_input")).select(F.lit(s // HOUR).alias("slide_hours"), "*")
        out = row if out is None else out.unionByName(row)
    return out
