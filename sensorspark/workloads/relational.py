"""Scans, joins, aggregates, windows, set operations and functions on the given tables."""

from __future__ import annotations


from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.mathx import erfc_col, erfc_sql, round6, round6_sql
from ..operators.joins import asof_join, band_pairs, range_join
from ..queries import query
from ..sources.io import load, micros

r6 = round6_sql
DAY = 86_400_000_000


def t(spark, sf_dir, name: str) -> DataFrame:
    return load(spark, sf_dir, name)


def reg(name: str, sql: str | None = None):
    """Register a function of (table loader) under a name."""

    def keep(f):
        query(name, sql)(lambda spark, sf_dir: f(lambda n: t(spark, sf_dir, n)))
        return f

    return keep


# --- scans and projections -----------------------------------------------------------------------------


@reg("scan_events", "SELECT event_id, user_id, event_type, value FROM events")
def scan_events(T):
    return T("events").select("event_id", "user_id", "event_type", "value")


@reg("scan_pruned", "SELECT event_id, value FROM events WHERE event_type = 'purchase' AND value > 100")
def scan_pruned(T):
    """Both conditions and the two columns reach the Parquet scan."""
    return T("events").where("event_type = 'purchase' and value > 100").select("event_id", "value")


@reg("proj_filter", f"SELECT l_orderkey, l_partkey, {r6('l_extendedprice * (1 - l_discount)')} AS net FROM lineitem WHERE l_partkey BETWEEN 10 AND 200 AND l_returnflag IN ('A', 'R') AND l_linestatus LIKE 'O%'")
def proj_filter(T):
    li = T("lineitem").where(F.col("l_partkey").between(10, 200) & F.col("l_returnflag").isin("A", "R") & F.col("l_linestatus").like("O%"))
    return li.select("l_orderkey", "l_partkey", round6(F.col("l_extendedprice") * (1 - F.col("l_discount"))).alias("net"))


@reg("case_when", "SELECT CASE WHEN p_retailprice < 1000 THEN 'low' WHEN p_retailprice < 1500 THEN 'mid' ELSE 'high' END AS band, count(*) AS n FROM part GROUP BY 1")
def case_when(T):
    band = F.when(F.col("p_retailprice") < 1000, "low").when(F.col("p_retailprice") < 1500, "mid").otherwise("high")
    return T("part").groupBy(band.alias("band")).agg(F.count("*").alias("n"))


@reg("null_logic", "SELECT count(*) AS n, count(x) AS present, CAST(coalesce(sum(x), 0) AS BIGINT) AS total, CAST(sum(CASE WHEN x IS NULL OR x > 50 THEN 1 ELSE 0 END) AS BIGINT) AS null_or_big FROM (SELECT nullif(user_id % 100, 7) AS x FROM events)")
def null_logic(T):
    x = T("events").select(F.nullif(F.col("user_id") % 100, F.lit(7)).alias("x"))
    return x.agg(F.count("*").alias("n"), F.count("x").alias("present"), F.coalesce(F.sum("x"), F.lit(0)).alias("total"), F.sum((F.col("x").isNull() | (F.col("x") > 50)).cast("long")).alias("null_or_big"))


# --- joins --------------------------------------------------------------------------------------------------


@reg("join_inner", f"SELECT r_name, n_name, count(*) AS n, {r6('avg(l_quantity)')} AS q FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1, 2")
def join_inner(T):
    li = T("lineitem").groupBy("l_suppkey").agg(F.count("*").alias("c"), F.sum("l_quantity").alias("s"))
    j = li.join(T("supplier"), F.col("l_suppkey") == F.col("s_suppkey")).join(T("nation"), F.col("s_nationkey") == F.col("n_nationkey")).join(T("region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return j.groupBy("r_name", "n_name").agg(F.sum("c").alias("n"), round6(F.sum("s") / F.sum("c")).alias("q"))


def _orders_of(T) -> DataFrame:
    return T("orders").where("o_orderkey % 3 = 0").groupBy("o_custkey").agg(F.count("*").alias("n"))


HALF = "(SELECT o_custkey, count(*) AS n FROM orders WHERE o_orderkey % 3 = 0 GROUP BY 1)"
EVEN = "(SELECT * FROM customer WHERE c_custkey % 2 = 0)"
for _name, _how, _sql in (
    ("join_left", "left", f"SELECT c_custkey, n FROM {EVEN} LEFT JOIN {HALF} ON c_custkey = o_custkey"),
    ("join_right", "right", f"SELECT c_custkey, o_custkey, n FROM {EVEN} RIGHT JOIN {HALF} ON c_custkey = o_custkey"),
    ("join_full", "full_outer", f"SELECT c_custkey, o_custkey, n FROM {EVEN} FULL JOIN {HALF} ON c_custkey = o_custkey"),
):

    def _join(T, how=_how, narrow=_name == "join_left"):
        j = T("customer").where("c_custkey % 2 = 0").join(_orders_of(T), F.col("c_custkey") == F.col("o_custkey"), how)
        return j.select("c_custkey", "n") if narrow else j.select("c_custkey", "o_custkey", "n")

    reg(_name, _sql)(_join)


@reg("join_hints", "SELECT unnest(['broadcast', 'merge', 'shuffle_hash']) AS hint, (SELECT count(*) FROM orders JOIN customer ON o_custkey = c_custkey WHERE c_mktsegment = 'BUILDING') AS n")
def join_hints(T):
    """One join under three forced strategies; customers are a dimension table."""
    out = None
    for hint in ("broadcast", "merge", "shuffle_hash"):
        c = T("customer").where("c_mktsegment = 'BUILDING'").select("c_custkey").hint(hint)
        n = T("orders").select("o_custkey").join(c, F.col("o_custkey") == F.col("c_custkey")).agg(F.count("*").alias("n")).select(F.lit(hint).alias("hint"), "n")
        out = n if out is None else out.unionByName(n)
    return out


@reg("join_semi", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderpriority = '1-URGENT')")
def join_semi(T):
    return T("customer").join(T("orders").where("o_orderpriority = '1-URGENT'"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey")


@reg("join_anti", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderpriority = '1-URGENT')")
def join_anti(T):
    return T("customer").join(T("orders").where("o_orderpriority = '1-URGENT'"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


VIEWS = "(SELECT event_id AS v, epoch_us(ts) AS lo, user_id FROM events WHERE event_type = 'view')"
BUYS = "(SELECT event_id AS b, epoch_us(ts) AS at, user_id FROM events WHERE event_type = 'purchase')"


def _views_buys(T):
    ev = T("events").select("event_id", micros("ts").alias("at"), "user_id", "event_type")
    v = ev.where("event_type = 'view'").select(F.col("event_id").alias("v"), F.col("at").alias("lo"), "user_id")
    b = ev.where("event_type = 'purchase'").select(F.col("event_id").alias("b"), "at", "user_id")
    return v, b


@reg("join_range", f"SELECT v, b FROM {VIEWS} x JOIN {BUYS} y ON y.at BETWEEN x.lo AND x.lo + 3600000000")
def join_range(T):
    """Purchases of anyone within an hour after a view: time bins of an hour."""
    v, b = _views_buys(T)
    return range_join(v.withColumn("hi", F.col("lo") + 3_600_000_000), b.drop("user_id"), "lo", "hi", "at", 3_600_000_000).select("v", "b")


@reg("join_interval", f"SELECT v, b FROM {VIEWS} x JOIN {BUYS} y ON x.user_id = y.user_id AND y.at BETWEEN x.lo AND x.lo + {DAY}")
def join_interval(T):
    v, b = _views_buys(T)
    return range_join(v.withColumn("hi", F.col("lo") + DAY), b, "lo", "hi", "at", DAY, ["user_id"]).select("v", "b")


@reg("join_band", "SELECT least(a.s_suppkey, b.s_suppkey) AS a, greatest(a.s_suppkey, b.s_suppkey) AS b FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_suppkey < b.s_suppkey AND abs(a.s_acctbal - b.s_acctbal) <= 1000")
def join_band(T):
    pairs = band_pairs(T("supplier").select("s_suppkey", "s_nationkey", "s_acctbal"), ["s_nationkey"], "s_suppkey", "s_acctbal", 1000.0)
    return pairs.select(F.least("a_s_suppkey", "b_s_suppkey").alias("a"), F.greatest("a_s_suppkey", "b_s_suppkey").alias("b"))


@reg("join_asof", "SELECT event_id, o_orderkey FROM events e ASOF LEFT JOIN (SELECT o_custkey, o_orderdate, max(o_orderkey) AS o_orderkey FROM orders GROUP BY 1, 2) o ON e.user_id = o.o_custkey AND e.ts >= o.o_orderdate")
def join_asof(T):
    ev = T("events").select("event_id", F.col("user_id").alias("k"), micros("ts").alias("at"))
    o = T("orders").select(F.col("o_custkey").alias("k"), micros("o_orderdate").alias("od"), "o_orderkey")
    return asof_join(ev, o, "k", "at", "od", ["o_orderkey"], order=["o_orderkey"]).select("event_id", "o_orderkey")


@reg("join_cross", "SELECT a.r_name AS a, b.r_name AS b FROM region a CROSS JOIN region b WHERE a.r_regionkey < b.r_regionkey")
def join_cross(T):
    """Five regions on either side."""
    a, b = (T("region").select(F.col("r_name").alias(n), F.col("r_regionkey").alias(f"k{n}")) for n in "ab")
    return a.crossJoin(F.broadcast(b)).where("ka < kb").select("a", "b")


@reg("join_self", "SELECT n_regionkey, count(*) AS pairs FROM (SELECT a.n_regionkey FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey) GROUP BY 1")
def join_self(T):
    from ..operators.joins import pairs_within

    return pairs_within(T("nation").select("n_nationkey", "n_regionkey"), ["n_regionkey"], "n_nationkey").groupBy(F.col("a_n_regionkey").alias("n_regionkey")).agg(F.count("*").alias("pairs"))


@reg("join_lateral", "SELECT n_nationkey, x.s_suppkey FROM nation, LATERAL (SELECT s_suppkey FROM supplier WHERE s_nationkey = n_nationkey ORDER BY s_acctbal DESC, s_suppkey LIMIT 1) x")
def join_lateral(T):
    n, s = T("nation"), T("supplier")
    best = s.where(F.col("s_nationkey") == F.col("n_nationkey").outer()).orderBy(F.col("s_acctbal").desc(), "s_suppkey").limit(1).select("s_suppkey")
    return n.lateralJoin(best).select("n_nationkey", "s_suppkey")


@query("sub_exists", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 400000) AND c_acctbal > (SELECT avg(c_acctbal) FROM customer)")
def sub_exists(spark, sf_dir):
    c, o = t(spark, sf_dir, "customer"), t(spark, sf_dir, "orders")
    return spark.sql("SELECT c_custkey FROM {c} WHERE EXISTS (SELECT 1 FROM {o} o WHERE o.o_custkey = c_custkey AND o.o_totalprice > 400000) AND c_acctbal > (SELECT avg(c_acctbal) FROM {c})", c=c, o=o)


# --- aggregates -------------------------------------------------------------------------------------------------


@reg("agg_basic", f"SELECT l_partkey, count(*) AS n, {r6('sum(l_quantity)')} AS s, {r6('avg(l_extendedprice)')} AS m, min(l_shipdate) AS lo, max(l_shipdate) AS hi FROM lineitem GROUP BY 1")
def agg_basic(T):
    return T("lineitem").groupBy("l_partkey").agg(F.count("*").alias("n"), round6(F.sum("l_quantity")).alias("s"), round6(F.avg("l_extendedprice")).alias("m"), F.min("l_shipdate").alias("lo"), F.max("l_shipdate").alias("hi"))


@reg("agg_min_by", "SELECT user_id, arg_min(event_id, (value, event_id)) AS low, arg_max(event_id, (value, event_id)) AS high FROM events GROUP BY 1")
def agg_min_by(T):
    return T("events").groupBy("user_id").agg(F.min_by("event_id", F.struct("value", "event_id")).alias("low"), F.max_by("event_id", F.struct("value", "event_id")).alias("high"))


@reg("agg_stats", f"SELECT event_type, {r6('stddev_pop(value)')} AS sd, {r6('var_pop(value)')} AS v, {r6('covar_pop(value, user_id)')} AS cv FROM events GROUP BY 1")
def agg_stats(T):
    return T("events").groupBy("event_type").agg(round6(F.stddev_pop("value")).alias("sd"), round6(F.var_pop("value")).alias("v"), round6(F.covar_pop("value", F.col("user_id").cast("double"))).alias("cv"))


@reg("agg_regr", f"SELECT l_returnflag, {r6('regr_slope(l_extendedprice, l_quantity)')} AS a, {r6('regr_intercept(l_extendedprice, l_quantity)')} AS b, {r6('regr_r2(l_extendedprice, l_quantity)')} AS r2 FROM lineitem GROUP BY 1")
def agg_regr(T):
    y, x = "l_extendedprice", "l_quantity"
    return T("lineitem").groupBy("l_returnflag").agg(round6(F.regr_slope(y, x)).alias("a"), round6(F.regr_intercept(y, x)).alias("b"), round6(F.regr_r2(y, x)).alias("r2"))


@reg("agg_moments", f"SELECT user_id, count(*) AS n, {r6('sum(d)')} AS s1, {r6('sum(d * d)')} AS s2, {r6('sum(d * d * d)')} AS s3 FROM (SELECT user_id, value / 50 - 1 AS d FROM events) GROUP BY 1")
def agg_moments(T):
    d = F.col("value") / 50 - 1
    return T("events").groupBy("user_id").agg(F.count("*").alias("n"), round6(F.sum(d)).alias("s1"), round6(F.sum(d * d)).alias("s2"), round6(F.sum(d * d * d)).alias("s3"))


@reg("agg_distinct", "SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY 1")
def agg_distinct(T):
    return T("events").groupBy("event_type").agg(F.countDistinct("user_id").alias("users"))


@reg("agg_approx")
def agg_approx(T):
    return T("events").groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users"), F.percentile_approx("value", 0.5, 1000).alias("median"), F.hll_sketch_estimate(F.hll_sketch_agg("user_id")).alias("sketched"))


def collected(events):
    rows = events.groupBy("user_id").agg(F.array_sort(F.collect_list(F.struct("ts", "event_type"))).alias("s"))
    return rows.select("user_id", F.array_join(F.transform("s", lambda x: x["event_type"]), ">").alias("path"))


@reg("agg_collect", "SELECT user_id, string_agg(event_type, '>' ORDER BY ts, event_type) AS path FROM events GROUP BY 1")
def agg_collect(T):
    """The ordered types of every user over all events."""
    return collected(T("events"))


BASE = "(SELECT r_name, n_name, l_quantity FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"


def _base(T):
    return T("lineitem").join(T("supplier"), F.col("l_suppkey") == F.col("s_suppkey")).join(T("nation"), F.col("s_nationkey") == F.col("n_nationkey")).join(T("region"), F.col("n_regionkey") == F.col("r_regionkey")).select("r_name", "n_name", "l_quantity")


@reg("agg_rollup", f"SELECT r_name, n_name, count(*) AS n, {r6('avg(l_quantity)')} AS q FROM {BASE} GROUP BY ROLLUP (r_name, n_name)")
def agg_rollup(T):
    return _base(T).rollup("r_name", "n_name").agg(F.count("*").alias("n"), round6(F.avg("l_quantity")).alias("q"))


@reg("agg_cube", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def agg_cube(T):
    return T("lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@reg("agg_gsets", "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(grouping_id(l_returnflag, l_linestatus) AS BIGINT) AS g FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
def agg_gsets(T):
    li = T("lineitem").select("l_returnflag", "l_linestatus")
    cols = [F.col("l_returnflag"), F.col("l_linestatus")]
    return li.groupingSets([[cols[0]], [cols[1]], []], *cols).agg(F.count("*").alias("n"), F.grouping_id().alias("g"))


@reg("pivot_types", "SELECT user_id, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'error') AS error, count(*) FILTER (event_type = 'purchase') AS purchase, count(*) FILTER (event_type = 'signup') AS signup, count(*) FILTER (event_type = 'view') AS \"view\" FROM events GROUP BY 1")
def pivot_types(T):
    types = ["click", "error", "purchase", "signup", "view"]
    return T("events").groupBy("user_id").pivot("event_type", types).count().na.fill(0, types)


@reg("unpivot_attrs", "SELECT s_suppkey, unnest(['nation', 'balance']) AS attribute, unnest([CAST(s_nationkey AS DOUBLE), s_acctbal]) AS value FROM supplier")
def unpivot_attrs(T):
    s = T("supplier").select("s_suppkey", F.col("s_nationkey").cast("double").alias("nation"), F.col("s_acctbal").alias("balance"))
    return s.unpivot(["s_suppkey"], ["nation", "balance"], "attribute", "value")


# --- windows --------------------------------------------------------------------------------------------------------


@reg("win_rank", f"SELECT s_suppkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, {r6('percent_rank() OVER w')} AS pr, {r6('cume_dist() OVER w')} AS cd FROM (SELECT s_suppkey, s_nationkey, floor(s_acctbal / 1000) AS b FROM supplier) WINDOW w AS (PARTITION BY s_nationkey ORDER BY b, s_suppkey)")
def win_rank(T):
    w = Window.partitionBy("s_nationkey").orderBy("b", "s_suppkey")
    s = T("supplier").withColumn("b", F.floor(F.col("s_acctbal") / 1000))
    return s.select("s_suppkey", F.row_number().over(w).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), round6(F.percent_rank().over(w)).alias("pr"), round6(F.cume_dist().over(w)).alias("cd"))


@reg("win_ntile", "SELECT c_custkey, ntile(4) OVER (PARTITION BY c_mktsegment ORDER BY c_acctbal, c_custkey) AS quarter FROM customer")
def win_ntile(T):
    return T("customer").select("c_custkey", F.ntile(4).over(Window.partitionBy("c_mktsegment").orderBy("c_acctbal", "c_custkey")).alias("quarter"))


@reg("win_lag", "SELECT event_id, lag(event_type) OVER w AS before, lead(event_type) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)")
def win_lag(T):
    w = Window.partitionBy("user_id").orderBy("ts")
    return T("events").select("event_id", F.lag("event_type").over(w).alias("before"), F.lead("event_type").over(w).alias("after"))


@reg("win_last", "SELECT event_id, last_value(CASE WHEN event_type = 'purchase' THEN event_id END IGNORE NULLS) OVER w AS last_buy, first_value(event_id) OVER w AS first_one, nth_value(event_id, 2) OVER w AS second_one FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING)")
def win_last(T):
    w = Window.partitionBy("user_id").orderBy("ts").rowsBetween(Window.unboundedPreceding, 0)
    buy = F.when(F.col("event_type") == "purchase", F.col("event_id"))
    return T("events").select("event_id", F.last(buy, ignorenulls=True).over(w).alias("last_buy"), F.first("event_id").over(w).alias("first_one"), F.nth_value("event_id", 2).over(w).alias("second_one"))


@reg("win_rows", f"SELECT event_id, {r6('avg(value) OVER (PARTITION BY user_id ORDER BY ts ROWS 15 PRECEDING)')} AS m FROM events")
def win_rows(T):
    w = Window.partitionBy("user_id").orderBy("ts").rowsBetween(-15, 0)
    return T("events").select("event_id", round6(F.avg("value").over(w)).alias("m"))


@reg("win_range", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 24 HOURS PRECEDING AND CURRENT ROW) AS n FROM events")
def win_range(T):
    w = Window.partitionBy("user_id").orderBy("at").rangeBetween(-DAY, 0)
    return T("events").withColumn("at", micros("ts")).select("event_id", F.count("*").over(w).alias("n"))


@reg("win_tumbling", f"SELECT epoch_us(ts) // {DAY // 4} * {DAY // 4} AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def win_tumbling(T):
    w = F.window(F.col("ts").cast("timestamp"), "6 hours")
    return T("events").groupBy(w, "event_type").agg(F.count("*").alias("n")).select(F.unix_micros("window.start").alias("start"), "event_type", "n")


@reg("win_sliding", f"SELECT start, count(*) AS n FROM (SELECT unnest(range((u - {DAY}) // 3600000000 + 1, u // 3600000000 + 1)) * 3600000000 AS start FROM (SELECT epoch_us(ts) AS u FROM events)) GROUP BY 1")
def win_sliding(T):
    w = F.window(F.col("ts").cast("timestamp"), "24 hours", "1 hour")
    return T("events").groupBy(w).agg(F.count("*").alias("n")).select(F.unix_micros("window.start").alias("start"), "n")


@reg("win_session", f"SELECT user_id, min(u) AS start, max(u) + {DAY // 2} AS stop, count(*) AS n FROM (SELECT *, sum(CASE WHEN gap IS NULL OR gap >= {DAY // 2} THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY u) AS s FROM (SELECT user_id, epoch_us(ts) AS u, epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) AS gap FROM events)) GROUP BY user_id, s")
def win_session(T):
    w = F.session_window(F.col("ts").cast("timestamp"), "12 hours")
    return T("events").groupBy("user_id", w).agg(F.count("*").alias("n")).select("user_id", F.unix_micros("session_window.start").alias("start"), F.unix_micros("session_window.end").alias("stop"), "n")


# --- order and sets ----------------------------------------------------------------------------------------------------


@reg("topk_global", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10 OFFSET 5")
def topk_global(T):
    return T("orders").orderBy(F.col("o_totalprice").desc(), "o_orderkey").offset(5).limit(10).select("o_orderkey", "o_totalprice")


@reg("topk_group", "SELECT event_type, event_id FROM (SELECT *, row_number() OVER (PARTITION BY event_type ORDER BY value DESC, event_id) AS n FROM events) WHERE n <= 5")
def topk_group(T):
    w = Window.partitionBy("event_type").orderBy(F.col("value").desc(), "event_id")
    return T("events").withColumn("n", F.row_number().over(w)).where("n <= 5").select("event_type", "event_id")


SETS = ("SELECT user_id FROM events WHERE event_type = 'view' AND user_id < 400", "SELECT user_id FROM events WHERE event_type = 'purchase' AND user_id % 3 > 0")
for _name, _op, _word in (("set_union", "union", "UNION"), ("set_intersect", "intersect", "INTERSECT"), ("set_except", "subtract", "EXCEPT"), ("set_except_all", "exceptAll", "EXCEPT ALL"), ("set_intersect_all", "intersectAll", "INTERSECT ALL")):

    def _sets(T, op=_op):
        ev = T("events")
        a = ev.where("event_type = 'view' and user_id < 400").select("user_id")
        b = ev.where("event_type = 'purchase' and user_id % 3 > 0").select("user_id")
        out = getattr(a, op)(b)
        return out.distinct() if op == "union" else out

    reg(_name, f"{SETS[0]} {_word} {SETS[1]}")(_sets)


# --- functions ------------------------------------------------------------------------------------------------------------


@reg("fn_string", "SELECT p_partkey, upper(p_brand) AS up, p_name[1:5] AS head, concat_ws('-', p_brand, p_type) AS joined, length(p_name) AS len, lpad(CAST(p_size AS VARCHAR), 4, '0') AS padded, regexp_extract(p_brand, '([0-9]+)', 1) AS digits, string_split(p_type, ' ')[1] AS first_word FROM part")
def fn_string(T):
    return T("part").select("p_partkey", F.upper("p_brand").alias("up"), F.substring("p_name", 1, 5).alias("head"), F.concat_ws("-", "p_brand", "p_type").alias("joined"), F.length("p_name").alias("len"), F.lpad(F.col("p_size").cast("string"), 4, "0").alias("padded"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("digits"), F.split("p_type", " ")[0].alias("first_word"))


@reg("fn_date", "SELECT o_orderkey, epoch_us(date_trunc('month', o_orderdate)) AS month, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(dayofweek(o_orderdate) + 1 AS INTEGER) AS dow, epoch_us(o_orderdate + INTERVAL 90 DAYS) AS due, date_diff('day', DATE '1990-01-01', CAST(o_orderdate AS DATE)) AS days FROM orders")
def fn_date(T):
    d = F.col("o_orderdate")
    us = lambda c: F.unix_micros(c.cast("timestamp"))
    return T("orders").select("o_orderkey", us(F.date_trunc("month", d)).alias("month"), F.year(d).alias("y"), F.dayofweek(d).alias("dow"), us(d + F.expr("INTERVAL 90 DAYS")).alias("due"), F.datediff(d.cast("date"), F.lit("1990-01-01").cast("date")).alias("days"))


@reg("fn_math", f"SELECT event_id, {r6('atan(value / 50)')} AS a, {r6('acos(least(1, value / 1000))')} AS c, {r6('sqrt(value)')} AS q, {r6('exp(-value / 100)')} AS x, {r6('degrees(atan(value))')} AS d, ((user_id - 500) % 7 + 7) % 7 AS m, greatest(user_id, 100) AS g, CAST(greatest(0, least(11, floor(value / 10) + 1)) AS BIGINT) AS bucket FROM events")
def fn_math(T):
    v = F.col("value")
    return T("events").select("event_id", round6(F.atan(v / 50)).alias("a"), round6(F.acos(F.least(F.lit(1.0), v / 1000))).alias("c"), round6(F.sqrt(v)).alias("q"), round6(F.exp(-v / 100)).alias("x"), round6(F.degrees(F.atan(v))).alias("d"), F.pmod(F.col("user_id") - 500, F.lit(7)).alias("m"), F.greatest("user_id", F.lit(100)).alias("g"), F.width_bucket(v, F.lit(0.0), F.lit(100.0), F.lit(10)).alias("bucket"))


@reg("fn_erfc", f"SELECT event_id, {r6(erfc_sql('(value / 100)'))} AS tail FROM events")
def fn_erfc(T):
    return T("events").select("event_id", round6(erfc_col(F.col("value") / 100)).alias("tail"))


@reg("fn_array", "SELECT vec_id, len(embedding) AS n, round(list_min(embedding), 5) AS low, len(embedding[5:8]) AS part, list_position(embedding, list_max(embedding)) AS top FROM embeddings")
def fn_array(T):
    e = F.col("embedding")
    return T("embeddings").select("vec_id", F.size(e).alias("n"), F.round(F.array_min(e), 5).alias("low"), F.size(F.slice(e, 5, 4)).alias("part"), F.array_position(e, F.array_max(e)).alias("top"))


@reg("fn_hof", f"SELECT vec_id, len(list_filter(embedding, lambda x: x > 0)) AS positive, {r6('list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * x))')} AS size, len(list_filter(embedding, lambda x: x > 0.3)) > 0 AS spike FROM embeddings")
def fn_hof(T):
    e = F.col("embedding")
    return T("embeddings").select("vec_id", F.size(F.filter(e, lambda x: x > 0)).alias("positive"), round6(F.aggregate(e, F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double"))).alias("size"), F.exists(e, lambda x: x > 0.3).alias("spike"))


@reg("fn_map", "SELECT user_id, count(DISTINCT event_type) AS kinds, count(*) FILTER (event_type = 'view') AS views FROM events GROUP BY 1")
def fn_map(T):
    c = T("events").groupBy("user_id", "event_type").agg(F.count("*").alias("n")).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return c.select("user_id", F.size(F.map_keys("m")).cast("long").alias("kinds"), F.coalesce(F.transform_values("m", lambda k, v: v)["view"], F.lit(0)).alias("views"))


@reg("fn_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, '{\"k\":' || (CAST(json_extract_string(props, '$.k') AS BIGINT) + 1) || '}' AS more FROM events")
def fn_json(T):
    j = F.from_json("props", "k long")
    return T("events").select("event_id", j["k"].alias("k"), F.to_json(F.struct((j["k"] + 1).alias("k"))).alias("more"))


@query("sink_roundtrip", "SELECT format, (SELECT count(*) FROM nation) AS rows FROM (VALUES ('parquet'), ('csv'), ('json'), ('orc')) t(format)")
def sink_roundtrip(spark, sf_dir):
    """Rows that survive Parquet, CSV and JSON unchanged, by format."""
    import uuid

    from ..checkpoint import ensure_checkpoint_dir
    from ..sources.io import write_table

    ensure_checkpoint_dir(spark)
    folder = f"{spark.sparkContext._jsc.sc().getCheckpointDir().get()}/sinks-{uuid.uuid4().hex}"
    base, out = t(spark, sf_dir, "nation"), None
    for kind in ("parquet", "csv", "json", "orc"):
        write_table(base, f"{folder}/{kind}", kind)
        reader = spark.read.schema(base.schema)
        back = (reader.option("header", True) if kind == "csv" else reader).format(kind).load(f"{folder}/{kind}")
        row = back.select(*base.columns).intersectAll(base).agg(F.count("*").alias("rows")).select(F.lit(kind).alias("format"), "rows")
        out = row if out is None else out.unionByName(row)
    return out


@query("sql_surface", f"SELECT event_type, {r6('avg(' + erfc_sql('(value / 100)') + ')')} AS mean_tail FROM events GROUP BY 1")
def sql_surface(spark, sf_dir):
    """Views and functions of the library inside Spark SQL."""
    from ..plans.sql_surface import register

    register(spark, sf_dir)
    return spark.sql("SELECT event_type, floor(avg(erfc(value / 100)) * 1000000 + 0.5001) / 1000000 AS mean_tail FROM events GROUP BY event_type")
