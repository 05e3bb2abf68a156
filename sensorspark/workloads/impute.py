"""Missing-reading queries: sensors are users, rounds are days, readings a field over the place of the sensor."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.mathx import round6, round6_sql
from ..operators import impute as I
from ..queries import query
from ..sources.io import load, micros

P = I.ImputeParams(antecedents=3)  # what the SQL of imp_estimate and imp_fill writes out
WHOLE = I.ImputeParams()
R = P.radius
DAY0 = 19_723  #: 2024-01-01


def base(spark, sf_dir, low: bool = False) -> DataFrame:
    """(sensor, round, x, y, q, r, cluster, value, truth, missing): last reading of a day; value is null where missing."""
    ev = load(spark, sf_dir, "events").select("event_id", F.col("user_id").alias("sensor"), micros("ts").alias("at"))
    ev = ev.withColumn("round", F.expr("at div 86400000000") - DAY0)
    last = ev.withColumn("n", F.row_number().over(Window.partitionBy("sensor", "round").orderBy(F.col("at").desc()))).where("n = 1")
    x = F.pmod(F.col("sensor") * 97, F.lit(600)) + F.pmod(F.col("round"), F.lit(5)) * 8
    y = F.pmod(F.col("sensor") * 389, F.lit(600)) + F.pmod(F.col("round"), F.lit(5)) * 8
    placed = last.select("sensor", "round", x.cast("double").alias("x"), y.cast("double").alias("y"), (F.col("event_id") % 10 == 7).alias("missing"))
    field = 100 * F.exp(-((F.col("x") - 300) * (F.col("x") - 300) + (F.col("y") - 300) * (F.col("y") - 300)) / 45_000) + 5 * F.sin(F.col("round") / 4)
    truth = F.greatest(F.lit(0.0), F.floor(field / 20).cast("double")) if low else field
    out = I.with_cell(placed.withColumn("truth", truth), R).withColumn("cluster", I.cluster_of_block(P.block))
    return out.withColumn("value", F.when(~F.col("missing"), F.col("truth")))


def hex_sql(x: str, y: str) -> str:
    s3 = repr(I.SQRT3)
    return f"""(SELECT *, CASE WHEN dq > dr AND dq > ds THEN -rr - rs ELSE rq END AS q_, CASE WHEN dq > dr AND dq > ds THEN rr WHEN dr > ds THEN -rq - rs ELSE rr END AS r_ FROM (
  SELECT *, abs(rq - hq) AS dq, abs(rr - hr) AS dr, abs(rs - hs) AS ds FROM (SELECT *, floor(hq + 0.5) AS rq, floor(hr + 0.5) AS rr, floor(hs + 0.5) AS rs FROM (
  SELECT *, -hq - hr AS hs FROM (SELECT *, ({x} * {s3} / 3.0 - {y} / 3.0) / {R} AS hq, ({y} * 2.0 / 3.0) / {R} AS hr FROM pl)))))"""


def base_sql(low: bool = False) -> str:
    field = "100 * exp(-((x - 300) * (x - 300) + (y - 300) * (y - 300)) / 45000) + 5 * sin(round / 4.0)"
    truth = f"greatest(0.0, floor(({field}) / 20))" if low else field
    return f"""ls AS (SELECT * FROM (SELECT event_id, user_id AS sensor, epoch_us(ts) // 86400000000 - {DAY0} AS round, row_number() OVER (PARTITION BY user_id, epoch_us(ts) // 86400000000 ORDER BY ts DESC) AS n FROM events) WHERE n = 1),
pl AS (SELECT sensor, round, CAST((sensor * 97) % 600 + (round % 5) * 8 AS DOUBLE) AS x, CAST((sensor * 389) % 600 + (round % 5) * 8 AS DOUBLE) AS y, event_id % 10 = 7 AS missing FROM ls),
rd AS (SELECT sensor, round, x, y, missing, CAST(q_ AS INTEGER) AS q, CAST(r_ AS INTEGER) AS r, CAST(CAST(floor(q_ / {P.block}) AS BIGINT) AS VARCHAR) || '/' || CAST(CAST(floor(r_ / {P.block}) AS BIGINT) AS VARCHAR) AS cluster, {truth} AS truth, CASE WHEN NOT missing THEN {truth} END AS value FROM {hex_sql('x', 'y')}),
vt AS (SELECT cluster, round, q, r, avg(value) AS v FROM rd WHERE NOT missing GROUP BY 1, 2, 3, 4),
ak AS (SELECT sensor || '#' || round AS m, sensor, round, cluster, q, r FROM rd WHERE missing)"""


def r6(c: str, name: str) -> str:
    return f"{round6_sql(c)} AS {name}"


def virtual(spark, sf_dir, low: bool = False) -> DataFrame:
    return base(spark, sf_dir, low).where("not missing").groupBy("cluster", "round", "q", "r").agg(F.avg("value").alias("v"))


@query("imp_hex", f"WITH {base_sql()} SELECT sensor, round, q, r, {r6(f'{R} * {I.SQRT3!r}e0 * (q + r / 2.0)', 'cx')}, {r6(f'{R} * 1.5 * r', 'cy')} FROM rd")
def imp_hex(spark, sf_dir):
    cx, cy = I.hex_center(F.col("q"), F.col("r"), R)
    return base(spark, sf_dir).select("sensor", "round", "q", "r", round6(cx).alias("cx"), round6(cy).alias("cy"))


@query("imp_neighbors", f"WITH {base_sql()}, c AS (SELECT DISTINCT q, r FROM rd), s AS (SELECT unnest([1, 1, 0, -1, -1, 0]) AS a, unnest([0, -1, -1, 0, 1, 1]) AS b) SELECT c.q, c.r, d.q AS nq, d.r AS nr FROM c, s, c d WHERE d.q = c.q + s.a AND d.r = c.r + s.b")
def imp_neighbors(spark, sf_dir):
    return I.hex_neighbors(base(spark, sf_dir).select("q", "r").distinct())


@query("imp_virtual", f"WITH {base_sql()} SELECT round, q, r, {r6('v', 'v')} FROM vt")
def imp_virtual(spark, sf_dir):
    return I.to_virtual(base(spark, sf_dir)).withColumn("v", round6("v"))


@query("imp_status", f"WITH {base_sql()}, s AS (SELECT round, q, r, count(value) AS k, count(*) AS c FROM rd GROUP BY 1, 2, 3), g AS (SELECT * FROM (SELECT DISTINCT round FROM rd), (SELECT DISTINCT q, r FROM rd)) SELECT round, CASE WHEN k > 0 THEN 'active' WHEN c > 0 THEN 'missing' ELSE 'inactive' END AS status, count(*) AS n FROM g LEFT JOIN s USING (round, q, r) GROUP BY 1, 2")
def imp_status(spark, sf_dir):
    return I.virtual_status(base(spark, sf_dir)).groupBy("round", "status").agg(F.count("*").alias("n"))


@query("imp_clusters")
def imp_clusters(spark, sf_dir):
    return I.cluster_cells(base(spark, sf_dir).select("q", "r").distinct(), 6, R)


CELL = "CAST(q AS VARCHAR) || '/' || CAST(r AS VARCHAR)"
STEPS = f"tj AS (SELECT sensor, round, {CELL} AS cell, lag({CELL}, 1) OVER w AS back1, lag({CELL}, 2) OVER w AS back2 FROM rd WINDOW w AS (PARTITION BY sensor ORDER BY round))"
PATHS = f"{STEPS}, pa AS (SELECT back1 AS prefix, cell AS next, count(*) AS n FROM tj WHERE back1 IS NOT NULL GROUP BY 1, 2 HAVING count(*) >= 2 UNION ALL SELECT back2 || '>' || back1, cell, count(*) FROM tj WHERE back2 IS NOT NULL GROUP BY 1, 2 HAVING count(*) >= 2)"


@query("imp_traj", f"WITH {base_sql()}, {STEPS} SELECT * FROM tj")
def imp_traj(spark, sf_dir):
    return I.trajectories(base(spark, sf_dir))


@query("imp_paths", f"WITH {base_sql()}, {PATHS} SELECT * FROM pa")
def imp_paths(spark, sf_dir):
    return I.mine_paths(I.trajectories(base(spark, sf_dir)))


@query("imp_predict", f"""WITH {base_sql()}, {PATHS}, ru AS (SELECT * FROM (SELECT *, n / CAST(sum(n) OVER (PARTITION BY prefix) AS DOUBLE) AS conf FROM pa) WHERE conf >= 0.3),
tr AS (SELECT sensor, round, 1 AS len, back1 AS prefix FROM tj UNION ALL SELECT sensor, round, 2, back2 || '>' || back1 FROM tj)
SELECT sensor, round, predicted FROM (SELECT tr.sensor, tr.round, ru.next AS predicted, row_number() OVER (PARTITION BY tr.sensor, tr.round ORDER BY len DESC, conf DESC, n DESC, next) AS k FROM tr JOIN ru USING (prefix) JOIN ak ON ak.sensor = tr.sensor AND ak.round = tr.round) WHERE k = 1""")
def imp_predict(spark, sf_dir):
    b = base(spark, sf_dir)
    steps = I.trajectories(b)
    asked = steps.join(b.where("missing").select("sensor", "round"), ["sensor", "round"], "left_semi")
    return I.predict_cell(asked, I.mine_paths(steps))


@query("imp_predict_last", f"WITH {base_sql()} SELECT sensor, round, predicted FROM (SELECT sensor, round, missing, last_value(CASE WHEN NOT missing THEN {CELL} END IGNORE NULLS) OVER (PARTITION BY sensor ORDER BY round ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS predicted FROM rd) WHERE missing")
def imp_predict_last(spark, sf_dir):
    return I.last_cell(base(spark, sf_dir))


PAIRS = "SELECT a.sensor, a.cell AS c1, b.cell AS c2, b.round FROM sq a JOIN sq b ON a.sensor = b.sensor AND a.round < b.round"


@query("imp_patterns", f"""WITH {base_sql()}, sq AS (SELECT sensor, round, {CELL} AS cell FROM rd), p2 AS ({PAIRS}),
pt AS (SELECT '[["' || cell || '"]]' AS sequence, sensor FROM sq UNION SELECT '[["' || c1 || '"],["' || c2 || '"]]', sensor FROM p2
  UNION SELECT '[["' || c1 || '"],["' || c2 || '"],["' || c.cell || '"]]', p2.sensor FROM p2 JOIN sq c ON c.sensor = p2.sensor AND c.round > p2.round)
SELECT sequence, count(*) AS freq FROM pt GROUP BY 1 HAVING count(*) >= ceil(0.02 * (SELECT count(DISTINCT sensor) FROM sq))""")
def imp_patterns(spark, sf_dir):
    """Frequent sequential patterns of cells by prefix projection, the library alternative to the pattern tree."""
    from pyspark.ml.fpm import PrefixSpan

    cell = F.concat_ws("/", F.col("q").cast("string"), F.col("r").cast("string"))
    seq = base(spark, sf_dir).groupBy("sensor").agg(F.array_sort(F.collect_list(F.struct("round", F.array(cell).alias("c")))).alias("s")).select(F.transform("s", lambda x: x["c"]).alias("sequence"))
    return PrefixSpan(minSupport=0.02, maxPatternLength=3, maxLocalProjDBSize=1_000_000).findFrequentSequentialPatterns(seq).select(F.to_json("sequence").alias("sequence"), "freq")


MO = f"CAST(floor(v / {P.value_width}) AS BIGINT)"
D = f"(v - ({MO} + 0.5) * {P.value_width})"
MOMENTS = f"mo AS (SELECT cluster, q, r, {MO} AS vc, count(*) AS n, sum({D}) AS s1, sum({D} ** 2) AS s2, sum({D} ** 3) AS s3, sum({D} ** 4) AS s4 FROM vt GROUP BY 1, 2, 3, 4)"
MSEL = "cluster, q, r, vc, n, " + ", ".join(r6(f"s{k}", f"s{k}") for k in (1, 2, 3, 4))


def _moment_rows(m: DataFrame) -> DataFrame:
    return m.select("cluster", "q", "r", "vc", "n", *[round6(f"s{k}").alias(f"s{k}") for k in (1, 2, 3, 4)])


@query("imp_moments", f"WITH {base_sql()}, {MOMENTS} SELECT {MSEL} FROM mo")
def imp_moments(spark, sf_dir):
    return _moment_rows(I.node_moments(virtual(spark, sf_dir), P.value_width))


@query("imp_incremental", f"WITH {base_sql()}, {MOMENTS} SELECT {MSEL} FROM mo")
def imp_incremental(spark, sf_dir):
    """Summaries of the first half of the rounds, updated with those of the second; the SQL takes all at once."""
    v = virtual(spark, sf_dir)
    m = lambda c: I.node_moments(v.where(c), P.value_width)
    return _moment_rows(I.update_moments(m("round < 15"), m("round >= 15")))


@query("imp_moments_udaf", f"WITH {base_sql()}, {MOMENTS} SELECT {MSEL} FROM mo")
def imp_moments_udaf(spark, sf_dir):
    """The summaries of each third of the rounds, merged by a grouped aggregate in Python: a check of the native merge."""
    v = virtual(spark, sf_dir)
    parts = v.withColumn("third", F.col("round") % 3)
    each = [I.node_moments(parts.where(F.col("third") == k).drop("third"), P.value_width) for k in range(3)]
    rows = each[0].unionByName(each[1]).unionByName(each[2])
    merged = rows.groupBy("cluster", "q", "r", "vc").agg(I.merge_moments(spark)(*[F.col(c).cast("double") for c in ("n", "s1", "s2", "s3", "s4")]).alias("s"))
    return _moment_rows(merged.select("cluster", "q", "r", "vc", F.col("s")[0].cast("long").alias("n"), *[F.col("s")[k].alias(f"s{k}") for k in (1, 2, 3, 4)]))


@query("imp_moments_stats", f"WITH {base_sql()} SELECT cluster, q, r, {MO} AS vc, {r6('avg(v)', 'mean')}, {r6('var_pop(v)', 'variance')} FROM vt GROUP BY 1, 2, 3, 4")
def imp_moments_stats(spark, sf_dir):
    m = I.from_moments(I.node_moments(virtual(spark, sf_dir), P.value_width), P.value_width)
    return m.select("cluster", "q", "r", "vc", round6("mean").alias("mean"), round6(F.greatest("variance", F.lit(0.0))).alias("variance"))


LINK = f"lk AS (SELECT a.cluster, a.q AS aq, a.r AS ar, CAST(floor(a.v / {P.value_width}) AS BIGINT) AS avc, c.q AS cq, c.r AS cr, count(*) AS n, sum(c.v) AS s1, sum(c.v * c.v) AS s2 FROM vt a JOIN vt c ON a.cluster = c.cluster AND a.round = c.round AND (a.q <> c.q OR a.r <> c.r) GROUP BY 1, 2, 3, 4, 5, 6)"


@query("imp_links", f"WITH {base_sql()}, {LINK} SELECT cluster, aq, ar, avc, cq, cr, n, {r6('s1', 's1')} FROM lk")
def imp_links(spark, sf_dir):
    return I.link_moments(virtual(spark, sf_dir), P.value_width).select("cluster", "aq", "ar", "avc", "cq", "cr", "n", round6("s1").alias("s1"))


PRIOR = "ro AS (SELECT m, h.round AS hist, h.v AS cv FROM ak JOIN vt h USING (cluster, q, r) WHERE h.round <> ak.round)"


def metrics(rel: str) -> str:
    return f"SELECT m, count(*) AS n, {r6('avg(cv)', 'expected')}, {r6(f'{P.z} * stddev_pop(cv) / sqrt(count(*))', 'margin')}, {r6('avg(near)', 'confidence')} FROM (SELECT *, CASE WHEN abs(cv - avg(cv) OVER (PARTITION BY m)) <= {P.margin} THEN 1.0 ELSE 0.0 END AS near FROM {rel}) GROUP BY 1"


def _rules(df: DataFrame) -> DataFrame:
    return df.select("m", "n", *[round6(c).alias(c) for c in ("expected", "margin", "confidence")])


@query("imp_rule", f"WITH {base_sql()}, {PRIOR} {metrics('ro')}")
def imp_rule(spark, sf_dir):
    return _rules(I.rule_metrics(I.prior_rows(I.asked_cells(base(spark, sf_dir)), virtual(spark, sf_dir)), ["m"], "cv", P))


@query("imp_prior", f"WITH {base_sql()}, {PRIOR} SELECT m, {r6('avg(cv)', 'expected')} FROM ro GROUP BY 1")
def imp_prior(spark, sf_dir):
    return I.estimate_prior(I.asked_cells(base(spark, sf_dir)), virtual(spark, sf_dir), P).select("m", round6("expected").alias("expected"))


ANTE = f"""pw AS (SELECT a.cluster, c.q, c.r, a.q AS aq, a.r AS ar, coalesce(abs(covar_pop(a.v, c.v)) / CASE WHEN stddev_pop(a.v) * stddev_pop(c.v) > 1e-12 THEN stddev_pop(a.v) * stddev_pop(c.v) END, 0.0) AS strength FROM vt a JOIN vt c ON a.cluster = c.cluster AND a.round = c.round AND (a.q <> c.q OR a.r <> c.r) GROUP BY 1, 2, 3, 4, 5),
an AS (SELECT * FROM (SELECT ak.m, ak.cluster, a.q AS aq, a.r AS ar, CAST(floor(a.v / {P.value_width}) AS BIGINT) AS avc, row_number() OVER (PARTITION BY ak.m ORDER BY round(strength, 9) DESC, (abs(ak.q - a.q) + abs(ak.r - a.r) + abs(ak.q + ak.r - a.q - a.r)) / 2, a.q, a.r) AS k
  FROM ak JOIN vt a ON ak.cluster = a.cluster AND ak.round = a.round AND (ak.q <> a.q OR ak.r <> a.r) JOIN pw ON pw.cluster = ak.cluster AND pw.q = ak.q AND pw.r = ak.r AND pw.aq = a.q AND pw.ar = a.r) WHERE k <= {P.antecedents})"""


@query("imp_one_antecedent", f"WITH {base_sql()}, {ANTE} SELECT m, aq, ar, avc FROM an WHERE k = 1")
def imp_one_antecedent(spark, sf_dir):
    return I.antecedents(I.asked_cells(base(spark, sf_dir)), virtual(spark, sf_dir), P).where("k = 1").select("m", "aq", "ar", "avc")


def widen_sql(rows: str, k: int) -> str:
    return f"""b{k} AS (SELECT {rows}.m, {rows}.hist, {rows}.cv, abs(CAST(floor(h.v / {P.value_width}) AS BIGINT) - an.avc) AS ring FROM {rows} JOIN an ON an.m = {rows}.m AND an.k = {k} JOIN vt h ON h.cluster = an.cluster AND h.q = an.aq AND h.r = an.ar AND h.round = {rows}.hist),
e{k} AS (SELECT m, min(ring) AS reach FROM (SELECT m, ring, sum(count(*)) OVER (PARTITION BY m ORDER BY ring) AS c FROM b{k} GROUP BY 1, 2) WHERE c >= {P.min_support} GROUP BY 1),
w{k} AS (SELECT b{k}.m, hist, cv FROM b{k} JOIN e{k} USING (m) WHERE ring <= reach UNION ALL SELECT m, hist, cv FROM {rows} WHERE m NOT IN (SELECT m FROM e{k}))"""


@query("imp_widen", f"WITH {base_sql()}, {PRIOR}, {ANTE}, {widen_sql('ro', 1)} {metrics('w1')}")
def imp_widen(spark, sf_dir):
    asked, v = I.asked_cells(base(spark, sf_dir)), virtual(spark, sf_dir)
    rows = I.widen(I.prior_rows(asked, v), I.antecedents(asked, v, P).where("k = 1"), v, P)
    return _rules(I.rule_metrics(rows, ["m"], "cv", P))


def met(rel: str, k: int) -> str:
    ok = f"n >= {P.min_support} AND confidence >= {P.min_confidence} AND margin <= {P.margin}"
    raw = metrics(rel)
    return f"m{k} AS (SELECT *, {ok} AS good FROM (SELECT m, count(*) AS n, avg(cv) AS expected, {P.z} * stddev_pop(cv) / sqrt(count(*)) AS margin, avg(near) AS confidence FROM {raw[raw.index('(SELECT *, CASE'):]}))"


EST = f"""{PRIOR}, {ANTE}, {met('ro', 0)}, o1 AS (SELECT ro.* FROM ro JOIN m0 USING (m) WHERE NOT good), {widen_sql('o1', 1)}, {met('w1', 1)},
o2 AS (SELECT w1.* FROM w1 JOIN m1 USING (m) WHERE NOT good), {widen_sql('o2', 2)}, {met('w2', 2)},
o3 AS (SELECT w2.* FROM w2 JOIN m2 USING (m) WHERE NOT good), {widen_sql('o3', 3)}, {met('w3', 3)},
fx AS (SELECT m, expected, 0 AS used FROM m0 WHERE good UNION ALL SELECT m, expected, 1 FROM m1 WHERE good UNION ALL SELECT m, expected, 2 FROM m2 WHERE good UNION ALL SELECT m, expected, 3 FROM m3),
es AS (SELECT ak.sensor, ak.round, coalesce(fx.expected, rm.v) AS expected, coalesce(used, -1) AS used FROM ak LEFT JOIN fx USING (m) LEFT JOIN (SELECT round, avg(value) AS v FROM rd WHERE NOT missing GROUP BY 1) rm ON rm.round = ak.round)"""


def whole_sql(most: int) -> str:
    """As EST, with every active cell of a cluster of ``most`` + 1 cells as an antecedent."""
    steps = [PRIOR, ANTE.replace(f" WHERE k <= {P.antecedents})", ")"), met("ro", 0)]
    for k in range(1, most + 1):
        before = f"w{k - 1}" if k > 1 else "ro"
        steps += [f"o{k} AS (SELECT {before}.* FROM {before} JOIN m{k - 1} USING (m) WHERE NOT good AND m IN (SELECT m FROM an WHERE k = {k}))", widen_sql(f"o{k}", k), met(f"w{k}", k)]
    ends = " UNION ALL ".join(f"SELECT m, expected, {k} AS used FROM m{k} WHERE good OR m NOT IN (SELECT m FROM an WHERE k = {k + 1})" for k in range(most + 1))
    steps += [f"fx AS ({ends})", EST[EST.index("es AS (SELECT ak.sensor"):]]
    return ", ".join(steps).replace(" AS (SELECT", " AS MATERIALIZED (SELECT")


EST_ALL = whole_sql(P.block**2 - 1)


@query("imp_estimate", f"WITH {base_sql()}, {EST_ALL} SELECT sensor, round, {r6('expected', 'expected')}, used FROM es")
def imp_estimate(spark, sf_dir):
    """Antecedents until the rule holds or the cluster has no more."""
    return I.estimate(base(spark, sf_dir), WHOLE).select("sensor", "round", round6("expected").alias("expected"), "used")


@query("imp_fill", f"WITH {base_sql()}, {EST_ALL} SELECT rd.sensor, rd.round, {r6('CASE WHEN missing THEN expected ELSE value END', 'filled')} FROM rd LEFT JOIN es USING (sensor, round)")
def imp_fill(spark, sf_dir):
    return I.impute(base(spark, sf_dir), WHOLE).select("sensor", "round", round6("filled").alias("filled"))


MEANS = "bm AS (SELECT sensor, round, missing, truth, avg(value) OVER (PARTITION BY round) AS rm, coalesce(avg(value) OVER (PARTITION BY round, cluster), avg(value) OVER (PARTITION BY round)) AS gm FROM rd)"


@query("imp_b_mean", f"WITH {base_sql()}, {MEANS} SELECT sensor, round, {r6('rm', 'expected')} FROM bm WHERE missing")
def imp_b_mean(spark, sf_dir):
    return I.impute_round_mean(base(spark, sf_dir)).withColumn("expected", round6("expected"))


@query("imp_b_group", f"WITH {base_sql()}, {MEANS} SELECT sensor, round, {r6('gm', 'expected')} FROM bm WHERE missing")
def imp_b_group(spark, sf_dir):
    return I.impute_group_mean(base(spark, sf_dir)).withColumn("expected", round6("expected"))


@query("imp_b_tracking")
def imp_b_tracking(spark, sf_dir):
    return I.impute_tracking(base(spark, sf_dir), F.col("sensor") % 5).withColumn("expected", round6("expected"))


@query("imp_ignore", f"WITH {base_sql()} SELECT round, count(*) AS n, {r6('avg(value)', 'mean')} FROM rd WHERE NOT missing GROUP BY 1")
def imp_ignore(spark, sf_dir):
    return I.drop_missing(base(spark, sf_dir)).groupBy("round").agg(F.count("*").alias("n"), round6(F.avg("value")).alias("mean"))


@query("imp_mae", f"WITH {base_sql()}, {MEANS} SELECT {r6('avg(abs(rm - truth))', 'mae')}, count(*) AS n FROM bm WHERE missing")
def imp_mae(spark, sf_dir):
    b = base(spark, sf_dir)
    return I.mae(I.impute_round_mean(b), b.select("sensor", "round", "truth")).withColumn("mae", round6("mae"))


@query("imp_mae_rounds", f"WITH {base_sql()}, {MEANS}, p AS (SELECT round, sum(abs(gm - truth)) AS s, count(*) AS c FROM bm WHERE missing GROUP BY 1) SELECT round + 1 AS rounds, {r6('sum(s) OVER (ORDER BY round) / sum(c) OVER (ORDER BY round)', 'mae')} FROM p")
def imp_mae_rounds(spark, sf_dir):
    b = base(spark, sf_dir)
    return I.mae_by_rounds(I.impute_group_mean(b), b.select("sensor", "round", "truth")).withColumn("mae", round6("mae"))


def _compare(b: DataFrame) -> DataFrame:
    truth, out = b.select("sensor", "round", "truth"), None
    methods = {"rules": I.estimate(b, WHOLE).select("sensor", "round", "expected"), "round mean": I.impute_round_mean(b), "group average": I.impute_group_mean(b), "tracking": I.impute_tracking(b, F.col("sensor") % 5)}
    for name, e in methods.items():
        for rounds in (10, 20, 30):
            row = I.mae(e.where(F.col("round") < rounds), truth).select(F.lit(name).alias("method"), F.lit(rounds).alias("rounds"), round6("mae").alias("mae"))
            out = row if out is None else out.unionByName(row)
    return out


@query("imp_wl_low")
def imp_wl_low(spark, sf_dir):
    """Mean error of the four methods on low-variance data, by rounds."""
    return _compare(base(spark, sf_dir, low=True))


@query("imp_wl_heat")
def imp_wl_heat(spark, sf_dir):
    """The same on the changing field."""
    return _compare(base(spark, sf_dir))


def floor(spark, sf_dir) -> DataFrame:
    """(sensor, round, x, y, value): machines are parts modulo three, loaded with the quantities shipped on days of a month; suppliers that ship in a round roam as sensors."""
    items = load(spark, sf_dir, "lineitem").select("l_suppkey", "l_partkey", "l_quantity", F.pmod(F.expr("datediff(l_shipdate, DATE'1970-01-01')"), F.lit(30)).cast("long").alias("round"))
    loads = items.groupBy("round", F.pmod("l_partkey", F.lit(3)).cast("int").alias("machine")).agg(F.sum(F.col("l_quantity").cast("decimal(18,2)")).alias("load"))
    place = lambda by: (30 + F.pmod(F.col("sensor") * by + F.pmod(F.col("round"), F.lit(5)) * 8, F.lit(510))).cast("double")
    at = items.select(F.col("l_suppkey").alias("sensor"), "round").distinct().withColumn("x", place(97)).withColumn("y", place(389))
    at = at.withColumn("cx", F.floor(F.col("x") / 30)).withColumn("cy", F.floor(F.col("y") / 30))
    return at.join(F.broadcast(I.heat_field(loads, 30)), ["round", "cx", "cy"]).select("sensor", "round", "x", "y", "value")


@query("imp_wl_floor")
def imp_wl_floor(spark, sf_dir):
    """The same on a factory floor that line items heat."""
    raw = floor(spark, sf_dir).withColumn("missing", F.pmod(F.col("sensor") * 7 + F.col("round") * 3, F.lit(10)) == 7)
    b = I.with_cell(raw.withColumnRenamed("value", "truth"), R).withColumn("cluster", I.cluster_of_block(P.block))
    return _compare(b.withColumn("value", F.when(~F.col("missing"), F.col("truth"))))
