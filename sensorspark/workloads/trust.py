"""Trust queries: events are parts, observations are line items, leaves of the network come from suppliers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.mathx import erfc_sql, round6, round6_sql, tail_score
from ..operators import trust as T
from ..operators.windows import latest_window, rounds
from ..queries import query
from ..sources.io import load

P = T.TrustParams()
L = T.LEVEL
ORDER = ["l_shipdate", "l_orderkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus"]
ORDER_SQL = ", ".join(f"{c} DESC" for c in ORDER)


def raw_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "lineitem").withColumn("event_key", F.col("l_partkey")).withColumn("value", F.col("l_extendedprice") / F.col("l_quantity"))


def items(spark: SparkSession, sf_dir: str, p: T.TrustParams = P, leaf: str | None = None) -> DataFrame:
    """(event_key, item_id, rn, value, leaf): the latest items of each part."""
    kept = latest_window(raw_items(spark, sf_dir), ["event_key"], [F.col(c).desc() for c in ORDER], p.omega)
    place = F.expr(leaf) if leaf else F.pmod(F.col("l_suppkey") * 41, F.lit(p.fanout ** (p.height - 1)))
    return kept.select("event_key", (F.col("event_key") * 100_000 + F.col("rn")).alias("item_id"), F.col("rn").cast("long").alias("rn"), "value", place.cast("long").alias("leaf"))


def items_sql(p: T.TrustParams = P, leaf: str | None = None) -> str:
    leaf = leaf or f"(l_suppkey * 41) % {p.fanout ** (p.height - 1)}"
    return f"""it AS (SELECT event_key, event_key * 100000 + rn AS item_id, rn, value, CAST({leaf} AS BIGINT) AS leaf FROM (
  SELECT *, l_partkey AS event_key, l_extendedprice / l_quantity AS value, row_number() OVER (PARTITION BY l_partkey ORDER BY {ORDER_SQL}) AS rn FROM lineitem) WHERE rn <= {p.omega})"""


def sim_sql(p: T.TrustParams, a: str, b: str) -> str:
    terms = []
    for k in range(1, p.height + 1):
        gap = f"abs({a} // {p.fanout ** (p.height - k)} - {b} // {p.fanout ** (p.height - k)})"
        if p.gap == "strictly_between":
            gap = f"greatest({gap} - 1, 0)"
        terms.append(f"{gap} / {float(p.fanout ** (p.height - k) and p.fanout ** (k - 1))}")
    return f"(1.0 - (0.0 + {' + '.join(terms)}) / {p.height})"


def tail_sql(z: str) -> str:
    return f"CASE WHEN sigma > 0 THEN least(1.0, {erfc_sql(f'({z} / (sigma * 1.4142135623730951))')}) WHEN {z} <= 0 THEN 1.0 ELSE 0.0 END"


def cycle_sql(p: T.TrustParams = P, tag: str = "", source: str = "it", state: str | None = None) -> str:
    """CTEs st, pr, rh, sc, nn of one cycle over ``source``; ``state``: relation (node_id, cur) or none for all ones."""
    path = f"unnest([{', '.join(f'{k * L} + leaf // {p.fanout ** (p.height - k)}' for k in range(1, p.height + 1))}])"
    weights = {"min": "min(s)", "mean": "avg(s)", "weighted": "sum(k * s) / sum(k)"}[p.combine]
    score0 = {
        "normal": tail_sql("z"),
        "laplace": "CASE WHEN spread > 0 THEN exp(-z / spread) ELSE 1.0 END",
        "empirical": "1.0 - percent_rank() OVER (PARTITION BY event_key ORDER BY z)",
    }[p.distribution]
    seen = f"LEFT JOIN {state} s USING (node_id)" if state else ""
    cur = "coalesce(s.cur, 1.0)" if state else "1.0"
    before = f"(SELECT node_id, cur FROM {state})" if state else "(SELECT CAST(NULL AS BIGINT) AS node_id, CAST(NULL AS DOUBLE) AS cur WHERE false)"
    return f"""st{tag} AS (SELECT *, avg(z) OVER (PARTITION BY event_key) AS spread FROM (SELECT *, abs(value - mu) AS z FROM (
  SELECT *, avg(value) OVER (PARTITION BY event_key) AS mu, stddev_pop(value) OVER (PARTITION BY event_key) AS sigma FROM {source}))),
s0{tag} AS (SELECT *, {score0} AS inter0 FROM st{tag}),
pd{tag} AS (SELECT a.event_key, a.item_id AS a_id, b.item_id AS b_id, abs(a.value - b.value) AS dist, {sim_sql(p, 'a.leaf', 'b.leaf')} AS sim
  FROM {source} a JOIN {source} b ON a.event_key = b.event_key AND a.item_id < b.item_id),
th{tag} AS (SELECT event_key, avg(dist) AS mean_dist FROM pd{tag} GROUP BY 1),
pe{tag} AS (SELECT pd{tag}.*, CASE WHEN dist < {p.near} * mean_dist THEN 1 - sim WHEN dist > {p.far} * mean_dist THEN -sim ELSE 0.0 END AS rho FROM pd{tag} JOIN th{tag} USING (event_key)),
ef{tag} AS (SELECT item_id, sum(rho) AS rho FROM (SELECT a_id AS item_id, rho FROM pe{tag} UNION ALL SELECT b_id, rho FROM pe{tag}) GROUP BY 1),
rh{tag} AS (SELECT *, CASE WHEN hi > lo THEN 2 * (rho - lo) / (hi - lo) - 1 ELSE 0.0 END AS rho_norm FROM (
  SELECT s0{tag}.*, coalesce(ef{tag}.rho, 0.0) AS rho, min(coalesce(ef{tag}.rho, 0.0)) OVER (PARTITION BY event_key) AS lo, max(coalesce(ef{tag}.rho, 0.0)) OVER (PARTITION BY event_key) AS hi FROM s0{tag} LEFT JOIN ef{tag} USING (item_id))),
za{tag} AS (SELECT *, greatest(z - rho_norm * {p.c_p} * sigma, 0) AS z_adj FROM rh{tag}),
ia{tag} AS (SELECT *, {'inter0' if p.c_p == 0 else tail_sql('z_adj')} AS inter FROM za{tag}),
ps{tag} AS (SELECT item_id, node_id, node_id // {L} AS k FROM (SELECT item_id, {path} AS node_id FROM {source})),
cu{tag} AS (SELECT item_id, {weights} AS cur FROM (SELECT ps{tag}.item_id, ps{tag}.k, {cur} AS s FROM ps{tag} {seen}) GROUP BY 1),
sc{tag} AS (SELECT ia{tag}.*, cur, {p.c_d} * cur + {1 - p.c_d} * inter AS next FROM ia{tag} JOIN cu{tag} USING (item_id)),
ni{tag} AS (SELECT node_id, avg(next) AS inter FROM sc{tag} JOIN ps{tag} USING (item_id) GROUP BY 1),
nn{tag} AS (SELECT node_id, CASE WHEN i.inter IS NULL THEN b.cur ELSE {p.c_n} * coalesce(b.cur, 1.0) + {1 - p.c_n} * i.inter END AS cur FROM {before} b FULL JOIN ni{tag} i USING (node_id))"""


def r6(c: str, name: str | None = None) -> str:
    return f"{round6_sql(c)} AS {name or c}"


def full(p: T.TrustParams, select: str, leaf: str | None = None) -> str:
    return f"WITH {items_sql(p, leaf)}, {cycle_sql(p)} {select}"


# --- network and provenance ---------------------------------------------------------------------------------

TREE_SQL = " UNION ALL ".join(
    f"SELECT CAST({k * L} + i AS BIGINT) AS node_id, {k} AS level, i AS pos, {'CAST(NULL AS BIGINT)' if k == 1 else f'{(k - 1) * L} + i // 8'} AS parent_id FROM range({8 ** (k - 1)}) t(i)" for k in range(1, 6)
)
DIM_SQL = f"""SELECT CAST({L} AS BIGINT) AS node_id, 1 AS level, CAST(0 AS BIGINT) AS pos, CAST(NULL AS BIGINT) AS parent_id
UNION ALL SELECT {2 * L} + r_regionkey, 2, r_regionkey, {L} FROM region
UNION ALL SELECT {3 * L} + n_nationkey, 3, n_nationkey, {2 * L} + n_regionkey FROM nation
UNION ALL SELECT {4 * L} + s_suppkey, 4, s_suppkey, {3 * L} + s_nationkey FROM supplier"""


@query("trust_tree", TREE_SQL)
def trust_tree(spark, sf_dir):
    return T.complete_tree(spark, 8, 5)


def dim_tree(spark, sf_dir):
    return T.dimension_tree(*(load(spark, sf_dir, t) for t in ("supplier", "nation", "region")))


query("trust_dim_tree", DIM_SQL)(dim_tree)


@query(
    "trust_roles",
    f"""WITH t AS ({DIM_SQL}), c AS (SELECT parent_id, count(*) AS n FROM t WHERE parent_id IS NOT NULL GROUP BY 1)
SELECT t.node_id, coalesce(n, 0) AS children, CASE WHEN t.parent_id IS NULL THEN 'server' WHEN n IS NULL THEN 'terminal' WHEN n = 1 THEN 'simple' ELSE 'aggregate' END AS role
FROM t LEFT JOIN c ON t.node_id = c.parent_id""",
)
def trust_roles(spark, sf_dir):
    return T.classify_nodes(dim_tree(spark, sf_dir))


@query("trust_window", f"WITH {items_sql()} SELECT event_key, item_id, {r6('value')}, leaf FROM it")
def trust_window(spark, sf_dir):
    return items(spark, sf_dir).select("event_key", "item_id", round6("value").alias("value"), "leaf")


@query("trust_paths", f"WITH {items_sql()}, {cycle_sql()} SELECT item_id, node_id, k AS level FROM ps")
def trust_paths(spark, sf_dir):
    paths = T.attach_path(items(spark, sf_dir), 8, 5)
    return paths.select("item_id", F.explode("path").alias("node_id")).select("item_id", "node_id", F.expr(f"node_id div {L}").alias("level"))


@query("trust_agg_items", f"WITH {items_sql()} SELECT event_key, {4 * L} + leaf // 8 AS node_id, {r6('avg(value)', 'value')}, count(*) AS members FROM it GROUP BY 1, 2")
def trust_agg_items(spark, sf_dir):
    return T.aggregate_items(items(spark, sf_dir), 8, 5, 4).withColumn("value", round6("value"))


@query(
    "trust_prov_check",
    f"""WITH {items_sql()}, e AS (SELECT item_id, unnest(['two parents', 'edge not in network']) AS problem FROM it WHERE item_id % 1000 = 1) SELECT item_id, problem FROM e""",
)
def trust_prov_check(spark, sf_dir):
    """Good paths, and for the first item of every tenth hundred of events one foreign edge that also forks its path."""
    its = items(spark, sf_dir)
    prov = T.provenance_edges(its, 8, 5)
    bad = its.where("item_id % 1000 = 1").select("item_id", (5 * L + F.col("leaf")).alias("node"), F.lit(3 * L + 1).cast("long").alias("parent"))
    fine = T.validate_provenance(prov.unionByName(bad), T.complete_tree(spark, 8, 5))
    return fine.where("problem not in ('not one root', 'root is not the server')")


@query("trust_select", f"WITH {items_sql()} SELECT event_key, count(*) AS n FROM it WHERE value > 1000 AND leaf // 512 = 3 GROUP BY 1")
def trust_select(spark, sf_dir):
    """A selection inside the network: the subtree below the fourth node of level 2."""
    its = items(spark, sf_dir)
    return its.where((F.col("value") > 1000) & (F.expr("leaf div 512") == 3)).groupBy("event_key").agg(F.count("*").alias("n"))


# --- scores ----------------------------------------------------------------------------------------------------

STATE_SQL = f"SELECT node_id, 0.25 + (node_id % 97) / 130.0 AS cur FROM ({TREE_SQL})"


def made_state(spark) -> DataFrame:
    """A state that differs between nodes, by integer arithmetic."""
    return T.complete_tree(spark, 8, 5).select("node_id", (0.25 + F.col("node_id") % 97 / 130.0).alias("cur"))


for _name, _combine in (("trust_current", "min"), ("trust_current_mean", "mean"), ("trust_current_weighted", "weighted")):
    _p = P.but(combine=_combine)

    def _current(spark, sf_dir, p=_p):
        return T.current_score(items(spark, sf_dir), made_state(spark), p).select("item_id", round6("cur").alias("cur"))

    query(_name, f"WITH made AS ({STATE_SQL}), {items_sql()}, {cycle_sql(_p, state='made')} SELECT item_id, {r6('cur')} FROM cu")(_current)


def tree_items(spark, sf_dir) -> DataFrame:
    """One aggregate provenance per event: leaves meet level by level; scores from the made state, values at the leaves."""
    its = items(spark, sf_dir).select("event_key", "leaf", "value").groupBy("event_key", "leaf").agg(F.max("value").alias("value"))
    out = None
    for k in range(1, 6):
        node = (k * L + F.floor(F.col("leaf") / 8 ** (5 - k))).cast("long")
        up = F.lit(None).cast("long") if k == 1 else ((k - 1) * L + F.floor(F.col("leaf") / 8 ** (6 - k))).cast("long")
        part = its.groupBy(F.col("event_key").alias("item_id"), node.alias("node"), up.alias("parent")).agg(F.max("value").alias("value")).withColumn("level", F.lit(k))
        out = part if out is None else out.unionByName(part)
    return out.withColumn("score", 0.25 + F.col("node") % 97 / 130.0)


def tree_sql(op: str) -> str:
    ctes = [f"{items_sql()}", "lv AS (SELECT event_key AS item_id, leaf, max(value) AS value FROM it GROUP BY 1, 2)"]
    prev = None
    for k in range(5, 0, -1):
        node, up = f"{k * L} + leaf // {8 ** (5 - k)}", f"{(k - 1) * L} + leaf // {8 ** (6 - k)}"
        ctes.append(f"n{k} AS (SELECT item_id, {node} AS node, {up if k > 1 else 'NULL'} AS parent, max(value) AS value FROM lv GROUP BY 1, 2, 3)")
        own = "0.25 + (n.node % 97) / 130.0"
        if prev is None:
            ctes.append(f"c{k} AS (SELECT n.*, {own} AS cur FROM n{k} n)")
        else:
            agg = {"mean": "avg(cur)", "argmin": "arg_min(cur, value)", "argmax": "arg_max(cur, value)"}[op]
            ctes.append(f"c{k} AS (SELECT n.*, least({own}, coalesce(b.below, {own})) AS cur FROM n{k} n LEFT JOIN (SELECT item_id, parent AS node, {agg} AS below FROM c{prev} GROUP BY 1, 2) b USING (item_id, node))")
        prev = k
    return f"WITH {', '.join(ctes)} SELECT item_id, {r6('cur')} FROM c1"


@query("trust_current_tree", tree_sql("mean"))
def trust_current_tree(spark, sf_dir):
    return T.current_score_tree(tree_items(spark, sf_dir), 5, "mean").select("item_id", round6("cur").alias("cur"))


@query("trust_current_argext", tree_sql("argmax"))
def trust_current_argext(spark, sf_dir):
    return T.current_score_tree(tree_items(spark, sf_dir), 5, "argmax").select("item_id", round6("cur").alias("cur"))


def _scores(name: str, p: T.TrustParams, op, columns: list[str], relation: str):
    picks = ", ".join(c if c in ("event_key", "item_id", "a_item_id", "b_item_id", "node_id") else r6(c) for c in columns)

    def run(spark, sf_dir):
        out = op(items(spark, sf_dir, p), p)
        return out.select(*[c if c.endswith(("_id", "_key")) else round6(c).alias(c) for c in columns])

    query(name, full(p, f"SELECT {picks} FROM {relation}"))(run)


_scores("trust_value_score", P, T.value_score, ["event_key", "item_id", "inter0"], "s0")
_scores("trust_value_laplace", P.but(distribution="laplace"), T.value_score, ["item_id", "inter0"], "s0")
_scores("trust_value_empirical", P.but(distribution="empirical"), T.value_score, ["item_id", "inter0"], "s0")
_scores("trust_pair_effect", P, T.pair_effect, ["event_key", "a_item_id", "b_item_id", "dist", "sim", "rho"], "(SELECT event_key, a_id AS a_item_id, b_id AS b_item_id, dist, sim, rho FROM pe)")
_scores("trust_path_sim", P.but(gap="strictly_between"), T.pair_effect, ["a_item_id", "b_item_id", "sim"], "(SELECT a_id AS a_item_id, b_id AS b_item_id, sim FROM pe)")
_scores("trust_thresholds", P, T.distance_thresholds, ["event_key", "mean_dist", "near", "far"], "(SELECT event_key, mean_dist, 0.2 * mean_dist AS near, 0.8 * mean_dist AS far FROM th)")
_scores("trust_rho", P, T.group_effect, ["event_key", "item_id", "rho", "rho_norm"], "rh")
_scores("trust_intermediate", P, T.intermediate_score, ["item_id", "z_adj", "inter"], "ia")
_scores("trust_item_next", P, lambda i, p: T.trust_cycle(i, None, p)[0], ["item_id", "cur", "inter", "next"], "sc")
_scores("trust_node_inter", P, lambda i, p: T.node_intermediate(T.trust_cycle(i, None, p)[0], p), ["node_id", "inter"], "ni")
_scores("trust_node_next", P, lambda i, p: T.trust_cycle(i, None, p)[1], ["node_id", "cur"], "nn")
_scores("trust_ablate_value_only", P.but(c_p=0.0), lambda i, p: T.trust_cycle(i, None, p)[0], ["item_id", "next"], "sc")
_scores("trust_ablate_no_interdependency", P.but(c_d=0.0), lambda i, p: T.trust_cycle(i, None, p)[0], ["item_id", "next"], "sc")
_scores("trust_ablate_history_only", P.but(c_d=1.0, c_n=1.0), lambda i, p: T.trust_cycle(i, None, p)[1], ["node_id", "cur"], "nn")


@query("trust_sim_table", full(P, f"SELECT leaf_a, leaf_b, {r6('sim')} FROM (SELECT DISTINCT least(a.leaf, b.leaf) AS leaf_a, greatest(a.leaf, b.leaf) AS leaf_b, {sim_sql(P, 'least(a.leaf, b.leaf)', 'greatest(a.leaf, b.leaf)')} AS sim FROM it a JOIN it b USING (event_key))"))
def trust_sim_table(spark, sf_dir):
    return T.materialise_similarity(items(spark, sf_dir), 8, 5).withColumn("sim", round6("sim"))


@query("trust_tree_sim")
def trust_tree_sim(spark, sf_dir):
    """Edit similarity of the nation trees of every two regions: the region, its nations, its suppliers."""
    dims = dim_tree(spark, sf_dir)
    n = dims.where("level = 3").select(F.col("parent_id").alias("region"), F.col("node_id").alias("nation"))
    s = dims.where("level = 4").groupBy(F.col("parent_id").alias("nation")).agg(F.count("*").alias("suppliers"))
    trees = n.join(s, "nation", "left").groupBy("region").agg(F.array_sort(F.collect_list(F.struct(F.coalesce("suppliers", F.lit(0)).alias("n"), "nation"))).alias("kids"))
    kid = F.transform("kids", lambda k: F.struct(F.concat(F.lit("n"), k["n"].cast("string")).alias("label"), F.lit(0).alias("parent")))
    trees = trees.select("region", F.concat(F.array(F.struct(F.lit("r").alias("label"), F.lit(-1).alias("parent"))), kid).alias("tree"))
    a, b = (trees.select(F.col("region").alias(f"region_{x}"), F.col("tree").alias(f"tree_{x}")) for x in "ab")
    pairs = a.join(b, F.col("region_a") <= F.col("region_b"))
    return pairs.select("region_a", "region_b", T.tree_edit_similarity(spark, "tree_a", "tree_b").alias("sim"))


@query("trust_cycle", full(P, f"SELECT event_key, item_id, {r6('inter0')}, {r6('inter')}, {r6('cur')}, {r6('next')} FROM sc"))
def trust_cycle(spark, sf_dir):
    scored, _ = T.trust_cycle(items(spark, sf_dir))
    return scored.select("event_key", "item_id", *[round6(c).alias(c) for c in ("inter0", "inter", "cur", "next")])


# --- rounds ----------------------------------------------------------------------------------------------------------

ROUND = P.but(omega=10)


def round_items(spark, sf_dir, p: T.TrustParams = ROUND) -> DataFrame:
    out = rounds(raw_items(spark, sf_dir), ["event_key"], [F.col(c) for c in ORDER], p.omega)
    return out.select("event_key", (F.col("event_key") * 100_000 + F.col("rn")).alias("item_id"), F.col("rn").cast("long").alias("rn"), "round", "value", F.pmod(F.col("l_suppkey") * 41, F.lit(4096)).cast("long").alias("leaf"))


ROUND_SQL = f"""rd AS (SELECT event_key, event_key * 100000 + rn AS item_id, rn, CAST((rn - 1) // 10 AS INTEGER) AS round, value, CAST((l_suppkey * 41) % 4096 AS BIGINT) AS leaf FROM (
  SELECT *, l_partkey AS event_key, l_extendedprice / l_quantity AS value, row_number() OVER (PARTITION BY l_partkey ORDER BY {', '.join(ORDER)}) AS rn FROM lineitem)),
r0 AS (SELECT * FROM rd WHERE round = 0), r1 AS (SELECT * FROM rd WHERE round = 1)"""
TWO_ROUNDS = f"{ROUND_SQL}, {cycle_sql(ROUND, 'a', 'r0')}, {cycle_sql(ROUND, 'b', 'r1', 'nna')}"


@query("trust_evolve", f"WITH {TWO_ROUNDS} SELECT round, item_id, {r6('cur')}, {r6('next')} FROM (SELECT round, item_id, cur, next FROM sca UNION ALL SELECT round, item_id, cur, next FROM scb)")
def trust_evolve(spark, sf_dir):
    history, _ = T.trust_evolve(round_items(spark, sf_dir), ROUND, 2)
    return history.select("round", "item_id", round6("cur").alias("cur"), round6("next").alias("next"))


@query("trust_trend", f"WITH {TWO_ROUNDS} SELECT round, {r6('avg(next)', 'mean_next')}, {r6('avg(inter)', 'mean_inter')} FROM (SELECT round, inter, next FROM sca UNION ALL SELECT round, inter, next FROM scb) GROUP BY 1")
def trust_trend(spark, sf_dir):
    history, _ = T.trust_evolve(round_items(spark, sf_dir), ROUND, 2)
    return T.score_trend(history, F.lit(True)).select("round", round6("mean_next").alias("mean_next"), round6("mean_inter").alias("mean_inter"))


# --- uses of scores -----------------------------------------------------------------------------------------------------


@query("trust_explain", full(P, "SELECT item_id, CASE WHEN n = 1 THEN 'sole observation' ELSE 'deviates from other observations' END AS reason FROM (SELECT *, count(*) OVER (PARTITION BY event_key) AS n FROM s0) WHERE n = 1 OR inter0 < 0.1"))
def trust_explain(spark, sf_dir):
    return T.explain_low_score(T.value_score(items(spark, sf_dir)))


@query("trust_rank", full(P, "SELECT item_id, rank() OVER (PARTITION BY event_key ORDER BY round(next, 9) DESC) AS trust_rank FROM sc"))
def trust_rank(spark, sf_dir):
    scored, _ = T.trust_cycle(items(spark, sf_dir))
    return T.rank_items(scored.withColumn("next", F.round("next", 9))).select("item_id", F.col("trust_rank").cast("long").alias("trust_rank"))


@query("trust_filter", full(P, f"SELECT item_id, {r6('0.8 * next + 0.2 * inter0', 'combined')} FROM sc WHERE round(next, 9) >= 0.9"))
def trust_filter(spark, sf_dir):
    scored, _ = T.trust_cycle(items(spark, sf_dir))
    kept = T.select_trusted(scored.withColumn("rounded", F.round("next", 9)), 0.9, "rounded")
    return kept.select("item_id", round6(T.combine_factors(kept, {"next": 0.8, "inter0": 0.2})).alias("combined"))


@query("trust_query", full(P, f"SELECT event_key, {r6('avg(value)', 'mean_value')}, count(*) AS n FROM sc WHERE round(next, 9) >= 0.75 GROUP BY 1"))
def trust_query(spark, sf_dir):
    """The server answers from items of enough trust."""
    scored, _ = T.trust_cycle(items(spark, sf_dir))
    kept = scored.where(F.round("next", 9) >= 0.75)
    return kept.groupBy("event_key").agg(round6(F.avg("value")).alias("mean_value"), F.count("*").alias("n"))


@query(
    "trust_multi",
    "WITH b AS (SELECT l_suppkey AS event_key, unnest(['quantity', 'discount']) AS attribute, unnest([l_quantity, l_discount * 100]) AS value, l_partkey AS part FROM lineitem), "
    "s AS (SELECT *, abs(value - avg(value) OVER w) AS z, stddev_pop(value) OVER w AS sigma FROM b WINDOW w AS (PARTITION BY event_key, attribute)) "
    f"SELECT event_key, attribute, count(*) AS n, {r6('avg(' + tail_sql('z') + ')', 'mean_score')} FROM s GROUP BY 1, 2",
)
def trust_multi(spark, sf_dir):
    lines = load(spark, sf_dir, "lineitem").select(F.col("l_suppkey").alias("event_key"), F.col("l_partkey").alias("item_id"), F.col("l_quantity").alias("quantity"), (F.col("l_discount") * 100).alias("discount"))
    return T.trust_multi(lines, ["quantity", "discount"]).groupBy("event_key", "attribute").agg(F.count("*").alias("n"), round6(F.avg("inter0")).alias("mean_score"))


@query(
    "trust_labels",
    "WITH b AS (SELECT source AS event_key, CAST(quality AS DOUBLE) AS value FROM documents JOIN labels USING (doc_id)), s AS (SELECT *, abs(value - avg(value) OVER w) AS z, stddev_pop(value) OVER w AS sigma FROM b WINDOW w AS (PARTITION BY event_key)) "
    f"SELECT event_key, value, count(*) AS n, {r6('avg(' + tail_sql('z') + ')', 'score')} FROM s GROUP BY 1, 2",
)
def trust_labels(spark, sf_dir):
    """Quality labels as observations of their source."""
    docs = load(spark, sf_dir, "documents").select("doc_id", F.col("source").alias("event_key"))
    joined = docs.join(load(spark, sf_dir, "labels"), "doc_id").withColumn("value", F.col("quality").cast("double"))
    # Sources are few and unbounded in size: rows are summed by source and value first, and scored by the sums.
    sums = joined.groupBy("event_key", "value").agg(F.count("*").alias("n"))
    v, n = F.col("value"), F.col("n")
    stats = sums.groupBy(F.col("event_key").alias("key")).agg((F.sum(v * n) / F.sum(n)).alias("mu"), F.sum(n).alias("all"), F.sum(v * v * n).alias("squares"))
    sigma = F.sqrt(F.greatest(F.lit(0.0), F.col("squares") / F.col("all") - F.col("mu") * F.col("mu")))
    scored = sums.join(stats, F.col("event_key").eqNullSafe(F.col("key"))).withColumn("score", tail_score(F.abs(v - F.col("mu")), sigma))
    return scored.select("event_key", "value", "n", round6("score").alias("score"))


# --- experiments ------------------------------------------------------------------------------------------------------------


def _sweep(name: str, column: str, settings: list[tuple[int, T.TrustParams]], others: list[tuple] = ()):
    """One row per setting; ``others`` bring items and their SQL of their own."""
    parts, sql = [], []
    for value, p, source, source_sql in [*((v, p, items, items_sql(p)) for v, p in settings), *others]:
        parts.append((value, p, source))
        sql.append(f"SELECT {value} AS {column}, * FROM (WITH {source_sql}, {cycle_sql(p)} SELECT count(*) AS items, {r6('avg(next)', 'mean_next')}, {r6('min(next)', 'low_next')} FROM sc)")

    def run(spark, sf_dir):
        out = None
        for value, p, source in parts:
            scored, _ = T.trust_cycle(source(spark, sf_dir, p), None, p)
            row = scored.agg(F.count("*").alias("items"), round6(F.avg("next")).alias("mean_next"), round6(F.min("next")).alias("low_next")).select(F.lit(value).alias(column), "*")
            out = row if out is None else out.unionByName(row)
        return out

    query(name, " UNION ALL ".join(sql))(run)


_sweep("trust_wl_height", "height", [(h, P.but(height=h)) for h in (4, 5, 6)])


def supplier_items(spark, sf_dir, p: T.TrustParams) -> DataFrame:
    """The latest items of each supplier: groups of some 600 line items, which fill the largest windows."""
    raw = load(spark, sf_dir, "lineitem").select(F.col("l_suppkey").alias("event_key"), F.col("l_quantity").alias("value"), "*")
    kept = latest_window(raw, ["event_key"], [F.col(c).desc() for c in [*ORDER, "l_partkey"]], p.omega)
    leaf = F.pmod(F.col("l_partkey") * 41, F.lit(p.fanout ** (p.height - 1)))
    return kept.select("event_key", (F.col("event_key") * 100_000 + F.col("rn")).alias("item_id"), F.col("rn").cast("long").alias("rn"), F.col("value").cast("double").alias("value"), leaf.cast("long").alias("leaf"))


def supplier_items_sql(p: T.TrustParams) -> str:
    return f"""it AS (SELECT event_key, event_key * 100000 + rn AS item_id, rn, value, CAST((l_partkey * 41) % {p.fanout ** (p.height - 1)} AS BIGINT) AS leaf FROM (
  SELECT *, l_suppkey AS event_key, CAST(l_quantity AS DOUBLE) AS value, row_number() OVER (PARTITION BY l_suppkey ORDER BY {ORDER_SQL}, l_partkey DESC) AS rn FROM lineitem) WHERE rn <= {p.omega})"""


_sweep("trust_wl_omega", "omega", [], [(w, P.but(omega=w), supplier_items, supplier_items_sql(P.but(omega=w))) for w in (10, 20, 40, 80)])


def _apart(gap: int) -> tuple:
    leaf = f"(event_key * 41 + (rn - 1) * {1 + gap}) % {P.fanout ** (P.height - 1)}"
    return gap, P, lambda spark, sf_dir, p: items(spark, sf_dir, p, leaf), items_sql(P, leaf)


_sweep("trust_wl_interleave", "interleave", [], [_apart(gap) for gap in (0, 1, 3, 7)])


@query("trust_inject", f"WITH {ROUND_SQL}, n AS (SELECT max(event_key) AS n FROM rd) SELECT item_id, {r6('CAST((round * 104729) % 1000 AS DOUBLE)', 'value')} FROM rd, n WHERE event_key = (round * 7919) % n.n AND rn = round % 5 + 1 AND round = 0")
def trust_inject(spark, sf_dir):
    """Items that the injection changes; the events' number is the largest part key."""
    its = round_items(spark, sf_dir)
    events = its.agg(F.max("event_key")).first()[0] or 1
    return T.inject_wrong(its, events).where("injected").select("item_id", round6("value").alias("value"))


GAPS, PHASE = (0, 1, 3, 7), 10


def _sent_wrong(spark, sf_dir, wrong: list[bool], p: T.TrustParams) -> DataFrame:
    """Rounds of ``omega`` line items of each supplier, in four networks at once, one for each of ``GAPS`` between leaves.

    Values are quantities, brought to 100..110; the first leaf of each supplier sends 111 in rounds marked wrong.
    """
    raw = load(spark, sf_dir, "lineitem").withColumn("event_key", F.col("l_suppkey")).withColumn("value", 100 + F.col("l_quantity") / 5)
    its = rounds(raw, ["event_key"], [F.col(c) for c in ORDER if c != "l_suppkey"] + [F.col("l_partkey")], p.omega).where(F.col("round") < len(wrong))
    its = its.withColumn("place", F.pmod(F.col("rn") - 1, F.lit(p.omega)) + 1)
    bad = F.element_at(F.array(*[F.lit(x) for x in wrong]), F.col("round").cast("int") + 1) & (F.col("place") == 1)
    its = its.select("event_key", "round", "place", F.when(bad, 111.0).otherwise(F.col("value")).alias("value"))
    out, leaves = None, p.fanout ** (p.height - 1)
    for k, gap in enumerate(GAPS):
        net = T.assign_leaves(its, p, gap, place="place").withColumn("leaf", F.col("leaf") + k * leaves).withColumn("interleave", F.lit(gap))
        net = net.withColumn("event_key", F.col("event_key") * len(GAPS) + k)
        out = net if out is None else out.unionByName(net)
    return out.withColumn("item_id", (F.col("event_key") * 1000 + F.col("round")) * 1000 + F.col("place"))


def _injection(name: str, wrong: list[bool], doc: str):
    def run(spark, sf_dir):
        history, _ = T.trust_evolve(_sent_wrong(spark, sf_dir, wrong, P), P, len(wrong))
        network = F.element_at(F.array(*[F.lit(g) for g in GAPS]), (F.pmod("event_key", F.lit(len(GAPS))) + 1).cast("int"))
        first = history.where("item_id % 1000 = 1").groupBy(network.alias("interleave"), "round")
        return first.agg(*[round6(F.avg(c)).alias(f"mean_{c}") for c in ("cur", "inter", "next")])

    run.__doc__ = doc
    query(name)(run)


_injection("trust_wl_inject", [False] + [True] * PHASE, "Scores of the first leaf of each supplier over ten rounds of wrong values.")
_injection("trust_wl_recover", [True] * PHASE + [False] * PHASE, "The same over ten wrong rounds and ten of right values again.")
