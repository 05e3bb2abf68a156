from itertools import product

import pytest

from sensorspark.operators.stack_match import match_stacks
from sensorspark.plans.patterns import And, Not, Or, Pattern, PatternError, Prim, Seq, analyze, delayed, match, parse_pattern, to_plan
from sensorspark.plans.patterns.analyzer import cacheable
from sensorspark.workloads.patterns import stream, window_of

A, B, C, D = (Prim(t, t.lower()) for t in ("A", "B", "C", "D"))


def events(spark, rows):
    return spark.createDataFrame([(i, t, k, 1, 0) for i, (k, t) in enumerate(rows)], "event_id long, ts long, type string, user_id long, k long")


def found(spark, rows, expr, within, **how):
    out = match(events(spark, rows), Pattern(expr, within), **how)
    names = [c for c in out.columns if c.endswith("_ts") and c not in ("start_ts", "end_ts")]
    return sorted(tuple(r[n] for n in names) for r in out.collect())


def brute_seq(rows, types, within):
    at = [[t for k, t in rows if k == x] for x in types]
    return sorted(c for c in product(*at) if all(a < b for a, b in zip(c, c[1:])) and c[-1] - c[0] <= within)


ROWS = [("A", 1), ("B", 3), ("C", 4), ("A", 7), ("D", 8), ("C", 9), ("B", 12), ("D", 13), ("C", 15), ("A", 21), ("C", 26), ("D", 31)]


@pytest.mark.parametrize("within", [5, 8, 12, 30])
def test_sequence_equals_product(spark, within):
    assert found(spark, ROWS, Seq(A, C, D), within) == brute_seq(ROWS, "ACD", within)
    assert found(spark, ROWS, Seq(A, C, D), within, tighten=True) == brute_seq(ROWS, "ACD", within)


def test_negation_places(spark):
    assert found(spark, ROWS, Seq(A, Not(B), C), 10) == [(a, c) for a, c in brute_seq(ROWS, "AC", 10) if not any(a < t < c for k, t in ROWS if k == "B")]
    lead = [(a, c) for a, c in brute_seq(ROWS, "AC", 10) if not any(c - 10 < t < a for k, t in ROWS if k == "B")]
    assert found(spark, ROWS, Seq(Not(B), A, C), 10) == lead
    trail = [(a, c) for a, c in brute_seq(ROWS, "AC", 10) if not any(c < t < a + 10 for k, t in ROWS if k == "D")]
    assert found(spark, ROWS, Seq(A, C, Not(D)), 10) == trail


def test_adjacent_negations_commute(spark):
    assert found(spark, ROWS, Seq(A, Not(B), Not(D), C), 20) == found(spark, ROWS, Seq(A, Not(D), Not(B), C), 20)


def test_bound_by_sibling(spark):
    """No C after the inner B and before the sibling's first event."""
    rows = [("A", 1), ("B", 2), ("C", 3), ("A", 4), ("D", 5), ("B", 6), ("D", 7), ("C", 8)]
    got = found(spark, rows, Seq(A, Seq(B, Not(C)), Seq(D, Prim("C", "c2"))), 20)
    assert got == [(1, 6, 7, 8), (4, 6, 7, 8)]
    assert delayed(Seq(A, Seq(B, Not(C)), Seq(D, Prim("C", "c2")))) == ["b/c"]


def test_and_or(spark):
    pairs = sorted((a, c) for k, a in ROWS for m, c in ROWS if k == "A" and m == "C" and abs(a - c) <= 6)
    assert found(spark, ROWS, And(A, C), 6) == pairs
    assert len(match(events(spark, ROWS), Pattern(Or(Seq(A, B), D), 5)).collect()) == len(brute_seq(ROWS, "AB", 5)) + 3
    none = [(a,) for k, a in ROWS if k == "A" and not any(a - 6 <= t <= a for m, t in ROWS if m == "C")]
    assert found(spark, ROWS, And(A, Not(C)), 6) == none


def test_stack_engine_equals_joins(spark, small):
    ev, w = stream(spark, small), window_of(small)
    a = {tuple(r) for r in match_stacks(ev, ["V0", "C0", "S0"], w).collect()}
    m = match(ev, Pattern(Seq(Prim("V0", "x"), Prim("C0", "y"), Prim("S0", "z")), w))
    assert a == {tuple(r) for r in m.select("x_event_id", "y_event_id", "z_event_id").collect()} and a


def test_parser_and_plan():
    p = parse_pattern('SEQ(V0 a, !SEQ(E0 b, E1 c; b.user_id = a.user_id), S0 d [k > 3]; d.k = a.k) WITHIN 2 hours KEY user_id RETURN a, d')
    assert p.within == 7_200_000_000 and p.key == "user_id" and p.returns == ("a", "d")
    assert to_plan(p).explain().splitlines()[2].strip().startswith("!WindowSeq")
    for bad in ("SEQ(A a", "SEQ(A a) WITHIN x", "SEQ(A a) WITHIN 5 s and"):
        with pytest.raises(PatternError):
            parse_pattern(bad)


@pytest.mark.parametrize("expr", [Seq(A, A), Not(A), Seq(Not(A)), Seq(A, Not(Not(B))), Seq(Seq(A, B), Seq(C, D, where=("c.k = a.k",))), Seq(A, B, where=("z.k = a.k",))])
def test_analysis_refuses(expr):
    with pytest.raises(PatternError):
        analyze(Pattern(expr, 5))


def test_cache_only_without_negation_and_outer_conditions():
    assert cacheable(Seq(A, B)) and not cacheable(Seq(A, Not(B), C)) and not cacheable(Seq(A, B, where=("a.k = z.k",)))


def test_empty_stream(spark):
    assert match(events(spark, [])
                 if False else spark.createDataFrame([], "event_id long, ts long, type string, user_id long, k long"), Pattern(Seq(A, B), 5)).count() == 0


def test_deeper_positive_nesting_is_flat_only_if_bounds_coincide(spark):
    """Inside a sequence an inner sequence has the same neighbours as its parts; beside an AND its leading negation reaches back a window instead."""
    import random

    random.seed(2)
    rows = [(random.choice("ABCD"), 3 * t) for t in range(60)]
    for nested, flat in (
        (Seq(A, Seq(B, C), D), Seq(A, B, C, D)),
        (Seq(Seq(A, B), Seq(C, D)), Seq(A, B, C, D)),
        (Seq(A, Seq(Not(D), B), C), Seq(A, Not(D), B, C)),
        (Seq(Seq(A, Not(D)), B), Seq(A, Not(D), B)),
    ):
        assert found(spark, rows, nested, 40) == found(spark, rows, flat, 40) != []
    inner = found(spark, rows, And(A, Seq(Not(D), B, C)), 40)
    assert inner != found(spark, rows, And(A, Seq(B, C)), 40) and set(inner) < set(found(spark, rows, And(A, Seq(B, C)), 40))


@pytest.mark.parametrize("name", ["pat_and", "pat_constraint", "pat_neg_lead", "pat_neg_trail", "pat_or", "pat_outer3", "pat_pred_local", "pat_return", "pat_seq"])
def test_the_window_is_that_of_the_sql_at_any_scale(spark, small, name):
    import duckdb

    from sensorspark import workloads
    from verify_oracles import rows_of

    con = duckdb.connect()
    con.execute("SET TimeZone='UTC'")
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{small}/events.parquet'")
    assert rows_of(workloads.QUERIES[name](spark, small).toArrow()) == rows_of(con.sql(workloads.ORACLES[name]).to_arrow_table())


def test_plain_negated_chains_keep_one_row_a_start(spark):
    """The same matches as with a condition that always holds, which asks for whole chains; and a row for each start."""
    import random

    from sensorspark.plans.patterns.compiler import Compiler

    random.seed(6)
    rows = [(random.choice("ABCD"), 2 * t) for t in range(80)]
    chain = Seq(B, Seq(C, D))
    held = Seq(B, Seq(C, D), where=("b.ts < d.ts",))
    for w in (10, 40):
        assert found(spark, rows, Seq(A, Not(chain), Prim("A", "z")), w) == found(spark, rows, Seq(A, Not(held), Prim("A", "z")), w) != []
    c = Compiler(events(spark, rows), Pattern(chain, 40), False)
    part = c.earliest(chain)
    assert part.df.count() == part.df.select("scope", part.start).distinct().count() < Compiler(events(spark, rows), Pattern(chain, 40), False).compile(chain, True).df.count()


def test_conditions_of_negations_forbid_before_matches_are_built(spark):
    """Against all triples in plain Python: conditions on the start, the end and both, keyless chains and single events, ks that are null; the plan has no anti join."""
    import random

    random.seed(9)
    rows = [(i, 2 * (i // 2), random.choice("ABCD"), 1, random.choice([None, *range(8)])) for i in range(90)]
    ev = spark.createDataFrame(rows, "event_id long, ts long, type string, user_id long, k long")
    of = lambda t: [r for r in rows if r[2] == t]
    less = lambda x, y: x is not None and y is not None and x < y
    w = 40
    pairs = [(a, d) for a, d in product(of("A"), of("D")) if a[1] < d[1] <= a[1] + w]
    chains = [(b, c) for b, c in product(of("B"), of("C")) if b[1] < c[1]]
    cases = [
        (Seq(A, Not(Seq(B, C, where=("b.k < a.k",))), D), lambda a, d: [x for x in chains if less(x[0][4], a[4])]),
        (Seq(A, Not(Seq(B, C, where=("a.k < c.k",))), D), lambda a, d: [x for x in chains if less(a[4], x[1][4])]),
        (Seq(A, Not(Seq(B, C, where=("b.k < c.k", "b.k < a.k"))), D), lambda a, d: [x for x in chains if less(x[0][4], x[1][4]) and less(x[0][4], a[4])]),
        (Seq(A, Not(B), D, where=("b.k < a.k",)), lambda a, d: [(b, b) for b in of("B") if less(b[4], a[4])]),
        (Seq(A, Not(B), D, where=("b.k < d.k",)), lambda a, d: [(b, b) for b in of("B") if less(b[4], d[4])]),
    ]
    for i, (expr, forbid) in enumerate(cases):
        m = match(ev, Pattern(expr, w)).select("a_event_id", "d_event_id")
        want = sorted((a[0], d[0]) for a, d in pairs if not any(a[1] < x[0][1] and x[1][1] < d[1] for x in forbid(a, d)))
        assert sorted(map(tuple, m.collect())) == want and 0 < len(want) < len(pairs)
        assert ("LeftAnti" in m._jdf.queryExecution().optimizedPlan().toString()) == (i == 4)


def joins_of(plan) -> list:
    below = plan.children()
    return [x for i in range(below.size()) for x in joins_of(below.apply(i))] + ([plan] if plan.nodeName() == "Join" else [])


@pytest.mark.parametrize("name", ["pat_cached", "pat_q10", "pat_recompute", "pat_nested_pos", "pat_pred_corr"])
def test_groups_inside_a_sequence_are_not_stored(spark, small, name):
    """Matches grow at the left side of joins, only single events are held at the right; nothing is written between."""
    from sensorspark import workloads

    plan = workloads.QUERIES[name](spark, small)._jdf.queryExecution().optimizedPlan()
    joins = joins_of(plan)
    assert len(joins) >= 3 and not any(joins_of(j.right()) for j in joins)
    assert "ExistingRDD" not in plan.toString() and "LogicalRDD" not in plan.toString()


def test_flat_sequences_match_as_nested_ones(spark):
    """Against evaluation by groups (``tighten``): conditions and negations at each depth, ks that are null."""
    import random

    random.seed(12)
    rows = [(i, 2 * (i // 2), random.choice("ABCD"), 1, random.choice([None, *range(6)])) for i in range(70)]
    ev = spark.createDataFrame(rows, "event_id long, ts long, type string, user_id long, k long")
    z, y = Prim("A", "z"), Prim("B", "y")
    for expr in (
        Seq(A, Seq(B, C, where=("b.k < c.k",)), D, where=("a.k < d.k",)),
        Seq(A, Seq(B, C, where=("b.k > a.k",)), D, where=("a.k < d.k",)),
        Seq(A, Seq(B, Not(C)), Seq(D, z), y),
        Seq(Seq(A, Not(C)), Seq(Not(y), B, Seq(D, z))),
        Seq(A, Seq(B, Not(Seq(C, y, where=("c.k < y.k",))), D), z),
        Seq(Not(C), A, Seq(B, And(D, z)), Not(y)),
    ):
        names = [f"{v}_event_id" for v in "abdzcy"]
        one, two = (match(ev, Pattern(expr, 30), tighten) for tighten in (False, True))
        keep = [n for n in names if n in one.columns]
        assert set(one.columns) == set(two.columns)
        got = sorted(map(tuple, one.select(*keep).collect()))
        assert got == sorted(map(tuple, two.select(*keep).collect())) != []
