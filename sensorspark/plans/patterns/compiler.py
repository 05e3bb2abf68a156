"""Patterns as DataFrame joins on window scopes.

Time is cut into bins of the window's length. A match belongs to the bin of its first event, and every
event is copied to the scopes of the bins whose matches it can touch, so all joins of a pattern are
equalities on scope (and key) with the time order as residual: one shuffle layout for the whole plan, no
range join, and each match is found in one scope only. A sequence inside a sequence is read as its parts, which have
the same neighbours there: rows grow part by part and only single events are held at the other side of a join, so
no intermediate result is stored. Negative parts follow as anti joins once both their bounds are known. A negative
part with conditions on what comes before it gives each row there the time from which the next part comes too late,
so matches that it forbids are never built.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field
from itertools import count

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .analyzer import REFERENCE, analyze, referenced
from .ast import And, Not, Or, Pattern, Prim, Seq, all_variables

ATTRIBUTES = ("event_id", "ts", "user_id", "k")


@dataclass
class Part:
    """A compiled positive part: columns scope, [key], start, end, var_attribute; negations that wait for an outer bound."""

    df: DataFrame
    start: str
    end: str
    lead: list = field(default_factory=list)
    trail: list = field(default_factory=list)
    later: list[str] = field(default_factory=list)  #: conditions on outer variables


def column_of(condition: str) -> str:
    return REFERENCE.sub(lambda m: f"{m[1]}_{m[2]}", condition)


def constraint_window(kind: str, place: str, start: Column, end: Column, before: Column | None, after: Column | None, within: int) -> tuple[Column, Column]:
    """(lo, hi) of a part: in a sequence between its neighbours, or reaching ``within`` from the far end of the match; else the last window."""
    if kind != "seq":
        return end - within, end
    return (end - within if place == "lead" else before), (start + within if place == "trail" else after)


def plain(node) -> bool:
    """A sequence of primitives and plain sequences, without negations and conditions between its parts."""
    return isinstance(node, Prim) or isinstance(node, Seq) and not node.where and all(plain(p) for p in node.parts)


def flat(node: Seq) -> Seq:
    """``node`` with the parts and conditions of the sequences inside it in their places."""
    parts, where = [], list(node.where)
    for p in node.parts:
        if isinstance(p, Seq):
            p = flat(p)
            parts += p.parts
            where += p.where
        else:
            parts.append(p)
    return Seq(*parts, where=where)


def columns_of(conditions, of) -> list[str]:
    """Columns of the variables ``of`` that conditions read."""
    return sorted({f"{m[1]}_{m[2]}" for c in conditions for m in REFERENCE.finditer(c) if m[1] in of})


def conditions_in(node) -> list[str]:
    """Conditions between variables, at any depth."""
    if isinstance(node, Prim):
        return []
    if isinstance(node, Not):
        return conditions_in(node.part)
    return [*node.where, *[c for p in node.parts for c in conditions_in(p)]]


class Compiler:
    def __init__(self, events: DataFrame, pattern: Pattern, tighten: bool):
        self.pattern, self.tighten, self.ids = pattern, tighten, count()
        self.keys = ["scope"] + ([pattern.key] if pattern.key else [])
        w = pattern.within
        self.events = events
        own = F.floor(F.col("ts") / w)
        self.scopes = {False: F.array(own, own - 1), True: F.array(own - 1, own, own + 1)}

    def prim(self, node: Prim, negative: bool, limits: DataFrame | None) -> Part:
        rows = self.events.where(F.col("type") == node.type)
        if node.where:
            rows = rows.where(node.where)
        rows = rows.withColumn("scope", F.explode(self.scopes[negative]))
        if limits is not None:
            rows = rows.join(limits, self.keys).where("ts > __lo and ts < __hi").drop("__lo", "__hi")
        n = next(self.ids)
        keep = [F.col(a).alias(f"{node.var}_{a}") for a in ATTRIBUTES]
        return Part(rows.select(*self.keys, F.col("ts").alias(f"s{n}"), F.col("ts").alias(f"e{n}"), *keep), f"s{n}", f"e{n}")

    def compile(self, node, negative: bool = False, limits: DataFrame | None = None) -> Part:
        if isinstance(node, Prim):
            return self.prim(node, negative, limits)
        if isinstance(node, Seq):
            out = self.seq(node, negative, limits)
        elif isinstance(node, And):
            out = self.conj(node, negative, limits)
        else:
            out = self.disj(node, negative, limits)
        return out

    def filtered(self, df: DataFrame, node, inside: set[str], later: list[str]) -> tuple[DataFrame, list[str]]:
        for c in node.where:
            if referenced(c) <= inside:
                df = df.where(column_of(c))
            elif referenced(c) - set(all_variables(node)):
                later = [*later, c]
        return df, later

    def seq(self, node: Seq, negative: bool, limits: DataFrame | None) -> Part:
        w = self.pattern.within
        node = node if self.tighten else flat(node)
        places = [p for p in node.parts if not isinstance(p, Not)]
        order = sorted(range(len(places)), key=lambda i: not isinstance(places[i], Prim)) if self.tighten else range(len(places))
        done: dict[int, Part] = {}
        df, later, waiting, settled = None, [], [], set()
        open_, used = list(node.where), set()
        for i in order:
            hull = self.hull(df, done, i) if self.tighten and df is not None and not isinstance(places[i], Prim) else limits
            part = self.compile(places[i], negative, hull)
            later += part.later
            if df is None:
                df = part.df if negative else self.spread(part.df)
            else:
                cond, until = [F.col(f"a.{k}") == F.col(f"b.{k}") for k in self.keys], []
                if i - 1 in done:
                    known = {v for j in done for v in all_variables(places[j])}
                    for at, p in self.between(node, i):
                        late = self.barrier(df, (p.part, self.outside(node, p)), F.col(done[i - 1].end), known)
                        if late is not None:
                            df, name = late
                            until.append(name)
                            cond.append(F.col(name).isNull() | (F.col(name) >= F.col(part.start)))
                            settled.add(at)
                if not self.tighten:  # all before are in order: the last of them and the first bind
                    cond += [F.col(done[i - 1].end) < F.col(part.start), F.col(part.end) - F.col(done[0].start) <= w]
                for j, other in done.items() if self.tighten else ():
                    if j < i:
                        cond += [F.col(other.end) < F.col(part.start), F.col(part.end) - F.col(other.start) <= w]
                    else:
                        cond += [F.col(part.end) < F.col(other.start), F.col(other.end) - F.col(part.start) <= w]
                df = df.alias("a").join(part.df.alias("b"), cond).drop(*[F.col(f"b.{k}") for k in self.keys], *until)
            done[i] = part
            inside = {v for j in done for v in all_variables(places[j])}
            waiting, ready = [], waiting + part.later
            for c in ready:
                if referenced(c) <= inside:
                    df, later = df.where(column_of(c)), [x for x in later if x != c]
                else:
                    waiting.append(c)
            if not self.tighten:
                for c in [c for c in open_ if referenced(c) <= inside]:
                    df = df.where(column_of(c))
                    open_.remove(c)
                    used.add(c)
                for at, p in self.between(node, i) if i else ():
                    neg = (p.part, self.outside(node, p))
                    if at not in settled and {v for c in (*neg[1], *conditions_in(p.part)) for v in referenced(c)} - set(all_variables(p.part)) <= inside:
                        df = self.without(df, neg, F.col(done[i - 1].end), F.col(part.start), False)
                        settled.add(at)
        first, last = done[0], done[len(places) - 1]
        n = next(self.ids)
        df = df.withColumn(f"s{n}", F.col(first.start)).withColumn(f"e{n}", F.col(last.end))
        df, later = self.filtered(df, Seq(*node.parts, where=[c for c in node.where if c not in used]), {v for p in places for v in all_variables(p)}, later)
        out = Part(df, f"s{n}", f"e{n}", later=later)
        at = -1
        for place, p in enumerate(node.parts):
            if place in settled:
                continue
            if not isinstance(p, Not):
                at += 1
                mine = done[at]
                for neg in mine.lead:
                    self.deny(out, neg, done[at - 1].end if at else None, mine.start, node)
                for neg in mine.trail:
                    self.deny(out, neg, mine.end, done[at + 1].start if at + 1 in done else None, node)
                continue
            self.deny(out, (p.part, self.outside(node, p)), done[at].end if at >= 0 else None, done[at + 1].start if at + 1 in done else None, node)
        return out

    def spread(self, df: DataFrame) -> DataFrame:
        """The first events by scope over all tasks: what grows from them is much more than what is read, and later joins keep the layout."""
        return df.repartition(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), *self.keys)

    @staticmethod
    def between(node: Seq, i: int) -> list[tuple[int, Not]]:
        """(place, negation) right before the ``i``-th positive part."""
        at, out = -1, []
        for place, p in enumerate(node.parts):
            if isinstance(p, Not):
                out += [(place, p)] if at == i - 1 else []
            else:
                at += 1
        return out

    @staticmethod
    def outside(node, p: Not) -> tuple[str, ...]:
        """Conditions of ``node`` on the variables of its negation ``p``."""
        return tuple(c for c in node.where if referenced(c) & set(all_variables(p.part)))

    def hull(self, df: DataFrame, done: dict[int, Part], i: int) -> DataFrame:
        """(keys, __lo, __hi): per scope, the span in which any outer partial match can take part ``i``."""
        before = [done[j].end for j in done if j < i]
        after = [done[j].start for j in done if j > i]
        some = next(iter(done.values()))
        lo = F.min(F.greatest(*[F.col(c) for c in before]) if len(before) > 1 else F.col(before[0])) if before else F.min(F.col(some.end)) - self.pattern.within - 1
        hi = F.max(F.least(*[F.col(c) for c in after]) if len(after) > 1 else F.col(after[0])) if after else F.max(F.col(some.start)) + self.pattern.within + 1
        return df.groupBy(*self.keys).agg(lo.alias("__lo"), hi.alias("__hi"))

    def deny(self, out: Part, neg, lo: str | None, hi: str | None, node) -> None:
        """Apply a negation whose bounds are known, or leave it to the outer sequence."""
        if lo is None:
            out.lead.append(neg)
        elif hi is None:
            out.trail.append(neg)
        else:
            out.df = self.without(out.df, neg, F.col(lo), F.col(hi), False)

    def without(self, df: DataFrame, neg, lo: Column, hi: Column, closed: bool) -> DataFrame:
        found, conditions, n = self.ends(neg)
        held = df.withColumn(f"lo{n}", lo).withColumn(f"hi{n}", hi)
        cond = [F.col(k) == F.col(f"n{k}{n}") for k in self.keys]
        if closed:
            cond += [F.col(f"ns{n}") >= F.col(f"lo{n}"), F.col(f"ne{n}") <= F.col(f"hi{n}")]
        else:
            cond += [F.col(f"ns{n}") > F.col(f"lo{n}"), F.col(f"ne{n}") < F.col(f"hi{n}")]
        cond += [F.expr(column_of(c)) for c in conditions]
        return held.join(found, cond, "left_anti").drop(f"lo{n}", f"hi{n}")

    def barrier(self, df: DataFrame, neg, lo: Column, known: set[str]) -> tuple[DataFrame, str] | None:
        """``df`` with the earliest end of the negative part after ``lo`` under its conditions, and that column; None without conditions or if they read parts not ``known``."""
        node, own = neg[0], set(all_variables(neg[0]))
        if not neg[1] and not conditions_in(node):
            return None
        found, conditions, n = self.ends(neg)
        if not conditions or not {v for c in conditions for v in referenced(c)} - own <= known:
            return None
        held = df.withColumn(f"lo{n}", lo)
        by = [*self.keys, f"lo{n}", *columns_of(conditions, known)]
        cond = [F.col(k) == F.col(f"n{k}{n}") for k in self.keys] + [F.col(f"ns{n}") > F.col(f"lo{n}")] + [F.expr(column_of(c)) for c in conditions]
        first = held.select(*by).distinct().join(found, cond).groupBy(*by).agg(F.min(f"ne{n}").alias(f"until{n}"))
        first = first.select(*[F.col(c).alias(f"{c}__{n}") for c in by], f"until{n}")
        same = [F.col(c).eqNullSafe(F.col(f"{c}__{n}")) for c in by]
        return held.join(first, same, "left").drop(f"lo{n}", *[f"{c}__{n}" for c in by]), f"until{n}"

    def ends(self, neg) -> tuple[DataFrame, list[str], int]:
        """Starts and earliest ends of a negative part for each value that its conditions read, these conditions, and the number in the columns' names."""
        node, conditions = neg
        own = set(all_variables(node))
        waits = isinstance(node, Seq) and all(plain(p) for p in node.parts) and all(referenced(c) - own for c in node.where)
        if plain(node) or waits:
            conditions = [*conditions, *(node.where if waits else ())]
            inner = self.earliest(node, columns_of(conditions, own))
        else:
            inner = self.compile(node, True)
            if inner.lead or inner.trail:
                inner = self.close(inner)
            conditions = [*conditions, *inner.later]
        n = next(self.ids)
        found = inner.df.withColumn(f"ns{n}", F.col(inner.start)).withColumn(f"ne{n}", F.col(inner.end))
        found = found.groupBy(*self.keys, f"ns{n}", *columns_of(conditions, own)).agg(F.min(f"ne{n}").alias(f"ne{n}"))
        for k in self.keys:
            found = found.withColumnRenamed(k, f"n{k}{n}")
        return found, conditions, n

    def earliest(self, node, kept: list[str] = ()) -> Part:
        """A plain negative part: for each start (and value of the columns ``kept``) its earliest end only, as a later one lies in no more windows. Longer chains are never built."""
        mine = [c for c in kept if c in {f"{v}_{a}" for v in all_variables(node) for a in ATTRIBUTES}]
        if isinstance(node, Prim):
            return self.prim(node, True, None)
        n = next(self.ids)
        s, e = f"s{n}", f"e{n}"
        df, have = None, []
        for p in node.parts:
            part = self.earliest(p, mine)
            new = [c for c in mine if c in part.df.columns]
            rows = part.df.select(*self.keys, F.col(part.start).alias("__s"), F.col(part.end).alias("__e"), *new)
            if df is None:
                df = rows.select(*self.keys, F.col("__s").alias(s), F.col("__e").alias(e), *new)
            else:
                cond = [F.col(f"a.{k}") == F.col(f"b.{k}") for k in self.keys]
                cond += [F.col(e) < F.col("__s"), F.col("__e") - F.col(s) <= self.pattern.within]
                df = df.alias("a").join(rows.alias("b"), cond).select(*[F.col(f"a.{k}") for k in self.keys], s, F.col("__e").alias(e), *have, *new)
            have += new
            df = df.groupBy(*self.keys, s, *have).agg(F.min(e).alias(e))
        return Part(df, s, e)

    def close(self, part: Part) -> Part:
        """Bounds of leading and trailing negations that no outer sequence gives: the window from the other end."""
        w = self.pattern.within
        s, e = F.col(part.start), F.col(part.end)
        for neg in part.lead:
            part.df = self.without(part.df, neg, e - w, s, False)
        for neg in part.trail:
            part.df = self.without(part.df, neg, e, s + w, False)
        part.lead, part.trail = [], []
        return part

    def conj(self, node: And, negative: bool, limits: DataFrame | None) -> Part:
        w = self.pattern.within
        parts = [self.close(self.compile(p, negative, limits)) for p in node.parts if not isinstance(p, Not)]
        df, later = parts[0].df, list(parts[0].later)
        for k, part in enumerate(parts[1:], 1):
            cond = [F.col(f"a.{x}") == F.col(f"b.{x}") for x in self.keys]
            for other in parts[:k]:
                cond += [F.col(part.end) - F.col(other.start) <= w, F.col(other.end) - F.col(part.start) <= w]
            df = df.alias("a").join(part.df.alias("b"), cond).drop(*[F.col(f"b.{x}") for x in self.keys])
            later += part.later
        n = next(self.ids)
        pick = lambda f, cs: f(*[F.col(c) for c in cs]) if len(cs) > 1 else F.col(cs[0])
        df = df.withColumn(f"s{n}", pick(F.least, [p.start for p in parts])).withColumn(f"e{n}", pick(F.greatest, [p.end for p in parts]))
        df, later = self.filtered(df, node, {v for p in node.parts if not isinstance(p, Not) for v in all_variables(p)}, later)
        for p in node.parts:
            if isinstance(p, Not):
                conditions = tuple(c for c in node.where if referenced(c) & set(all_variables(p.part)))
                df = self.without(df, (p.part, conditions), F.col(f"e{n}") - w, F.col(f"e{n}"), True)
        return Part(df, f"s{n}", f"e{n}", later=later)

    def disj(self, node: Or, negative: bool, limits: DataFrame | None) -> Part:
        n = next(self.ids)
        out, later = None, []
        for p in node.parts:
            part = self.close(self.compile(p, negative, limits))
            later += part.later
            names = [c for c in part.df.columns if not re.fullmatch(r"[se]\d+", c)]
            df = part.df.select(*names, F.col(part.start).alias(f"s{n}"), F.col(part.end).alias(f"e{n}"))
            out = df if out is None else out.unionByName(df, allowMissingColumns=True)
        out, later = self.filtered(out, node, set(all_variables(node)), later)
        return Part(out, f"s{n}", f"e{n}", later=later)


def match(events: DataFrame, pattern: Pattern, tighten: bool = False, scoped: bool = False) -> DataFrame:
    """One row per match: start, end and the attributes of every positive variable; ``scoped``: also the scope, by which the rows still lie.

    ``events``: event_id, ts (microseconds), type, user_id, k. Time order is strict, the window inclusive,
    bounds of negations open. With ``tighten`` inner groups only see events inside the span of the outer
    partial matches of their scope; the result is the same.
    """
    analyze(pattern)
    c = Compiler(events, pattern, tighten)
    part = c.compile(pattern.expr)
    part.df = part.df.where(F.floor(F.col(part.start) / pattern.within) == F.col("scope"))
    part = c.close(part)
    df = part.df.where(F.col(part.end) - F.col(part.start) <= pattern.within)
    names = [x for x in part.df.columns if not re.fullmatch(r"[se]\d+", x) and x not in ("scope", pattern.key)]
    keep = [x for x in names if not pattern.returns or any(x.startswith(f"{v}_") for v in pattern.returns)]
    keep = ["scope", *keep] if scoped else keep
    return df.select(F.col(part.start).alias("start_ts"), F.col(part.end).alias("end_ts"), *keep)
