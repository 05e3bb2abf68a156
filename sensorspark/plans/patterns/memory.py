"""Patterns over a list of events in memory: what a stream keeps of one key, and the plain meaning for tests."""

from __future__ import annotations

import re
from dataclasses import dataclass, field

from .analyzer import REFERENCE, cacheable, referenced
from .ast import And, Not, Or, Pattern, Prim, Seq, all_variables


@dataclass
class Found:
    start: int
    end: int
    bind: dict
    lead: tuple = ()
    trail: tuple = ()


def holds(condition: str, bind: dict) -> bool:
    """A condition in SQL notation on bound events."""
    code = re.sub(r"(?<![<>!=])=(?!=)", "==", condition).replace("<>", "!=")
    names: dict = {}

    def put(m):
        names[f"v{len(names)}"] = bind[m[1]][m[2]]
        return f"v{len(names) - 1}"

    return bool(eval(REFERENCE.sub(put, code), {"__builtins__": {}}, names))  # noqa: S307 conditions come from the pattern's author


def local(condition: str, event: dict) -> bool:
    code = re.sub(r"(?<![<>!=])=(?!=)", "==", condition).replace("<>", "!=")
    return bool(eval(code, {"__builtins__": {}}, dict(event)))  # noqa: S307


@dataclass
class Matcher:
    """All matches of a pattern; with ``cache`` inner groups without negation or outer conditions are kept with the interval they cover."""

    pattern: Pattern
    cache: bool = False
    kept: dict = field(default_factory=dict)
    computed: int = 0  #: inner matches that were computed rather than taken from the cache

    def all(self, events: list[dict]) -> list[Found]:
        w = self.pattern.within
        out = [m for m in self.find(self.pattern.expr, events) if m.end - m.start <= w]
        return [m for m in out if self.closed(m, events)]

    def closed(self, m: Found, events: list[dict]) -> bool:
        w = self.pattern.within
        return not any(self.exists(n, m.end - w, m.start, m.bind, events) for n in m.lead) and not any(self.exists(n, m.end, m.start + w, m.bind, events) for n in m.trail)

    def exists(self, neg, lo: int, hi: int, bind: dict, events: list[dict], closed: bool = False) -> bool:
        node, conditions = neg
        for m in self.find(node, events):
            inside = lo <= m.start and m.end <= hi if closed else lo < m.start and m.end < hi
            if inside and self.closed(m, events):
                both = bind | m.bind
                later = [c for c in getattr(node, "where", ()) if not isinstance(node, Prim) and not referenced(c) <= set(all_variables(node))]
                if all(holds(c, both) for c in (*conditions, *later)):
                    return True
        return False

    def find(self, node, events: list[dict]) -> list[Found]:
        if self.cache and not isinstance(node, Prim) and node is not self.pattern.expr and cacheable(node):
            return self.cached(node, events)
        return self.compute(node, events)

    def cached(self, node, events: list[dict]) -> list[Found]:
        """Extend the kept interval by what is new at its right end, cut what is too old at its left."""
        if not events:
            return []
        lo, hi = events[0]["ts"], events[-1]["ts"]
        old = self.kept.get(id(node))
        if old and old[0] <= lo <= old[1]:
            have = [m for m in old[2] if m.start >= lo]
            fresh = [e for e in events if e["ts"] > old[1]]
            if fresh:
                reach = [e for e in events if e["ts"] >= fresh[0]["ts"] - self.pattern.within]
                new = [m for m in self.compute(node, reach) if m.end > old[1]]
                self.computed += len(new)
                have += new
        else:
            have = self.compute(node, events)
            self.computed += len(have)
        self.kept[id(node)] = (lo, hi, have)
        return have

    def compute(self, node, events: list[dict]) -> list[Found]:
        w = self.pattern.within
        if isinstance(node, Prim):
            return [Found(e["ts"], e["ts"], {node.var: e}) for e in events if e["type"] == node.type and (not node.where or local(node.where, e))]
        if isinstance(node, Or):
            return [Found(m.start, m.end, m.bind) for p in node.parts for m in self.find(p, events) if self.closed(m, events)]
        parts = [self.find(p, events) for p in node.parts if not isinstance(p, Not)]
        if isinstance(node, And):
            parts = [[m for m in ms if self.closed(m, events)] for ms in parts]
        combos: list[list[Found]] = [[]]
        for ms in parts:
            if isinstance(node, Seq):
                combos = [[*c, m] for c in combos for m in ms if not c or c[-1].end < m.start and m.end - c[0].start <= w]
            else:
                combos = [[*c, m] for c in combos for m in ms if all(m.end - x.start <= w and x.end - m.start <= w for x in c)]
        out = []
        inside = {v for p in node.parts if not isinstance(p, Not) for v in all_variables(p)}
        for c in combos:
            bind = {k: v for m in c for k, v in m.bind.items()}
            if not all(holds(x, bind) for x in node.where if referenced(x) <= inside):
                continue
            found = Found(min(m.start for m in c), max(m.end for m in c), bind)
            if self.negations(node, c, found, events):
                out.append(found)
        return out

    def negations(self, node, c: list[Found], found: Found, events: list[dict]) -> bool:
        lead, trail, at = [], [], -1

        def free(neg, lo, hi) -> bool:
            if lo is None:
                lead.append(neg)
            elif hi is None:
                trail.append(neg)
            else:
                return not self.exists(neg, lo, hi, found.bind, events)
            return True

        for p in node.parts:
            if not isinstance(p, Not):
                at += 1
                before, after = (c[at - 1].end if at else None), (c[at + 1].start if at + 1 < len(c) else None)
                if isinstance(node, Seq) and not (all(free(n, before, c[at].start) for n in c[at].lead) and all(free(n, c[at].end, after) for n in c[at].trail)):
                    return False
                continue
            neg = (p.part, tuple(x for x in node.where if referenced(x) & set(all_variables(p.part))))
            if isinstance(node, And):
                if self.exists(neg, found.end - self.pattern.within, found.end, found.bind, events, True):
                    return False
            elif not free(neg, c[at].end if at >= 0 else None, c[at + 1].start if at + 1 < len(c) else None):
                return False
        found.lead, found.trail = tuple(lead), tuple(trail)
        return True
