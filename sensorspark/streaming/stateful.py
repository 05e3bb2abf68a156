"""Stateful streams: trust per event, pattern matching per key, suppression per mote. State is bounded by windows."""

from __future__ import annotations

import math
import pickle

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.trust import LEVEL, TrustParams
from ..plans.patterns.analyzer import analyze
from ..plans.patterns.ast import Not, Pattern, variables
from ..plans.patterns.memory import Matcher
from ..session import share_package


def _load(state: GroupState, start):
    return pickle.loads(state.get[0]) if state.exists else start


def trust_stream(stream: DataFrame, p: TrustParams = TrustParams()) -> DataFrame:
    """(event_key, item_id, cur, inter, next) per arriving item; each item closes one cycle of its event.

    ``stream``: event_key, item_id, ts, value, leaf. State per event: the latest ``omega`` items and the scores of
    the nodes they passed (scope "event").
    """
    share_package(stream.sparkSession)

    def nodes(leaf: int) -> list[int]:
        return [k * LEVEL + leaf // p.fanout ** (p.height - k) for k in range(1, p.height + 1)]

    def sim(a: int, b: int) -> float:
        return 1 - sum(abs(a // p.fanout ** (p.height - k) - b // p.fanout ** (p.height - k)) / p.fanout ** (k - 1) for k in range(1, p.height + 1)) / p.height

    def tail(z: float, sd: float) -> float:
        return math.erfc(z / (sd * math.sqrt(2))) if sd > 0 else float(z <= 0)

    def cycle(items: list[tuple], scores: dict) -> list[tuple]:
        n = len(items)
        mu = sum(i[1] for i in items) / n
        sd = math.sqrt(sum((i[1] - mu) ** 2 for i in items) / n)
        dist = [(a, b, abs(items[a][1] - items[b][1])) for a in range(n) for b in range(a + 1, n)]
        mean = sum(d for _, _, d in dist) / len(dist) if dist else 0.0
        rho = [0.0] * n
        for a, b, d in dist:
            s = sim(items[a][2], items[b][2])
            e = 1 - s if d < p.near * mean else -s if d > p.far * mean else 0.0
            rho[a] += e
            rho[b] += e
        lo, hi = min(rho), max(rho)
        out, touched = [], {}
        for (name, value, leaf), r in zip(items, rho):
            norm = 2 * (r - lo) / (hi - lo) - 1 if hi > lo else 0.0
            inter = tail(max(abs(value - mu) - norm * p.c_p * sd, 0.0), sd)
            cur = min(scores.get(k, 1.0) for k in nodes(leaf))
            nxt = p.c_d * cur + (1 - p.c_d) * inter
            out.append((name, cur, inter, nxt))
            for k in nodes(leaf):
                touched.setdefault(k, []).append(nxt)
        for k, v in touched.items():
            scores[k] = p.c_n * scores.get(k, 1.0) + (1 - p.c_n) * sum(v) / len(v)
        return out

    def step(key, parts, state: GroupState):
        items, scores = _load(state, ([], {}))
        rows = []
        for part in parts:
            for r in part.sort_values(["ts", "item_id"]).itertuples():
                items = [*items, (int(r.item_id), float(r.value), int(r.leaf))][-p.omega :]
                rows.append((key[0], *cycle(items, scores)[-1]))
        state.update((pickle.dumps((items, scores)),))
        yield pd.DataFrame(rows, columns=["event_key", "item_id", "cur", "inter", "next"])

    return stream.groupBy("event_key").applyInPandasWithState(step, "event_key long, item_id long, cur double, inter double, next double", "blob binary", "append", GroupStateTimeout.NoTimeout)


def match_stream(stream: DataFrame, pattern: Pattern, key: str, cache: bool = False, late: str = "0 seconds") -> DataFrame:
    """(key, start_ts, end_ts, ids): each match once, when no event that could still change it can come.

    ``stream``: event_id, ts (microseconds), type, user_id, k, in time order within a key; events later than the
    watermark (``late`` behind the newest of all keys) are dropped and belong in a side table. A match is settled
    once its key has a later event than its end, with trailing negation than its whole window; for a key
    that falls silent the watermark settles it. So equal times give each match once, however they fall
    into batches. State per key: the events of the last two windows, and the time up to which all is settled.
    """
    analyze(pattern)
    share_package(stream.sparkSession)
    waits = isinstance(getattr(pattern.expr, "parts", [None])[-1], Not)
    names, w = variables(pattern.expr), pattern.within

    def settled(f) -> int:
        return f.start + w if waits else f.end

    def step(group, parts, state: GroupState):
        events, done = _load(state, ([], None))
        fresh = [] if state.hasTimedOut else [r for part in parts for r in part.to_dict("records")]
        events += [{c: int(r[c]) if c != "type" else r[c] for c in ("event_id", "ts", "type", "user_id", "k")} for r in fresh]
        events.sort(key=lambda e: (e["ts"], e["event_id"]))
        watermark = state.getCurrentWatermarkMs() * 1000
        upto = max([watermark, *(e["ts"] for e in events[-1:] if fresh)])
        done = min(e["ts"] for e in events) if done is None else done
        rows, m = [], Matcher(pattern, cache)
        while done < upto:  # a window at a time: a long batch is never matched as one list
            to = min(upto, done + w)
            near = [e for e in events if done - 2 * w <= e["ts"] <= to]
            if near:
                for f in m.all(near):
                    if done <= settled(f) < to:
                        rows.append((group[0], f.start, f.end, [f.bind[v]["event_id"] if v in f.bind else None for v in names]))
                done = to
            else:
                done = min([upto, *(e["ts"] for e in events if e["ts"] > to)])
        events = [e for e in events if e["ts"] >= done - 2 * w]
        open_until = max([e["ts"] for e in events], default=-1) + (w if waits else 0)
        if open_until < done:
            state.remove()  # all that is known of the key is settled
        else:
            state.update((pickle.dumps((events, done)),))
            state.setTimeoutTimestamp(max(open_until // 1000 + 1, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame(rows, columns=["key", "start_ts", "end_ts", "ids"])

    timed = stream.withColumn("at", F.timestamp_micros("ts")).withWatermark("at", late)
    return timed.groupBy(key).applyInPandasWithState(step, "key long, start_ts long, end_ts long, ids array<long>", "blob binary", "append", GroupStateTimeout.EventTimeTimeout)


def suppress_stream(stream: DataFrame, eps: float) -> DataFrame:
    """(mote, epoch, angle, sent, last_sent) as angles arrive; state per mote: the last angle it sent."""
    share_package(stream.sparkSession)

    def step(key, parts, state: GroupState):
        last = _load(state, None)
        rows = []
        for part in parts:
            for r in part.sort_values("epoch").itertuples():
                sent = last is None or abs(r.angle - last) > eps
                last = r.angle if sent else last
                rows.append((key[0], int(r.epoch), r.angle, sent, last))
        state.update((pickle.dumps(last),))
        yield pd.DataFrame(rows, columns=["mote", "epoch", "angle", "sent", "last_sent"])

    return stream.groupBy("mote").applyInPandasWithState(step, "mote long, epoch long, angle double, sent boolean, last_sent double", "blob binary", "append", GroupStateTimeout.NoTimeout)
