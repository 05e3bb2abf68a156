"""Flat sequences by one stack per event type: each event points at the latest earlier event of the type before it."""

from __future__ import annotations

from bisect import bisect_left
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import share_package


def match_stacks(events: DataFrame, types: list[str], within: int, key: str | None = None) -> DataFrame:
    """(e0_id, e1_id, ...) of all sequences of ``types`` within the window, of one ``key`` if one is given.

    Events go to the window scopes they can belong to and pass in time order; the last event of a sequence
    triggers the search backward. A task holds the stacks of one scope and key, and gives matches as they come.
    """
    share_package(events.sparkSession)
    own = F.floor(F.col("ts") / within)
    keyed = (F.col(key) if key else F.lit(0)).cast("long").alias("key")
    rows = events.where(F.col("type").isin(*set(types))).select(F.explode(F.array(own, own - 1)).alias("scope"), keyed, "ts", "type", "event_id")
    rows = rows.repartition("scope", "key").sortWithinPartitions("scope", "key", "ts")
    names = [f"e{i}_id" for i in range(len(types))]

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        place, stacks, found = None, {}, []

        def back(level: int, before: int, last: int, tail: tuple) -> Iterator[tuple]:
            if level < 0:
                yield tail
                return
            times, ids = stacks[types[level]]
            for i in range(bisect_left(times, before) - 1, -1, -1):
                if last - times[i] > within or level == 0 and times[i] // within < place[0]:
                    break
                if level == 0 and times[i] // within != place[0]:
                    continue
                yield from back(level - 1, times[i], last, (ids[i], *tail))

        for part in parts:
            for scope, owner, ts, kind, name in zip(*(part[c].tolist() for c in ("scope", "key", "ts", "type", "event_id"))):
                if (scope, owner) != place:
                    place, stacks = (scope, owner), {t: ([], []) for t in types}
                if kind == types[-1]:
                    for match in back(len(types) - 2, ts, ts, (name,)):
                        found.append(match)
                        if len(found) == 10_000:
                            yield pd.DataFrame(found, columns=names, dtype="int64")
                            found = []
                stacks[kind][0].append(ts)
                stacks[kind][1].append(name)
        yield pd.DataFrame(found, columns=names, dtype="int64")

    return rows.mapInPandas(run, ", ".join(f"{n} long" for n in names))
