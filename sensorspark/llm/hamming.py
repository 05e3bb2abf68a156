"""Links between 64-bit codes within a Hamming radius by the generalised pigeonhole principle.

Bits are grouped into partitions; each partition i gets its own threshold t_i with
sum(t_i + 1) = radius + 1, so two codes within the radius are within t_i on at least one partition.
Correlated bits go to the same partition, and the thresholds minimise the estimated work (rows of
signatures plus candidate pairs) by dynamic programming. A partition with threshold -1 is not probed.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import _parse_datatype_string

from ..session import share_package
from .common import arrow_map

ROW_COST, PAIR_COST = 1.0, 0.01  #: a shuffled signature row against one XOR of two codes
HOT = 4096  #: rows of one signature beyond which its run is split into pairs of blocks


def bit_statistics(codes: DataFrame, code: str = "code") -> tuple[int, np.ndarray]:
    """Number of codes and the 64 x 64 counts of bits set together, over all rows."""

    def make():
        def step(batch: pa.RecordBatch) -> dict:
            c = batch.column(0).drop_null().to_numpy(zero_copy_only=False).astype(np.int64).view(np.uint64)
            total = np.zeros((64, 64), dtype=np.int64)
            for s in range(0, len(c), 65_536):
                bits = np.unpackbits(c[s : s + 65_536].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").astype(np.float32)
                total += np.rint(bits.T @ bits).astype(np.int64)
            return {"n": [len(c)], "m": [total.ravel().tolist()]}

        return step

    parts = arrow_map(codes.select(F.col(code).cast("long")), "n long, m array<long>", make)
    sums = parts.select("n", F.posexplode("m")).groupBy("pos").agg(F.sum("n").alias("n"), F.sum("col").alias("s")).collect()  # 4096 rows
    if not sums:
        return 0, np.zeros((64, 64))
    table = np.zeros(4096)
    for r in sums:
        table[r["pos"]] = r["s"]
    return sums[0]["n"], table.reshape(64, 64)


def group_bits(n: int, together: np.ndarray, m: int) -> list[list[int]]:
    """m groups of nearly equal size; each grows by the free bit most correlated with it."""
    p = np.diag(together) / max(n, 1)
    spread = np.sqrt(np.maximum(p * (1 - p), 1e-12))
    corr = np.abs((together / max(n, 1) - np.outer(p, p)) / np.outer(spread, spread))
    np.fill_diagonal(corr, 0)
    free, groups = set(range(64)), []
    for g in range(m):
        size = (64 - sum(map(len, groups))) // (m - g)
        left = sorted(free)
        first = left[int(np.argmax(corr[np.ix_(left, left)].max(1)))]
        group = [first]
        free.remove(first)
        while len(group) < size:
            left = sorted(free)
            best = left[int(np.argmax(corr[np.ix_(left, group)].sum(1)))]
            group.append(best)
            free.remove(best)
        groups.append(sorted(group))
    return groups


def _rows(w: int, t: int) -> int:
    if t < 0:
        return 0
    return sum(comb(w, k) for k in range((t + 1) // 2 + 1))


def _within(p: np.ndarray, group: list[int], top: int) -> np.ndarray:
    """P(distance on ``group`` <= t) for t = 0..top, bits taken as independent with their own rates."""
    dist = np.zeros(top + 2)
    dist[0] = 1
    for b in group:
        d = 2 * p[b] * (1 - p[b])
        dist[1:] = dist[1:] * (1 - d) + dist[:-1] * d
        dist[0] *= 1 - d
    return np.cumsum(dist)[: top + 1]


def allocate(costs: list[list[float]], budget: int) -> tuple[float, list[int]]:
    """Choose t_i >= -1 with sum(t_i + 1) = budget at least total cost; costs[i][t + 1]."""
    best: dict[int, tuple[float, list[int]]] = {0: (0.0, [])}
    for own in costs:
        new: dict[int, tuple[float, list[int]]] = {}
        for used, (cost, ts) in best.items():
            for k, c in enumerate(own):
                if used + k <= budget and (used + k not in new or cost + c < new[used + k][0]):
                    new[used + k] = (cost + c, [*ts, k - 1])
        best = new
    return best[budget]


def plan(n: int, together: np.ndarray, radius: int, groups_of: float = 1.0, sizes=range(1, 9)) -> list[tuple[list[int], int]]:
    """[(bits, threshold)] of least estimated work for n codes; ``groups_of``: codes that are compared at all, as a share."""
    p = np.diag(together) / max(n, 1)
    best = None
    for m in sizes:
        if m > radius + 1:
            break
        groups = group_bits(n, together, m)
        costs = []
        for g in groups:
            near = _within(p, g, min(radius, 6))
            costs.append([0.0] + [ROW_COST * n * _rows(len(g), t) + PAIR_COST * n * n / 2 * groups_of * near[t] for t in range(len(near))])
        if sum(len(c) - 1 for c in costs) < radius + 1:
            continue
        cost, ts = allocate(costs, radius + 1)
        if best is None or cost < best[0]:
            best = cost, [(g, t) for g, t in zip(groups, ts) if t >= 0]
    return best[1]


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def signatures(codes: DataFrame, parts: list[tuple[list[int], int]], probes: bool = True) -> DataFrame:
    """(sig, kind, grp, id, code): for each part, the masked code with up to half its threshold of bits flipped.

    kind 1 marks the flips that only one side of a pair needs. ``codes`` has id, code, grp (long).
    """
    plans = []
    for k, (bits, t) in enumerate(parts):
        if t < 0:
            continue
        a, b = ((t + 1) // 2 if probes else 0), (t // 2 if probes else 0)
        masks, kinds = [], []
        for r in range(a + 1):
            for flip in combinations(bits, r):
                masks.append(sum(1 << x for x in flip))
                kinds.append(int(r > b))
        keep = sum(1 << x for x in bits)
        plans.append((keep, np.array(masks, dtype=np.uint64), np.array(kinds, dtype=np.int8), (k + 1) * 0x9E3779B97F4A7C15 % 2**64))

    def make():
        def step(batch: pa.RecordBatch) -> dict:
            ids, codes_, grp = (batch.column(i).to_numpy(zero_copy_only=False).astype(np.int64) for i in range(3))
            c, g = codes_.view(np.uint64), grp.view(np.uint64)
            out = {x: [] for x in ("sig", "kind", "grp", "id", "code")}
            with np.errstate(over="ignore"):
                salt = _mix(g * np.uint64(0xD6E8FEB86659FD93) + np.uint64(1))
                for keep, masks, kinds, seed in plans:
                    s = _mix(((c & np.uint64(keep))[:, None] ^ masks[None, :]) ^ (salt ^ np.uint64(seed))[:, None])
                    out["sig"].append(s.view(np.int64).ravel())
                    out["kind"].append(np.tile(kinds, len(c)))
                    for name, v in (("grp", grp), ("id", ids), ("code", codes_)):
                        out[name].append(np.repeat(v, len(masks)))
            return {k: np.concatenate(v) for k, v in out.items()}

        return step

    rows = codes.select(F.col("id").cast("long"), F.col("code").cast("long"), F.col("grp").cast("long"))
    return arrow_map(rows, "sig long, kind byte, grp long, id long, code long", make)


def _sorted_runs(batches: Iterator[pa.RecordBatch], least: int = 100_000) -> Iterator[dict[str, np.ndarray]]:
    """Whole runs of (sig, part) from sorted batches, some ``least`` rows at a time."""
    held: list[pa.RecordBatch] = []
    rows = 0
    for batch in batches:
        held.append(batch)
        rows += batch.num_rows
        if rows < least:
            continue
        table = pa.Table.from_batches(held).combine_chunks()
        sig, part = table["sig"].to_numpy(), table["part"].to_numpy()
        change = np.flatnonzero((sig[1:] != sig[:-1]) | (part[1:] != part[:-1]))
        if not len(change):
            continue
        end = int(change[-1]) + 1
        yield {n: table[n].to_numpy()[:end] for n in table.column_names}
        held = table.slice(end).to_batches()
        rows = table.num_rows - end
    if rows:
        table = pa.Table.from_batches(held)
        yield {n: table[n].to_numpy() for n in table.column_names}


def near_in_runs(run: dict[str, np.ndarray], radius: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Index pairs of rows of one run that are within the radius; rows at distance d = 1, 2, ... of each other in turn."""
    sig, part, kind, grp, side = run["sig"], run["part"], run["kind"], run["grp"], run["side"]
    code = run["code"].view(np.uint64)
    idx = np.arange(len(sig) - 1)
    d = 1
    while True:
        idx = idx[idx + d < len(sig)]
        idx = idx[(sig[idx] == sig[idx + d]) & (part[idx] == part[idx + d]) & (kind[idx] == 0)]  # sorted by kind: after a probe come probes
        if not len(idx):
            return
        j = idx + d
        ok = (np.bitwise_count(code[idx] ^ code[j]) <= radius) & (grp[idx] == grp[j])
        ok &= (side[idx] != side[j]) | (side[idx] == 0)
        if ok.any():
            yield idx[ok], j[ok]
        d += 1


def _all_pairs(run: dict[str, np.ndarray], radius: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    ids = run["id"]
    for i, j in near_in_runs(run, radius):
        yield np.minimum(ids[i], ids[j]), np.maximum(ids[i], ids[j])


def _forest(run: dict[str, np.ndarray], radius: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Enough links to connect what the near pairs of the run connect: at most one a row."""
    ids, inverse = np.unique(run["id"], return_inverse=True)
    parent = np.arange(len(ids))

    def root(x: int) -> int:
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for i, j in near_in_runs(run, radius):
        x, y = parent[inverse[i]], parent[inverse[j]]
        for u, v in zip(x[x != y].tolist(), y[x != y].tolist()):
            u, v = root(u), root(v)
            if u != v:
                parent[max(u, v)] = min(u, v)
        while True:
            up = parent[parent]
            if np.array_equal(up, parent):
                break
            parent = up
    child = np.flatnonzero(parent != np.arange(len(ids)))
    yield ids[parent[child]], ids[child]


def _heavy(codes: DataFrame, parts: list[tuple[list[int], int]], hot: int) -> DataFrame | None:
    """(sig, nb) of signatures with more than ``hot`` rows, flips of hot keys included; None if there are none."""
    base = signatures(codes, parts, probes=False)
    held = base.groupBy("sig").count().where(F.col("count") > hot).select("sig")
    if held.isEmpty():
        return None
    crowd = base.join(held, "sig", "left_semi").select("id", "code", "grp").distinct()
    return signatures(crowd, parts).groupBy("sig").count().where(F.col("count") > hot).select("sig", F.ceil(F.col("count") / hot).cast("int").alias("nb"))


def _blocks(rows: DataFrame) -> DataFrame:
    """Rows of a heavy signature go to every pair of blocks that their own block is in."""
    rows = rows.withColumn("blk", F.coalesce(F.pmod(F.xxhash64("id"), F.col("nb")).cast("int"), F.lit(0))).withColumn("nb", F.coalesce("nb", F.lit(1)))
    rows = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("nb") - 1)))
    return rows.select(
        "sig",
        (F.least("blk", "other") * F.col("nb") + F.greatest("blk", "other")).alias("part"),
        "kind", "grp", "id", "code",
        F.when(F.col("blk") == F.col("other"), 0).when(F.col("blk") < F.col("other"), 1).otherwise(2).cast("byte").alias("side"),
    )


def matches(codes: DataFrame, parts: list[tuple[list[int], int]], radius: int, forest: bool, hot: int = HOT) -> DataFrame:
    """(a, b), a < b: ids of codes within ``radius`` on at least one probed part, equal grp.

    forest=True gives at most one link a row that connects the same ids; forest=False gives every pair
    (a pair may come more than once). Signatures held by more than ``hot`` codes are split into blocks
    and every pair of blocks is compared on its own, so no task holds a hot signature whole.
    """
    rows = signatures(codes, parts)
    heavy = _heavy(codes, parts, hot)
    if heavy is None:
        rows = rows.select("sig", F.lit(0).alias("part"), "kind", "grp", "id", "code", F.lit(0).cast("byte").alias("side"))
    else:
        rows = _blocks(rows.join(heavy, "sig", "left"))
    rows = rows.repartition("sig", "part").sortWithinPartitions("sig", "part", "kind")
    schema = _parse_datatype_string("a long, b long")
    arrow = to_arrow_schema(schema)
    pairs: Callable = _forest if forest else _all_pairs

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in _sorted_runs(batches):
            for a, b in pairs(part, radius):
                for s in range(0, len(a), 500_000):
                    yield pa.RecordBatch.from_arrays([pa.array(a[s : s + 500_000]), pa.array(b[s : s + 500_000])], schema=arrow)

    share_package(rows.sparkSession)
    return rows.mapInArrow(run, schema)
