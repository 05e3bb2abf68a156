"""Approximate nearest neighbours: a robust-pruned directed graph per shard, searched by beams."""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..session import share_package
from .common import cut
from .vectors import doubled, usable

SHARD, DEGREE, BUILD_BEAM, BEAM, ALPHA = 4_000, 32, 64, 96, 1.2
BLOCK_BYTES = 32 * 2**20  #: of the queries that are broadcast at once


def beam_search(x: np.ndarray, graph: np.ndarray, queries: np.ndarray, start: int, beam: int, visited_too: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """(ids, similarities) of the ``beam`` best nodes met by each query, best first; all queries take a step together.

    ``graph`` is padded with -1. Each step expands every query's best node not yet expanded, until none is left.
    """
    q, n = len(queries), len(x)
    met = np.zeros((q, n + 1), dtype=bool)  # the last column takes the padding
    ids = np.full((q, beam), -1, dtype=np.int64)
    sims = np.full((q, beam), -np.inf)
    done = np.ones((q, beam), dtype=bool)
    ids[:, 0], sims[:, 0], done[:, 0] = start, queries @ x[start], False
    met[:, start] = True
    live = np.arange(q)
    while len(live):
        first = np.argmin(done[live], axis=1)
        going = ~done[live, first]
        live, first = live[going], first[going]
        if not len(live):
            break
        done[live, first] = True
        near = graph[ids[live, first]]
        fresh = (near >= 0) & ~met[live[:, None], near]
        met[live[:, None], np.where(near >= 0, near, n)] = True
        s = np.einsum("qrd,qd->qr", x[np.maximum(near, 0)], queries[live])
        s[~fresh] = -np.inf
        all_s = np.concatenate([sims[live], s], 1)
        all_i = np.concatenate([ids[live], np.where(fresh, near, -1)], 1)
        all_d = np.concatenate([done[live], ~fresh], 1)
        best = np.argsort(-all_s, axis=1, kind="stable")[:, :beam]
        sims[live], ids[live], done[live] = (np.take_along_axis(a, best, 1) for a in (all_s, all_i, all_d))
    return ids, sims


def robust_prune(x: np.ndarray, nodes: np.ndarray, candidates: np.ndarray, degree: int, alpha: float) -> np.ndarray:
    """Diverse neighbours of each node: the nearest candidate stays and drops those it is ``alpha`` times nearer to than the node is.

    ``candidates`` is padded with -1; distances are Euclidean on unit vectors.
    """
    c = np.maximum(candidates, 0)
    ok = (candidates >= 0) & (candidates != nodes[:, None])
    order = np.sort(np.where(ok, candidates, -1), axis=1)
    again = np.concatenate([np.zeros((len(nodes), 1), dtype=bool), (order[:, 1:] == order[:, :-1])], 1)
    c, ok = np.maximum(order, 0), (order >= 0) & ~again
    v = x[c]
    far = np.sqrt(np.maximum(0, 2 - 2 * np.einsum("ncd,nd->nc", v, x[nodes])))
    far[~ok] = np.inf
    out = np.full((len(nodes), degree), -1, dtype=np.int64)
    rows = np.arange(len(nodes))
    for k in range(degree):
        best = np.argmin(far, axis=1)
        has = np.isfinite(far[rows, best])
        if not has.any():
            break
        out[has, k] = c[rows[has], best[has]]
        between = np.sqrt(np.maximum(0, 2 - 2 * np.einsum("ncd,nd->nc", v, v[rows, best])))
        drop = alpha * between <= far
        drop[rows, best] = True
        far[drop & has[:, None]] = np.inf
    return out


def build_graph(x: np.ndarray, degree: int = DEGREE, beam: int = BUILD_BEAM, alpha: float = ALPHA, batch: int = 256, seed: int = 3) -> tuple[np.ndarray, int]:
    """(graph, start) over unit rows: points join in random batches of growing size; a full pass with ``alpha`` follows one with 1."""
    n, wide = len(x), degree + degree // 2
    rng = np.random.default_rng(seed)
    start = int(np.argmax(x @ x.mean(0)))
    graph = np.full((n, wide), -1, dtype=np.int64)
    held = np.zeros(n, dtype=np.int64)
    if n == 1:
        return graph, start
    pad = np.full((n, wide - degree), -1, dtype=np.int64)

    def keep(nodes: np.ndarray, candidates: np.ndarray, relax: float) -> None:
        picked = robust_prune(x, nodes, candidates, degree, relax)
        graph[nodes] = np.concatenate([picked, pad[: len(nodes)]], 1)
        held[nodes] = (picked >= 0).sum(1)

    for relax in (1.0, alpha):
        order = rng.permutation(n)
        at = 0
        while at < n:
            size = batch if relax > 1 else min(batch, max(8, at // 4))
            nodes = order[at : at + size]
            at += size
            found, _ = beam_search(x, graph, x[nodes], start, beam)
            peers = np.tile(nodes, (len(nodes), 1)) if at <= 64 else np.empty((len(nodes), 0), dtype=np.int64)
            keep(nodes, np.concatenate([found, graph[nodes], peers], 1), relax)
            src, dst = np.repeat(nodes, wide), graph[nodes].ravel()
            src, dst = src[dst >= 0], dst[dst >= 0]
            fresh = ~(graph[dst] == src[:, None]).any(1)
            by = np.argsort(dst[fresh], kind="stable")
            src, dst = src[fresh][by], dst[fresh][by]
            if not len(dst):
                continue
            into, first, count = np.unique(dst, return_index=True, return_counts=True)
            place = np.arange(len(dst)) - np.repeat(first, count)
            fits = np.repeat(held[into] + count <= wide, count)
            graph[dst[fits], held[dst[fits]] + place[fits]] = src[fits]
            full = held[into] + count > wide
            held[into[~full]] += count[~full]
            if full.any():
                back = np.full((len(into), count.max()), -1, dtype=np.int64)
                back[np.repeat(np.arange(len(into)), count), place] = src
                keep(into[full], np.concatenate([graph[into[full]], back[full]], 1), relax)
    return graph, start


def _stacked(vectors: pa.Array) -> np.ndarray:
    return vectors.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(vectors), -1)


def _unit(a: np.ndarray) -> np.ndarray:
    a = a / np.abs(a).max(1, keepdims=True)
    return a / np.sqrt((a * a).sum(1, keepdims=True))


def build_index(nodes: DataFrame, shard: int) -> DataFrame:
    """One row a shard of about ``shard`` nodes (ids, v): ids, vectors and neighbours of its nodes, and where searches start."""
    shards = max(1, -(-nodes.count() // shard))
    dealt = nodes.select(F.pmod(F.xxhash64("v"), F.lit(shards)).cast("int").alias("shard"), "ids", "v")

    def build(part: pa.Table) -> pa.Table:
        part = part.take(pa.array(np.argsort(pc.list_element(part["ids"], 0).to_numpy(), kind="stable"))).combine_chunks()
        graph, start = build_graph(_unit(_stacked(part["v"].chunk(0))))
        return pa.table(
            {"ids": pa.array([part["ids"].to_pylist()], pa.list_(pa.list_(pa.int64()))), "v": pa.array([part["v"].chunk(0).flatten()], pa.list_(pa.float64())), "near": pa.array([graph.astype(np.int32).ravel()], pa.list_(pa.int32())), "start": [start]}
        )

    return dealt.groupBy("shard").applyInArrow(build, "ids array<array<long>>, v array<double>, near array<int>, start long")


def search(index: DataFrame, names: np.ndarray, asked: np.ndarray, k: int, beam: int) -> DataFrame:
    """(query_id, vec_id, score): the ``k`` best that each task found in its shards for each query; the queries are broadcast, their number is the caller's."""
    spark = index.sparkSession
    held = spark.sparkContext.broadcast((names, asked))
    schema = pa.schema([("query_id", pa.int64()), ("vec_id", pa.int64()), ("score", pa.float64())])

    def run(batches):
        name, q = held.value
        y, long = _unit(q), np.sqrt((q * q).sum(1))
        best: list[list[tuple[float, int]]] = [[] for _ in name]
        for batch in batches:
            for members, v, near, start in zip(*(batch.column(i) for i in range(4))):
                members, v = members.as_py(), v.values.to_numpy().reshape(-1, q.shape[1])
                ids, _ = beam_search(_unit(v), near.values.to_numpy().astype(np.int64).reshape(len(v), -1), y, start.as_py(), beam)
                norm = np.sqrt((v * v).sum(1))
                for r in range(len(name)):
                    node = ids[r][ids[r] >= 0]
                    score = (q[r] * v[node]).sum(1) / (long[r] * norm[node])
                    found = [(-s, m) for s, i in zip(score.tolist(), node.tolist()) for m in members[i] if m != name[r]]
                    best[r] = sorted(set(best[r] + found))[:k]
        out = [(int(name[r]), m, -s) for r, found in enumerate(best) for s, m in found]
        for s in range(0, len(out), 100_000):
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out[s : s + 100_000]), schema)], schema=schema)

    share_package(spark)
    return index.mapInArrow(run, "query_id long, vec_id long, score double")


def nearest(
    rows: DataFrame, queries: DataFrame, k: int = 5, shard: int = SHARD, beam: int = BEAM, id_col: str = "vec_id", vector_col: str = "embedding", block_bytes: int = BLOCK_BYTES
) -> DataFrame:
    """(query_id, rank, vec_id, score): the ``k`` nearest rows found for each query, itself left out, by cosine in double precision.

    Rows are dealt by hash into shards of about ``shard`` distinct vectors; each shard's graph is built once
    and written, and never moves again: queries come to it in broadcast blocks of at most ``block_bytes``,
    and a task merges what its shards find. All nodes of the last beam are ranked by exact scores, ties to
    the smaller id. Equal vectors are one node that stands for its k + 1 smallest ids, which no answer can
    exceed. Vectors that are null, zero, not finite or of another length than most take no part, as rows
    or as queries. Fewer than ``k`` rows give all of them.
    """
    share_package(rows.sparkSession)
    spark = rows.sparkSession
    take = lambda df: df.select(F.col(f"`{id_col}`").cast("long").alias("id"), doubled(df, vector_col).alias("v")).where(usable(F.col("v")) & F.col("id").isNotNull())
    mine = take(rows)
    copies = Window.partitionBy("v").orderBy("id")
    members = mine.distinct().withColumn("r", F.row_number().over(copies)).where(F.col("r") <= k + 1)
    nodes = members.groupBy("v").agg(F.sort_array(F.collect_list("id")).alias("ids"))  # k + 1 ids at most
    nodes = cut(nodes.withColumn("width", F.size("v")))
    widths = sorted(nodes.groupBy("width").agg(F.count("*").alias("n")).collect(), key=lambda r: (-r["n"], r["width"]))
    found = [spark.createDataFrame([], "query_id long, vec_id long, score double")]
    if widths:
        width = widths[0]["width"]
        index = cut(build_index(nodes.where(F.col("width") == width), shard))
        asked = take(queries).where(F.size("v") == width).distinct()
        blocks = max(1, -(-asked.count() * 8 * width // block_bytes))
        asked = asked.withColumn("block", F.pmod(F.xxhash64("id"), F.lit(blocks)).cast("int"))
        asked = cut(asked) if blocks > 1 else asked
        for b in range(blocks):
            block = asked.where(F.col("block") == b).toArrow()  # about block_bytes
            if block.num_rows:
                got = search(index, block["id"].to_numpy(), _stacked(block["v"].combine_chunks()), k, beam)
                found.append(got if blocks == 1 else cut(got))
    order = Window.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id")
    return reduce(DataFrame.union, found).distinct().withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
