"""Embedding near-duplicates: learned binary codes, multi-index Hamming tables, exact rerank."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import share_package
from . import hamming
from .common import arrow_map, cut
from .components import connected_components
from .vectors import doubled, usable

BITS = 64


def learn_rotation(sample: np.ndarray, bits: int = BITS, steps: int = 50, seed: int = 7) -> tuple[np.ndarray, np.ndarray]:
    """(mean, projection): principal axes turned so that their signs lose least, by alternating codes and orthogonal fits.

    With fewer axes than bits further rotations of the same axes follow; each block is balanced on its own.
    """
    mean = sample.mean(0)
    x = sample - mean
    values, axes = np.linalg.eigh(x.T @ x / len(x))
    axes = axes[:, np.argsort(values)[::-1]]
    rng, blocks, need = np.random.default_rng(seed), [], bits
    while need:
        k = min(need, axes.shape[1])
        v = x @ axes[:, :k]
        r = np.linalg.qr(rng.normal(size=(k, k)))[0]
        for _ in range(steps):
            u, _, w = np.linalg.svd(np.where(v @ r >= 0, 1.0, -1.0).T @ v)
            r = (u @ w).T
        blocks.append(axes[:, :k] @ r)
        need -= k
    return mean, np.concatenate(blocks, 1)


def encode(vectors: np.ndarray, mean: np.ndarray, projection: np.ndarray) -> np.ndarray:
    """Signed 64-bit codes of unit rows."""
    bits = ((vectors - mean) @ projection >= 0).astype(np.uint8)
    return np.packbits(bits, axis=1, bitorder="little").view(np.int64).ravel()


def _matrix(vectors: pa.Array) -> np.ndarray:
    """Lists of equal length as rows."""
    return vectors.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(vectors), -1)


def unit(x: np.ndarray) -> np.ndarray:
    x = x / np.abs(x).max(1, keepdims=True)
    return x / np.sqrt((x * x).sum(1, keepdims=True))


FOUND = 0.995  #: share of links whose codes the radius must reach
WIDEST, SHARED = 23, 0.02  #: codes do not separate beyond this radius, or if this share of pairs lies within it
SIDE = 1024  #: vectors that one side of an exact comparison holds


def fit_radius(x: np.ndarray, labels: np.ndarray, codes: np.ndarray, mean: np.ndarray, projection: np.ndarray, threshold: float, seed: int = 5) -> tuple[int, float]:
    """(radius, share): the Hamming radius that holds ``FOUND`` of the links of a sample, and the share of its pairs within it.

    Links are the pairs of equal label and cosine >= ``threshold``. Where the sample has fewer than 200, pairs at the
    threshold in random directions are added: they are what links look like at worst if nothing is known of them.
    """
    link_at, all_at = np.zeros(BITS + 1), np.zeros(BITS + 1)
    for label in np.unique(labels):
        mine = np.flatnonzero(labels == label)
        for s in range(0, len(mine), 1024):
            i = mine[s : s + 1024]
            later = np.arange(len(mine))[None] > np.arange(s, s + len(i))[:, None]
            apart = np.bitwise_count(codes[i].view(np.uint64)[:, None] ^ codes[mine].view(np.uint64)[None])
            all_at += np.bincount(apart[later], minlength=BITS + 1)
            link_at += np.bincount(apart[later & (x[i] @ x[mine].T >= threshold)], minlength=BITS + 1)
    radius = int(np.searchsorted(np.cumsum(link_at), FOUND * link_at.sum())) if link_at.sum() else 0
    if link_at.sum() < 200:
        some = x[:2000]
        aside = np.random.default_rng(seed).normal(size=some.shape)
        aside -= (aside * some).sum(1, keepdims=True) * some
        aside /= np.maximum(np.sqrt((aside * aside).sum(1, keepdims=True)), 1e-300)
        other = encode(threshold * some + np.sqrt(1 - threshold**2) * aside, mean, projection)
        made = np.bincount(np.bitwise_count(codes[: len(some)].view(np.uint64) ^ other.view(np.uint64)), minlength=BITS + 1)
        radius = max(radius, int(np.searchsorted(np.cumsum(made), FOUND * made.sum())))
    return radius, float(all_at[: radius + 1].sum() / max(1.0, all_at.sum()))


def near_vectors(
    rows: DataFrame, threshold: float = 0.93, max_sample: int = 10_000, id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label"
) -> DataFrame:
    """(vec_id, n_links, component_id, kept) for every row; links join equal labels with cosine >= ``threshold``.

    The rotation and the Hamming radius (see fit_radius) are fitted on at most ``max_sample`` vectors (by hash of
    the vector); every vector is encoded and probed. Codes within the radius are found by the pigeonhole tables
    of ``hamming`` and reranked by the cosine of the original vectors in double precision, so no link is below the
    threshold; a linked pair whose codes differ in more bits is missed (recall is measured in the tests). Where
    codes do not separate the data, as on vectors that crowd around one direction, all vectors of a label
    are compared in blocks instead, which misses none. Equal vectors of a label are one class before any
    probing and count as linked to each other. Rows with a null label, or a vector that is null, zero, not
    finite or of another length than most, link with nothing. Repeated and null ids keep their own rows;
    other columns are ignored; an empty table gives an empty result.
    """
    base = rows.select(F.col(f"`{id_col}`").cast("long").alias("vec_id"), F.col(f"`{label_col}`").cast("long").alias("label"), doubled(rows, vector_col).alias("v"))
    base = base.select("vec_id", F.when(usable(F.col("v")) & F.col("label").isNotNull(), F.col("label")).alias("label"), "v")
    keyed = base.withColumn("key", F.when(F.col("label").isNotNull(), F.xxhash64("v", "label")))
    live = keyed.where("key is not null and vec_id is not null")
    classes = cut(live.groupBy("key", "label", "v").agg(F.min("vec_id").alias("id"), F.count("*").alias("copies")))
    sample = classes.orderBy(F.xxhash64("v", F.lit(1)), "id").select("label", "v").limit(max_sample).toArrow()  # bounded by max_sample
    if sample.num_rows:
        sizes = pc.list_value_length(sample["v"]).to_numpy()
        width = int(np.bincount(sizes).argmax())
        x = np.stack(sample.filter(pa.array(sizes == width))["v"].combine_chunks().to_numpy(zero_copy_only=False))
        counted, forest = _links(classes.where(F.size("v") == width), unit(x), sample["label"].to_numpy()[sizes == width], threshold)
    else:
        counted, forest = (rows.sparkSession.createDataFrame([], s) for s in ("a long, others long", "a long, b long"))
    reached = connected_components(forest)
    per_class = (
        classes.select("key", "label", "v", "id", "copies").join(counted, F.col("id") == F.col("a"), "left").join(reached, F.col("id") == F.col("node"), "left")
        .select("key", F.col("id").alias("first"), F.col("v").alias("cv"), F.col("label").alias("cl"), (F.col("copies") - 1 + F.coalesce("others", F.lit(0))).alias("links"), F.coalesce("component", "id").alias("root"))
    )
    joined = keyed.join(per_class, (keyed["key"] == per_class["key"]) & (keyed["label"] == F.col("cl")) & (keyed["v"] == F.col("cv")) & keyed["vec_id"].isNotNull(), "left")
    return joined.select("vec_id", F.coalesce("links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("root", "vec_id").alias("component_id")).withColumn(
        "kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True))
    )


def cosines(p: np.ndarray, q: np.ndarray) -> np.ndarray:
    return (p * q).sum(1) / (np.sqrt((p * p).sum(1)) * np.sqrt((q * q).sum(1)))


def _links(classes: DataFrame, x: np.ndarray, labels: np.ndarray, threshold: float) -> tuple[DataFrame, DataFrame]:
    """(a, others): rows linked to each class that has any, its own copies apart; (a, b): links that connect what links connect."""
    mean, projection = learn_rotation(x)
    radius, share = fit_radius(x, labels, encode(x, mean, projection), mean, projection, threshold)
    if radius > WIDEST or share > SHARED:
        return _all_compared(classes, threshold)

    def coder():
        def step(batch: pa.RecordBatch) -> dict:
            return {"id": batch.column(0), "grp": batch.column(1), "code": encode(unit(_matrix(batch.column(2))), mean, projection)}

        return step

    codes = cut(arrow_map(classes.select("id", "label", "v"), "id long, grp long, code long", coder))
    n, together = hamming.bit_statistics(codes)
    groups = codes.groupBy("grp").agg(F.count("*").cast("double").alias("c")).agg(F.sum(F.col("c") * F.col("c"))).first()[0] / n**2
    parts = hamming.plan(n, together, radius, groups)
    pairs = hamming.matches(codes, parts, radius, forest=False).distinct()

    def rerank():
        def step(batch: pa.RecordBatch) -> dict:
            return {"a": batch.column(0), "b": batch.column(1), "cosine": cosines(_matrix(batch.column(2)), _matrix(batch.column(3)))}

        return step

    left, right = (classes.select(F.col("id").alias(n_), F.col("v").alias(v_)) for n_, v_ in (("a", "va"), ("b", "vb")))
    reranked = arrow_map(pairs.join(left, "a").join(right, "b").select("a", "b", "va", "vb"), "a long, b long, cosine double", rerank)
    links = cut(reranked.where(F.col("cosine") >= threshold).select("a", "b"))
    both = links.union(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
    copies = classes.select("id", "copies")
    return both.join(copies, F.col("b") == F.col("id")).groupBy("a").agg(F.sum("copies").alias("others")), links


def _all_compared(classes: DataFrame, threshold: float) -> tuple[DataFrame, DataFrame]:
    """As ``_links``, by comparing all classes of a label, ``SIDE`` against ``SIDE`` in a task; no pair leaves a task but those of a forest."""
    blocks = classes.groupBy("label").agg(F.ceil(F.count("*") / SIDE).cast("int").alias("nb"))
    rows = classes.join(blocks, "label").withColumn("blk", F.pmod(F.xxhash64("id"), F.col("nb")).cast("int"))
    rows = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("nb") - 1)))
    part = F.least("blk", "other") * F.col("nb").cast("long") + F.greatest("blk", "other")
    rows = rows.select("label", part.alias("part"), (F.col("blk") > F.col("other")).alias("right"), (F.col("blk") == F.col("other")).alias("both"), "id", "copies", "v")
    rows = rows.repartition("label", "part").sortWithinPartitions("label", "part")
    share_package(rows.sparkSession)
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64()), ("others", pa.int64())])

    def compared(table: pa.Table) -> pa.RecordBatch:
        table = table.combine_chunks()
        ids, copies, right = (table[c].to_numpy() for c in ("id", "copies", "right"))
        v = _matrix(table["v"].chunk(0))
        x = unit(v)
        lone = bool(table["both"][0].as_py())
        i = np.arange(len(ids)) if lone else np.flatnonzero(~right)
        j = i if lone else np.flatnonzero(right)
        close = x[i] @ x[j].T
        edge = np.argwhere(np.abs(close - threshold) < 1e-9)  # by the very formula of the rerank
        close[edge[:, 0], edge[:, 1]] = cosines(v[i[edge[:, 0]]], v[j[edge[:, 1]]])
        linked = close >= threshold
        if lone:
            np.fill_diagonal(linked, False)
        others = np.zeros(len(ids), dtype=np.int64)
        others[i] = linked @ copies[j]
        if not lone:
            others[j] = copies[i] @ linked
        tree = spanning_links(linked, lone)
        some = np.flatnonzero(others)
        a = np.concatenate([ids[some], ids[i[tree[0]]]])
        b = pa.array(np.concatenate([ids[some], ids[j[tree[1]]]]), mask=np.arange(len(a)) < len(some))
        return pa.RecordBatch.from_arrays([pa.array(a), b, pa.array(np.concatenate([others[some], np.zeros(len(tree[0]), np.int64)]))], schema=schema)

    def run(batches):
        held: list[pa.RecordBatch] = []
        for batch in batches:
            if not batch.num_rows:
                continue
            label, part = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            starts = np.append(0, np.flatnonzero((np.diff(label) != 0) | (np.diff(part) != 0)) + 1)
            for s, e in zip(starts, np.append(starts[1:], len(label))):
                piece = batch.slice(s, e - s)
                if held and (held[0].column(0)[0].as_py(), held[0].column(1)[0].as_py()) != (label[s], part[s]):
                    yield compared(pa.Table.from_batches(held))
                    held = []
                held.append(piece)
        if held:
            yield compared(pa.Table.from_batches(held))

    found = cut(rows.mapInArrow(run, "a long, b long, others long"))
    return found.where("b is null").groupBy("a").agg(F.sum("others").alias("others")), found.where("b is not null").select("a", "b")


def spanning_links(linked: np.ndarray, lone: bool) -> tuple[np.ndarray, np.ndarray]:
    """Row and column of entries of ``linked`` that connect all that its entries connect; rows and columns are the same nodes if ``lone``."""
    m, n = linked.shape
    rows_left, columns_left = np.ones(m, dtype=bool), np.ones(n, dtype=bool)
    out: tuple[list[int], list[int]] = ([], [])
    for first in range(m):
        if not rows_left[first]:
            continue
        rows_left[first] = False
        if lone:
            columns_left[first] = False
        queue = [first]
        while queue:
            r = queue.pop()
            for c in np.flatnonzero(linked[r] & columns_left).tolist():
                columns_left[c] = False
                out[0].append(r), out[1].append(c)
                if lone:
                    rows_left[c] = False
                    queue.append(c)
                else:
                    for x in np.flatnonzero(linked[:, c] & rows_left).tolist():
                        rows_left[x] = False
                        out[0].append(x), out[1].append(c)
                        queue.append(x)
    return np.array(out[0], dtype=np.int64), np.array(out[1], dtype=np.int64)
