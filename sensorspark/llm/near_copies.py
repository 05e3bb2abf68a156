"""One document of each group of near copies: SimHash groups first, then every pair that shares a rare shingle.

Links are only ever made between texts whose sets of shingles have the asked Jaccard similarity. SimHash
by the generalised pigeonhole principle finds most copies cheaply and merges them; what it leaves apart
is looked for by prefixes of the shingle sets, which miss no pair, and only across merged groups.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import Broadcast
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from ..session import share_package
from . import simhash
from .common import arrow_map, cut, files_for, give_back, release
from .components import connected_components

LEAST_CELLS = 512  #: of a sketch
SAMPLE, COMMON, MOST_COMMON = 10_000, 5, 200_000  #: of ``common_shingles``, which only steer cost
LONG = 64  #: nodes that share one shingle beyond which pairs wait until near neighbours are merged
HOPS = (1, 2, 3, 5, 8)  #: distances, in the order of sizes, at which neighbours in a long list are tried
BLOCK = 4096  #: nodes of a long list that one side of a task holds


def shingle_set(words: list[bytes], width: int) -> np.ndarray:
    return np.unique(np.array(simhash.shingle_hashes(words, width), dtype=np.uint64)).view(np.int64)


def common_shingles(docs: DataFrame, width: int, text_col: str = "text") -> np.ndarray:
    """Sorted hashes of shingles that ``COMMON`` or more of about ``SAMPLE`` documents hold, ``MOST_COMMON`` at most."""

    def make():
        def step(batch: pa.RecordBatch) -> dict:
            return {"shingles": [shingle_set(simhash.words_of(t.as_py()), width) for t in batch.column(0)]}

        return step

    n = docs.count()
    texts = docs.select(F.col(f"`{text_col}`").cast("string").alias("text"))
    texts = texts.sample(min(1.0, SAMPLE / n), seed=7) if n > SAMPLE else texts
    seen = arrow_map(texts, "shingles array<long>", make).select(F.explode("shingles").alias("s")).groupBy("s").count()
    top = seen.where(F.col("count") >= COMMON).orderBy(F.col("count").desc(), "s").limit(MOST_COMMON)
    return np.sort(np.array(top.select("s").toArrow()["s"].to_numpy(), dtype=np.int64))


def profiles(docs: DataFrame, width: int, probe_width: int, least: float, common: np.ndarray, id_col: str, text_col: str) -> DataFrame:
    """(id, node, code, size, sketch, prefix) of every row in one pass over the texts.

    ``node`` hashes the word sequence, ``code`` is its SimHash over ``probe_width`` words. ``prefix`` holds the
    first shingles in one order of all shingles, common ones last: two sets of Jaccard similarity ``least``
    or more share a shingle of their prefixes, whatever the order.
    """
    held = docs.sparkSession.sparkContext.broadcast(common)  # MOST_COMMON numbers at most

    def make():
        late = held.value

        def step(batch: pa.RecordBatch) -> dict:
            out: dict[str, list] = {"id": batch.column(0), "node": [], "code": [], "size": [], "sketch": [], "prefix": []}
            for text in batch.column(1):
                words = simhash.words_of(text.as_py())
                probes = np.array(simhash.shingle_hashes(words, probe_width), dtype=np.uint64)
                s = shingle_set(words, width)
                last = late[np.minimum(np.searchsorted(late, s), len(late) - 1)] == s if len(late) else np.zeros(len(s), dtype=bool)
                out["node"].append(simhash.sequence_hash(words))
                out["code"].append(simhash.majority_bits(probes, np.zeros(1, dtype=np.int64)).view(np.int64)[0] if len(probes) else 0)
                out["size"].append(len(s))
                out["sketch"].append(sketch(s))
                out["prefix"].append(np.concatenate([s[~last], s[last]])[: len(s) - int(np.ceil(least * len(s) - 1e-9)) + 1] if len(s) else s)
            return out

        return step

    texts = docs.select(F.col(f"`{id_col}`").cast("long"), F.col(f"`{text_col}`").cast("string"))
    return arrow_map(texts, "id long, node long, code long, size int, sketch binary, prefix array<long>", make)


# --- pairs that share a prefix shingle --------------------------------------------------------------


def pairs_within(rows: tuple, least: float, nearest: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Nodes of pairs in one list whose groups and sides differ and whose sizes, places and sketches (if there are any) allow ``least``; sizes ascend.

    ``nearest``: of these only one pair a node, with the other node whose sketch differs least for their sizes: no more pairs than nodes.
    """
    group, node, size, place, side, *sketches = rows
    left, right = [], []
    least_far, mate = np.full(len(node), np.inf), np.zeros(len(node), dtype=np.int64)
    upto = np.searchsorted(size, size / least + 1e-6, side="right")
    step = max(1, 2**18 // len(node))  # bounds what one comparison holds
    for start in range(0, len(node), step):
        i = np.arange(start, min(start + step, len(node)))
        j = np.arange(start, upto[i[-1]])
        ok = (j[None] > i[:, None]) & (j[None] < upto[i][:, None]) & (group[i][:, None] != group[j][None])
        ok &= (side[i][:, None] != side[j][None]) | (side[i][:, None] == 0)
        a, b = np.nonzero(ok & _reachable(size[i][:, None], size[j][None], place[i][:, None], place[j][None], least))
        a, b = i[a], j[b]
        if sketches and len(a):
            each = max(1, 2**24 // len(sketches[0][int(b.max())].as_buffer()))
            near = [sketch_distances(*(sketches[0].take(pa.array(x[s : s + each])) for x in (a, b))) for s in range(0, len(a), each)]
            far = np.concatenate(near)
            near = far * (1 + least) <= (1 - least) * (size[a] + size[b]) + 1e-6
            a, b, far = a[near], b[near], far[near]
            if nearest and len(a):
                one, other, far = np.append(a, b), np.append(b, a), np.tile(far / (size[a] + size[b]), 2)
                order = np.lexsort((node[other], far, one))
                first = order[np.append(True, np.diff(one[order]) != 0)]
                first = first[far[first] < least_far[one[first]]]
                least_far[one[first]], mate[one[first]] = far[first], other[first]
        if not nearest:
            left.append(node[a]), right.append(node[b])
    if nearest:
        has = np.flatnonzero(np.isfinite(least_far))
        left, right = [node[has]], [node[mate[has]]]
    return np.concatenate(left), np.concatenate(right)


def pairs_hopping(rows: tuple, least: float) -> tuple[np.ndarray, np.ndarray]:
    """As ``pairs_within``, only for nodes ``HOPS`` places apart: a number of pairs in proportion to the list."""
    group, node, size, place, _ = rows
    left, right = [], []
    for h in HOPS:
        i = np.arange(max(0, len(node) - h))
        i = i[(group[i] != group[i + h]) & _reachable(size[i], size[i + h], place[i], place[i + h], least)]
        left.append(node[i]), right.append(node[i + h])
    return np.concatenate(left), np.concatenate(right)


def _reachable(m: np.ndarray, n: np.ndarray, p: np.ndarray, q: np.ndarray, least: float) -> np.ndarray:
    """No more can be shared than the smaller place before this shingle and the smaller rest from it on."""
    return (np.minimum(m - p, n - q) + np.minimum(p, q)) * (1 + least) >= least * (m + n) - 1e-6


def _lists(rows: DataFrame, judge: Callable[[tuple, bool], tuple[np.ndarray, np.ndarray]], long: int, sketched: bool = False) -> DataFrame:
    """(a, b, times) over ``rows`` (shingle, part, size, place, grp, node, side[, sketch]), one list per shingle and part.

    ``judge`` gets group, node, size, place, side and, if ``sketched``, sketch of a list, and whether it is longer
    than ``long``; then it may come in chunks of ``BLOCK`` with an overlap, and a row (shingle, null, length) says so.
    """
    rows = rows.select("shingle", "part", "size", "place", "grp", "node", "side", *["sketch"] * sketched).repartition("shingle", "part").sortWithinPartitions("shingle", "part", "size", "node")
    share_package(rows.sparkSession)
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64()), ("times", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, gone = None, 0  # rows of the last list so far, and rows of it that went before

        def judged(cols: list[np.ndarray], before: int, ends: bool) -> pa.RecordBatch:
            """All lists of ``cols``; ``before`` rows of the first went ahead; the last goes on unless ``ends``."""
            out: list[list[np.ndarray]] = [[], [], []]
            edge = np.flatnonzero((np.diff(cols[0]) != 0) | (np.diff(cols[1]) != 0)) + 1
            starts, stops = np.append(0, edge), np.append(edge, len(cols[0]))
            for k in np.flatnonzero((stops - starts > 1) | ((starts == 0) & (before > 0))):
                s, e = starts[k], stops[k]
                size, place, grp, node, side = (c[s:e] for c in cols[2:7])
                sketch_ = (pa.array(cols[7][s:e], pa.binary()),) if sketched else ()
                n = e - s + (before if s == 0 else 0)
                over = n > long or not ends
                mixed = (grp != grp[0]).any()
                if mixed:
                    a, b = judge((grp, node, size.astype(np.int64), place.astype(np.int64), side, *sketch_), over)
                    out[0].append(np.minimum(a, b)), out[1].append(np.maximum(a, b)), out[2].append(np.ones(len(a), np.int64))
                if over and ends and (mixed or n > e - s):
                    marks.append((int(cols[0][s]), int(n)))
            a, b, t = (np.concatenate(o) if o else np.zeros(0, np.int64) for o in out)
            shingle, n = (np.array([m[i] for m in marks], dtype=np.int64) for i in (0, 1))
            marks.clear()
            return pa.RecordBatch.from_arrays(
                [pa.array(np.append(a, shingle)), pa.array(np.append(b, np.zeros(len(n), np.int64)), mask=np.append(np.zeros(len(b), bool), np.ones(len(n), bool))), pa.array(np.append(t, n))], schema=schema
            )

        marks: list[tuple[int, int]] = []
        for batch in batches:
            if not batch.num_rows:
                continue
            cols = [batch.column(k).to_numpy(zero_copy_only=False) for k in range(7 + sketched)]
            if held is not None:
                cols = [np.concatenate([h, c]) for h, c in zip(held, cols)]
            last = int(np.flatnonzero((cols[0] != cols[0][-1]) | (cols[1] != cols[1][-1]))[-1]) + 1 if (cols[0][0], cols[1][0]) != (cols[0][-1], cols[1][-1]) else 0
            if last:
                yield judged([c[:last] for c in cols], gone, True)
                gone = 0
            held = [c[last:] for c in cols]
            if len(held[0]) > 2 * BLOCK and long < 2 * BLOCK:
                yield judged(held, gone, False)
                gone += len(held[0]) - max(HOPS)
                held = [c[-max(HOPS) :] for c in held]
        if held is not None:
            yield judged(held, gone, True)
        give_back()

    return rows.mapInArrow(run, "a long, b long, times long")


def sharing_pairs(nodes: DataFrame, least: float, long: int, files: int | None = None) -> tuple[DataFrame, DataFrame]:
    """(pairs, lists): pairs of nodes of different ``grp`` that share a prefix shingle, and the lists left open.

    Lists of at most ``long`` nodes give all their pairs. Longer ones give neighbours in the order of size and
    node only, which are much the same in every list of a crowd, and come in ``lists`` (shingle, n), to be
    taken by ``open_pairs`` once neighbours are merged.
    """
    rows = nodes.select("grp", "node", "size", F.posexplode("prefix").alias("place", "shingle")).withColumns({"part": F.lit(0), "side": F.lit(0)})
    found = _lists(rows, lambda r, over: pairs_hopping(r, least) if over else pairs_within(r, least), long)
    found = cut(found.groupBy("a", "b").agg(F.max("times").alias("n")), files)
    release(nodes.sparkSession)
    return found.where("b is not null").select("a", "b"), found.where("b is null").select(F.col("a").alias("shingle"), "n")


def open_entries(nodes: DataFrame, lists: DataFrame, files: int | None = None) -> DataFrame:
    """(shingle, place, node, size, sketch, n) of the nodes in ``lists``; a bitmap of their shingles picks them before any shuffle."""
    bits, cell = marks_of(lists, "shingle")
    spark = nodes.sparkSession

    def make():
        table = bits.value

        def step(batch: pa.RecordBatch) -> dict:
            prefix, cells = batch.column(0), batch.column(1)
            hit = np.flatnonzero(is_marked(table, cells.flatten().to_numpy()))
            ends = prefix.offsets.to_numpy() - prefix.offsets[0].as_py()
            row = np.searchsorted(ends, hit, side="right") - 1
            at = pa.array(row)
            return {"shingle": prefix.flatten().take(pa.array(hit)), "place": (hit - ends[row]).astype(np.int32), **{c: batch.column(k).take(at) for k, c in ((2, "node"), (3, "size"), (4, "sketch"))}}

        return step

    asked = nodes.select("prefix", F.transform("prefix", cell).alias("cells"), "node", "size", "sketch")
    rows = arrow_map(asked, "shingle long, place int, node long, size int, sketch binary", make)
    return cut(rows.join(lists, "shingle"), files)


def open_pairs(entries: DataFrame, groups: DataFrame, least: float, nearest: bool = False) -> DataFrame:
    """Pairs of ``entries`` of different groups in one list whose sketches allow ``least``, or the ``nearest`` of each node only.

    Lists of more than ``BLOCK`` nodes go to tasks as pairs of blocks.
    """
    rows = entries.join(groups, "node", "left").withColumn("grp", F.coalesce("grp", "node"))
    mixed = rows.groupBy("shingle").agg((F.min("grp") != F.max("grp")).alias("mixed")).where("mixed").select("shingle")
    nb = F.ceil(F.col("n") / BLOCK).cast("int")
    rows = rows.join(mixed, "shingle").withColumn("nb", nb).withColumn("blk", F.pmod(F.xxhash64("node"), F.col("nb")).cast("int"))
    rows = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("nb") - 1)))
    part = F.least("blk", "other") * F.col("nb") + F.greatest("blk", "other")
    side = F.when(F.col("blk") == F.col("other"), 0).when(F.col("blk") < F.col("other"), 1).otherwise(2)
    found = _lists(rows.withColumns({"part": part, "side": side}), lambda r, over: pairs_within(r, least, nearest), 2**62, True)
    return found.select("a", "b").distinct()


# --- exact verification -----------------------------------------------------------------------------


def sketch(s: np.ndarray) -> bytes:
    """One bit for each of 2^k >= len(s) cells: whether an odd number of shingles falls into it. Halves laid over each other give the sketch of half as many cells."""
    cells = max(LEAST_CELLS, 1 << (len(s) - 1).bit_length()) if len(s) else LEAST_CELLS
    return np.packbits((np.bincount((s.view(np.uint64) % np.uint64(cells)).astype(np.int64), minlength=cells) & 1).astype(np.uint8), bitorder="little").tobytes()


def sketch_distances(x: pa.Array, y: pa.Array) -> np.ndarray:
    """Cells in which pairs of sketches differ, over the cells of the smaller one."""
    n, m = (pc.binary_length(v).to_numpy(zero_copy_only=False) for v in (x, y))
    out = np.zeros(len(n), dtype=np.int64)
    for p, q in set(zip(n.tolist(), m.tolist())):
        at = np.flatnonzero((n == p) & (m == q))
        u, v = (np.frombuffer(b"".join(w.take(pa.array(at)).to_pylist()), dtype=np.uint64).reshape(len(at), -1) for w in (x, y))
        least = min(p, q) // 8
        u, v = (np.bitwise_xor.reduce(w.reshape(len(at), -1, least), axis=1) for w in (u, v))
        out[at] = np.bitwise_count(u ^ v).sum(1)
    return out


def possible(pairs: DataFrame, nodes: DataFrame, least: float) -> DataFrame:
    """Pairs that sizes and sketches allow: the distance of sketches is at most the number of shingles that one side lacks."""
    end = lambda n: nodes.select(F.col("node").alias(n), F.col("size").alias(f"n{n}"), F.col("sketch").alias(f"s{n}"))
    both = pairs.join(end("a"), "a").join(end("b"), "b").where(F.least("na", "nb") >= least * F.greatest("na", "nb") - 1e-6)

    def make():
        def step(batch: pa.RecordBatch) -> dict:
            total = batch.column(2).to_numpy() + batch.column(3).to_numpy()
            near = sketch_distances(batch.column(4), batch.column(5)) * (1 + least) <= (1 - least) * total + 1e-6
            return {"a": batch.column(0).filter(pa.array(near)), "b": batch.column(1).filter(pa.array(near))}

        return step

    return arrow_map(both.select("a", "b", F.col("na").cast("long"), F.col("nb").cast("long"), "sa", "sb"), "a long, b long", make)


MARKS = 2**28  #: cells of a broadcast bitmap of ids at most: 32 MB


def marks_of(ids: DataFrame, column: str) -> tuple[Broadcast, Callable[[Column], Column]]:
    """(bitmap, cell): one bit is set for each id of ``ids`` and for few others; ``cell`` is where an id's bit is.

    The bitmap grows with the ids up to ``MARKS`` cells; with many more ids it only lets more rows through.
    """
    n = ids.count()
    cells = min(MARKS, max(2**15, 1 << (16 * n).bit_length()))
    at = F.pmod(F.xxhash64(column), F.lit(cells)).cast("long") + 1  # the bitmap functions count from one
    parts = ids.select(at.alias("at")).groupBy(F.bitmap_bucket_number("at").alias("k")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("at")).alias("bits"))
    table = np.zeros(cells // 8, dtype=np.uint8)
    for r in parts.toLocalIterator():  # cells / 32768 rows of 4 KB
        table[(r["k"] - 1) * 4096 : r["k"] * 4096] = np.frombuffer(r["bits"], dtype=np.uint8)
    return ids.sparkSession.sparkContext.broadcast(table), lambda c: F.pmod(F.xxhash64(c), F.lit(cells)).cast("long")


def is_marked(table: np.ndarray, cells: np.ndarray) -> np.ndarray:
    return (table[cells >> 3] >> (cells & 7).astype(np.uint8)) & 1 == 1


def verified(docs: DataFrame, pairs: DataFrame, nodes: DataFrame, width: int, least: float, id_col: str, text_col: str, files: int | None = None) -> DataFrame:
    """Pairs (a, b) of nodes whose whole shingle sets have Jaccard similarity ``least`` or more.

    Only texts of nodes in ``pairs`` are cut into shingles; ``nodes`` has node and first, an id that holds its text.
    """
    spark = docs.sparkSession
    pairs = cut(pairs, files)
    wanted = cut(pairs.select(F.col("a").alias("node")).union(pairs.select("b")).distinct().join(nodes.select("node", "first"), "node"), files)
    if wanted.isEmpty():
        return pairs
    bits, cell = marks_of(wanted, "first")

    def make():
        table = bits.value

        def step(batch: pa.RecordBatch) -> dict:
            out: dict[str, list] = {"node": [], "shingles": []}
            for text in batch.column(1).filter(pa.array(is_marked(table, batch.column(0).to_numpy()))):
                words = simhash.words_of(text.as_py())
                out["node"].append(simhash.sequence_hash(words))
                out["shingles"].append(shingle_set(words, width))
            return out

        return step

    key = F.col(f"`{id_col}`").cast("long")
    # A null id counts as marked: its cell is that of a null among the marks, if any class has no other id.
    texts = docs.select(cell(key), F.col(f"`{text_col}`").cast("string"))
    sets = arrow_map(texts, "node long, shingles array<long>", make).join(wanted.select("node"), "node", "left_semi")
    sets = cut(sets.dropDuplicates(["node"]), files)

    ends = (sets.select(F.col("node").alias(n), F.col("shingles").alias(f"s{n}")) for n in "ab")
    shared = F.size(F.array_intersect("sa", "sb"))  # row by row in the JVM: a batch of pairs of long texts would be large
    both = pairs.join(next(ends), "a").join(next(ends), "b").where(shared >= least * (F.size("sa") + F.size("sb") - shared))
    links = cut(both.select("a", "b"), files)
    release(spark)
    return links


def similar_classes(
    docs: DataFrame, width: int = 5, least: float = 0.8, probe_width: int = 2, radius: int = 4, id_col: str = "doc_id", text_col: str = "text", long: int = LONG
) -> tuple[DataFrame, DataFrame]:
    """(rows, classes): ``rows`` has id and node of every row; ``classes`` node, first and kept.

    Rows of equal word sequence (64-bit hash) are one class. Classes are linked where the Jaccard similarity
    of their whole sets of ``width``-word shingles is ``least`` or more. Links are looked for in turn
    1. between classes whose SimHash over ``probe_width`` words lies within ``radius`` bits (a forest of them),
    2. between classes of different groups that share a prefix shingle; of a shingle with more than ``long``
       classes only near neighbours,
    3. between classes still in different groups that share such a long shingle: each with its nearest one first,
       which merges most of a crowd by a number of pairs in proportion to it, then all that are still apart.
    Together these miss no pair, and groups of thousands of copies are never expanded into pairs. One class
    of each linked group is kept: that of the smallest id, null ids last.
    """
    common = common_shingles(docs, width, text_col)
    found = cut(profiles(docs, width, probe_width, least, common, id_col, text_col))
    rows = found.select("id", "node")
    files = files_for(rows.count())
    rows = cut(rows, files)
    how = (width, least, id_col, text_col, files)
    thin = found.select("node", "code", "size", "sketch").dropDuplicates(["node"]).join(rows.groupBy("node").agg(F.min("id").alias("first")), "node")
    thin = cut(thin, files)
    codes = cut(thin.where("size > 0").groupBy("code").agg(F.min("node").alias("rep")), files)
    near = simhash.link_codes(codes.select(F.col("code").alias("id"), "code"), radius)
    rep = lambda n: codes.select(F.col("code").alias(n), F.col("rep").alias(f"r{n}"))
    close = near.join(rep("a"), "a").join(rep("b"), "b").select(F.col("ra").alias("a"), F.col("rb").alias("b"))
    same = thin.where("size > 0").join(codes, "code").where("node <> rep").select(F.col("node").alias("a"), F.col("rep").alias("b"))
    links = verified(docs, possible(close.union(same), thin, least), thin, *how)
    grouped = lambda of: cut(connected_components(of, files=files).select("node", F.col("component").alias("grp")), files)
    groups = grouped(links)
    # One shuffle takes the prefixes to one row per node and its group.
    wide = found.select("node", "size", "sketch", "prefix").dropDuplicates(["node"]).join(groups, "node", "left").withColumn("grp", F.coalesce("grp", "node"))
    wide = cut(wide, 4 * files)
    del found
    release(docs.sparkSession)
    pairs, lists = sharing_pairs(wide, least, long, files)
    entries = None if lists.isEmpty() else open_entries(wide, lists, files)
    del wide
    links = cut(links.union(verified(docs, possible(pairs, thin, least), thin, *how)), files)
    groups = grouped(links)
    for nearest in (True, False) if entries is not None else ():
        links = cut(links.union(verified(docs, open_pairs(entries, groups, least, nearest), thin, *how)), files)
        groups = grouped(links)
    whole = thin.select("node", "first").join(groups, "node", "left").withColumn("grp", F.coalesce("grp", "node"))
    order = F.struct(F.col("first").isNull().alias("none"), "first", "node")
    best = whole.groupBy("grp").agg(F.min(order).alias("best")).select("grp", F.col("best.node").alias("best"))
    return rows, cut(whole.join(best, "grp").select("node", "first", (F.col("node") == F.col("best")).alias("kept")), files)


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **how) -> DataFrame:
    """``docs`` with one row of each group of near-duplicates (see similar_classes), columns as before.

    Rows that stay are those of the smallest id of their group; null texts are empty and one of them
    stays; of rows that repeat in id and words one stays. Extra columns pass through. Texts are shuffled
    only for rows whose id may be one that goes or repeats.
    """
    rows, classes = similar_classes(docs, id_col=id_col, text_col=text_col, **how)
    judged = rows.join(classes, "node").select("id", "node", (F.col("kept") & F.col("id").eqNullSafe(F.col("first"))).alias("stays"))
    judged = cut(judged.groupBy("id", "node").agg(F.count("*").alias("n"), F.first("stays").alias("stays")))
    files = files_for(judged.count())
    odd = cut(judged.groupBy("id").agg(F.sum("n").alias("n")).where("n > 1 or id is null").select("id"), files)
    gone = cut(judged.where("not stays").join(odd.withColumnRenamed("id", "odd"), F.col("id").eqNullSafe(F.col("odd")), "left_anti").select("id"), files)
    bits, cell = marks_of(gone.union(odd), "id")
    share_package(docs.sparkSession)

    @pandas_udf("boolean")
    def touched(cells: pd.Series) -> pd.Series:
        return pd.Series(is_marked(bits.value, cells.to_numpy()))

    key = lambda d: d[docs.columns.index(id_col)].cast("long")
    own = docs.toDF(*(f"c{k}" for k in range(len(docs.columns))))
    asked = touched(cell(key(own)))
    maybe = own.where(asked)
    plain = maybe.join(gone.withColumnRenamed("id", "gone").hint("shuffle_hash"), key(maybe) == F.col("gone"), "left_anti")
    kept = own.where(~asked)
    if odd.isEmpty():
        return kept.union(plain.coalesce(4 * files)).toDF(*docs.columns)
    odds = odd.withColumnRenamed("id", "odd").hint("shuffle_hash")
    plain = plain.join(odds, key(plain).eqNullSafe(F.col("odd")), "left_anti")
    text = f"c{docs.columns.index(text_col)}"
    rest = maybe.join(odds, key(maybe).eqNullSafe(F.col("odd")), "left_semi").withColumn("hash", simhash.words_hash(F.col(text)))
    stay = judged.where("stays").select("id", "node")
    rest = rest.join(stay, key(rest).eqNullSafe(F.col("id")) & (F.col("hash") == F.col("node")), "left_semi")
    once = Window.partitionBy("hash", key(rest)).orderBy(F.xxhash64(text))
    rest = rest.withColumn("n", F.row_number().over(once)).where("n = 1").select(*own.columns)
    return kept.union(plain).union(rest).toDF(*docs.columns)
