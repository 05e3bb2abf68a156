"""SimHash near-duplicates: fingerprints of whole texts, links by the generalised pigeonhole principle."""

from __future__ import annotations

from itertools import accumulate

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from . import hamming
from .common import arrow_map, cut, files_for
from .components import connected_components


def shingle_hashes(words: list[bytes], width: int) -> list[int]:
    """XXH64 (seed 42) of each run of ``width`` words joined by a space; of all words, if fewer; none without words."""
    if not words:
        return []
    text = b" ".join(words)
    if len(words) <= width:
        return [xxhash.xxh64_intdigest(text, 42)]
    ends = list(accumulate(map(len, words), lambda at, n: at + 1 + n))
    starts = [0, *(e + 1 for e in ends[:-1])]
    digest = xxhash.xxh64_intdigest
    return [digest(text[s:e], 42) for s, e in zip(starts, ends[width - 1 :])]


def words_of(text: str | None) -> list[bytes]:
    """A-Z in lower case, split at ASCII white space; null is empty."""
    return (text or "").encode("utf-8", "surrogatepass").lower().split()


def sequence_hash(words: list[bytes]) -> int:
    """Signed 64-bit hash of a word sequence."""
    return xxhash.xxh3_64_intdigest(b" ".join(words)) - 2**63


def majority_bits(hashes: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """Per segment of ``hashes`` (none empty): bits set in more than half of it, as uint64."""
    bits = np.unpackbits(hashes.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
    ones = np.add.reduceat(bits, starts, axis=0, dtype=np.int32)
    sizes = np.diff(np.append(starts, len(hashes)))
    return np.packbits(2 * ones > sizes[:, None], axis=1, bitorder="little").view(np.uint64).ravel()


def fingerprints(docs: DataFrame, width: int = 4, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, code, words_hash): 64-bit SimHash of the whole text and a hash of its word sequence.

    Null and empty texts, and texts of white space, have code 0. Ids may repeat or be null.
    """

    def make():
        def step(batch: pa.RecordBatch) -> dict:
            codes, whole = np.zeros(batch.num_rows, dtype=np.uint64), []
            pending, starts, rows, size = [], [], [], 0

            def flush():
                if rows:
                    codes[rows] = majority_bits(np.array(pending, dtype=np.uint64), np.array(starts))
                pending.clear(), starts.clear(), rows.clear()

            for k, text in enumerate(batch.column(1)):
                words = words_of(text.as_py())
                whole.append(sequence_hash(words))
                if got := shingle_hashes(words, width):
                    starts.append(len(pending))
                    rows.append(k)
                    pending += got
                    if len(pending) > 65_536:
                        flush()
            flush()
            return {"id": batch.column(0), "code": codes.view(np.int64), "words_hash": np.array(whole, dtype=np.int64)}

        return step

    return arrow_map(docs.select(F.col(id_col).cast("long"), F.col(text_col).cast("string")), "id long, code long, words_hash long", make)


def link_codes(nodes: DataFrame, radius: int) -> DataFrame:
    """(a, b): a forest of links among ids whose codes differ in at most ``radius`` bits. ``nodes``: id, code, one row a code."""
    n, together = hamming.bit_statistics(nodes)
    if n < 2:
        return nodes.sparkSession.createDataFrame([], "a long, b long")
    parts = hamming.plan(n, together, radius)
    return hamming.matches(nodes.select("id", "code", F.lit(0).alias("grp")), parts, radius, forest=True)


def near_duplicates(docs: DataFrame, width: int = 4, radius: int = 4, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, code, component): component is the smallest id reachable over fingerprints at most ``radius`` bits apart.

    Every row of ``docs`` gives one row. Equal fingerprints are one class before any probing, so a group
    of copies of any size costs one node. Texts without words share the fingerprint zero and link like
    any other. Null ids count as larger than all ids; a component of null ids only has a null component.
    An empty table gives an empty result; other columns of ``docs`` are ignored.
    """
    prints = cut(fingerprints(docs, width, id_col, text_col).select("id", "code"))
    classes = prints.groupBy("code").agg(F.min("id").alias("first"))
    files = files_for(prints.count())
    nodes = cut(classes.select(F.col("code").alias("key"), "first", F.col("code").alias("node")), files)
    links = link_codes(nodes.select(F.col("node").alias("id"), F.col("key").alias("code")), radius)
    reached = connected_components(links, files=files)
    merged = nodes.join(reached, "node", "left").withColumn("root", F.coalesce("component", "node")).select("key", "first", "root")
    least = merged.groupBy("root").agg(F.min("first").alias("component"))
    label = merged.join(least, "root").select("key", "component")
    return prints.join(label, prints["code"] == label["key"]).select("id", "code", "component")


def words_hash(text):
    """Column: hash of the word sequence, as in ``fingerprints``."""

    @pandas_udf("long")
    def digest(texts: pd.Series) -> pd.Series:
        return pd.Series([sequence_hash(words_of(t)) for t in texts], dtype="int64")

    return digest(text.cast("string"))
