"""Quality classifier by co-training: a content view and a metadata view teach each other, then vote."""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from ..session import share_package
from .common import arrow_map, cut
from .toxicity import logistic

UPPER, LOWER, DIGITS = b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"abcdefghijklmnopqrstuvwxyz", b"0123456789"
MARKS = (b"!", b"|", b"#$%&*@^~+=<>/\\_", b".,;:?'\"()-")
CONTENT, BUCKETS = 20, 24
METADATA = BUCKETS + 4


def content_view(text: str | None) -> np.ndarray:
    """Shape of the whole text: shares of capitals, digits and marks, word lengths, variety, repeated lines, marks at word ends."""
    x = np.zeros(CONTENT)
    raw = (text or "").encode("utf-8", "surrogatepass")
    words = raw.split()
    x[-1] = 1
    if not words:
        x[0] = 1
        return x
    n = len(raw)
    count = lambda chars: n - len(raw.translate(None, chars))
    upper, lower = count(UPPER), count(LOWER)
    x[1] = upper / max(1, upper + lower)
    x[2] = count(DIGITS) / n
    for k, chars in enumerate(MARKS):
        share = count(chars) / len(words)
        x[3 + k], x[7 + k] = min(share, 3.0), np.sqrt(min(share, 3.0))
    size = sum(map(len, words)) / len(words)
    x[11], x[12] = min(size, 40) / 10, np.log1p(len(words)) / 10
    x[13] = len(set(words)) / len(words)
    lines = [s for s in raw.split(b"\n") if s.strip()]
    x[14] = 1 - len(set(lines)) / len(lines)
    x[15] = np.log1p(len(words) / len(lines)) / 5
    x[16] = min(1.0, sum(map(raw.count, (b"!!", b"***", b"%%%", b"$$$", b"&&&", b"###"))) / len(words))
    x[17] = np.sqrt(x[1])
    x[18] = float(upper > lower)
    return x


def metadata_view(lang: str | None, source: str | None, n_chars: int | None) -> np.ndarray:
    """Language and source hashed to one place each, size, and whether any is missing."""
    x = np.zeros(METADATA)
    for k, v in enumerate((lang, source)):
        x[zlib.crc32(f"{k}:{v}".encode("utf-8", "surrogatepass")) % BUCKETS] += 1
    x[BUCKETS] = np.log1p(max(0, n_chars or 0)) / 10
    x[BUCKETS + 1] = float(n_chars is None)
    x[BUCKETS + 2] = float(lang is None or source is None)
    x[-1] = 1
    return x


def _sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -35, 35)))


@dataclass
class Model:
    content: np.ndarray
    metadata: np.ndarray
    vote: np.ndarray  #: weights of the two views' log odds, then bias

    def combine(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return _sigmoid(np.stack([a, b, np.ones(len(a))], 1) @ self.vote)


def _views(docs: DataFrame, id_col: str) -> DataFrame:
    """(id, c, m): both views of every row; missing metadata columns count as null."""

    def make():
        def step(batch: pa.RecordBatch) -> dict:
            texts, langs, sources, sizes = (batch.column(i) for i in range(1, 5))
            return {
                "id": batch.column(0),
                "c": [content_view(t.as_py()) for t in texts],
                "m": [metadata_view(*x) for x in zip(langs.to_pylist(), sources.to_pylist(), sizes.to_pylist())],
            }

        return step

    return arrow_map(docs.select(F.col(id_col).cast("long"), *_inputs(docs)), "id long, c array<double>, m array<double>", make)


def _inputs(docs: DataFrame, text_col: str = "text") -> list[Column]:
    kinds = {text_col: "string", "lang": "string", "source": "string", "n_chars": "long"}
    return [(F.col(c) if c in docs.columns else F.lit(None)).cast(k).alias(c) for c, k in kinds.items()]


def _newton_pass(views: DataFrame, at: list[np.ndarray], teach: list[np.ndarray] | None, confident: float, pseudo_weight: float) -> list[tuple[np.ndarray, np.ndarray]]:
    """Gradient and Hessian of both views over all rows; ``teach``: earlier coefficients whose confident views label for the other."""
    sizes = [len(b) for b in at]
    kinds = ", ".join(f"g{k} array<double>, h{k} array<double>" for k in (0, 1))

    def make():
        def step(batch: pa.RecordBatch) -> dict:
            xs = [np.array(batch.column(i).to_pylist(), dtype=float) for i in (0, 1)]
            y = np.array([np.nan if v is None else float(v) for v in batch.column(2).to_pylist()])
            out = {}
            for k in (0, 1):
                goal, w = y.copy(), np.where(np.isnan(y), 0.0, 1.0)
                if teach is not None:
                    p = _sigmoid(xs[1 - k] @ teach[1 - k])
                    sure = np.isnan(y) & ((p >= confident) | (p <= 1 - confident))
                    goal, w = np.where(sure, p >= 0.5, goal), np.where(sure, pseudo_weight, w)
                goal = np.where(w > 0, goal, 0.0)
                q = _sigmoid(xs[k] @ at[k])
                out[f"g{k}"] = [xs[k].T @ (w * (goal - q))]
                out[f"h{k}"] = [((xs[k] * (w * q * (1 - q))[:, None]).T @ xs[k]).ravel()]
            return out

        return step

    parts = arrow_map(views.select("c", "m", "y"), kinds, make)
    sums = parts.select(F.posexplode(F.concat("g0", "h0", "g1", "h1")).alias("i", "v")).groupBy("i").agg(F.sum("v").alias("v")).collect()
    flat = np.zeros(sum(s + s * s for s in sizes))
    for r in sums:
        flat[r["i"]] = r["v"]
    out, cursor = [], 0
    for s in sizes:
        out.append((flat[cursor : cursor + s], flat[cursor + s : cursor + s + s * s].reshape(s, s)))
        cursor += s + s * s
    return out


def _solve(views: DataFrame, start: list[np.ndarray], teach: list[np.ndarray] | None, confident: float, pseudo_weight: float, ridge: float, steps: int) -> list[np.ndarray]:
    at = [b.copy() for b in start]
    for _ in range(steps):
        moved = 0.0
        for k, (g, h) in enumerate(_newton_pass(views, at, teach, confident, pseudo_weight)):
            shrink = np.full(len(g), ridge)
            shrink[-1] = 1e-6
            step = np.linalg.solve(h + np.diag(shrink) + 1e-9 * np.eye(len(g)), g - shrink * at[k])
            step *= min(1.0, 6.0 / max(1e-12, np.abs(step).max()))
            at[k] += step
            moved = max(moved, np.abs(step).max())
        if moved < 1e-3:
            break
    return at


def fit(
    docs: DataFrame, labels: DataFrame, rounds: int = 2, confident: float = 0.98, ridge: float = 0.3, max_labelled: int = 20_000,
    id_col: str = "doc_id", label_col: str = "quality",
) -> Model | None:
    """Train both views on the labels, let each label the other's unlabelled documents where it is confident, and fit the vote.

    Every document of ``docs`` takes part; sums of gradients and second derivatives are all the driver
    sees. Confident labels of all rounds together weigh at most as much as the given ones. A fifth of the labels
    (by hash of the id) is kept from the views, and the vote is calibrated on at most ``max_labelled`` of its
    documents; where that fifth or the rest lacks a class, both are done on all labels. None if the labels
    do not show both classes. Null ids and null labels count as unlabelled; of repeated labels the largest holds.
    """
    known = labels.where(F.col(label_col).isNotNull() & F.col(id_col).isNotNull()).groupBy(F.col(id_col).cast("long").alias("__id")).agg(F.max(label_col).cast("double").alias("y"))
    views = _views(docs, id_col)
    apart = F.pmod(F.xxhash64(F.col("id"), F.lit(11)), F.lit(5)) == 0
    views = cut(views.join(known, views["id"] == known["__id"], "left").select("id", "c", "m", F.when(~apart, F.col("y")).alias("y"), F.when(apart, F.col("y")).alias("kept")))
    n, have, good, kept, kept_good = views.agg(F.count("*"), F.count("y"), F.coalesce(F.sum("y"), F.lit(0.0)), F.count("kept"), F.coalesce(F.sum("kept"), F.lit(0.0))).first()
    if not have + kept or good + kept_good in (0, have + kept):
        return None
    if good in (0, have) or kept_good in (0, kept):
        views = views.withColumn("y", F.coalesce("y", "kept")).withColumn("kept", F.col("y"))
        have += kept
    weight = min(1.0, have / max(1, n - have))
    at = _solve(views, [np.zeros(CONTENT), np.zeros(METADATA)], None, confident, weight, ridge, 12)
    for _ in range(rounds):
        at = _solve(views, at, [b.copy() for b in at], confident, weight, ridge, 4)
    known = views.where("kept is not null").orderBy(F.xxhash64("id"), "id").limit(max_labelled).select("c", "m", F.col("kept").alias("y"))

    def make():
        def step(batch: pa.RecordBatch) -> dict:
            a, b = (np.array(batch.column(k).to_pylist(), dtype=float) @ at[k] for k in (0, 1))
            return {"a": a, "b": b, "y": batch.column(2)}

        return step

    rows = arrow_map(known, "a double, b double, y double", make).toPandas()  # three numbers for each of max_labelled rows
    x = np.stack([rows["a"], rows["b"], np.ones(len(rows))], 1)
    return Model(at[0], at[1], logistic(x, (rows["y"].to_numpy() > 0.5).astype(float), np.ones(len(x)), ridge=0.01))


def quality(docs: DataFrame, model: Model | None) -> Column:
    """Probability that a document is good, from its whole text and its metadata; 1 for every row without a model."""
    if model is None:
        return F.lit(1.0)
    share_package(docs.sparkSession)

    @pandas_udf("double")
    def score(batches: Iterator[tuple[pd.Series, pd.Series, pd.Series, pd.Series]]) -> Iterator[pd.Series]:
        for text, lang, source, size in batches:
            c = np.array([content_view(t) for t in text]).reshape(-1, CONTENT)
            sizes = [None if pd.isna(s) else int(s) for s in size]
            m = np.array([metadata_view(*x) for x in zip(lang, source, sizes)]).reshape(-1, METADATA)
            yield pd.Series(model.combine(c @ model.content, m @ model.metadata))

    return score(*_inputs(docs))


def classify(docs: DataFrame, model: Model | None, threshold: float = 0.5, id_col: str = "doc_id") -> DataFrame:
    """(id, score, kept) for every row of ``docs``, repeated ones too."""
    scored = docs.select(F.col(id_col).cast("long").alias("id"), quality(docs, model).alias("score"))
    return scored.withColumn("kept", F.col("score") >= threshold)
