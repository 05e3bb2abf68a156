"""Toxicity by a weighted finite-state pattern grammar.

Words become symbols (insult, threat, intent, target, negation, report, other). One transducer reads the
symbols from the end and marks insults and threats that a target follows within four words; four more,
composed into one, then read from the start and mark reported speech, negation, a target before, and threats.
What leaves the composed machine is an insult or threat with the marks of its clause, and the weights of
such matches, not isolated words, are the evidence of a logistic score. Coefficients of targets and matches are
never negative, those of negation and report never positive: a mark of either never raises a score.
The insult lexicon (whole words and word beginnings) and the evidence weights are learned from labels; the
function words are fixed.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_map, cut

# Function words of four languages.
INTENT = set("will shall gonna going werde werden will voy vamos va vais vais allons".split())
THREAT = set("kill hurt destroy beat shoot stab burn töten schlagen verletzen matar golpear quemar tuer frapper brûler".split())
TARGET = set("you your yours he she they them him her people du dich dir ihr sie tú usted ustedes vosotros ellos tu toi vous ils elles".split())
NEGATION = set("not never no isn aren wasn don doesn nicht kein keine nie nunca jamás ni ne pas jamais".split())
REPORT = set("said says say claimed claims wrote quoted called sagte sagt behauptete dijo dice escribió dit disait affirme".split())
TOKEN = re.compile(r"[^\W\d_]+|[.!?;\n]")
WORD = re.compile(r"[^\W\d_]+")
PREFIXES = (4, 5, 6)
MEMO = 300_000


class Transducer:
    """Deterministic weighted transducer: arcs (state, symbol) -> (state, symbol out, weight); others keep state and symbol."""

    def __init__(self, start, arcs: dict):
        self.start, self.arcs = start, arcs

    def step(self, state, symbol):
        return self.arcs.get((state, symbol), (state, symbol, 0.0))

    def then(self, after: "Transducer") -> "Transducer":
        """Composition: the output of this machine is the input of ``after``; states and arcs of the product that can be reached."""
        symbols = {"I", "T", "A", "Y", "N", "R", "W", "."}
        symbols |= {a[1] for a in self.arcs.values()} | {s for _, s in self.arcs} | {s for _, s in after.arcs}
        start = (self.start, after.start)
        arcs, todo, seen = {}, [start], {start}
        while todo:
            s = todo.pop()
            for x in symbols:
                p, mid, w1 = self.step(s[0], x)
                q, out, w2 = after.step(s[1], mid)
                if ((p, q), out, w1 + w2) != (s, x, 0.0):
                    arcs[s, x] = ((p, q), out, w1 + w2)
                if (p, q) not in seen:
                    seen.add((p, q))
                    todo.append((p, q))
        return Transducer(start, arcs)


def ahead() -> Transducer:
    """Read from the end: an insult or threat with a target in the four words after it, in its clause, is marked y."""
    arcs = {(k, "Y"): (4, "Y", 0.0) for k in range(5)} | {(k, "."): (0, ".", 0.0) for k in range(1, 5)}
    for k in range(1, 5):
        arcs |= {(k, s): (k - 1, s, 0.0) for s in ("W", "A", "N", "R")} | {(k, s): (k - 1, f"{s}y", 0.5) for s in ("I", "T")}
    return Transducer(0, arcs)


def grammar() -> Transducer:
    """Read from the start: report, then negation (reaching three words), then target, then threat (intent within three words before)."""
    report = {("out", "R"): ("in", "R", 0.0), ("in", "."): ("out", ".", 0.0)}
    report |= {("in", s): ("in", f"{s[0]}r{s[1:]}", -0.5) for s in ("I", "T", "Iy", "Ty")}
    negation = {(0, "N"): (3, "N", 0.0)}
    for k in (1, 2, 3):
        negation |= {(k, s): (k - 1, s, 0.0) for s in ("W", "Y", "R", "A")} | {(k, "N"): (3, "N", 0.0), (k, "."): (0, ".", 0.0)}
        negation |= {(k, s): (k - 1, s.replace("y", "") + "n" + "y" * ("y" in s), -0.5) for s in ("I", "Ir", "T", "Tr", "Iy", "Iry", "Ty", "Try")}
    target = {(0, "Y"): (1, "Y", 0.0), (1, "."): (0, ".", 0.0)}
    target |= {(1, f"{s}{m}"): (1, f"{s}{m}y", 0.5) for s in "IT" for m in ("", "r", "n", "rn")}
    threat = {(k, "A"): (3, "A", 0.0) for k in range(4)}
    for k in range(4):
        threat |= {(k, s): (max(0, k - 1), s, 0.0) for s in ("W", "Y", "N", "R")} | {(k, "."): (0, ".", 0.0)}
        for m in ("", "r", "n", "rn"):
            threat |= {(k, f"T{m}{y}"): (0, f"X{m}{y}" if k else "W", 0.5 if k else 0.0) for y in ("", "y")}
    machines = [Transducer("out", report), Transducer(0, negation), Transducer(0, target), Transducer(0, threat)]
    whole = machines[0]
    for m in machines[1:]:
        whole = whole.then(m)
    return whole


FEATURES = 8  #: matches, their weight, best clause, targeted, negated, reported, threats, density
SIGNS = (1, 1, 1, 1, -1, -1, 1, 1)  #: of the coefficients


@dataclass
class Scorer:
    """Lexicon weights by whole word and by beginning; coefficients of the logistic score (bias last)."""

    words: dict[str, float]
    beginnings: dict[str, float]
    coefficients: list[float] = field(default_factory=lambda: [0.0] * FEATURES + [-20.0])

    def __post_init__(self):
        self.back, self.machine, self.memo = ahead(), grammar(), {}
        self.arcs = self.machine.arcs

    def __getstate__(self):
        return {"words": self.words, "beginnings": self.beginnings, "coefficients": self.coefficients}

    def __setstate__(self, state):
        self.__dict__.update(state)
        self.__post_init__()

    def symbol(self, word: str) -> tuple[str, float]:
        found = self.memo.get(word)
        if found is None:
            weight = max([self.words.get(word, 0.0), *(self.beginnings.get(word[:n], 0.0) for n in PREFIXES if len(word) > n)])
            kind = "I" if weight else next((k for k, s in (("T", THREAT), ("A", INTENT), ("N", NEGATION), ("R", REPORT), ("Y", TARGET)) if word in s), "W")
            found = kind, weight
            if len(self.memo) < MEMO:
                self.memo[word] = found
        return found

    def features(self, text: str | None) -> np.ndarray:
        out = np.zeros(FEATURES)
        low = (text or "").lower()
        words = WORD.findall(low)
        memo = self.memo
        hit = False
        for w in words:
            s = memo.get(w) or self.symbol(w)
            if s[0] in "IT":
                hit = True
                break
        if not hit:
            return out
        read = [(".", 0.0) if token in ".!?;\n" else memo.get(token) or self.symbol(token) for token in TOKEN.findall(low)]
        state, marked = self.back.start, []
        for kind, _ in reversed(read):
            state, got, extra = self.back.step(state, kind)
            marked.append((got, extra))
        state, clause = self.machine.start, 0.0
        for (_, weight), (kind, before) in zip(read, reversed(marked)):
            state, got, extra = self.arcs.get((state, kind), (state, kind, 0.0))
            if got[0] in "IX":
                value = max(0.0, (weight if got[0] == "I" else 1.0) + before + extra)
                out[0 if got[0] == "I" else 6] += 1
                out[1] += value
                clause += value
                out[3] += "y" in got
                out[4] += "n" in got
                out[5] += "r" in got
            elif got == ".":
                out[2] = max(out[2], clause)
                clause = 0.0
        out[2] = max(out[2], clause)
        out[7] = out[0] / math.sqrt(len(words))
        out[:2], out[3:7] = np.log1p(out[:2]), np.log1p(out[3:7])
        return out

    def score(self, features: np.ndarray) -> np.ndarray:
        z = features @ np.array(self.coefficients[:-1]) + self.coefficients[-1]
        return 1 / (1 + np.exp(-np.clip(z, -35, 35)))


def lexicon_counts(train: DataFrame) -> DataFrame:
    """(feature, n, n_toxic): in how many documents of ``train`` (text, toxic) a word ("w") or beginning ("p") occurs."""

    def make():
        def step(batch: pa.RecordBatch) -> dict:
            every, toxic = Counter(), Counter()
            for text, label in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                words = set(WORD.findall((text or "").lower()))
                found = {"w" + w for w in words} | {"p" + w[:n] for n in PREFIXES for w in words if len(w) > n}
                every.update(found)
                if label:
                    toxic.update(found)
            return {"feature": list(every), "n": list(every.values()), "n_toxic": [toxic[f] for f in every]}

        return step

    parts = arrow_map(train.select("text", "toxic"), "feature string, n long, n_toxic long", make)
    return parts.groupBy("feature").agg(F.sum("n").alias("n"), F.sum("n_toxic").alias("n_toxic"))


def fit(docs: DataFrame, labels: DataFrame, max_labelled: int = 20_000, lexicon_size: int = 5_000, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic") -> Scorer:
    """Learn the lexicon and the coefficients from at most ``max_labelled`` labelled documents (by hash of the id).

    The lexicon holds the ``lexicon_size`` strongest features at most, which bounds the model that is sent to tasks.

    A feature enters the lexicon if most of its documents are toxic and that is beyond chance among all
    features tried (large-deviation bound). Without toxic and clean examples the scorer is blank and
    gives every document a score near 0.
    """
    known = labels.where(F.col(label_col).isNotNull() & F.col(id_col).isNotNull()).groupBy(F.col(id_col).cast("long").alias("__id")).agg(F.max(label_col).cast("int").alias("toxic"))
    known = known.orderBy(F.xxhash64("__id"), "__id").limit(max_labelled)
    picked = docs.select(F.col(id_col).cast("long").alias("__id"), F.col(text_col).cast("string").alias("text"))
    train = cut(picked.join(F.broadcast(known), "__id").select("text", "toxic"))
    n, bad = train.agg(F.count("*"), F.coalesce(F.sum("toxic"), F.lit(0))).first()
    blank = Scorer({}, {})
    if not bad or bad == n:
        return blank
    counts = cut(lexicon_counts(train).where("n_toxic >= 3"))
    tried, base = max(1, counts.count()), bad / n
    share = F.col("n_toxic") / F.col("n")
    kl = share * F.log(share / base) + F.when(share < 1, (1 - share) * F.log((1 - share) / (1 - base))).otherwise(0.0)
    gain = F.col("n") * kl
    strong = counts.where((share >= 0.6) & (gain > math.log(2 * tried))).orderBy(gain.desc(), "feature").limit(lexicon_size).collect()
    prior = math.log(base / (1 - base))
    weight = {r["feature"]: max(0.1, math.log((r["n_toxic"] + 0.5) / (r["n"] - r["n_toxic"] + 0.5)) - prior) for r in strong}
    scorer = Scorer({f[1:]: w for f, w in weight.items() if f[0] == "w"}, {f[1:]: w for f, w in weight.items() if f[0] == "p"})

    def make():
        def step(batch: pa.RecordBatch) -> dict:
            return {"x": [scorer.features(t) for t in batch.column(0).to_pylist()], "y": batch.column(1)}

        return step

    got = arrow_map(train, "x array<double>, y int", make).groupBy("x", "y").agg(F.count("*").alias("k")).collect()  # at most max_labelled rows
    x = np.array([r["x"] + [1.0] for r in got])
    y, k = np.array([float(r["y"] > 0) for r in got]), np.array([float(r["k"]) for r in got])
    scorer.coefficients = signed_logistic(x, y, k, SIGNS).tolist()
    return scorer


def signed_logistic(x: np.ndarray, y: np.ndarray, weight: np.ndarray, signs: tuple[int, ...]) -> np.ndarray:
    """As ``logistic``, with coefficients of the asked signs: those that come out wrong are left at zero, worst first."""
    live, signs = list(range(x.shape[1])), np.append(np.array(signs), 0)
    while True:
        b = logistic(x[:, live], y, weight)
        wrong = b * signs[live]
        if wrong.min() >= 0:
            out = np.zeros(x.shape[1])
            out[live] = b
            return out
        live.pop(int(np.argmin(wrong)))


def logistic(x: np.ndarray, y: np.ndarray, weight: np.ndarray, ridge: float = 0.1, steps: int = 60) -> np.ndarray:
    """Coefficients of a ridge logistic regression by damped Newton steps; the last column of ``x`` is the constant, not shrunk."""
    b = np.zeros(x.shape[1])
    shrink = np.full(x.shape[1], ridge)
    shrink[-1] = 1e-6
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(x @ b, -35, 35)))
        grad = x.T @ (weight * (y - p)) - shrink * b
        hess = (x * (weight * p * (1 - p))[:, None]).T @ x + np.diag(shrink) + 1e-9 * np.eye(len(b))
        step = np.linalg.solve(hess, grad)
        step *= min(1.0, 5.0 / max(1e-12, np.abs(step).max()))
        b += step
        if np.abs(step).max() < 1e-8:
            break
    return b


def score(docs: DataFrame, scorer: Scorer, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, score) for every row: whole texts, nothing but the text is read. Null and empty texts get the score of no match."""

    def make():
        def step(batch: pa.RecordBatch) -> dict:
            x = np.array([scorer.features(t.as_py()) for t in batch.column(1)])
            return {"id": batch.column(0), "score": scorer.score(x)}

        return step

    return arrow_map(docs.select(F.col(id_col).cast("long"), F.col(text_col).cast("string")), "id long, score double", make)
