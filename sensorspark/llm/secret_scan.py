"""Secret scans over a ledger of content-addressed blobs.

Every historical version of every path is addressed by the SHA-256 of its content. A blob is scanned
once per rule version; the ledger remembers which pairs are done, and findings go back to all paths
that ever held the blob.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_map, cut, spread_join

# The three base kinds, in order, and their least lengths.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.ASCII | re.IGNORECASE)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{32,}")
BASE_KINDS = ("assign", "access", "hex")
# Further kinds of our own.
# A key goes from its header through its END mark; without one, through the header lines and base64 that follow.
_GAP = r"(?:\s|\\[nrt])*"
PEM = re.compile(
    r"-----BEGIN (?:[A-Z]+ )*PRIVATE KEY(?: BLOCK)?-----"
    r"(?:(?:(?!-----BEGIN)[\s\S])*?-----END (?:[A-Z]+ )*PRIVATE KEY(?: BLOCK)?-----"
    rf"|(?:{_GAP}(?:Proc-Type|DEK-Info):[^\r\n\\]*)*(?:(?:{_GAP}[A-Za-z0-9+/]{{16,}}={{0,2}})+(?:{_GAP}[A-Za-z0-9+/]+={{0,2}}(?=\s*(?:[\r\n]|$)))?)?)"
)
FORGE = re.compile(r"gh[opsur]_[A-Za-z0-9]{36,}")
WEB_TOKEN = re.compile(r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}")
# Of any length, a user's name may be missing; the scheme is read backwards from its mark, so that long words take linear time.
LOGIN = re.compile(r"://[^\s/:@]*:[^\s/@]+@")
SCHEME = re.compile(r"[A-Za-z0-9+.-]*")
LETTER = re.compile(r"[A-Za-z]")
# An assignment that begins inside one whose value is too short to count: "password: token: ...".
INNER = re.compile(ASSIGN.pattern[:-2] + "{8,})", ASSIGN.flags)
EXTRA_KINDS = ("pem", "forge", "web_token", "login_url", "inner_assign")
ORDER = {k: i for i, k in enumerate(BASE_KINDS + EXTRA_KINDS)}
RULE_VERSION = "4"


def base_spans(text: str) -> Iterator[tuple[int, int, str]]:
    low = text.lower()
    if any(k in low for k in ("passw", "secret", "token", "api")):
        for m in ASSIGN.finditer(text):
            if len(m[2]) >= 8:
                yield m.start(), m.end(), "assign"
    if "AKIA" in text:
        for m in ACCESS.finditer(text):
            if m.end() - m.start() >= 16:
                yield m.start(), m.end(), "access"
    for m in HEX.finditer(text):
        yield m.start(), m.end(), "hex"


def extra_spans(text: str) -> Iterator[tuple[int, int, str]]:
    for kind, mark, rule in (("pem", "-----BEGIN", PEM), ("forge", "gh", FORGE), ("web_token", "eyJ", WEB_TOKEN)):
        if mark in text:
            for m in rule.finditer(text):
                yield m.start(), m.end(), kind
    if "://" in text and (found := list(LOGIN.finditer(text))):
        turned = text[::-1]
        for m in found:
            run = SCHEME.match(turned, len(text) - m.start())
            first = LETTER.search(text, len(text) - run.end(), m.start())
            yield (first or m).start(), m.end(), "login_url"


def inner_spans(text: str, base: list[tuple[int, int, str]]) -> Iterator[tuple[int, int, str]]:
    """Assignments that the base rule passed over with one that it dropped."""
    held, k = [s for s in base if s[2] == "assign"], 0
    low = text.lower()
    if any(w in low for w in ("passw", "secret", "token", "api")):
        for m in INNER.finditer(text):
            while k < len(held) and held[k][1] <= m.start():
                k += 1
            if k == len(held) or held[k][0] > m.start():
                yield m.start(), m.end(), "inner_assign"


def find_secrets(text: str | None) -> list[tuple[int, int, str]]:
    """(start, end, kind) of the whole text by start, then kind; code points, end exclusive; null is empty."""
    text = text or ""
    base = list(base_spans(text))
    return sorted([*base, *extra_spans(text), *inner_spans(text, base)], key=lambda s: (s[0], ORDER[s[2]], s[1]))


def _written(spans: list[tuple[int, int, str]]) -> str:
    return ",".join(f"{k}:{s}:{e}" for s, e, k in spans)


def scan_blobs(blobs: DataFrame, content: str, keep: list[str]) -> DataFrame:
    """Findings of each row's content: ``keep`` columns, counts of base kinds, the base digest and all spans."""

    def make():
        def step(batch: pa.RecordBatch) -> dict:
            out: dict[str, list] = {n: [] for n in ("n_assign", "n_access", "n_hex", "base_sha256", "spans")}
            for value in batch.column(0):
                spans = find_secrets(value.as_py())
                base = [s for s in spans if s[2] in BASE_KINDS]
                for kind in BASE_KINDS:
                    out[f"n_{kind}"].append(sum(s[2] == kind for s in base))
                out["base_sha256"].append(hashlib.sha256(_written(base).encode()).hexdigest())
                out["spans"].append(_written(spans))
            return out | {n: batch.column(i + 1) for i, n in enumerate(keep)}

        return step

    picked = blobs.select(F.col(content).cast("string"), *keep)
    kept = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in picked.schema[1:])
    return arrow_map(picked, f"n_assign long, n_access long, n_hex long, base_sha256 string, spans string, {kept}", make)


LEDGER = "blob string, rule_version string, n_assign long, n_access long, n_hex long, base_sha256 string, spans string"


def scan_versions(
    versions: DataFrame, path: str = "path", content: str = "content", ledger: DataFrame | None = None, rule_version: str = RULE_VERSION
) -> tuple[DataFrame, DataFrame]:
    """(findings, ledger): one row of findings per row of ``versions``, and the ledger with the newly scanned blobs.

    Only blobs without a ledger row for ``rule_version`` are scanned: the pairs of path and blob are gathered
    first (no content), one pair is chosen per unseen blob, and only content of rows with a chosen pair
    reaches the scanner (more than one row only where path and content both repeat). A hot blob's rows
    are dealt to many tasks when findings go back to paths. Null content is the empty blob; paths may be
    null or repeat (each row keeps its own result); an empty table gives empty results; other columns
    of ``versions`` are ignored.
    """
    rows = versions.select(F.col(path).alias("path"), F.col(content).cast("string").alias("content"))
    rows = rows.select("path", "content", F.sha2(F.coalesce("content", F.lit("")), 256).alias("blob"))
    held = cut(rows.select("path", "blob"))
    chosen = held.groupBy("blob").agg(F.min("path").alias("first"))
    spark = versions.sparkSession
    known = (ledger if ledger is not None else spark.createDataFrame([], LEDGER)).select(*[c.split()[0] for c in LEDGER.split(", ")])
    if ledger is not None:
        chosen = chosen.join(known.where(F.col("rule_version") == rule_version).select("blob"), "blob", "left_anti")
    on = (F.col("v.blob") == F.col("c.blob")) & F.col("v.path").eqNullSafe(F.col("c.first"))
    unseen = rows.alias("v").join(chosen.hint("shuffle_hash").alias("c"), on, "left_semi")
    found = scan_blobs(unseen, "content", ["blob"]).dropDuplicates(["blob"])
    found = cut(found.select("blob", F.lit(rule_version).alias("rule_version"), "n_assign", "n_access", "n_hex", "base_sha256", "spans"))
    grown = known.union(found)
    current = grown.where(F.col("rule_version") == rule_version).drop("rule_version")
    return spread_join(held, current, "blob"), grown


def redact(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", length_col: str | None = "n_chars") -> DataFrame:
    """``docs`` with every found span replaced by ``[KIND]``; overlapping spans are replaced as one, named by the first.

    Columns and rows are otherwise unchanged; a null text stays null, its length too. Only the text goes
    to Python, so other columns may have any name or type.
    """
    columns = docs.columns

    def make():
        def step(batch: pa.RecordBatch) -> dict:
            out = []
            for value in batch.column(0):
                out.append(replace_spans(value.as_py()))
            return {**{n: batch.column(i) for i, n in enumerate(batch.schema.names)}, text_col: out}

        return step

    others = [c for c in columns if c != text_col]
    picked = docs.select(F.col(f"`{text_col}`").cast("string").alias(text_col), *[F.col(f"`{c}`") for c in others])
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in picked.schema)
    out = arrow_map(picked, schema, make)
    if length_col in columns:
        changed = F.when(F.col(f"`{text_col}`").isNotNull(), F.length(F.col(f"`{text_col}`"))).otherwise(F.col(f"`{length_col}`"))
        out = out.withColumn(length_col, changed.cast(docs.schema[length_col].dataType))
    return out.select(*[F.col(f"`{c}`") for c in columns])


def replace_spans(text: str | None) -> str | None:
    spans = find_secrets(text)
    if not spans:
        return text
    out, at, k = [], 0, 0
    while k < len(spans):
        start, end, kind = spans[k]
        while k + 1 < len(spans) and spans[k + 1][0] < end:
            k += 1
            end = max(end, spans[k][1])
        out += [text[at:start], f"[{kind.upper()}]"]
        at = end
        k += 1
    return "".join([*out, text[at:]])
