"""Web archive records and the resolution of not-modified revisits."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators.joins import last_before

# Headers that a 304 answer may bring up to date; all others come from the stored response.
PERMITTED = ("cache-control", "content-location", "date", "etag", "expires", "last-modified", "vary")
TRACKING = r"(?:utm_[a-z]+|ref|fbclid|gclid)"


def canonical_url(url: Column) -> Column:
    """Scheme and host in lower case, http as https, no default port, fragment, tracking parameters, index page or slash at the end."""
    u = F.trim(url)
    u = F.regexp_replace(u, r"#.*$", "")
    head = F.lower(F.regexp_extract(u, r"^([A-Za-z][A-Za-z0-9+.-]*://[^/?]*)", 1))
    rest = F.substring(u, F.length(head) + 1, F.length(u))
    head = F.regexp_replace(F.regexp_replace(head, r"^http://", "https://"), r":(?:80|443)$", "")
    rest = F.regexp_replace(rest, rf"(?<=[?&]){TRACKING}=[^&]*&?", "")
    rest = F.regexp_replace(F.regexp_replace(rest, r"[?&]+$", ""), r"/(?:index\.html?)?$", "")
    return F.concat(head, rest)


def resolve_revisits(captures: DataFrame) -> DataFrame:
    """Every revisit with the latest earlier full response of its canonical URL.

    ``captures``: record_id, url, time (long), record_type ("response" or "revisit"), status, etag,
    last_modified, headers (map of lower-case names), payload_id. Full responses have status 200 and give
    themselves. A revisit is ``resolved`` if validators agree (equal etags, weak marks aside; without both
    etags, equal modification dates; without either validator on one side, unverified), else ``mismatch``;
    ``missing`` if no earlier response exists. Headers are those of the response, with PERMITTED ones
    brought up to date by a resolved revisit. Equal times are ordered by record_id; a null URL is a URL of
    its own; rows may repeat; other columns are ignored.
    """
    own = ["record_id", "time", "record_type", "status", "etag", "last_modified", "headers", "payload_id"]
    rows = captures.select("url", *own).withColumn("canonical", canonical_url(F.col("url")))
    rows = rows.withColumn("__full", (F.col("record_type") == "response") & (F.col("status") == 200) & F.col("time").isNotNull())
    rows = rows.withColumn("__full", F.coalesce("__full", F.lit(False)))
    rows = rows.withColumn("__self", F.struct(*own)).withColumn("__time", F.col("time")).withColumn("__id", F.col("record_id"))
    found = last_before(rows, ["canonical"], ["__time", "__id"], "__full", "__self", "base")
    bare = lambda c: F.regexp_replace(F.trim(c), r"^W/", "")
    base = F.col("base")
    both_tags = F.col("etag").isNotNull() & base["etag"].isNotNull()
    both_dates = F.col("last_modified").isNotNull() & base["last_modified"].isNotNull()
    state = (
        F.when(F.col("record_type") != "revisit", "full")
        .when(base.isNull(), "missing")
        .when(both_tags, F.when(bare(F.col("etag")) == bare(base["etag"]), "resolved").otherwise("mismatch"))
        .when(both_dates, F.when(F.col("last_modified") == base["last_modified"], "resolved").otherwise("mismatch"))
        .otherwise("unverified")
    )
    fresh = F.map_filter(F.coalesce("headers", F.create_map().cast("map<string,string>")), lambda k, v: k.isin(*PERMITTED))
    old = F.coalesce(base["headers"], F.create_map().cast("map<string,string>"))
    kept = F.map_filter(old, lambda k, v: ~F.map_contains_key(fresh, k))
    ok = F.col("state").isin("resolved", "unverified")
    return found.withColumn("state", state).select(
        "record_id", "url", "canonical", "time", "record_type", "state",
        F.when(ok, base["record_id"]).when(F.col("state") == "full", F.col("record_id")).alias("source_record"),
        F.when(ok, base["payload_id"]).when(F.col("state") == "full", F.col("payload_id")).alias("payload_id"),
        F.when(ok, F.map_concat(kept, fresh)).otherwise(F.col("headers")).alias("headers"),
    )


def captures_of_pages(pages: DataFrame) -> DataFrame:
    """Capture records of a page table: page_id is the time; each page is fetched in full at 2 x page_id and asked for again one step later.

    The second fetch is a revisit. It carries the page's validators, but every seventh page has no etag and
    every eleventh a changed one, so all outcomes occur. A null page is an error record (status 404).
    """
    etag = F.when(F.pmod("page_id", F.lit(7)) == 0, None).otherwise(F.md5(F.coalesce("html", F.lit(""))))
    stamp = F.concat(F.lit("day "), F.pmod(F.col("page_id"), F.lit(365)).cast("string"))
    kind = F.lit("text/html")
    full = pages.select(
        (F.col("page_id") * 2).alias("record_id"), "url", (F.col("page_id") * 2).alias("time"), F.lit("response").alias("record_type"),
        F.when(F.col("html").isNull(), 404).otherwise(200).alias("status"), etag.alias("etag"), stamp.alias("last_modified"),
        F.create_map(F.lit("content-type"), kind, F.lit("date"), stamp).alias("headers"), F.col("page_id").alias("payload_id"),
    )
    again = pages.select(
        (F.col("page_id") * 2 + 1).alias("record_id"), "url", (F.col("page_id") * 2 + 1).alias("time"), F.lit("revisit").alias("record_type"),
        F.lit(304).alias("status"), F.when(F.pmod("page_id", F.lit(11)) == 0, F.concat(etag, F.lit("x"))).otherwise(etag).alias("etag"), stamp.alias("last_modified"),
        F.create_map(F.lit("content-type"), F.lit("ignored"), F.lit("date"), F.concat(stamp, F.lit(" later"))).alias("headers"), F.lit(None).cast("long").alias("payload_id"),
    )
    return full.unionByName(again)


def read_records(data: bytes) -> Iterator[dict]:
    """Records of a WARC/1.x file: {"headers": {lower-case name: value}, "block": bytes}; a cut-off last record is left out."""
    at = 0
    while True:
        at = data.find(b"WARC/1.", at)
        if at < 0:
            return
        end = data.find(b"\r\n\r\n", at)
        if end < 0:
            return
        headers = {}
        for line in data[at:end].split(b"\r\n")[1:]:
            name, _, value = line.partition(b":")
            headers[name.strip().lower().decode("latin-1")] = value.strip().decode("utf-8", "replace")
        size = int(headers.get("content-length", "0") or 0)
        block = data[end + 4 : end + 4 + size]
        if len(block) < size:
            return
        yield {"headers": headers, "block": block}
        at = end + 4 + size


def write_record(headers: dict[str, str], block: bytes) -> bytes:
    """One WARC/1.1 record; Content-Length is set from the block."""
    lines = [b"WARC/1.1"] + [f"{k}: {v}".encode() for k, v in headers.items() if k.lower() != "content-length"]
    return b"\r\n".join([*lines, b"Content-Length: %d" % len(block), b"", b""]) + block + b"\r\n\r\n"


def read_warc(spark, path: str) -> DataFrame:
    """(file, position, headers, block) of uncompressed WARC files; one file is one task's work."""
    from ..session import share_package

    share_package(spark)
    files = spark.read.format("binaryFile").load(path).select("path", "content")

    def run(batches):
        import pandas as pd

        for part in batches:
            for name, content in zip(part["path"], part["content"]):
                rows = [(name, k, r["headers"], r["block"]) for k, r in enumerate(read_records(content))]
                yield pd.DataFrame(rows, columns=["file", "position", "headers", "block"])

    return files.mapInPandas(run, "file string, position long, headers map<string,string>, block binary")
