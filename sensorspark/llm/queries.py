"""One query per operator on its whole intended table, with the SQL where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import ann_graph, cotrain, iq_dedup, mixing, packing, secret_scan, sharding, simhash, toxicity, warc

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(f: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    QUERIES[f.__name__] = f
    return f


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def tokenizer_path(name: str = "word_bpe_49k.json") -> str:
    from sensorspark import _tokenizer_assets

    return _tokenizer_assets.path(name)


@query
def op1_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(load(spark, sf_dir, "documents"), tokenizer_path(), capacity=4096, end_id=2)


@query
def op9_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    groups = simhash.near_duplicates(load(spark, sf_dir, "documents"), width=4, radius=4)
    print_ = F.lpad(F.lower(F.hex("code")), 16, "0").alias("fingerprint")
    return groups.select(F.col("id").alias("doc_id"), print_, F.col("component").alias("component_id"))


@query
def op10_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    findings, _ = secret_scan.scan_versions(load(spark, sf_dir, "documents"), "doc_id", "text")
    return findings.select(F.col("path").alias("doc_id"), "n_assign", "n_access", "n_hex", "base_sha256", "spans")


#: Shards of the placement query: forty nodes, the first eight with twice the turns.
SHARDS = [f"node-{k:03d}" for k in range(40)]
TURNS = [2 if k < 8 else 1 for k in range(40)]


@query
def op2_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    placed = sharding.place(load(spark, sf_dir, "documents").select("doc_id"), "doc_id", SHARDS, 65_537, TURNS)
    return placed.select("doc_id", F.col("__slot").alias("slot"), F.col("__shard").alias("shard"))


@query
def op3_warc_revisits(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = warc.resolve_revisits(warc.captures_of_pages(load(spark, sf_dir, "pages")))
    return found.select(
        "record_id", "canonical", "record_type", "state", "source_record", "payload_id",
        F.col("headers")["date"].alias("header_date"), F.col("headers")["content-type"].alias("header_type"),
    )


# The same rows by a lateral choice of the latest earlier full response.
ORACLES["op3_warc_revisits"] = r"""
WITH p AS (
  SELECT page_id, url, html, CASE WHEN page_id % 7 = 0 THEN NULL ELSE md5(coalesce(html, '')) END AS tag,
         'day ' || (page_id % 365) AS stamp, regexp_replace(trim(url), '#.*$', '') AS u
  FROM pages),
h AS (SELECT *, lower(regexp_extract(u, '^([A-Za-z][A-Za-z0-9+.-]*://[^/?]*)', 1)) AS head FROM p),
c AS (
  SELECT page_id, html, tag, stamp,
    regexp_replace(regexp_replace(head, '^http://', 'https://'), ':(80|443)$', '') ||
    regexp_replace(regexp_replace(
      regexp_replace(substr(u, length(head) + 1), '([?&])(utm_[a-z]+|ref|fbclid|gclid)=[^&]*&?', '\1', 'g'),
      '[?&]+$', ''), '/(index\.html?)?$', '') AS canonical
  FROM h),
r AS (
  SELECT page_id * 2 AS record_id, canonical, 'response' AS record_type, html IS NOT NULL AS full_one, tag AS etag, stamp,
         stamp AS d, 'text/html' AS ty, page_id AS payload FROM c
  UNION ALL
  SELECT page_id * 2 + 1, canonical, 'revisit', false, CASE WHEN page_id % 11 = 0 THEN tag || 'x' ELSE tag END, stamp,
         stamp || ' later', 'ignored', NULL FROM c),
b AS (
  SELECT r.*, s.record_id AS b_id, s.etag AS b_etag, s.stamp AS b_stamp, s.ty AS b_ty, s.payload AS b_payload
  FROM r ASOF LEFT JOIN (SELECT * FROM r WHERE full_one) s ON r.canonical IS NOT DISTINCT FROM s.canonical AND r.record_id > s.record_id),
st AS (
  SELECT *, CASE WHEN record_type <> 'revisit' THEN 'full' WHEN b_id IS NULL THEN 'missing'
    WHEN etag IS NOT NULL AND b_etag IS NOT NULL THEN CASE WHEN etag = b_etag THEN 'resolved' ELSE 'mismatch' END
    WHEN stamp = b_stamp THEN 'resolved' ELSE 'mismatch' END AS state FROM b)
SELECT record_id, canonical, record_type, state,
  CASE WHEN state = 'resolved' THEN b_id WHEN state = 'full' THEN record_id END AS source_record,
  CASE WHEN state = 'resolved' THEN b_payload WHEN state = 'full' THEN payload END AS payload_id,
  d AS header_date, CASE WHEN state = 'resolved' THEN b_ty ELSE ty END AS header_type
FROM st
"""


@query
def op4_iq_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return iq_dedup.near_vectors(load(spark, sf_dir, "embeddings"), threshold=0.93)


@query
def op5_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    mixed = mixing.mix_sources(load(spark, sf_dir, "documents"))
    return mixed.select(F.col("id").alias("doc_id"), "size", "source_size", "target", "taken", "copies")


@query
def op6_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    model = cotrain.fit(docs, load(spark, sf_dir, "labels"))
    return cotrain.classify(docs, model).select(F.col("id").alias("doc_id"), "score", "kept")


def held_out(id_col: str = "doc_id"):
    return F.pmod(F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit("")).cast("binary")), F.lit(5)) == 0


@query
def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    scorer = toxicity.fit(docs, load(spark, sf_dir, "labels").where(~held_out()))
    scored = toxicity.score(docs, scorer).withColumnRenamed("id", "doc_id")
    return scored.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


@query
def op8_ann(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = load(spark, sf_dir, "embeddings")
    return ann_graph.nearest(rows, rows.where(F.col("vec_id") % 50 == 0), k=5)
