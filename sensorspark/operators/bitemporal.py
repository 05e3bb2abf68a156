"""Bitemporal versions, as-of states and tuple provenance inferred from relation-level records.

A version has a valid time and a transaction interval [tx_from, tx_to]; an open end is null. Times are
microseconds. Lineage of an output row is not stored: its window and its transaction time give back the
rows it was made of.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .joins import asof_join

UNIT = 1_000_000  #: the least step between versions: one second


def with_temporal(df: DataFrame, valid: Column, tx_from: Column) -> DataFrame:
    return df.withColumn("valid", valid).withColumn("tx_from", tx_from).withColumn("tx_to", F.lit(None).cast("long"))


def close_versions(log: DataFrame, key: list[str], order: list[str]) -> DataFrame:
    """tx_to of each version from an append-only log: one unit before the next version of its key."""
    nxt = F.lead("tx_from").over(Window.partitionBy(*key).orderBy(*order))
    return log.withColumn("tx_to", nxt - UNIT)


def bt_insert(table: DataFrame, rows: DataFrame, now: int) -> DataFrame:
    return table.unionByName(rows.withColumn("tx_from", F.lit(now)).withColumn("tx_to", F.lit(None).cast("long")).select(*table.columns))


def _closed(table: DataFrame, keys: DataFrame, key: str, now: int) -> DataFrame:
    hit = keys.select(F.col(key).alias("__k")).distinct()
    ended = F.when(F.col("tx_to").isNull() & F.col("__k").isNotNull(), F.lit(now - UNIT)).otherwise(F.col("tx_to"))
    return table.join(hit, F.col(key) == F.col("__k"), "left").withColumn("tx_to", ended).drop("__k")


def bt_rectify(table: DataFrame, rows: DataFrame, key: str, now: int) -> DataFrame:
    """New values for the same valid time: the open version of each key ends before ``now``; its successor keeps the valid time."""
    open_ = table.where("tx_to is null").select(F.col(key).alias("__key"), F.col("valid").alias("__valid"))
    fresh = rows.join(open_, F.col(key) == F.col("__key")).withColumn("valid", F.col("__valid")).drop("__key", "__valid")
    return bt_insert(_closed(table, rows, key, now), fresh, now)


def bt_change(table: DataFrame, rows: DataFrame, key: str, now: int) -> DataFrame:
    """New values that hold from a new valid time, given in ``rows``."""
    return bt_insert(_closed(table, rows, key, now), rows, now)


def bt_delete(table: DataFrame, keys: DataFrame, key: str, now: int) -> DataFrame:
    """Logical: the open version ends before ``now``."""
    return _closed(table, keys, key, now)


def as_of(df: DataFrame, query_time: int, valid_at: int | None = None, key: list[str] | None = None) -> DataFrame:
    """State known at ``query_time``; with ``valid_at``, the latest version of each key that is valid by then."""
    out = df.where((F.col("tx_from") <= query_time) & (F.col("tx_to").isNull() | (F.col("tx_to") >= query_time)))
    if valid_at is None:
        return out
    w = Window.partitionBy(*key).orderBy(F.col("valid").desc(), F.col("tx_from").desc())
    return out.where(F.col("valid") <= valid_at).withColumn("__n", F.row_number().over(w)).where("__n = 1").drop("__n")


def known_by(stream: DataFrame, query_time: int) -> DataFrame:
    """Append-only rows that had arrived by ``query_time``."""
    return stream.where(F.col("tx_from") <= query_time)


def check_consistency(first: DataFrame, second: DataFrame) -> DataFrame:
    """Rows that two runs of one query with equal query time do not share; empty if the query is consistent."""
    return first.exceptAll(second).withColumn("run", F.lit(1)).unionByName(second.exceptAll(first).withColumn("run", F.lit(2)))


def propagation_delay(df: DataFrame) -> DataFrame:
    return df.withColumn("delay_s", (F.col("tx_from") - F.col("valid")) / UNIT)


def valid_time_only(df: DataFrame, query_time: int) -> DataFrame:
    """Baseline without transaction time: late rows slip into answers given before they came."""
    return df.where(F.col("valid") <= query_time)


def overwrite_latest(df: DataFrame, key: str, values: list[str]) -> DataFrame:
    """Baseline that keeps the newest version only."""
    return df.groupBy(key).agg(F.max_by(F.struct(*values), F.struct("tx_from", "valid", *values)).alias("v")).select(key, "v.*")


def window_members(stream: DataFrame, size: int, slide: int, at: str = "valid") -> DataFrame:
    """One row per window [start, start + size) a row lies in; starts are multiples of ``slide``."""
    last = F.floor(F.col(at) / slide)
    first = F.floor((F.col(at) - size) / slide) + 1
    return stream.withColumn("start", F.explode(F.transform(F.sequence(first, last), lambda k: k * slide)))


def sliding_query(stream: DataFrame, size: int, slide: int, keys: list[str], value: str) -> DataFrame:
    """(start, keys, mean, inputs): the batch twin of the continuous window query."""
    return window_members(stream, size, slide).groupBy("start", *keys).agg(F.avg(value).alias("mean"), F.count("*").alias("inputs"))


def temporal_join(stream: DataFrame, versions: DataFrame, key: str, version_key: str, time: str, values: list[str]) -> DataFrame:
    """Stream rows with the version of their key that was valid at their time."""
    return asof_join(stream, versions.withColumnRenamed(version_key, key) if version_key != key else versions, key, time, "valid", values, order=["tx_from"])


@dataclass
class ProvCatalog:
    """Relation-level provenance: one record per process with its inputs, activity and output."""

    granularity: str = "relation"
    records: list[dict] = field(default_factory=list)

    def register(self, output: str, inputs: list[str], activity: str, kind: str = "window", **how) -> dict:
        if kind not in ("select", "project", "join", "window"):
            raise ValueError(kind)
        record = {"output": output, "inputs": list(inputs), "activity": activity, "kind": kind, **how}
        self.records.append(record)
        return record

    def of(self, output: str) -> dict:
        return next(r for r in reversed(self.records) if r["output"] == output)

    def frame(self, spark) -> DataFrame:
        rows = [(r["output"], i, r["activity"], r["kind"]) for r in self.records for i in r["inputs"]]
        return spark.createDataFrame(rows, "output string, input string, activity string, kind string")


def infer_provenance(outputs: DataFrame, source: DataFrame, record: dict, query_time: int | None = None) -> DataFrame:
    """(output key columns, in_id): source rows behind the given output rows, from the record alone.

    window: rows of the output's keys inside [start, start + size) known at the query time; window bounds become
    slide-wide bins, so the lookup is an equality. select, project: the row of the same key. join: rows of the join
    keys on either side.
    """
    src = source if query_time is None else known_by(source, query_time)
    if record["kind"] == "window":
        keys, size, slide = record["keys"], record["size"], record["slide"]
        asked = outputs.select("start", *keys).withColumn("__bin", F.explode(F.sequence(F.floor(F.col("start") / slide), F.floor((F.col("start") + size - 1) / slide))))
        held = src.select(F.col(record["id"]).alias("in_id"), *[F.col(k).alias(f"__{k}") for k in keys], F.col("valid").alias("__v"), F.floor(F.col("valid") / slide).alias("__b"))
        cond = (F.col("__bin") == F.col("__b")) & (F.col("__v") >= F.col("start")) & (F.col("__v") < F.col("start") + size)
        for k in keys:
            cond = cond & (F.col(k) == F.col(f"__{k}"))
        return asked.join(held, cond).select("start", *keys, "in_id")
    keys = record["keys"]
    return outputs.select(*keys).distinct().join(src.select(F.col(record["id"]).alias("in_id"), *keys), keys).select(*keys, "in_id")


def explicit_provenance(stream: DataFrame, size: int, slide: int, keys: list[str], row_id: str) -> DataFrame:
    """Baseline: a pointer per output and input row."""
    return window_members(stream, size, slide).select("start", *keys, F.col(row_id).alias("in_id"))


def snapshot_copies(versions: DataFrame, times: list[int]) -> DataFrame:
    """Baseline: a full copy of the state at each change time."""
    out = None
    for t in times:
        part = as_of(versions, t).withColumn("snapshot", F.lit(t))
        out = part if out is None else out.unionByName(part)
    return out


def storage_cost(outputs: DataFrame, tuples: DataFrame, ts_bytes: int = 4) -> DataFrame:
    """(method, bytes): explicit pointers 8 x (inputs + 2) per output, relation records 3 x 8, versions three times per tuple, 8 per output without overlap."""
    o = outputs.agg(F.sum(8 * (F.col("inputs") + 2)).cast("long").alias("explicit"), (F.count("*") * 8).alias("no_overlap"))
    t = tuples.agg((F.count("*") * 3 * ts_bytes).alias("versions"))
    one = o.crossJoin(t).withColumn("relation", F.lit(24).cast("long"))  # one row each
    return one.select(F.explode(F.array(*[F.struct(F.lit(c).alias("method"), F.col(c).cast("long").alias("bytes")) for c in ("explicit", "relation", "versions", "no_overlap")])).alias("s")).select("s.*")


class Pipeline:
    """Sources, views and sinks by name; a sink may carry a query time that reaches every source."""

    def __init__(self, spark):
        self.spark, self.catalog, self.sources, self.views = spark, ProvCatalog(), {}, {}

    def source(self, name: str, df: DataFrame) -> "Pipeline":
        self.sources[name] = df
        return self

    def view(self, name: str, inputs: list[str], make, kind: str = "window", **how) -> "Pipeline":
        self.views[name] = (inputs, make)
        self.catalog.register(name, inputs, getattr(make, "__name__", "view"), kind, **how)
        return self

    def resolve(self, name: str, query_time: int | None = None) -> DataFrame:
        if name in self.sources:
            df = self.sources[name]
            if query_time is None or "tx_from" not in df.columns:
                return df
            return as_of(df, query_time) if "tx_to" in df.columns else known_by(df, query_time)
        inputs, make = self.views[name]
        return make(*[self.resolve(i, query_time) for i in inputs])

    def sink(self, name: str, query_time: int | None = None) -> DataFrame:
        df = self.resolve(name, query_time)
        df.createOrReplaceTempView(name)
        return df


def to_triples(df: DataFrame, prefix: str, key: str, columns: list[str]) -> DataFrame:
    """(subject, predicate, object) of every non-null value, with the version's times if present."""
    pairs = F.array(*[F.struct(F.lit(c).alias("predicate"), F.col(c).cast("string").alias("object")) for c in columns])
    times = [c for c in ("valid", "tx_from", "tx_to") if c in df.columns]
    return df.select(F.concat(F.lit(prefix), F.col(key).cast("string")).alias("subject"), F.explode(pairs).alias("p"), *times).where("p.object is not null").select("subject", "p.predicate", "p.object", *times)


def from_triples(triples: DataFrame, columns: list[str]) -> DataFrame:
    return triples.groupBy("subject").pivot("predicate", columns).agg(F.max("object"))


def select_revision(triples: DataFrame, query_time: int) -> DataFrame:
    return as_of(triples, query_time)
