"""Streaming forms: typing, running and windowed censuses, incremental stores, validation, drift."""

from __future__ import annotations

import math
from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from py4j.java_gateway import get_field
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from shapefuse.census.explode import TRIE_NODES, _explode, scan, step
from shapefuse.fusion.trie import CountingTrie
from shapefuse.infer.value import BadValue, load_json
from shapefuse.maintain.store import SchemaStore
from shapefuse.ship import mapped, scratch
from shapefuse.types.semantics import kind_of
from shapefuse.workloads.collections import SPARK, feed


def feed_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(doc_id, ts, json) of the feed collection as a file stream over the events."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    return feed_of(spark.readStream.schema(schema).option("maxFilesPerTrigger", 4).parquet(f"{sf_dir}/events[.]parquet"))


def feed_of(events: DataFrame) -> DataFrame:
    """(doc_id, ts, json) of the feed collection from its events, as a table or a stream."""
    value = feed(SPARK).split("AS doc_id, ", 1)[1].rsplit(" AS json FROM events", 1)[0]
    # event time as an instant whose UTC reading is the column's, whatever the session's time zone
    at = F.expr("timestamp_micros(timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', ts))")
    return events.select(F.col("event_id").alias("doc_id"), at.alias("ts"), F.expr(value).alias("json"))


def stream_nodes(sdf: DataFrame) -> DataFrame:
    """Nodes of each value, without state."""
    return mapped(sdf.select("doc_id", "json"), _explode, "doc_id long, pos_path string, path string, parent string, depth int, kind string")


def _pane_counts(pane: int):
    names = ("ts", "path", "kind", "n")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tries: dict[int | None, tuple[CountingTrie, list]] = {}
        kind = pa.timestamp("us")

        def out() -> Iterator[pa.RecordBatch]:
            rows = [(last[0], path, k, n) for trie, last in tries.values() for path, _, _, _, k, n, _ in trie.rows()]
            tries.clear()
            for i in range(0, len(rows), 50_000):
                ts, path, k, n = zip(*rows[i : i + 50_000])
                yield pa.RecordBatch.from_arrays([pa.array(ts, pa.int64()).cast(kind), pa.array(path, pa.string()), pa.array(k, pa.string()), pa.array(n, pa.int64())], names=list(names))

        for batch in batches:
            kind = batch.schema.field(0).type
            for ts, text in zip(batch.column(0).cast(pa.int64()).to_pylist(), batch.column(1).to_pylist()):
                try:
                    value = load_json(text)
                except BadValue:
                    continue
                at = None if ts is None else ts // pane
                held = tries.get(at)
                if held is None:
                    held = tries[at] = (CountingTrie(), [ts])
                elif ts is not None and ts > held[1][0]:
                    held[1][0] = ts
                held[0].add(value)
            if sum(trie.size for trie, _ in tries.values()) > TRIE_NODES:
                yield from out()
        yield from out()

    return count


def pane_counts(sdf: DataFrame, width: str, slide: str | None = None) -> DataFrame:
    """(ts, path, kind, n): partial counts of the nodes of values whose event times no window of that width and slide tells
    apart; ts is the latest of them, so watermarks move as they do by single values, and all of them are kept or dropped
    together."""
    parse = sdf.sparkSession._jvm.org.apache.spark.sql.catalyst.util.IntervalUtils.fromIntervalString
    micros = [get_field(x, "days") * 86_400_000_000 + get_field(x, "microseconds") for x in map(parse, (width, slide or width))]
    kind = sdf.schema["ts"].dataType.simpleString()
    return mapped(sdf.select("ts", "json"), _pane_counts(math.gcd(*micros)), f"ts {kind}, path string, kind string, n long")


def stream_census(sdf: DataFrame) -> DataFrame:
    """Running counts over the whole stream; the state is a row per path and kind."""
    return scan(sdf).groupBy("path", "kind").agg(F.sum("n").alias("n"))


def windowed_census(sdf: DataFrame, width: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    counts = pane_counts(sdf, width, slide).withWatermark("ts", late)
    at = F.window("ts", width, slide) if slide else F.window("ts", width)
    return counts.groupBy(at.alias("w"), "path", "kind").agg(F.sum("n").alias("n"))


class Collected:
    """A stream's result as a table, by way of files in the shared folder: each run takes what is there now and wasn't before.

    Each micro-batch replaces the files of its own number, so one that runs again counts once. In complete mode the
    last batch holds the result, in the others all of them do.
    """

    def __init__(self, sdf: DataFrame, mode: str) -> None:
        self.sdf, self.mode, self.path = sdf, mode, scratch(sdf.sparkSession, "stream")
        self.done: list[int] = []

    def run(self) -> None:
        def put(batch: DataFrame, number: int) -> None:
            batch.write.mode("overwrite").parquet(f"{self.path}/batch={number}")
            self.done.append(number)

        self.sdf.writeStream.foreachBatch(put).outputMode(self.mode).option("checkpointLocation", f"{self.path}-offsets").trigger(availableNow=True).start().awaitTermination()

    def table(self) -> DataFrame:
        spark = self.sdf.sparkSession
        if not self.done:
            return spark.createDataFrame([], self.sdf.schema)
        return spark.read.schema(self.sdf.schema).parquet(*[f"{self.path}/batch={k}" for k in (self.done[-1:] if self.mode == "complete" else sorted(set(self.done)))])


def collect_stream(sdf: DataFrame, mode: str) -> DataFrame:
    """Runs a stream over what is there now and gives its result as a table."""
    out = Collected(sdf, mode)
    out.run()
    return out.table()


def maintain(sdf: DataFrame, store: SchemaStore, checkpoint: str) -> None:
    """Feeds a schema store with each micro-batch under its own id, so a batch that runs twice counts once."""

    def put(batch: DataFrame, number: int) -> None:
        store.append(batch, f"batch-{number}")

    sdf.select("doc_id", "json").writeStream.foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()


def deduplicated(sdf: DataFrame, late: str = "1 hour") -> DataFrame:
    """Rows whose id came before within the watermark drop out, since counts aren't idempotent."""
    return sdf.withWatermark("ts", late).dropDuplicatesWithinWatermark(["doc_id"])


def with_deletions(sdf: DataFrame, deletions: DataFrame, late: str = "1 hour") -> DataFrame:
    """Values joined to notices of their deletion that come within a day."""
    left = sdf.withWatermark("ts", late).select("doc_id", "ts")
    right = deletions.withWatermark("deleted_at", late)
    return left.join(right, F.expr("doc_id = deleted_id AND deleted_at >= ts AND deleted_at <= ts + INTERVAL 1 DAY"))


def _values_fields(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(doc_id, json) to (doc_id, path, kind) of all nodes, and (doc_id, parent, has): the keys of each record."""
    for batch in batches:
        rows = []
        for doc, text in zip(*(c.to_pylist() for c in batch.columns)):
            try:
                stack = [("$", load_json(text))]
            except BadValue:
                continue
            while stack:
                path, v = stack.pop()
                rows.append((doc, path, kind_of(v), [path + step(k) for k in v] if isinstance(v, dict) else None))
                stack += [(path + step(k), x) for k, x in v.items()] if isinstance(v, dict) else [(path + "[*]", x) for x in v] if isinstance(v, list) else []
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), (pa.int64(), pa.string(), pa.string(), pa.list_(pa.string())))], names=["doc_id", "path", "kind", "has"])


def findings(sdf: DataFrame, schema: DataFrame) -> DataFrame:
    """(path, kind, finding, doc_id), one for each thing in which a value departs from a schema table: a path or kind that is
    new (``new``), and a mandatory field that a record lacks (``lost``). Works on batches and streams alike, without state;
    the schema is a static side of joins, whatever its size."""
    nodes = mapped(sdf.select("doc_id", "json"), _values_fields, "doc_id long, path string, kind string, has array<string>")
    known = schema.select("path", "kind", F.lit(True).alias("known")).distinct()
    new = nodes.join(known, ["path", "kind"], "left").where("known IS NULL").select("path", "kind", F.lit("new").alias("finding"), "doc_id")
    must = schema.where("is_field AND NOT optional").groupBy(F.col("parent").alias("path")).agg(F.collect_set("path").alias("must"))
    lost = nodes.where("has IS NOT NULL").join(must, "path").select(F.explode(F.array_except("must", "has")).alias("path"), F.lit(None).cast("string").alias("kind"), F.lit("lost").alias("finding"), "doc_id")
    return new.unionByName(lost)


def drift(sdf: DataFrame, schema: DataFrame) -> DataFrame:
    """(path, kind, finding, doc_id) once for every new path and kind, and for every field that was mandatory in the schema
    and that some record lacks. The state is a mark for each finding."""
    found = findings(sdf, schema).withColumn("kind", F.coalesce("kind", F.lit("")))
    groups = found.groupBy("path", "kind", "finding")
    shape = "path string, kind string, finding string, doc_id long"

    def first(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        docs = [int(f["doc_id"].min()) for f in frames]
        if not state.exists:
            state.update((True,))
            yield pd.DataFrame({"path": [key[0]], "kind": [key[1]], "finding": [key[2]], "doc_id": [min(docs)]})

    return groups.applyInPandasWithState(first, shape, "seen boolean", "append", "NoTimeout")
