"""Schemas of parts of a collection, each inferred alone and merged at the end."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from shapefuse.census.explode import COUNTS, profile
from shapefuse.fusion.census import aggregate, with_optional
from shapefuse.fusion.trie import CountingTrie
from shapefuse.infer.value import BadValue, load_json
from shapefuse.ship import mapped

#: Nodes that the tries of a task hold together before their counts go out.
TRIE_NODES = 200_000


def census_by_part(df: DataFrame, by: str) -> DataFrame:
    """(by, path, parent, is_field, depth, kind, n, first_doc) from rows (by, doc_id, json): one scan, one small shuffle."""
    kind = df.schema[by].dataType
    names = [by, "path", "parent", "is_field", "depth", "kind", "n", "first_doc"]

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tries: dict[object, CountingTrie] = {}

        def out(schema: pa.Schema) -> Iterator[pa.RecordBatch]:
            rows = [(part, *row) for part, trie in tries.items() for row in trie.rows()]
            tries.clear()
            kinds = [schema.field(by).type, pa.string(), pa.string(), pa.bool_(), pa.int32(), pa.string(), pa.int64(), pa.int64()]
            for k in range(0, len(rows), 50_000):
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows[k : k + 50_000]), kinds)], names=names)

        schema = None
        for batch in batches:
            schema = batch.schema
            for part, doc, text in zip(*(c.to_pylist() for c in batch.columns)):
                try:
                    value = load_json(text)
                except BadValue:
                    continue
                if part not in tries:
                    tries[part] = CountingTrie()
                tries[part].add(value, doc)
            if sum(t.size for t in tries.values()) > TRIE_NODES:
                yield from out(schema)
        if schema is not None:
            yield from out(schema)

    made = T.StructType([T.StructField(by, kind), *T._parse_datatype_string(COUNTS).fields])
    return aggregate(mapped(df.select(by, "doc_id", "json"), count, made), by)


def infer_by_partition(df: DataFrame, by: str) -> tuple[DataFrame, DataFrame]:
    """The schema table of each part, and that of all parts, merged from the parts' counts."""
    parts = census_by_part(df, by)
    return with_optional(parts, by), with_optional(aggregate(parts))


def partition_report(df: DataFrame, by: str) -> DataFrame:
    """(by, n_values, n_types, fused_size) of each part, from one scan: values carry their part, so ids play no role."""
    from shapefuse.measures import sizes_of

    sizes = sizes_of(profile(df, part=by), "part")
    return sizes.select(F.col("part").cast(df.schema[by].dataType).alias(by), "n_values", "n_types", "fused_size")


def path_sources(df: DataFrame, source: str = "source") -> DataFrame:
    """(path, sources, n_sources): the sources (files, tables, feeds: a column of few values) that each path comes from."""
    each = census_by_part(df, source).select("path", F.col(source).cast("string").alias("source")).distinct()
    return each.groupBy("path").agg(F.array_join(F.array_sort(F.collect_set("source")), "+").alias("sources"), F.count(F.lit(1)).alias("n_sources"))
