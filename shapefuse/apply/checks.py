"""Reports and checks on schemas: fields, coverage, membership, differences, data-valued keys."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from shapefuse.fusion.strategies import census
from shapefuse.infer.value import BadValue, load_json
from shapefuse.ship import mapped
from shapefuse.types.model import Type
from shapefuse.types.semantics import accepts
from shapefuse.types.text import parse_type, render


def field_report(schema: DataFrame) -> DataFrame:
    """(path, mandatory, present, parents) of all fields."""
    fields = schema.where("is_field").groupBy("path").agg(F.sum("occurrences").alias("present"), F.max("parent_records").alias("parents"))
    return fields.select("path", (F.col("present") == F.col("parents")).alias("mandatory"), "present", "parents")


def covers_paths(schema: DataFrame, df: DataFrame) -> DataFrame:
    """Paths of the data that the schema lacks: none for a schema inferred from the data."""
    return census(df).select("path").distinct().join(schema.select("path").distinct(), "path", "left_anti")


def schema_diff(declared: DataFrame, inferred: DataFrame) -> DataFrame:
    """(path, finding): missing in the declared schema, extra there, or marked otherwise. Declared rows: path, optional."""
    side = lambda s, n: s.groupBy("path").agg(F.bool_or("optional").alias(n))
    both = side(declared, "d").join(side(inferred, "i"), "path", "full")
    finding = F.when(F.col("d").isNull(), "missing").when(F.col("i").isNull(), "extra").when(F.col("d") != F.col("i"), "optionality")
    return both.select("path", finding.alias("finding")).where("finding IS NOT NULL")


def validate(df: DataFrame, schema: Type | str) -> DataFrame:
    """(doc_id, accepted, reason): membership of each value in a type; ill-formed texts belong to none."""
    text = schema if isinstance(schema, str) else render(schema)

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        wanted = parse_type(text)
        for batch in batches:
            ok, why = [], []
            for t in batch.column(1).to_pylist():
                try:
                    good = accepts(wanted, load_json(t))
                    ok.append(good)
                    why.append(None if good else "not_member")
                except BadValue as e:
                    ok.append(False)
                    why.append(e.reason)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(ok, pa.bool_()), pa.array(why, pa.string())], names=["doc_id", "accepted", "reason"])

    return mapped(df.select("doc_id", "json"), check, "doc_id long, accepted boolean, reason string")


def suggest_maps(schema: DataFrame, min_keys: int = 50, max_share: float = 0.5) -> DataFrame:
    """(parent, n_keys, mean_share): records whose many keys are each present in few of them, so that keys look like data."""
    fields = schema.where("is_field").groupBy("parent", "path").agg((F.sum("occurrences") / F.max("parent_records")).alias("share"))
    return fields.groupBy("parent").agg(F.count(F.lit(1)).alias("n_keys"), F.avg("share").alias("mean_share")).where((F.col("n_keys") >= min_keys) & (F.col("mean_share") <= max_share))


def enrich(schema: DataFrame) -> DataFrame:
    """The schema with the share of parents that have each field and the first document that shows each kind."""
    return schema.withColumn("share", F.when(F.col("is_field"), F.try_divide("occurrences", "parent_records")))


def array_profile(nodes: DataFrame) -> DataFrame:
    """(path, n_arrays, min_len, max_len, avg_len) of non-empty and empty arrays, from a node table."""
    arrays = nodes.where("kind = 'Arr'").select("doc_id", F.col("pos_path").alias("at"), "path")
    items = nodes.where("path LIKE '%[*]'").select("doc_id", F.regexp_replace("pos_path", r"\[\d+\]$", "").alias("at")).groupBy("doc_id", "at").agg(F.count(F.lit(1)).alias("len"))
    joined = arrays.join(items, ["doc_id", "at"], "left").withColumn("len", F.coalesce("len", F.lit(0)))
    return joined.groupBy("path").agg(F.count(F.lit(1)).alias("n_arrays"), F.min("len").alias("min_len"), F.max("len").alias("max_len"), F.avg("len").alias("avg_len"))


def uniform_tuples(nodes: DataFrame) -> DataFrame:
    """(path, length, kinds_by_position, kinds_in_all) of arrays that all have one length, more than none: kept position by
    position they would tell that many kinds, as a repeated body the others. From a node table."""
    fixed = array_profile(nodes).where("min_len = max_len AND min_len > 0").select("path", F.col("min_len").alias("length"))
    items = nodes.where("path LIKE '%[*]'").select(F.regexp_replace("path", r"\[\*\]$", "").alias("path"), F.regexp_extract("pos_path", r"\[(\d+)\]$", 1).alias("pos"), "kind").distinct()
    kinds = items.groupBy("path").agg(F.count(F.lit(1)).alias("kinds_by_position"), F.count_distinct("kind").alias("kinds_in_all"))
    return fixed.join(kinds, "path")
