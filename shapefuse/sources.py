"""Reading collections: JSON lines, whole files, columns of tables; ill-formed rows fail, drop out or are set aside."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from shapefuse.infer.value import BadValue, load_json
from shapefuse.ship import mapped


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _numbered(df: DataFrame, json: str) -> DataFrame:
    return df.select(F.xxhash64(F.col("_metadata.file_path"), F.col("_metadata.file_block_start"), F.monotonically_increasing_id()).alias("doc_id"), F.col(json).alias("json"), F.col("_metadata.file_path").alias("source"))


def read_json_lines(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, json, source), one line a value; source is its file. Lines of one file are spread over splits. Ids are 64-bit
    hashes of file, split and row: two of ten billion rows share one with odds of about one in three, which no method
    here minds, since ids only name examples; they aren't stable from run to run."""
    return _numbered(spark.read.text(path), "value")


def read_json_files(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, json, source), one file a value. A file isn't split, so its size bounds a task."""
    return _numbered(spark.read.text(path, wholetext=True), "value")


def read_json_variant(spark: SparkSession, path: str, multi_line: bool = False) -> DataFrame:
    """Column v VARIANT."""
    return spark.read.option("singleVariantColumn", "v").option("multiLine", multi_line).json(path)


def from_column(df: DataFrame, column: str, key: str) -> DataFrame:
    """A column of a table as a collection; VARIANT, struct, map and array columns become text."""
    kind = df.schema[column].dataType.typeName()
    text = F.col(column) if kind == "string" else F.to_json(F.col(column))
    return df.select(F.col(key).cast("long").alias("doc_id"), text.alias("json"))


def with_source(df: DataFrame) -> DataFrame:
    """Adds the file and the partition that a row comes from."""
    return df.select("*", F.col("_metadata.file_path").alias("source_file"), F.spark_partition_id().alias("source_partition"))


def parse_checked(df: DataFrame, mode: str = "quarantine") -> DataFrame:
    """(doc_id, json, reason): reason is null for a well-formed value, else empty, malformed or duplicate_key.

    ``fail`` raises at the first ill-formed row, ``drop`` leaves them out, ``quarantine`` keeps all rows. Text behind
    a value, NaN and repeated keys are ill-formed; Spark's own parser would let the first pass.
    """
    if mode not in ("fail", "drop", "quarantine"):
        raise ValueError(f"unknown mode {mode!r}")
    out = mapped(df.select("doc_id", "json"), _reasons, "doc_id long, json string, reason string")
    if mode == "drop":
        return out.where("reason IS NULL")
    if mode == "fail":
        return out.withColumn("reason", F.when(F.col("reason").isNotNull(), F.raise_error(F.concat(F.lit("ill-formed value "), F.col("doc_id").cast("string"), F.lit(": "), F.col("reason")))))
    return out


def _reasons(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        out = []
        for text in batch.column(1).to_pylist():
            try:
                load_json(text)
                out.append(None)
            except BadValue as e:
                out.append(e.reason)
        yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(out, pa.string())], names=["doc_id", "json", "reason"])
