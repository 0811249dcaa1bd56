"""A corpus pipeline of five stages: quality, near duplicates, benchmark passages, source weights, shards."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from shapefuse.llm import decontam, mixing, neardup, quality, sharding
from shapefuse.ship import scratch


def drop_low_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality.keep_good(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return neardup.keep_one(docs)


def drop_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontam.decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def weigh_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The mixture, in its order: files by number, and rows in them. A document that is drawn again lies in a later epoch."""
    return mixing.in_order(mixing.mix_sources(docs)).select(*docs.columns)


def shard(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Contiguous shards of the mixture, in the order of the files it was read from (of the ids where there are none)."""
    place = sharding.file_order(docs)
    return sharding.shard_by_bytes(docs, order="doc_id" if place is None else place)


STAGES = [
    ("quality_classifier", drop_low_quality),
    ("minhash_near_dedup", drop_near_duplicates),
    ("benchmark_decontamination", drop_benchmark),
    ("source_mixing", weigh_sources),
    ("sharding", shard),
]

#: The first stage fits a classifier and the second hashes shingles, which SQL can't express.
ORACLE_SQL = None


def _delete(spark: SparkSession, path: str) -> None:
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on the documents of sf_dir, each written as Parquet in the shared folder and read by the next.

    A stage's files go once the next stage's are written; those of the last stay for the result, which reads them, until
    the application ends. What a failure leaves behind goes then, too.
    """
    docs, last = spark.read.parquet(f"{sf_dir}/documents.parquet"), None
    home = scratch(spark, "pipeline")
    for k, (name, stage) in enumerate(STAGES):
        path = f"{home}/{k}-{name}"
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
        if last:
            _delete(spark, last)
        last = path
    return docs
