"""The queries of the training-data operators: (spark, sf_dir) to a DataFrame over whole tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from shapefuse.llm import chat, decontam, exactdup, langid, mixing, neardup, quality, sharding, toxicity, warc


def _read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_toxicity": lambda s, d: toxicity.op1_toxicity(_read(s, d, "documents"), _read(s, d, "labels")),
        "op2_langid": lambda s, d: langid.op2_langid(_read(s, d, "documents")),
        "op3_near_dedup": lambda s, d: neardup.op3_near_dedup(_read(s, d, "documents")),
        "op4_exact_dedup": lambda s, d: exactdup.op4_exact_dedup(_read(s, d, "documents")),
        "op5_mixing": lambda s, d: mixing.op5_mixing(_read(s, d, "documents")),
        "op6_warc": lambda s, d: warc.op6_warc(_read(s, d, "pages")),
        "op7_sharding": lambda s, d: sharding.op7_sharding(_read(s, d, "documents")),
        "op8_decontamination": lambda s, d: decontam.op8_decontamination(_read(s, d, "documents"), _read(s, d, "benchmark")),
        "op9_chat": lambda s, d: chat.op9_chat(_read(s, d, "conversations")),
        "op10_quality": lambda s, d: quality.op10_quality(_read(s, d, "documents"), _read(s, d, "labels")),
    }


def oracle_sql() -> dict[str, str]:
    return {"op3_near_dedup": neardup.OP3_SQL, "op4_exact_dedup": exactdup.OP4_SQL, "op6_warc": warc.OP6_SQL, "op9_chat": chat.OP9_SQL, "op8_decontamination": decontam.OP8_SQL}
