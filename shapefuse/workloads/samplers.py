"""Subsets of collections: the leading rows, and nested random ones."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def leading(df: DataFrame, n: int) -> DataFrame:
    """The n rows of the smallest ids."""
    return df.orderBy("doc_id").limit(n)


def random_prefix(df: DataFrame, n: int, seed: int = 0) -> DataFrame:
    """n rows in a pseudo-random order of ids, so that a smaller subset lies in a larger one."""
    return df.orderBy(F.pmod(F.col("doc_id") * 1103515245 + 12345 + seed, F.lit(2147483648)), "doc_id").limit(n)


def share_of(df: DataFrame, percent: int) -> DataFrame:
    """About a percentage of the rows, by a mix of the id: no sort, and nested as well."""
    return df.where(F.pmod(F.pmod(F.col("doc_id") * 1103515245 + 12345, F.lit(2147483648)), F.lit(100)) < percent)


def subset_number(df: DataFrame, subsets: tuple[int, ...], seed: int = 0) -> DataFrame:
    """Adds ``subset``: the number of the smallest of the nested random_prefix subsets that a row lies in, and how many
    subsets there are for a row in none. What comes to the driver is a row per subset.

    Ids should be unique; rows that share one lie in the same subset.
    """
    mix = F.pmod(F.col("doc_id") * 1103515245 + 12345 + seed, F.lit(2147483648))
    lead = df.select(mix.alias("m"), "doc_id").orderBy("m", "doc_id").limit(max(subsets))
    nth = lead.withColumn("nth", F.row_number().over(Window.orderBy("m", "doc_id")))  # over the largest subset's ids
    ends = {r["nth"]: (r["m"], r["doc_id"]) for r in nth.where(F.col("nth").isin(list(subsets))).collect()}
    out = F.lit(len(subsets))
    for k in reversed(range(len(subsets))):
        if subsets[k] in ends:
            m, doc = ends[subsets[k]]
            out = F.when((mix < m) | ((mix == m) & (F.col("doc_id") <= doc)), k).otherwise(out)
        else:
            out = F.lit(k)
    return df.withColumn("subset", out.cast("int"))


def share_number(df: DataFrame, percents: tuple[int, ...]) -> DataFrame:
    """Adds ``share``: the number of the first of the nested share_of samples that a row lies in. The last has to be 100."""
    at = F.pmod(F.pmod(F.col("doc_id") * 1103515245 + 12345, F.lit(2147483648)), F.lit(100))
    out = F.lit(len(percents) - 1)
    for k in reversed(range(len(percents) - 1)):
        out = F.when(at < percents[k], k).otherwise(out)
    return df.withColumn("share", out)


def strata(df: DataFrame, column: str, shares: dict, seed: int = 0) -> DataFrame:
    """About a share of the rows of each value of a column: Spark's stratified sample."""
    return df.sampleBy(column, shares, seed)
