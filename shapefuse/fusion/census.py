"""From counts per path and kind to the schema table."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

CENSUS_KEYS = ("path", "parent", "is_field", "depth", "kind")


def aggregate(counts: DataFrame, *by: str) -> DataFrame:
    """Sums of partial counts. What is shuffled is a row per task, path and kind, whatever the number of values."""
    return counts.groupBy(*by, *CENSUS_KEYS).agg(F.sum("n").alias("n"), F.min("first_doc").alias("first_doc"))


def with_optional(census: DataFrame, *by: str) -> DataFrame:
    """The schema table: path, parent, is_field, depth, kind, occurrences, parent_records, optional, first_doc.

    A key occurs once in a record at most, so a field is optional exactly if it occurs less often than there are records
    at its parent path. Roots and array elements are never optional.
    """
    total = census.groupBy(*by, "path").agg(F.sum("n").alias("_all"))
    records = census.where("kind = 'Rec'").groupBy(*by, F.col("path").alias("parent")).agg(F.sum("n").alias("parent_records"))
    out = census.join(total, [*by, "path"]).join(records, [*by, "parent"], "left")
    optional = F.col("is_field") & (F.col("_all") < F.col("parent_records"))
    return out.select(*by, "path", "parent", "is_field", "depth", "kind", F.col("n").alias("occurrences"), "parent_records", optional.alias("optional"), "first_doc")
