"""Stored censuses: inserts add counts, changed parts are counted anew, deletions subtract."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.utils import AnalysisException

from shapefuse.fusion.census import aggregate, with_optional
from shapefuse.fusion.strategies import census
from shapefuse.maintain.parts import census_by_part

PART = "part_id"


class SchemaStore:
    """Counts per part as Parquet, a folder per part. Writing a part again replaces it, so a batch that is replayed
    under its own part id counts once."""

    def __init__(self, spark: SparkSession, path: str) -> None:
        self.spark, self.path = spark, path

    def counts(self) -> DataFrame:
        try:
            return self.spark.read.parquet(self.path)
        except AnalysisException:
            return self.spark.createDataFrame([], f"path string, parent string, is_field boolean, depth int, kind string, n long, first_doc long, {PART} string")

    def _replace(self, counts: DataFrame) -> None:
        counts.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy(PART).parquet(self.path)

    def append(self, df: DataFrame, part_id: str) -> None:
        """Counts the values of df as part ``part_id``. Costs the batch, not the collection."""
        self._replace(census(df).withColumn(PART, F.lit(part_id)))

    def write(self, df: DataFrame, by: str) -> None:
        """Counts each part of df, by a column, in one scan."""
        self._replace(census_by_part(df.withColumn(by, F.col(by).cast("string")), by).withColumnRenamed(by, PART))

    def refresh(self, df: DataFrame, by: str, changed: list[str]) -> None:
        """Counts the changed parts of df anew; all others stay. Parts without rows any more are emptied."""
        rows = df.where(F.col(by).cast("string").isin(changed))
        fresh = census_by_part(rows.withColumn(by, F.col(by).cast("string")), by).withColumnRenamed(by, PART)
        gone = self.spark.createDataFrame([(None, None, None, None, None, 0, None, c) for c in changed], f"path string, parent string, is_field boolean, depth int, kind string, n long, first_doc long, {PART} string")
        self._replace(fresh.unionByName(gone.join(fresh.select(PART).distinct(), PART, "left_anti")))

    def schema(self) -> DataFrame:
        """The schema table of everything stored."""
        return with_optional(aggregate(self.counts().where("n > 0").drop(PART)))

    def parts(self) -> DataFrame:
        return with_optional(self.counts().where("n > 0"), PART)


def merge(*counts: DataFrame) -> DataFrame:
    """The census of several disjoint collections from theirs."""
    out = counts[0]
    for c in counts[1:]:
        out = out.unionByName(c)
    return aggregate(out)


def subtract(counts: DataFrame, deleted: DataFrame) -> DataFrame:
    """The census without some of its values: counts go down, and a field that the deleted values alone lacked is
    mandatory again."""
    minus = deleted.withColumn("n", -F.col("n"))
    return aggregate(counts.unionByName(minus)).where("n > 0")


def refine(counts: DataFrame, rest: DataFrame) -> DataFrame:
    """A census of a part of a collection, completed by the values of the rest."""
    return merge(counts, census(rest))
