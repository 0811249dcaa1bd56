"""What the merged schema is compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from shapefuse.census.explode import explode_paths, infer_types
from shapefuse.fusion.assemble import tree_rows
from shapefuse.ship import scratch
from shapefuse.types.convert import from_struct_type


def spark_json_schema(df: DataFrame, **options: object) -> T.StructType:
    """Spark's own extraction: mixed arrays become arrays of strings, and marks of optional fields are lost."""
    path = scratch(df.sparkSession, "lines")
    df.select(F.translate("json", "\n\r", "  ").alias("value")).where("value IS NOT NULL").write.text(path)  # line ends are blanks between tokens
    return df.sparkSession.read.options(**options).json(path).schema


def spark_json_rows(df: DataFrame, **options: object) -> DataFrame:
    rows = tree_rows(from_struct_type(spark_json_schema(df, **options)))
    return df.sparkSession.createDataFrame(rows, "path string, kind string, optional boolean")


def variant_schema(df: DataFrame) -> DataFrame:
    """Spark's aggregate over VARIANT: one text for the collection."""
    return df.select(F.try_parse_json("json").alias("v")).agg(F.schema_of_variant_agg("v").alias("ddl"))


def union_only(df: DataFrame) -> DataFrame:
    """All distinct types side by side, unmerged."""
    return infer_types(df).where("bad IS NULL").groupBy("type_text").agg(F.first("n_nodes").alias("n_nodes"), F.count(F.lit(1)).alias("n"))


def collapse_runs(df: DataFrame) -> DataFrame:
    """(doc_id, runs, n_runs) for arrays at the root: neighbours of one kind become one starred part, order is kept."""
    items = explode_paths(df).where("path = '$[*]'").select("doc_id", F.regexp_extract("pos_path", r"\[(\d+)\]$", 1).cast("int").alias("pos"), "kind")
    order = Window.partitionBy("doc_id").orderBy("pos")
    new = F.when(F.col("kind").eqNullSafe(F.lag("kind").over(order)), 0).otherwise(1)
    marked = items.withColumn("new", new).withColumn("run", F.sum("new").over(order))
    runs = marked.groupBy("doc_id", "run").agg(F.first("kind").alias("kind"), F.count(F.lit(1)).alias("n"))
    text = F.when(F.col("n") > 1, F.concat(F.lit("("), "kind", F.lit(")*"))).otherwise(F.col("kind"))
    parts = runs.select("doc_id", F.struct("run", text.alias("t")).alias("r"))
    return parts.groupBy("doc_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list("r")), lambda r: r["t"]), ", ").alias("runs"), F.count(F.lit(1)).alias("n_runs"))


def run_vs_star(df: DataFrame) -> DataFrame:
    """Distinct run forms and their parts in all, against the one starred union of kinds."""
    runs = collapse_runs(df).select("runs", "n_runs").distinct().agg(F.count(F.lit(1)).alias("n_run_types"), F.sum("n_runs").cast("long").alias("run_parts"))
    star = explode_paths(df).where("path = '$[*]'").agg(F.count_distinct("kind").alias("star_parts"))
    return runs.crossJoin(F.broadcast(star))


def frequent_skeleton(schema: DataFrame, n_values: int, min_support: float) -> DataFrame:
    """The schema without paths that too few values have: smaller, but it hides what is rare."""
    return schema.groupBy("path").agg(F.sum("occurrences").alias("n")).where(F.col("n") >= min_support * n_values).select("path")


def declared_schema(schema: T.StructType, root: str = "$") -> list[tuple[str, bool]]:
    """(path, optional) that the declared columns of a table promise: all mandatory."""
    return sorted({(root + p[1:], False) for p, _, _ in tree_rows(from_struct_type(schema)) if p != "$"} | {(root, False)})


def accepted_by_spark(mutants: DataFrame, schema: T.StructType) -> DataFrame:
    """(doc_id, accepted): whether Spark reads a value under a schema without complaint. A field that is missing becomes a
    null, one that isn't in the schema is skipped, and most clashes of kinds are cast or nulled, so little is turned down."""
    read = F.from_json("json", T.StructType([*schema.fields, T.StructField("_bad", T.StringType())]), {"mode": "PERMISSIVE", "columnNameOfCorruptRecord": "_bad"})
    return mutants.select("doc_id", read.alias("v")).select("doc_id", F.col("v._bad").isNull().alias("accepted"))


def accepted_by_paths(mutants: DataFrame, paths: DataFrame) -> DataFrame:
    """(doc_id, accepted): whether all paths of a value are among some: all that a skeleton, which knows paths alone, can say."""
    unknown = explode_paths(mutants).select("doc_id", "path").join(paths.select("path").distinct(), "path", "left_anti").select("doc_id").distinct().withColumn("u", F.lit(True))
    return mutants.select("doc_id").join(unknown, "doc_id", "left").select("doc_id", F.col("u").isNull().alias("accepted"))
