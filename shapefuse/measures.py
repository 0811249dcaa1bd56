"""Sizes, counts and accuracy of schemas."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from shapefuse.census.explode import infer_types, profile
from shapefuse.fusion.census import aggregate, with_optional
from shapefuse.fusion.strategies import census
from shapefuse.maintain.parts import census_by_part

KIND_COUNT = 2


def type_sizes(df: DataFrame) -> DataFrame:
    """(doc_id, n_nodes, signature) per well-formed value."""
    return infer_types(df).where("bad IS NULL").select("doc_id", "n_nodes", "signature")


def distinct_types(df: DataFrame) -> DataFrame:
    """(signature, n_nodes, n): the distinct types of a collection, and how many values have each."""
    return type_sizes(df).groupBy("signature").agg(F.first("n_nodes").alias("n_nodes"), F.count(F.lit(1)).alias("n"), F.min("doc_id").alias("first_doc"))


def sizes_of(profiled: DataFrame, *by: str) -> DataFrame:
    """From census.explode.profile: values, distinct types, least, greatest and mean size over the distinct types, their sum,
    and nodes of the merged, starred type: a path with k kinds has k nodes and k-1 for their union."""
    of_type = lambda c: F.when(F.col("tag") == "type", F.col(c))
    fused = KIND_COUNT * F.count_if(F.col("tag") == "path") - F.count_distinct(F.when(F.col("tag") == "path", F.col("key")))
    return profiled.groupBy(*by).agg(
        F.coalesce(F.sum(of_type("n")), F.lit(0)).alias("n_values"),
        F.count_if(F.col("tag") == "type").alias("n_types"),
        F.min(of_type("n_nodes")).alias("min_size"),
        F.max(of_type("n_nodes")).alias("max_size"),
        F.avg(of_type("n_nodes")).alias("avg_size"),
        F.try_divide(F.sum(of_type("n_nodes") * F.col("n")), F.sum(of_type("n"))).alias("avg_by_value"),
        F.coalesce(F.sum(of_type("n_nodes")), F.lit(0)).alias("sum_sizes"),
        fused.alias("fused_size"),
    )


def type_size_summary(df: DataFrame, name: str, weighted: bool = False) -> DataFrame:
    """Values, distinct types, and least, greatest and mean size over the distinct types (or over values)."""
    sizes = sizes_of(profile(df))
    return sizes.select(F.lit(name).alias("collection"), "n_values", "n_types", "min_size", "max_size", F.col("avg_by_value" if weighted else "avg_size").alias("avg_size"))


def fused_size(df: DataFrame, name: str) -> DataFrame:
    """Nodes of the merged, starred type."""
    return census_size(census(df)).select(F.lit(name).alias("collection"), "fused_size")


def size_table(df: DataFrame, name: str, subsets: tuple[int, ...] = (1000, 10_000, 100_000)) -> DataFrame:
    """sizes_of for nested random subsets of a collection and for all of it, with the ratio of merged to mean size.

    One scan serves all subsets: each value carries the number of the smallest one that it lies in, and each type and
    path the least such number. A subset larger than the collection is the collection.
    """
    from shapefuse.workloads.samplers import subset_number

    every = profile(subset_number(df, subsets), "subset", part="subset")
    # a type or path is in every subset from its first one on; its count is that of the subsets up to there
    labels = [*(f"{n // 1000}K" for n in subsets), "all"]
    grown = every.withColumn("at", F.explode(F.sequence(F.col("part").cast("int"), F.lit(len(subsets)))))
    grown = grown.groupBy("at", "tag", "key", "kind").agg(F.max("n_nodes").alias("n_nodes"), F.sum("n").alias("n"))
    label = F.element_at(F.array(*map(F.lit, labels)), F.col("at") + 1)
    out = sizes_of(grown, "at").select(F.lit(name).alias("collection"), label.alias("subset"), "n_values", "n_types", "min_size", "max_size", "avg_size", "sum_sizes", "fused_size", F.try_divide("fused_size", "avg_size").alias("ratio"))
    return out


def census_size(counts: DataFrame) -> DataFrame:
    return counts.groupBy("path").agg(F.count(F.lit(1)).alias("k")).agg(F.coalesce(F.sum(KIND_COUNT * F.col("k") - 1), F.lit(0)).cast("long").alias("fused_size"))


def compaction(df: DataFrame, name: str) -> DataFrame:
    """The merged size over the mean size of the distinct types."""
    return sizes_of(profile(df)).select(F.lit(name).alias("collection"), "fused_size", F.try_divide("fused_size", "avg_size").alias("ratio"))


def union_size(df: DataFrame, name: str) -> DataFrame:
    """The size of the plain union of all distinct types, its three estimates from the count, and whether the merge is smaller."""
    sizes = sizes_of(profile(df))
    return sizes.select(F.lit(name).alias("collection"), "n_types", "sum_sizes", (F.col("n_types") * F.col("min_size")).alias("by_min"), (F.col("n_types") * F.col("max_size")).alias("by_max"), "fused_size", (F.col("fused_size") < F.col("sum_sizes")).alias("below_sum"))


def collection_profile(df: DataFrame, name: str) -> DataFrame:
    """Values, bytes of text, greatest size, and the depth of nested records."""
    deep = infer_types(df).where("bad IS NULL").agg(F.max("depth").cast("long").alias("record_depth"), F.count(F.lit(1)).alias("n_values"))
    size = df.agg(F.sum(F.octet_length("json")).cast("long").alias("bytes"), F.max(F.octet_length("json")).cast("long").alias("max_bytes"))
    return size.crossJoin(F.broadcast(deep)).select(F.lit(name).alias("collection"), "n_values", "bytes", "max_bytes", "record_depth")


def path_recall(schema: DataFrame, df: DataFrame) -> DataFrame:
    """Paths of the data that the schema has, and paths of the schema that the data has."""
    have, want = schema.select("path").distinct(), census(df).select("path").distinct()
    joined = want.withColumn("d", F.lit(1)).join(have.withColumn("s", F.lit(1)), "path", "full")
    both = F.count_if(F.col("d").isNotNull() & F.col("s").isNotNull())
    return joined.agg(F.count("d").alias("data_paths"), F.count("s").alias("schema_paths"), both.alias("both")).select("data_paths", "schema_paths", "both", F.try_divide("both", "data_paths").alias("recall"), F.try_divide("both", "schema_paths").alias("precision"))


def mark_accuracy(partial: DataFrame, full: DataFrame) -> DataFrame:
    """Field paths of a full schema: found by a partial one, marked alike, and wrongly called mandatory."""
    side = lambda s, n: s.where("is_field").groupBy("path").agg(F.first("optional").alias(n))
    joined = side(full, "truth").join(side(partial, "guess"), "path", "left")
    return joined.agg(F.count(F.lit(1)).alias("n_fields"), F.count("guess").alias("n_found"), F.count_if(F.col("truth") == F.col("guess")).alias("n_equal"), F.count_if(F.col("truth") & ~F.col("guess")).alias("wrong_mandatory"))


def schema_growth(df: DataFrame, by: str) -> DataFrame:
    """Per value of ``by`` (a column of df): paths first seen there, and all seen so far."""
    from pyspark.sql import Window

    first = census_by_part(df, by).groupBy("path").agg(F.min(by).alias(by))
    added = first.groupBy(by).agg(F.count(F.lit(1)).alias("new_paths"))
    seen = Window.orderBy(by).rowsBetween(Window.unboundedPreceding, 0)
    return added.withColumn("paths_so_far", F.sum("new_paths").over(seen))


def rejection_rate(accepted: DataFrame, column: str = "accepted") -> DataFrame:
    """The share of rows that a check turned down: of mutants, the higher the more precise the schema."""
    return accepted.agg((F.count_if(~F.col(column)) / F.count(F.lit(1))).alias("rejected_share"))


def recall_curve(df: DataFrame, percents: tuple[int, ...] = (1, 10, 100)) -> DataFrame:
    """For schemas of growing random shares, each refined from the one before: paths found, of all paths, and marks that are
    wrong. One scan: each value carries the first share that it lies in."""
    from shapefuse.workloads.samplers import share_number

    each = census_by_part(share_number(df, percents), "share")
    at = F.explode(F.sequence(F.col("share"), F.lit(len(percents) - 1)))
    counts = aggregate(each.withColumn("at", at).drop("share"), "at")
    schema = with_optional(counts, "at").groupBy("at", "path").agg(F.bool_or("optional").alias("optional"), F.bool_or("is_field").alias("is_field"))
    full = schema.where(F.col("at") == len(percents) - 1).select("path", F.col("optional").alias("truth"), "is_field")
    percent = F.element_at(F.array(*map(F.lit, percents)), F.col("at") + 1)
    out = schema.drop("is_field").join(full, "path").groupBy("at").agg(F.count(F.lit(1)).alias("n_paths"), F.count_if(F.col("is_field") & F.col("truth") & ~F.col("optional")).alias("wrong_mandatory"))
    total = full.agg(F.count(F.lit(1)).alias("all_paths"))
    return out.crossJoin(F.broadcast(total)).select(percent.alias("percent"), "n_paths", "all_paths", (F.col("n_paths") / F.col("all_paths")).alias("recall"), "wrong_mandatory")
