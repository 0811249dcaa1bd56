"""Functions for SQL users: type of a value, size, membership, merge, and a table function of paths."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, Row, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf

from shapefuse.census.explode import nodes_of
from shapefuse.fusion.census import aggregate, with_optional
from shapefuse.fusion.trie import CountingTrie
from shapefuse.infer.value import BadValue, infer_value, load_json
from shapefuse.ship import ship
from shapefuse.types.algebra import fuse, fuse_all
from shapefuse.types.semantics import accepts as _accepts
from shapefuse.types.size import node_count
from shapefuse.types.text import parse_type, render


def _typed(text: str | None) -> str | None:
    try:
        return render(infer_value(load_json(text)))
    except BadValue:
        return None


@pandas_udf(T.StringType())
def type_of(json: pd.Series) -> pd.Series:
    """The canonical type text of a value; null for ill-formed text."""
    return json.map(_typed, na_action="ignore")


@pandas_udf(T.LongType())
def type_size(type_text: pd.Series) -> pd.Series:
    return type_text.map(lambda t: node_count(parse_type(t)), na_action="ignore").astype("Int64")


@pandas_udf(T.StringType())
def fuse_text(a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series([y if x is None else x if y is None else render(fuse(parse_type(x), parse_type(y))) for x, y in zip(a, b)], dtype=object)


@pandas_udf(T.BooleanType())
def accepts_text(type_text: pd.Series, json: pd.Series) -> pd.Series:
    out = []
    for t, j in zip(type_text, json):
        try:
            out.append(t is not None and _accepts(parse_type(t), load_json(j)))
        except BadValue:
            out.append(False)
    return pd.Series(out)


@pandas_udf(T.StringType())
def fuse_agg(type_text: pd.Series) -> str:
    """The merged type of a group. A group's texts meet in one task: for small groups; see fuse_groups."""
    return render(fuse_all(parse_type(t) for t in type_text.dropna()))


def fuse_groups(df: DataFrame, key: str, type_text: str = "type_text") -> DataFrame:
    """(key, type_text): the merged type per key. Tasks first merge their own share of each key, so that a large
    group reaches its last task as one text per part. Two copies of a text stand for any number."""
    few = df.groupBy(key, type_text).agg(F.least(F.lit(2), F.count(F.lit(1))).cast("int").alias("n"))
    few = few.withColumn("t", F.explode(F.array_repeat(type_text, F.col("n")))).withColumn("part", F.pmod(F.xxhash64(type_text), F.lit(64)))
    ship(df.sparkSession)
    return few.groupBy(key, "part").agg(fuse_agg("t").alias("t")).groupBy(key).agg(fuse_agg("t").alias(type_text))


PATHS = T.StructType([T.StructField("pos_path", T.StringType()), T.StructField("path", T.StringType()), T.StructField("parent", T.StringType()), T.StructField("depth", T.IntegerType()), T.StructField("kind", T.StringType())])


@udtf(returnType=PATHS)
class JsonPaths:
    def eval(self, json: str) -> Iterator[tuple]:
        try:
            yield from nodes_of(load_json(json))
        except BadValue:
            return


@udtf(returnType="path string, parent string, is_field boolean, depth int, kind string, n long, first_doc long")
class SchemaOf:
    """schema_of(TABLE(t)) over a table of (doc_id, json): partial counts, as the scan gives them; finish_schema adds them up.

    Spark runs a function over a table without PARTITION BY in one task, so large tables should be partitioned there
    (TABLE(t) PARTITION BY ...) or go through infer_schema.
    """

    def __init__(self) -> None:
        self.trie = CountingTrie()

    def eval(self, row: Row) -> None:
        try:
            self.trie.add(load_json(row["json"]), row["doc_id"])
        except BadValue:
            return

    def terminate(self) -> Iterator[tuple]:
        yield from self.trie.rows()


def finish_schema(partial: DataFrame) -> DataFrame:
    """(path, kind, occurrences, optional) from partial counts."""
    table = with_optional(aggregate(partial))
    return table.select("path", "kind", "occurrences", F.coalesce("optional", F.lit(False)).alias("optional"))


def register(spark: SparkSession) -> None:
    """type_of, type_size, fuse_text, accepts_text, fuse_agg and the table functions json_paths and schema_of in SQL."""
    ship(spark)
    for name, f in (("type_of", type_of), ("type_size", type_size), ("fuse_text", fuse_text), ("accepts_text", accepts_text), ("fuse_agg", fuse_agg)):
        spark.udf.register(name, f)
    spark.udtf.register("json_paths", JsonPaths)
    spark.udtf.register("schema_of", SchemaOf)
