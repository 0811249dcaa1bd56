"""Paths against a schema: resolving patterns, expanding wildcards, static checks, projection."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from shapefuse.census.explode import split_path


def pattern_of(path: str) -> str:
    """A regular expression for a path with ``*`` for one step, ``..`` for any steps and ``[*]`` for elements."""
    out, at = "", 0
    for m in re.finditer(r'\.\.|\.\*|\[\*\]|\.(?:"(?:[^"\\]|\\.)*"|[A-Za-z0-9_]+)|\$|[A-Za-z0-9_]+', path):
        if m.start() != at:
            raise ValueError(f"no path at {path[at:]!r}")
        at = m.end()
        token = m[0]
        if token == "..":
            out += r"(\..+|\[\*\])*\."
        elif token == ".*":
            out += r'\.("(\\.|[^"\\])*"|[A-Za-z0-9_]+)'
        else:
            out += re.escape(token)
    if at != len(path):
        raise ValueError(f"no path at {path[at:]!r}")
    return f"^{out}$"


def resolve_path(schema: DataFrame, path: str) -> DataFrame:
    """Concrete paths that a pattern stands for, with their kinds; none where the path can't occur in the data."""
    return schema.where(F.col("path").rlike(pattern_of(path))).groupBy("path").agg(F.array_join(F.array_sort(F.collect_set("kind")), "+").alias("kinds"), F.bool_or("optional").alias("optional"))


def expand_wildcard(schema: DataFrame, path: str) -> DataFrame:
    """The keys that the last ``*`` of a path stands for."""
    if not path.endswith(".*"):
        raise ValueError("a wildcard path ends in .*")
    return schema.where(F.col("path").rlike(pattern_of(path))).select(F.regexp_extract("path", r"\.([^.\[]+)$", 1).alias("key")).distinct()


def explore(schema: DataFrame, path: str = "$") -> DataFrame:
    """A path and what lies one step below it, with kinds and marks: for walking through a schema too large to read."""
    near = schema.where((F.col("path") == path) | (F.col("parent") == path))
    return near.groupBy("path").agg(F.array_join(F.array_sort(F.collect_set("kind")), "+").alias("kinds"), F.coalesce(F.bool_or("optional"), F.lit(False)).alias("optional"))


def check_paths(schema: DataFrame, paths: dict[str, str | None]) -> DataFrame:
    """(path, wanted, finding) for the paths of a query and the kinds it expects: ok, unknown, optional, kind_clash.

    A path is optional if it or a step above it is; a clash means that some values have another kind.
    """
    spark = schema.sparkSession
    asked = spark.createDataFrame([(p, k) for p, k in paths.items()], "path string, wanted string")
    above = [(p, "$" + "".join(s if s[0] == "[" else "." + s[2:] for s in split_path(p)[: i + 1])) for p in paths for i in range(len(split_path(p)))]
    steps = spark.createDataFrame(above or [("", "")], "asked string, path string")
    known = schema.groupBy("path").agg(F.collect_set("kind").alias("kinds"), F.bool_or("optional").alias("optional"))
    may = F.broadcast(steps).join(known, "path").groupBy(F.col("asked").alias("path")).agg(F.bool_or("optional").alias("may"))
    out = F.broadcast(asked).join(known.select("path", "kinds"), "path", "left").join(may, "path", "left")
    finding = F.when(F.col("kinds").isNull(), "unknown").when(F.col("wanted").isNotNull() & (F.size(F.array_except("kinds", F.array("wanted"))) > 0), "kind_clash").when(F.coalesce("may", F.lit(False)), "optional").otherwise("ok")
    return out.select("path", "wanted", finding.alias("finding"))


SPARK_KINDS = {"Num": "double", "Str": "string", "Bool": "boolean"}


def project_paths(df: DataFrame, schema: DataFrame | None, paths: dict[str, str], strict: bool = False) -> DataFrame:
    """Columns (alias: path) of each value, parsed once, with the Spark type of the path's kind in the schema.

    A path that the schema doesn't have becomes a null without reading anything; a path of several kinds stays text.
    ``strict`` fails on a value that doesn't cast, else it is null.
    """
    kinds: dict[str, set[str]] = {}
    if schema is not None:
        for r in schema.where(F.col("path").isin(list(paths.values()))).select("path", "kind").collect():
            kinds.setdefault(r["path"], set()).add(r["kind"])
    get = F.variant_get if strict else F.try_variant_get
    parsed = df.select("doc_id", F.try_parse_json("json").alias("_v"))
    columns = []
    for name, path in paths.items():
        own = kinds.get(path, set()) - {"Null"}
        if schema is not None and path not in kinds:
            columns.append(F.lit(None).cast("string").alias(name))
        else:
            kind = SPARK_KINDS.get(next(iter(own)), "string") if len(own) == 1 else "string"
            columns.append(get("_v", path, kind).alias(name))
    return parsed.select("doc_id", *columns)


def load_typed(df: DataFrame, ddl: str) -> DataFrame:
    """Values through a pruned Spark schema: one parse, only the named fields."""
    return df.select("doc_id", F.from_json("json", ddl).alias("v")).select("doc_id", "v.*")
