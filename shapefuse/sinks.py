"""Where schemas and typed values go."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame

from shapefuse.types.convert import to_ddl, to_json_schema
from shapefuse.types.model import Type
from shapefuse.types.text import pretty, render

FORMATS = ("text", "tree", "json_schema", "ddl")


def format_schema(t: Type, fmt: str = "text") -> str:
    if fmt not in FORMATS:
        raise ValueError(f"unknown format {fmt!r}: one of {', '.join(FORMATS)}")
    return {"text": render, "tree": pretty, "json_schema": lambda x: json.dumps(to_json_schema(x), indent=1, sort_keys=True), "ddl": to_ddl}[fmt](t)


def write_schema(table: DataFrame, path: str) -> None:
    """A schema table of any size as Parquet."""
    table.write.mode("overwrite").parquet(path)


def write_typed(df: DataFrame, path: str, *by: str) -> None:
    """Typed columns (see apply.paths) as Parquet, in folders by columns of few values."""
    (df.write.mode("overwrite").partitionBy(*by) if by else df.write.mode("overwrite")).parquet(path)


def discard(df: DataFrame) -> None:
    """Runs a plan without keeping its rows: for timing."""
    df.write.format("noop").mode("overwrite").save()
