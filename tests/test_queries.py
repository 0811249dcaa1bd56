"""Every query against its DuckDB twin, and the facts that the study reports."""

import datetime

import duckdb
import pytest

from shapefuse.queries import all_queries, all_sql
from shapefuse.workloads.collections import TABLES

QUERIES, SQL = all_queries(), all_sql()


def plain(v):
    if isinstance(v, float):
        return round(v, 9)
    if isinstance(v, datetime.datetime) and v.time() == datetime.time(0):
        return v.date()
    return v


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", sorted(QUERIES))
def test_query(spark, sf, duck, name):
    df = QUERIES[name](spark, sf)
    rows = df.collect()
    if name not in SQL:
        assert rows
        return
    want = duck.sql(SQL[name])
    columns = sorted(df.columns)
    assert sorted(want.columns) == columns
    at = [want.columns.index(c) for c in columns]
    assert sorted(repr([plain(r[c]) for c in columns]) for r in rows) == sorted(repr([plain(r[i]) for i in at]) for r in want.fetchall())


def test_succinctness(spark, sf):
    ratio = {r.collection: r.ratio for r in QUERIES["compaction"](spark, sf).collect()}
    assert ratio["C1"] <= 1.4 and ratio["C2"] <= 4 and ratio["C4"] < 1.2
    assert all(r.below_sum for r in QUERIES["union_size"](spark, sf).collect())


def test_mixed_arrays_against_spark(spark, sf):
    from shapefuse.baselines.other import spark_json_schema
    from shapefuse.fusion.strategies import infer_schema

    df = spark.createDataFrame([(0, '[1,"x",{"l":"s"}]')], "doc_id long, json string").selectExpr("doc_id", "concat('{\"v\":', json, '}') AS json")
    assert spark_json_schema(df)["v"].dataType.simpleString() == "array<string>"
    assert infer_schema(df).render() == "{v: [(Num + Str + {l: Str})*]}"


def test_parts_have_no_fewer_types_than_the_whole(spark, sf):
    parts = QUERIES["partition_schemas"](spark, sf).collect()
    whole = next(r for r in QUERIES["type_size_summary"](spark, sf).collect() if r.collection == "C4")
    assert sum(r.n_types for r in parts) >= whole.n_types and sum(r.n_values for r in parts) == whole.n_values


def test_path_sets_cover_the_whole_collection(spark, sf):
    from shapefuse.fusion.strategies import census
    from shapefuse.queries.relational import HALVES
    from shapefuse.workloads.collections import collection

    pairs = lambda df: {(r.path, r.kind) for r in df.select("path", "kind").collect()}
    feed = collection(spark, sf, "C2")
    assert sum(feed.where(h).count() for h in HALVES) == feed.count()
    even, odd = (pairs(census(feed.where(f"abs(doc_id) % 2 = {k}"))) for k in (0, 1))
    got = {n: pairs(QUERIES[n](spark, sf)) for n in ("paths_union", "paths_common", "paths_only_left")}
    assert got == {"paths_union": pairs(census(feed)), "paths_common": even & odd, "paths_only_left": even - odd}
