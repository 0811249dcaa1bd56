"""Plans and bounds that show only on tables larger than the test data."""

import re

import pytest
from py4j.protocol import Py4JError

from shapefuse.fusion.census import aggregate
from shapefuse.queries import all_queries

QUERIES = all_queries()


def built_sides(df):
    """Of the broadcast joins in a plan that read the nodes of values: the side that is gathered and sent."""
    plan = df._jdf.queryExecution().sparkPlan().toString()
    return [re.search(r"Build(Left|Right)", line)[1] for line in plan.splitlines() if "BroadcastHashJoin" in line and "path#" in line and "kind#" in line]


def test_nodes_are_not_gathered_for_their_schema(spark, sf):
    assert built_sides(QUERIES["nodes_with_schema"](spark, sf))[:1] == ["Right"]


@pytest.mark.parametrize("name", ["strategy_census_sql", "strategy_dirty_census_sql"])
def test_recursion_has_no_row_limit(spark, sf, name):
    from shapefuse.queries import methods

    made, collection = [], methods.collection

    def limited(*args):
        df = collection(*args)
        df.sparkSession.conf.set("spark.sql.cteRecursionRowLimit", "100")
        made.append(df.count())
        return df

    methods.collection = limited
    try:
        rows = QUERIES[name](spark, sf).collect()
    finally:
        methods.collection = collection
    assert made[0] > 100 and rows


def test_naive_reduce_takes_any_number_of_values(spark):
    from shapefuse.fusion.strategies import infer_schema

    texts = """'[1]', '["x", null]', '{"a": 1}', '{', '{"b": [[]]}', '[1]'"""
    many = spark.range(1_000_050).selectExpr("id AS doc_id", f"""CASE WHEN id < 6 THEN element_at(array({texts}), int(id) + 1) WHEN id = 1000049 THEN '{{"late": true}}' ELSE '5' END AS json""")
    tree = infer_schema(many, "naive_reduce").tree
    assert tree == infer_schema(many).tree and "late" in tree.parts["Rec"].fields


def test_known_paths_are_sent_to_the_streams_nodes(spark, sf, monkeypatch):
    from shapefuse.queries import relational

    seen = []
    monkeypatch.setattr(relational.S, "collect_stream", lambda sdf, mode: seen.append(sdf._jdf.queryExecution().analyzed().toString()) or spark.createDataFrame([], sdf.schema))
    QUERIES["stream_validate"](spark, sf)
    assert "ResolvedHint (strategy=broadcast)" in seen[0]


def test_closed_form_where_claims_lack_nodes(spark, sf, tmp_path):
    import duckdb
    from shapefuse.queries import all_sql

    lines = spark.createDataFrame([(4, 1, "N"), (4, 2, "R"), (5, 1, "A"), (5, 1, "R")], "l_orderkey long, l_partkey long, l_returnflag string")
    lines.coalesce(1).write.parquet(f"{tmp_path}/lineitem.parquet")
    (tmp_path / "labels.parquet").symlink_to(f"{sf}/labels.parquet")
    duck = duckdb.connect()
    duck.execute(f"CREATE VIEW lineitem AS SELECT * FROM '{tmp_path}/lineitem.parquet/*.parquet'")
    got = [tuple(r) for r in QUERIES["keyed_claims_closed_form"](spark, str(tmp_path)).collect()]
    assert got == duck.execute(all_sql()["keyed_claims_closed_form"]).fetchall() == [(37,)]


def test_streams_count_by_panes(spark, sf):
    from pyspark.sql import functions as F
    from shapefuse.sources import read_table
    from shapefuse.streaming import operators as S

    feed = S.feed_of(read_table(spark, sf, "events"))
    nodes = S.stream_nodes(feed).join(feed.select("doc_id", "ts"), "doc_id")
    for width, slide in (("1 day", None), ("1 day", "6 hours"), ("10 hours", "4 hours")):
        got = S.windowed_census(feed, width, slide)
        want = nodes.groupBy(F.window("ts", width, slide).alias("w"), "path", "kind").agg(F.count(F.lit(1)).alias("n"))
        assert got.exceptAll(want).isEmpty() and want.exceptAll(got).isEmpty()
        assert S.pane_counts(feed, width, slide).agg(F.max("ts")).first() == feed.agg(F.max("ts")).first()


def loop_rows(df):
    """Rows of all steps of the recursions in a plan that ran."""
    def below(plan):
        for name in ("executedPlan", "plan"):
            if plan.getClass().getSimpleName() in ("AdaptiveSparkPlanExec", "ShuffleQueryStageExec", "BroadcastQueryStageExec", "ResultQueryStageExec"):
                try:
                    return below(getattr(plan, name)())
                except Py4JError:
                    continue
        own = plan.metrics().apply("numOutputRows").value() if plan.nodeName() == "UnionLoop" else 0
        return own + sum(below(plan.children().apply(k)) for k in range(plan.children().size()))

    return below(df._jdf.queryExecution().executedPlan())


def test_recursion_takes_a_shape_once(spark):
    from shapefuse.census import explode

    texts = spark.range(3000).selectExpr("CASE WHEN id > 9 THEN id END AS doc_id", """concat('{"id": ', id - 1500, ', "s": "', id, '", "b": [', id % 2 = 0, ', {"k', id % 3, '\\\\\\\\": 1.5e-', id % 9, '}]}') AS json""")
    got = explode.recursive(texts)
    rows = sorted(map(str, got.collect()))
    assert 0 < loop_rows(got) <= 100
    assert rows == sorted(map(str, aggregate(explode.scan(texts)).select(got.columns).collect()))


def test_recursion_on_odd_texts(spark):
    from shapefuse.census import explode

    texts = ["", " ", " 5 ", "null", "tru", "true", "01", "[1.]", "NaN", "[-0, 1E+5, true,false ,null]", "[ ]", "[]", "[0,0]", "1 2", "1,2", "1],[2", "],[", "1} ", '1,"a":2', "{}]", '"a"] \\', "\x03", "1]\x03", '{"x\x03":1}', '["a\\u0003"]', '{"a":1} x', '{"a":1,"a":2}', '{"a":1,"\\u0061":2}', '{"\\ud800":1}',
             '{"\\u0022:":"\\\\"}', '{"a\\\\":"b\\\\\\""}', '{"q\\":1":"x\\":", "e":true, "1":-1}', '{"true" : \t[ 1 , "2"\n] }', '{"n\\n":{"":[[],{}]}}', '"' + 'x\\"\\\\' * 20_000 + '"']
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, json string")
    got = explode.recursive(df)
    assert sorted(map(str, got.collect())) == sorted(map(str, aggregate(explode.scan(df)).select(got.columns).collect()))


def test_recursion_has_no_limit_of_a_hundred_levels(spark):
    from shapefuse.census import explode

    df = spark.createDataFrame([(1, "[" * 120 + "1" + "]" * 120)], "doc_id long, json string")
    assert explode.recursive(df).count() == 121
