"""Strategies, maintenance, sources, paths and plans on Spark."""

import json
import random

import pytest

from shapefuse.apply import checks, paths
from shapefuse.census import explode
from shapefuse.fusion.assemble import SchemaTooLarge, to_tree
from shapefuse.fusion.strategies import STRATEGIES, census, infer_schema
from shapefuse.infer.value import infer_value
from shapefuse.maintain import parts, store
from shapefuse.sinks import FORMATS, format_schema
from shapefuse.sources import from_column, parse_checked, read_json_files, read_json_lines, read_json_variant
from shapefuse.types import fuse, parse_type, render, starred
from shapefuse.workloads.collections import collection

ODD = ['{"a.b": 1, "": [1], "[*]": {"x\\"y": null}}', '{"a.b": "s", "": [], "k\\\\": 2}', "[]", "5", "null", '{"é": {"e": true}}']


def values(spark, texts):
    return spark.createDataFrame(list(enumerate(texts)), "doc_id long, json string")


def folded(texts):
    out = None
    for t in texts:
        x = infer_value(json.loads(t))
        out = x if out is None else fuse(out, x)
    return out


@pytest.mark.parametrize("strategy", STRATEGIES)
def test_strategies_agree_on_odd_values(spark, strategy):
    assert infer_schema(values(spark, ODD), strategy).tree == starred(folded(ODD))


@pytest.mark.parametrize("name", ["C2", "C4", "C5", "C7"])
def test_strategies_agree_on_collections(spark, sf, name):
    df = collection(spark, sf, name)
    first = infer_schema(df).render()
    for strategy in STRATEGIES[:-1]:
        assert infer_schema(df, strategy).render() == first, strategy
    assert infer_schema(df.repartition(7), "partition_isolated").render() == first


def test_faithful_form(spark):
    rnd = random.Random(5)

    def value(depth):
        k = rnd.randint(0, 5 if depth else 3)
        return [None, True, 1, "s"][k] if k < 4 else {c: value(depth - 1) for c in "abc" if rnd.random() < 0.5} if k == 4 else [value(depth - 1) for _ in range(rnd.randint(0, 3))]

    for _ in range(6):
        texts = [json.dumps({"r": value(3), "l": [value(2)]}) for _ in range(rnd.randint(1, 4))]
        want = folded(texts)
        df = values(spark, texts)
        assert infer_schema(df, form="faithful").tree == want == infer_schema(df, "fold_tree", "faithful").tree


def test_empty_and_ill_formed(spark):
    empty = spark.createDataFrame([], "doc_id long, json string")
    assert infer_schema(empty).table.count() == 0
    assert infer_schema(values(spark, ["{", "", '{"a":1,"a":2}', '{"a":1}'])).render() == "{a: Num}"
    bad = {r.doc_id: r.reason for r in parse_checked(values(spark, ["{", "", '{"a":1,"a":2}', '{"a":1}'])).collect()}
    assert bad == {0: "malformed", 1: "empty", 2: "duplicate_key", 3: None}
    assert parse_checked(values(spark, ["{", "1"]), "drop").count() == 1
    with pytest.raises(Exception):
        parse_checked(values(spark, ["{"]), "fail").collect()
    with pytest.raises(ValueError):
        parse_checked(empty, "other")


def test_deep_values_are_not_cut(spark):
    df = values(spark, ["[" * 20 + "1" + "]" * 20])
    assert infer_schema(df).tree == infer_schema(df, "fold_tree").tree
    with pytest.raises(Exception, match="levels of nesting"):
        explode.levels(df, 5).collect()


def test_driver_bound(spark):
    with pytest.raises(SchemaTooLarge):
        to_tree(infer_schema(values(spark, ODD)).table, 3)


def test_store(spark, tmp_path):
    texts = ['{"a":1}', '{"a":"x","b":[1]}', '{"b":[]}', '{"c":null}']
    s = store.SchemaStore(spark, str(tmp_path / "s"))
    for i, t in enumerate(texts):
        s.append(values(spark, [t]), f"p{i}")
    s.append(values(spark, [texts[0]]), "p0")  # a replay
    assert to_tree(s.schema()) == starred(folded(texts))
    changed = spark.createDataFrame([(9, '{"a":true}', "p1")], "doc_id long, json string, part string")
    s.refresh(changed, "part", ["p1", "p3"])
    assert to_tree(s.schema()) == starred(folded([texts[0], texts[2], '{"a":true}']))
    part = infer_schema(values(spark, texts[:2]))
    both = store.subtract(census(values(spark, texts)), census(values(spark, texts[2:])))
    from shapefuse.fusion.census import with_optional

    assert to_tree(with_optional(both)) == part.tree
    assert to_tree(with_optional(store.refine(census(values(spark, texts[:2])), values(spark, texts[2:])))) == starred(folded(texts))


def test_parts(spark):
    df = spark.createDataFrame([(0, '{"a":1}', "x"), (1, '{"b":1}', "x"), (2, '{"a":1}', "y")], "doc_id long, json string, p string")
    each, every = parts.infer_by_partition(df, "p")
    assert to_tree(each.where("p = 'y'")) == parse_type("{a: Num}") and to_tree(every) == parse_type("{a?: Num, b?: Num}")
    assert {tuple(r) for r in parts.partition_report(df, "p").collect()} == {("x", 2, 2, 3), ("y", 1, 1, 2)}


def test_sources(spark, tmp_path):
    (tmp_path / "a.json").write_text('{"a": 1}\n{"a": "x"}\n')
    assert infer_schema(read_json_lines(spark, str(tmp_path / "a.json"))).render() == "{a: Num + Str}"
    assert read_json_variant(spark, str(tmp_path / "a.json")).count() == 2
    (tmp_path / "b").mkdir()
    (tmp_path / "b" / "x.json").write_text('[1,\n {"k": null}]')
    assert infer_schema(read_json_files(spark, str(tmp_path / "b"))).render() == "[(Num + {k: Null})*]"
    df = spark.createDataFrame([(1, {"k": 1})], "id long, m map<string,int>")
    assert infer_schema(from_column(df, "m", "id")).render() == "{k: Num}"


def test_paths(spark):
    schema = infer_schema(values(spark, ['{"a": {"r": 1}, "b": [{"r": "x"}]}', '{"a": {}, "b": []}'])).table
    assert {r.path for r in paths.resolve_path(schema, "$..r").collect()} == {"$.a.r", "$.b[*].r"}
    assert {r.path for r in paths.resolve_path(schema, "$.*").collect()} == {"$.a", "$.b"}
    assert paths.resolve_path(schema, "$.zz").count() == 0
    assert {r.key for r in paths.expand_wildcard(schema, "$.*").collect()} == {"a", "b"}
    found = {r.path: r.finding for r in paths.check_paths(schema, {"$.a.r": "Num", "$.a": "Rec", "$.q": None, "$.b[*].r": "Num"}).collect()}
    assert found == {"$.a.r": "optional", "$.a": "ok", "$.q": "unknown", "$.b[*].r": "kind_clash"}
    with pytest.raises(ValueError):
        paths.pattern_of("$.a b")
    assert explode.split_path('$."x.y"[*].z') == ["k:x.y", "[*]", "k:z"]


def test_validation_rejects_mutants(spark):
    df = values(spark, ['{"a": 1, "b": null}', '{"a": 2, "b": "x", "c": [1]}'])
    tree = infer_schema(df).tree
    mutants = values(spark, ['{"b": null}', '{"a": "s", "b": null}', '{"a": 1, "b": null, "d": 1}', '{"a": 1, "b": 2}', "[]", "{"])
    assert checks.validate(df, tree).where("NOT accepted").count() == 0
    assert checks.validate(mutants, tree).where("accepted").count() == 0


def test_formats():
    t = parse_type("{a?: Num, b: [(Str)*]}")
    assert all(format_schema(t, f) for f in FORMATS)
    with pytest.raises(ValueError):
        format_schema(t, "xml")


def test_plan_has_one_small_exchange(spark, sf):
    df = spark.read.parquet(f"{sf}/events.parquet").selectExpr("event_id AS doc_id", "props AS json")
    plan = census(df)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1 and "Cartesian" not in plan and "ReadSchema: struct<event_id:bigint,props:string>" in plan


def test_result_renders(spark):
    assert infer_schema(values(spark, ['{"a":1}'])).render() == render(parse_type("{a: Num}"))
    with pytest.raises(ValueError):
        infer_schema(values(spark, ["1"]), "nothing")
    with pytest.raises(ValueError):
        infer_schema(values(spark, ["1"]), form="nothing")


DIRTY = ['{"a": 1}', '{"a": 1} x', '{"a": 1}] [2', '1} {', '1] [2', '{"\\ud800": 1}', '{"\\ud83d\\ude00": 1}', '"\\udc00"', "", None, " ", "NaN", '{"a": 1, "a": 2}', "[1,]", '[{"b": null}] ', "01", "'x'", '{"a": "\\\\ud800"}']
KEPT = [0, 6, 14, 17]


@pytest.mark.parametrize("strategy", STRATEGIES)
def test_strategies_agree_on_dirty_rows_and_on_null_and_repeated_ids(spark, strategy):
    want = starred(folded([DIRTY[i] for i in KEPT]))
    for ids in ([None if i % 2 else i for i in range(len(DIRTY))], [0] * len(DIRTY), [None] * len(DIRTY)):
        df = spark.createDataFrame(list(zip(ids, DIRTY)), "doc_id long, json string").repartition(3)
        assert infer_schema(df, strategy).tree == want


@pytest.mark.parametrize("depth", [300, 600, 999])
def test_deep_values(spark, depth):
    deep = ["[" * depth + "1" + "]" * depth, '{"a":' * depth + "true" + "}" * depth, "[" * 1000 + "]" * 1000, "[" * 5000 + "]" * 5000]
    df = values(spark, [*deep, "5"])
    want = starred(folded([*deep[:2], "5"]))
    for strategy in ("census_scan", "fold_tree", "distinct_fold", "persisted_two_step"):
        assert infer_schema(df, strategy).tree == want
    bad = [r.reason for r in parse_checked(df).orderBy("doc_id").collect()]
    assert bad == [None, None, "malformed", "malformed", None]
    assert checks.validate(df, want).where("accepted").count() == 3


def test_faithful_form_on_repeated_ids(spark):
    for texts in (['{"a": [1]}', '{"b": 1}'], ['{"a": [1, "x", []]}', '{"a": 5, "b": [[2], [3]]}'], ['{"a": [1]}', '{"a": [2]}'], ["[[1e999]]"]):
        for ids in ([0] * len(texts), [None] * len(texts), list(range(len(texts)))):
            df = spark.createDataFrame(list(zip(ids, texts)), "doc_id long, json string")
            assert infer_schema(df, form="faithful").tree == folded(texts) == infer_schema(df, tuples="sole").tree
            assert infer_schema(df, tuples="never").tree == starred(folded(texts))
    with pytest.raises(ValueError):
        infer_schema(df, tuples="other")


def test_parts_on_repeated_ids(spark):
    df = spark.createDataFrame([(0, '{"a":1}', "x"), (0, '{"b":1}', "x"), (0, '{"a":1}', "y"), (None, "[]", "y")], "doc_id long, json string, p string")
    assert {tuple(r) for r in parts.partition_report(df, "p").collect()} == {("x", 2, 2, 3), ("y", 2, 2, 4)}
    assert {tuple(r) for r in parts.path_sources(df, "p").collect()} == {("$", "x+y", 2), ("$.a", "x+y", 2), ("$.b", "x", 1)}


def test_folds_refuse_terms_beyond_the_bound(spark, monkeypatch):
    from shapefuse.fusion import strategies

    monkeypatch.setattr(strategies, "MAX_DRIVER_ROWS", 3)
    for strategy in ("fold_tree", "distinct_fold"):
        with pytest.raises(SchemaTooLarge):
            infer_schema(values(spark, ODD), strategy)


def test_small_tries_give_the_same_counts(spark, sf):
    from shapefuse.fusion.census import aggregate

    df = collection(spark, sf, "C4")
    pairs = lambda x: {tuple(r) for r in aggregate(x).collect()}
    assert pairs(explode.scan(df, trie_nodes=5)) == pairs(explode.scan(df))


def test_profile_counts_types_as_signatures_do(spark, sf):
    from shapefuse.measures import distinct_types, sizes_of

    for name in ("C2", "C4", "C9"):
        df = collection(spark, sf, name)
        a, b = sizes_of(explode.profile(df)).first(), distinct_types(df).agg({"n": "sum", "*": "count", "n_nodes": "sum"}).first()
        assert (a.n_values, a.n_types, a.sum_sizes) == (b["sum(n)"], b["count(1)"], b["sum(n_nodes)"])
    assert explode.shape_of({"b": 1, "a": [True]})[0] == explode.shape_of({"a": [False], "b": 2.5})[0] != explode.shape_of({"a": [1], "b": 1})[0]


def test_spark_extraction_baseline(spark):
    from shapefuse.baselines.other import spark_json_rows, variant_schema

    df = values(spark, ['{"a": 1, "b": [1, "x"]}', '{"a": 2.5,\n "c": {"d": null, "e": true}}'])
    got = {(r.path, r.kind) for r in spark_json_rows(df).collect()}
    assert {("$", "Rec"), ("$.a", "Num"), ("$.b", "Arr"), ("$.b[*]", "Str"), ("$.c.e", "Bool")} <= got  # the number in b is lost
    assert ("$.b[*]", "Num") not in got
    text = spark_json_rows(df, primitivesAsString=True)
    assert ("$.a", "Str") in {(r.path, r.kind) for r in text.collect()}
    assert variant_schema(values(spark, ['{"a": 1}', '{"a": "x", "b": [true]}'])).first().ddl == "OBJECT<a: VARIANT, b: ARRAY<BOOLEAN>>"


def test_sql_functions_against_plain_python(spark, sf):
    from shapefuse.queries import all_queries

    texts = {r.doc_id: r.json for r in collection(spark, sf, "C7").collect()}
    got = {r.doc_id: r.type_text for r in all_queries()["udf_type_of"](spark, sf).collect()}
    assert got == {k: render(infer_value(json.loads(t))) for k, t in texts.items()}
    merged = {r.g: r.type_text for r in all_queries()["udaf_fuse"](spark, sf).collect()}
    from functools import reduce

    for g, text in merged.items():
        types = [infer_value(json.loads(t)) for k, t in texts.items() if k % 3 == g]
        assert starred(parse_type(text)) == starred(reduce(fuse, types))


def test_sketches_are_close(spark, sf):
    from shapefuse.measures import distinct_types
    from shapefuse.queries import all_queries

    exact = distinct_types(collection(spark, sf, "C4")).count()
    row = all_queries()["approx_types"](spark, sf).first()
    assert abs(row.n_types - exact) <= 0.15 * exact + 1 and abs(row.n_types_hll - exact) <= 0.05 * exact + 1
    parts_ = {r.part: r.n_types for r in all_queries()["hll_per_part"](spark, sf).collect()}
    exact = distinct_types(collection(spark, sf, "C2")).count()
    assert abs(parts_["all"] - exact) <= 0.05 * exact + 1 and max(parts_.values()) == parts_["all"] and len(parts_) == 5


def test_sizes_grow_with_the_subset(spark, sf):
    from shapefuse.queries import all_queries

    table = all_queries()["size_table"](spark, sf).collect()
    order = ["1K", "10K", "100K", "all"]
    for c in ("C1", "C2", "C3", "C4"):
        own = sorted((r for r in table if r.collection == c), key=lambda r: order.index(r.subset))
        assert [r.subset for r in own] == order
        for a, b in zip(own, own[1:]):
            assert a.n_types <= b.n_types and a.fused_size <= b.fused_size and a.n_values <= b.n_values
        assert all(r.fused_size < r.sum_sizes for r in own)
        if c in ("C1", "C2"):
            assert all(r.ratio <= {"C1": 1.4, "C2": 4}[c] for r in own)


def test_lost_marks_and_new_paths(spark):
    from shapefuse.streaming.operators import findings

    schema = infer_schema(values(spark, ['{"a": 1, "l": [{"k": 1}]}', '{"a": 2, "l": [], "o": null}'])).table
    got = {tuple(r)[:3] for r in findings(values(spark, ['{"l": [{"k": 1}, {}], "n": "x"}', '{"a": "s", "l": []}']), schema).collect()}
    assert got == {("$.a", None, "lost"), ("$.l[*].k", None, "lost"), ("$.n", "Str", "new"), ("$.a", "Str", "new")}


def test_no_machine_local_folder_on_a_cluster(spark):
    from shapefuse import ship

    class Context:
        master = "spark://host:7077"

    class Session:
        sparkContext = Context()

        class conf:
            get = staticmethod(lambda *a: None)

    with pytest.raises(RuntimeError, match="checkpoint"):
        ship.shared_folder(Session())


def test_sinks_and_provenance(spark, tmp_path):
    from shapefuse.apply.paths import project_paths
    from shapefuse.sinks import discard, write_schema, write_typed
    from shapefuse.sources import with_source

    df = values(spark, ['{"a": 1, "k": "x"}', '{"a": 2, "k": "y"}', '{"k": "y"}'])
    schema = infer_schema(df).table
    write_schema(schema, str(tmp_path / "schema"))
    assert to_tree(spark.read.parquet(str(tmp_path / "schema"))) == parse_type("{a?: Num, k: Str}")
    typed = project_paths(df, schema, {"a": "$.a", "k": "$.k"})
    write_typed(typed, str(tmp_path / "typed"), "k")
    back = spark.read.parquet(str(tmp_path / "typed"))
    assert {tuple(r) for r in back.select("doc_id", "a", "k").collect()} == {(0, 1.0, "x"), (1, 2.0, "y"), (2, None, "y")}
    assert {p.name for p in (tmp_path / "typed").iterdir() if p.is_dir()} == {"k=x", "k=y"}
    found = with_source(spark.read.text(str(tmp_path / "typed" / "k=x"))).select("source_file").distinct().collect()
    assert len(found) == 1 and "k=x" in found[0].source_file
    discard(typed)
    (tmp_path / "in").mkdir()
    (tmp_path / "in" / "a.json").write_text('{"a": 1}\n')
    (tmp_path / "in" / "b.json").write_text('{"b": 1}\n')
    named = {r.path: r.n_sources for r in parts.path_sources(read_json_lines(spark, str(tmp_path / "in"))).collect()}
    assert named == {"$": 2, "$.a": 1, "$.b": 1}


def test_rejection_rate_and_recall_curve(spark, sf):
    from shapefuse.measures import recall_curve, rejection_rate

    assert rejection_rate(spark.createDataFrame([(True,), (False,), (False,), (False,)], "accepted boolean")).first()[0] == 0.75
    curve = recall_curve(collection(spark, sf, "C4")).orderBy("percent").collect()
    assert [r.percent for r in curve] == [1, 10, 100] and curve[-1].recall == 1 and curve[-1].wrong_mandatory == 0
    assert all(a.recall <= b.recall for a, b in zip(curve, curve[1:]))
