"""The type language: worked examples, and the laws of typing and merging on random values."""

import random
from functools import reduce

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from shapefuse.infer.value import BadValue, infer_value, load_json
from shapefuse.types import NOTHING, Alt, Atom, Rec, Rep, Tup, accepts, fuse, fuse_kind, is_normal, is_subtype, match_kinds, node_count, parse_type, pretty, render, simplify_array, starred
from shapefuse.types.convert import from_struct_type, to_ddl, to_json_schema, to_struct_type

P = parse_type
values = st.recursive(st.none() | st.booleans() | st.integers(-9, 9) | st.text("ab", max_size=2), lambda x: st.lists(x, max_size=3) | st.dictionaries(st.sampled_from(["a", "b", "c", "x.y", ""]), x, max_size=3), max_leaves=8)


@pytest.mark.parametrize(
    "a, b, merged",
    [
        ("{A: Str, B: Num}", "{B: Bool, C: Str}", "{A?: Str, B: Num + Bool, C?: Str}"),
        ("{A?: Str, B: Num + Bool, C?: Str}", "{A: Null, B: Num}", "{A?: Str + Null, B: Num + Bool, C?: Str}"),
        ("{l: Bool + Str + {A: Num}}", "{l: Bool + {A: Str, B: Num}}", "{l: Bool + Str + {A: Num + Str, B?: Num}}"),
        ("[Num, Str, {l: Str}]", "[Num, Str, {l: Str}]", "[(Num + Str + {l: Str})*]"),
        ("[]", "[]", "[ε*]"),
        ("[]", "[Num]", "[(Num)*]"),
        ("[(Num)*]", "[Str]", "[(Num + Str)*]"),
        ("[Str]", "[(Num)*]", "[(Num + Str)*]"),
        ("[(Num)*]", "[(Str)*]", "[(Num + Str)*]"),
        ("Num", "Num", "Num"),
    ],
)
def test_merge_examples(a, b, merged):
    assert fuse(P(a), P(b)) == P(merged) == fuse(P(b), P(a))


def test_array_examples():
    assert simplify_array(P("[Str, Str, {E: Str, F: Num}]")) == simplify_array(P("[{E: Str, F: Num}, Str, Str]")) == P("Str + {E: Str, F: Num}")
    # the rule makes a key optional wherever a record lacks it
    assert simplify_array(P("[Num, Bool, Num, {l1: Num, l2: Str}, {l1: Num}, {l2: Bool, l3: Str}]")) == P("Num + Bool + {l1?: Num, l2?: Str + Bool, l3?: Str}")
    assert simplify_array(Tup(())) == NOTHING
    one = infer_value([1, 1])
    assert one == P("[Num, Num]") and starred(one) == P("[(Num)*]")
    assert infer_value({"A": 123, "B": "The", "C": False, "D": ["a", "b", "c"]}) == P("{A: Num, B: Str, C: Bool, D: [Str, Str, Str]}")


def test_membership_examples():
    t = P("{l?: Num, m: Str + Null}")
    assert accepts(t, {"m": None}) and not accepts(t, {}) and not accepts(t, {"l": None, "m": "x"}) and not accepts(t, {"m": "x", "n": 1})


def test_merge_parts():
    shared, single = match_kinds(P("Num + Str"), P("Str + Null"))
    assert shared == {"Str": (Atom("Str"), Atom("Str"))} and set(single) == {"Num", "Null"}
    assert fuse(NOTHING, P("Num")) == P("Num") and fuse_kind(P("{}"), P("{a: Num}")) == P("{a?: Num}")


@settings(max_examples=300, deadline=None)
@given(st.lists(values, min_size=1, max_size=5), st.randoms())
def test_laws(vs, rnd):
    types = [infer_value(v) for v in vs]
    merged = reduce(fuse, types)
    assert all(accepts(t, v) for t, v in zip(types, vs))
    assert all(accepts(merged, v) for v in vs) and all(is_subtype(t, merged) for t in types)
    assert is_normal(merged)
    mixed = types[:]
    rnd.shuffle(mixed)
    cut = rnd.randint(0, len(mixed))
    left, right = mixed[:cut], mixed[cut:]
    assert merged == reduce(fuse, mixed)
    if left and right:
        assert merged == fuse(reduce(fuse, left), reduce(fuse, right))
    assert starred(merged) == reduce(fuse, map(starred, types)) if len(types) > 1 else starred(starred(merged)) == starred(merged)
    twice = fuse(merged, merged)
    assert fuse(twice, merged) == twice  # two copies stand for any number
    assert parse_type(render(merged)) == merged and pretty(merged)
    for convention in ("type_nodes", "labelled", "abstract"):
        assert node_count(merged, convention) >= 1


@settings(max_examples=100, deadline=None)
@given(values, values)
def test_subtypes_and_conversions(a, b):
    t, u = starred(infer_value(a)), starred(infer_value(b))
    if is_subtype(t, u):
        assert accepts(u, a)
    to_struct_type(fuse(t, u))
    assert to_json_schema(fuse(t, u))["$schema"]


def test_sizes():
    notice = infer_value({"delete": {"status": {"id": 1, "id_str": "1", "user_id": 1, "user_id_str": "1"}}})
    assert node_count(notice) == 7 and node_count(notice, "labelled") == 13
    assert node_count(P("Num + Str")) == 3 and node_count(NOTHING) == 0 and node_count(P("[ε*]")) == 1
    with pytest.raises(ValueError):
        node_count(notice, "other")


def test_conversion():
    from pyspark.sql import types as T

    t = P('{a: Num, b?: Str, c: [(Num)*], d: Num + Str, e: Null, "x.y": {f: Bool}}')
    made = to_struct_type(t)
    kinds = {f.name: (f.dataType, f.nullable) for f in made.fields}
    assert kinds["a"] == (T.DoubleType(), False) and kinds["b"] == (T.StringType(), True)
    assert isinstance(kinds["d"][0], T.VariantType) and isinstance(to_struct_type(t, "string")["d"].dataType, T.StringType)
    with pytest.raises(ValueError):
        to_struct_type(t, "fail")
    assert from_struct_type(T.StructType([T.StructField("a", T.LongType(), False), T.StructField("b", T.ArrayType(T.StringType(), False))])) == P("{a: Num, b?: [(Str)*]}")
    assert "`a` DOUBLE NOT NULL" in to_ddl(t)


@pytest.mark.parametrize("text, reason", [("", "empty"), (None, "empty"), ("{", "malformed"), ('{"a":1} x', "malformed"), ("NaN", "malformed"), ('{"a":1,"a":2}', "duplicate_key"), ('[{"b":{"a":1,"a":2}}]', "duplicate_key")])
def test_ill_formed(text, reason):
    with pytest.raises(BadValue) as e:
        load_json(text)
    assert e.value.reason == reason


def test_type_text_errors():
    for text in ("{a: Num, a: Str}", "Num + Num", "[Num", "Foo", "Num Str", "{a Num}"):
        with pytest.raises(ValueError):
            parse_type(text)
    assert render(P('{"x.y"?: Num}')) == '{"x.y"?: Num}'


def test_normality():
    assert not is_normal(Alt({"Num": Atom("Num")})) and not is_normal(Rec({"a": __import__("shapefuse.types", fromlist=["Field"]).Field(NOTHING)})) and is_normal(Rep(NOTHING))


def test_order_of_values_is_free():
    rnd = random.Random(3)
    vs = [{"a": rnd.choice([1, "x", None, [1], []]), **({"b": 1} if rnd.random() < 0.5 else {})} for _ in range(40)]
    types = [infer_value(v) for v in vs]
    once = reduce(fuse, types)
    for _ in range(5):
        rnd.shuffle(types)
        assert reduce(fuse, types) == once
