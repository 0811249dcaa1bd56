"""The merge of two types: one term per kind, fields by key, arrays by their bodies."""

from __future__ import annotations

from collections.abc import Iterable

from shapefuse.types.model import ARR, KINDS, NOTHING, Alt, Atom, Field, Rec, Rep, Tup, Type


def addends(t: Type) -> dict[str, Type]:
    """The parts of a union by kind; a term that is no union is its own only part."""
    return dict(t.parts) if isinstance(t, Alt) else {t.kind: t}


def alt(parts: Iterable[Type] | dict[str, Type]) -> Type:
    """The union of terms of different kinds."""
    by = parts if isinstance(parts, dict) else {t.kind: t for t in parts}
    if len(by) == 1:
        return next(iter(by.values()))
    return Alt({k: by[k] for k in KINDS if k in by}) if by else NOTHING


def match_kinds(a: Type, b: Type) -> tuple[dict[str, tuple[Type, Type]], dict[str, Type]]:
    """Parts of kinds that both types have, as pairs, and the parts of kinds that only one has."""
    x, y = addends(a), addends(b)
    return {k: (x[k], y[k]) for k in x.keys() & y.keys()}, {k: (x | y)[k] for k in x.keys() ^ y.keys()}


def fuse(a: Type, b: Type) -> Type:
    """The least term of the language, of those this merge can give, that holds both types."""
    shared, single = match_kinds(a, b)
    return alt(single | {k: fuse_kind(*pair) for k, pair in shared.items()})


def fuse_kind(a: Type, b: Type) -> Type:
    """The merge of two terms of one kind."""
    if isinstance(a, Atom):
        return a
    if isinstance(a, Rec):
        joined = {}
        for key in a.fields.keys() | b.fields.keys():
            x, y = a.fields.get(key), b.fields.get(key)
            if x is None or y is None:
                joined[key] = Field((x or y).type, True)
            else:
                joined[key] = Field(fuse(x.type, y.type), min_card(x.optional, y.optional))
        return Rec(joined)
    return Rep(fuse(simplify_array(a), simplify_array(b)))


def min_card(a: bool, b: bool) -> bool:
    """Optional if either is."""
    return a or b


def simplify_array(t: Tup | Rep) -> Type:
    """The body of the repeated form of an array: one term that holds all of its elements."""
    return t.body if isinstance(t, Rep) else fuse_all(t.items)


def fuse_all(types: Iterable[Type]) -> Type:
    out = NOTHING
    for t in types:
        out = fuse(out, t)
    return out


def starred(t: Type) -> Type:
    """The type with every array in its repeated form, at every depth."""
    if isinstance(t, Rec):
        return Rec({k: Field(starred(f.type), f.optional) for k, f in t.fields.items()})
    if isinstance(t, Rep):
        return Rep(starred(t.body))
    if isinstance(t, Tup):
        return Rep(fuse_all(map(starred, t.items)))
    return Alt({k: starred(p) for k, p in t.parts.items()}) if isinstance(t, Alt) else t


def is_normal(t: Type) -> bool:
    """Each kind at most once in every union, at every depth; no union of one; no empty union outside an array body."""

    def inside(x: Type, body: bool) -> bool:
        if isinstance(x, Alt):
            if len(x.parts) == 1 or (not x.parts and not body):
                return False
            return all(k == p.kind and not isinstance(p, Alt) and inside(p, False) for k, p in x.parts.items())
        if isinstance(x, Rec):
            return all(inside(f.type, False) for f in x.fields.values())
        if isinstance(x, Tup):
            return all(inside(i, False) for i in x.items)
        return inside(x.body, True) if isinstance(x, Rep) else x.kind in KINDS and x.kind != ARR

    return inside(t, True)
