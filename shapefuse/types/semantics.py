"""Which values a type holds, and a structural subtype check."""

from __future__ import annotations

from shapefuse.types.algebra import addends
from shapefuse.types.model import NOTHING, Atom, Rec, Tup, Type


def kind_of(value: object) -> str:
    if value is None:
        return "Null"
    if isinstance(value, bool):
        return "Bool"
    if isinstance(value, str):
        return "Str"
    if isinstance(value, dict):
        return "Rec"
    return "Arr" if isinstance(value, (list, tuple)) else "Num"


def accepts(t: Type, value: object) -> bool:
    """Whether a parsed JSON value belongs to the type."""
    part = addends(t).get(kind_of(value))
    if part is None:
        return False
    if isinstance(part, Atom):
        return True
    if isinstance(part, Rec):
        return value.keys() <= part.fields.keys() and all((accepts(f.type, value[k]) if k in value else f.optional) for k, f in part.fields.items())
    if isinstance(part, Tup):
        return len(part.items) == len(value) and all(map(accepts, part.items, value))
    return all(accepts(part.body, v) for v in value)


def is_subtype(a: Type, b: Type) -> bool:
    """Whether every value of a is one of b. Sound; complete for normal types whose arrays are all repeated."""
    theirs = addends(b)
    return all(k in theirs and _below(p, theirs[k]) for k, p in addends(a).items())


def _below(a: Type, b: Type) -> bool:
    if isinstance(a, Atom):
        return True
    if isinstance(a, Rec):
        if not a.fields.keys() <= b.fields.keys():
            return False
        return all((f.optional or not a.fields[k].optional) and is_subtype(a.fields[k].type, f.type) if k in a.fields else f.optional for k, f in b.fields.items())
    if isinstance(b, Tup):
        if isinstance(a, Tup):
            return len(a.items) == len(b.items) and all(map(is_subtype, a.items, b.items))
        return a.body == NOTHING and not b.items
    return all(is_subtype(i, b.body) for i in a.items) if isinstance(a, Tup) else is_subtype(a.body, b.body)
