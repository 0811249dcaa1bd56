"""Terms of the schema language. All are immutable; a union is a map from kind to term, so a kind occurs once in it."""

from __future__ import annotations

import sys
from collections.abc import Mapping
from dataclasses import dataclass
from typing import Union

#: Levels that values and types may nest. Spark's JSON parser stops at a thousand; one goes to the wrapping of a value.
MAX_DEPTH = 999
# functions over types recurse a few frames a level
sys.setrecursionlimit(max(sys.getrecursionlimit(), 20 * MAX_DEPTH))

#: Kinds in their fixed order.
KINDS = ("Null", "Bool", "Num", "Str", "Rec", "Arr")
NULL, BOOL, NUM, STR, REC, ARR = KINDS


@dataclass(frozen=True)
class Atom:
    kind: str


@dataclass(frozen=True)
class Field:
    type: "Type"
    optional: bool = False


@dataclass(frozen=True, eq=False)
class Rec:
    """A closed record: exactly these keys, of which optional ones may be absent. The order of fields means nothing."""

    fields: Mapping[str, Field]
    kind = REC

    def __eq__(self, other: object) -> bool:
        return isinstance(other, Rec) and dict(self.fields) == dict(other.fields)

    def __hash__(self) -> int:
        return hash(frozenset(self.fields.items()))


@dataclass(frozen=True)
class Tup:
    """An array given element by element."""

    items: tuple["Type", ...]
    kind = ARR


@dataclass(frozen=True)
class Rep:
    """An array of any length over one body."""

    body: "Type"
    kind = ARR


@dataclass(frozen=True, eq=False)
class Alt:
    """A union of none (no value at all), or of two or more kinds."""

    parts: Mapping[str, "Type"]

    def __eq__(self, other: object) -> bool:
        return isinstance(other, Alt) and dict(self.parts) == dict(other.parts)

    def __hash__(self) -> int:
        return hash(frozenset(self.parts.items()))


Type = Union[Atom, Rec, Tup, Rep, Alt]
NOTHING = Alt({})
