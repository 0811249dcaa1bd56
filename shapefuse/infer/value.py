"""The type of one value, and strict JSON parsing."""

from __future__ import annotations

import json
import re

from shapefuse.types.model import MAX_DEPTH, Atom, Field, Rec, Tup, Type
from shapefuse.types.semantics import kind_of


#: An escape for half of a surrogate pair without the other half: no character, so such text can't be stored as UTF-8.
LONE_SURROGATE = r"(?<!\\)(?:\\\\)*(?:\\u[dD][89abAB][0-9a-fA-F]{2}(?!\\u[dD][c-fC-F])|(?<!\\u[dD][89abAB][0-9a-fA-F]{2})\\u[dD][c-fC-F][0-9a-fA-F]{2})"
_lone = re.compile(LONE_SURROGATE)


class BadValue(ValueError):
    """Text that is no well-formed value; ``reason`` is empty, malformed, duplicate_key or a constant's name."""

    def __init__(self, reason: str) -> None:
        super().__init__(reason)
        self.reason = reason


def _unique(pairs: list[tuple[str, object]]) -> dict:
    out = dict(pairs)
    if len(out) != len(pairs):
        raise BadValue("duplicate_key")
    return out


def _constant(name: str) -> None:
    raise BadValue("malformed")


_decoder = json.JSONDecoder(object_pairs_hook=_unique, parse_constant=_constant, parse_float=float, parse_int=float)
_lenient = json.JSONDecoder(parse_constant=_constant, parse_float=float, parse_int=float)


def load_json(text: str | None, on_duplicate: str = "error") -> object:
    """The value of a text; raises BadValue. Numbers are floats, since only their kind matters. With ``on_duplicate``
    'last' the last of repeated keys counts. Half surrogate pairs and more than MAX_DEPTH levels are malformed, as they
    are for all strategies."""
    if text is None or not text.strip():
        raise BadValue("empty")
    try:
        value = (_lenient if on_duplicate == "last" else _decoder).decode(text)
    except BadValue:
        raise
    except (ValueError, RecursionError) as e:
        raise BadValue("malformed") from e
    if "\\u" in text and _lone.search(text) or text.count("[") + text.count("{") > MAX_DEPTH and too_deep(value):
        raise BadValue("malformed")
    return value


def too_deep(value: object) -> bool:
    level, deep = [value], 0
    while level:
        level = [v for v in level if isinstance(v, (dict, list))]
        deep += bool(level)
        if deep > MAX_DEPTH:
            return True
        level = [x for v in level for x in (v.values() if isinstance(v, dict) else v)]
    return False


def infer_value(value: object) -> Type:
    """The type that mirrors a parsed value: no unions, no optional fields, arrays element by element."""
    kind = kind_of(value)
    if kind == "Rec":
        return Rec({k: Field(infer_value(v)) for k, v in value.items()})
    if kind == "Arr":
        return Tup(tuple(map(infer_value, value)))
    return Atom(kind)
