"""Types as text: a canonical line that can be read back, and an indented tree for people."""

from __future__ import annotations

import json
import re

from shapefuse.types.algebra import addends, alt
from shapefuse.types.model import BOOL, NOTHING, NULL, NUM, STR, Alt, Atom, Field, Rec, Rep, Tup, Type

_PLAIN = re.compile(r"[A-Za-z_][A-Za-z0-9_]*\Z")
_TOKEN = re.compile(r'\s*("(?:[^"\\]|\\.)*"|[A-Za-z_][A-Za-z0-9_]*|ε|[{}\[\]():,+*?])')


def quoted(key: str) -> str:
    return key if _PLAIN.match(key) else json.dumps(key, ensure_ascii=False)


def render(t: Type) -> str:
    """One line; keys are sorted, so equal types have equal text."""
    if isinstance(t, Alt):
        return " + ".join(render(p) for p in t.parts.values()) if t.parts else "ε"
    if isinstance(t, Atom):
        return t.kind
    if isinstance(t, Rec):
        return "{" + ", ".join(f"{quoted(k)}{'?' if f.optional else ''}: {render(f.type)}" for k, f in sorted(t.fields.items())) + "}"
    if isinstance(t, Tup):
        return "[" + ", ".join(map(render, t.items)) + "]"
    body = render(t.body)
    return f"[({body})*]" if t.body != NOTHING else "[ε*]"


def parse_type(text: str) -> Type:
    """What render made, or anything like it."""
    tokens, at = [], 0
    text = text.rstrip()
    while at < len(text):
        m = _TOKEN.match(text, at)
        if not m:
            raise ValueError(f"no type at {text[at:at + 20]!r}")
        tokens.append(m[1])
        at = m.end()
    place = 0

    def take(wanted: str | None = None) -> str:
        nonlocal place
        token = tokens[place] if place < len(tokens) else ""
        if wanted and token != wanted:
            raise ValueError(f"{wanted!r} expected, {token!r} found")
        place += 1
        return token

    def seen(token: str) -> bool:
        return place < len(tokens) and tokens[place] == token

    def union() -> Type:
        parts = addends(single())
        while seen("+"):
            take()
            for k, p in addends(single()).items():
                if k in parts:
                    raise ValueError(f"two parts of kind {k}")
                parts[k] = p
        return alt(parts)

    def single() -> Type:
        token = take()
        if token in (NULL, BOOL, NUM, STR):
            return Atom(token)
        if token == "ε":
            return NOTHING
        if token == "(":
            inner = union()
            take(")")
            return inner
        if token == "{":
            fields: dict[str, Field] = {}
            while not seen("}"):
                key = take()
                key = json.loads(key) if key[0] == '"' else key
                if key in fields:
                    raise ValueError(f"key {key!r} occurs twice")
                optional = seen("?")
                if optional:
                    take()
                take(":")
                fields[key] = Field(union(), optional)
                if not seen("}"):
                    take(",")
            take("}")
            return Rec(fields)
        if token != "[":
            raise ValueError(f"no type begins with {token!r}")
        items = []
        while not seen("]"):
            items.append(union())
            if seen("*"):
                take()
                take("]")
                return Rep(items[0])
            if not seen("]"):
                take(",")
        take("]")
        return Tup(tuple(items))

    out = union()
    if place != len(tokens):
        raise ValueError(f"left over: {' '.join(tokens[place:])}")
    return out


def pretty(t: Type, indent: str = "") -> str:
    """An indented tree, a field to a line."""
    if isinstance(t, Alt) and t.parts:
        return " + ".join(pretty(p, indent) for p in t.parts.values())
    inner = indent + "  "
    if isinstance(t, Rec) and t.fields:
        return "{\n" + "".join(f"{inner}{quoted(k)}{'?' if f.optional else ''}: {pretty(f.type, inner)}\n" for k, f in sorted(t.fields.items())) + indent + "}"
    if isinstance(t, Rep) and t.body != NOTHING:
        return f"[({pretty(t.body, indent)})*]"
    if isinstance(t, Tup):
        return "[" + ", ".join(pretty(i, indent) for i in t.items) + "]"
    return render(t)
