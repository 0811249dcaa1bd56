"""Counts of kinds per path, gathered value by value: the merge of any number of types, in the form of sums."""

from __future__ import annotations

from collections.abc import Iterator

from shapefuse.types.semantics import kind_of


_KIND = {dict: "Rec", str: "Str", float: "Num", list: "Arr", bool: "Bool", type(None): "Null", int: "Num"}


class _Node:
    __slots__ = ("first", "fields", "items", "n", "sole")

    def __init__(self) -> None:
        self.n: dict[str, int] = {}
        self.first: dict[str, int | None] = {}
        self.fields: dict[str, _Node] | None = None
        self.items: _Node | None = None
        self.sole: list | None = None


class CountingTrie:
    """Adding a value touches only the value's own nodes, however large the merged type is. With ``sole`` an array that
    is the only one at its path so far is kept."""

    def __init__(self, sole: bool = False) -> None:
        self.root, self.size, self.sole = _Node(), 1, sole

    def add(self, value: object, doc: int | None = None) -> None:
        stack = [(self.root, value)]
        pop, push = stack.pop, stack.append
        while stack:
            node, v = pop()
            kind = _KIND.get(type(v)) or kind_of(v)
            n = node.n
            if kind in n:
                n[kind] += 1
                if doc is not None:
                    known = node.first[kind]
                    if known is None or doc < known:
                        node.first[kind] = doc
                if kind == "Arr":
                    node.sole = None
            else:
                n[kind] = 1
                node.first[kind] = doc
                if kind == "Arr" and self.sole:
                    node.sole = v
            if kind == "Rec":
                fields = node.fields
                if fields is None:
                    fields = node.fields = {}
                for k, x in v.items():
                    child = fields.get(k)
                    if child is None:
                        child = fields[k] = _Node()
                        self.size += 1
                    push((child, x))
            elif kind == "Arr" and v:
                if node.items is None:
                    node.items = _Node()
                    self.size += 1
                items = node.items
                stack += [(items, x) for x in v]

    def rows(self) -> Iterator[tuple]:
        """(path, parent, is_field, record depth, kind, n, first_doc), and the type of a sole array as text if asked for."""
        from shapefuse.census.explode import step
        from shapefuse.infer.value import infer_value
        from shapefuse.types.text import render

        stack = [("$", None, False, 0, self.root)]
        while stack:
            path, parent, is_field, depth, node = stack.pop()
            for kind, n in node.n.items():
                if self.sole:
                    alone = render(infer_value(node.sole)) if kind == "Arr" and node.sole is not None else None
                    yield path, parent, is_field, depth, kind, n, node.first.get(kind), alone
                else:
                    yield path, parent, is_field, depth, kind, n, node.first.get(kind)
            for k, child in (node.fields or {}).items():
                stack.append((path + step(k), path, True, depth + 1, child))
            if node.items is not None:
                stack.append((path + "[*]", path, False, depth, node.items))
