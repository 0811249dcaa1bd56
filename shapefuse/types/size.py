"""The size of a type: nodes of its syntax tree, by one of three conventions."""

from __future__ import annotations

from shapefuse.types.model import Alt, Rec, Rep, Tup, Type


def node_count(t: Type, convention: str = "type_nodes") -> int:
    """``type_nodes``: an atom, a record and an array are a node each, a union is one less than its parts.
    ``labelled``: and a node per field. ``abstract``: every constructor of the grammar with its terminals, so a field
    is a cell and a key, lists end in an empty one, and no type at all is a node."""
    if convention not in ("type_nodes", "labelled", "abstract"):
        raise ValueError(f"unknown convention {convention!r}")
    total, stack = 0, [t]
    while stack:
        x = stack.pop()
        if isinstance(x, Alt):
            total += max(0, len(x.parts) - 1) + (convention == "abstract" and not x.parts)
            stack += x.parts.values()
            continue
        total += 1
        if isinstance(x, Rec):
            total += len(x.fields) * {"type_nodes": 0, "labelled": 1, "abstract": 2}[convention]
            stack += [f.type for f in x.fields.values()]
        elif isinstance(x, Tup):
            total += len(x.items) * (convention == "abstract")
            stack += x.items
        elif isinstance(x, Rep):
            stack.append(x.body)
    return total
