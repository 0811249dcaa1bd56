"""Schema tables to type terms and back."""

from __future__ import annotations

from collections import defaultdict

from pyspark.sql import DataFrame

from shapefuse.census.explode import split_path, step
from shapefuse.types.algebra import addends, alt
from shapefuse.types.model import ARR, NOTHING, REC, Atom, Field, Rec, Rep, Type

#: Rows of a schema table that the driver assembles; a larger schema stays a table.
MAX_DRIVER_ROWS = 1_000_000


class SchemaTooLarge(RuntimeError):
    pass


def to_tree(schema: DataFrame, max_rows: int = MAX_DRIVER_ROWS) -> Type:
    """The starred type of a schema table, on the driver; raises SchemaTooLarge beyond max_rows."""
    rows = schema.select("path", "kind", "optional").limit(max_rows + 1).collect()
    if len(rows) > max_rows:
        raise SchemaTooLarge(f"more than {max_rows} rows: keep it as a table")
    kinds: dict[str, set[str]] = defaultdict(set)
    optional: dict[str, bool] = {}
    children: dict[str, set[str]] = defaultdict(set)
    for r in rows:
        kinds[r["path"]].add(r["kind"])
        optional[r["path"]] = r["optional"]
    for path in kinds:
        steps = split_path(path)
        if steps:
            last = steps[-1] if steps[-1][0] == "[" else step(steps[-1][2:])
            children[path[: len(path) - len(last)]].add(path)
    made: dict[str, Type] = {}
    for path in sorted(kinds, key=len, reverse=True):
        parts: dict[str, Type] = {}
        for kind in kinds[path]:
            if kind == REC:
                fields = {split_path(c)[-1][2:]: Field(made[c], optional[c]) for c in children[path] if not c.endswith("[*]") or split_path(c)[-1].startswith("k:")}
                parts[kind] = Rec(fields)
            elif kind == ARR:
                parts[kind] = Rep(made.get(path + "[*]", NOTHING))
            else:
                parts[kind] = Atom(kind)
        made[path] = alt(parts)
    return made.get("$", NOTHING)


def tree_rows(t: Type) -> list[tuple[str, str, bool]]:
    """(path, kind, optional) of a type whose arrays count as repeated."""
    from shapefuse.types.algebra import starred

    out, stack = [], [("$", starred(t), False)]
    while stack:
        path, x, may = stack.pop()
        for kind, part in addends(x).items():
            out.append((path, kind, may))
            if isinstance(part, Rec):
                stack += [(path + step(k), f.type, f.optional) for k, f in part.fields.items()]
            elif isinstance(part, Rep) and part.body != NOTHING:
                stack.append((path + "[*]", part.body, False))
    return out
