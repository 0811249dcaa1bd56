"""Nodes of JSON values and their counts, in three physical forms that must agree.

A path is text: ``$``, then ``.key`` for a field and ``[*]`` for an array element (``[i]`` in positional paths). Keys
other than plain words are quoted, so a path has one reading.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from shapefuse.fusion.trie import CountingTrie
from shapefuse.infer.value import LONE_SURROGATE, BadValue, infer_value, load_json
from shapefuse.ship import mapped, scratch
from shapefuse.types.semantics import kind_of
from shapefuse.types.text import render

PLAIN_KEY = re.compile(r"[A-Za-z0-9_]+\Z")
NODES = "doc_id long, pos_path string, path string, parent string, depth int, kind string"
COUNTS = "path string, parent string, is_field boolean, depth int, kind string, n long, first_doc long"
TYPED = "doc_id long, type_text string, n_nodes long, signature string, depth int, bad string"
#: Nodes a counting trie holds before it hands out its counts and starts anew.
TRIE_NODES = 200_000
#: Array levels and record levels that the unrolled form follows in a stream where nothing is said.
LEVELS = 16


def step(key: str) -> str:
    return "." + (key if PLAIN_KEY.match(key) else '"' + key.replace("\\", "\\\\").replace('"', '\\"') + '"')


def split_path(path: str) -> list[str]:
    """Typed steps: ``k:<key>`` and ``[*]`` or ``[i]``."""
    out = []
    for m in re.finditer(r'\.(?:"((?:[^"\\]|\\.)*)"|([A-Za-z0-9_]+))|(\[[^\]]*\])', path):
        out.append(m[3] if m[3] else "k:" + (m[2] if m[2] is not None else re.sub(r"\\(.)", r"\1", m[1])))
    return out


def nodes_of(value: object) -> Iterator[tuple[str, str, str | None, int, str]]:
    """(positional path, path, parent path, record depth, kind) of every node, parents first."""
    stack = [("$", "$", None, 0, value)]
    while stack:
        pos, path, parent, depth, v = stack.pop()
        kind = kind_of(v)
        yield pos, path, parent, depth, kind
        if kind == "Rec":
            stack += [(pos + step(k), path + step(k), path, depth + 1, x) for k, x in v.items()]
        elif kind == "Arr":
            stack += [(f"{pos}[{i}]", path + "[*]", path, depth, x) for i, x in enumerate(v)]


def _values(batch: pa.RecordBatch) -> Iterator[tuple[int, object, str | None]]:
    for doc, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
        try:
            yield doc, load_json(text), None
        except BadValue as e:
            yield doc, None, e.reason


def _explode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows = []
        for doc, value, bad in _values(batch):
            if bad is None:
                rows += [(doc, *n) for n in nodes_of(value)]
            if len(rows) > 20_000:
                yield _made(rows, ("doc_id", "pos_path", "path", "parent", "depth", "kind"))
                rows = []
        if rows:
            yield _made(rows, ("doc_id", "pos_path", "path", "parent", "depth", "kind"))


_KINDS = {"doc_id": pa.int64(), "depth": pa.int32(), "n": pa.int64(), "first_doc": pa.int64(), "n_nodes": pa.int64(), "is_field": pa.bool_()}


def _made(rows: list[tuple], names: tuple[str, ...]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, _KINDS.get(n, pa.string())) for n, c in zip(names, zip(*rows))], names=list(names))


def explode_paths(df: DataFrame) -> DataFrame:
    """The node table of (doc_id, json) rows. Ill-formed texts give no nodes."""
    return mapped(df.select("doc_id", "json"), _explode, NODES)


def _count(trie_nodes: int, sole: bool):
    names = ("path", "parent", "is_field", "depth", "kind", "n", "first_doc", *(("sole",) if sole else ()))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        trie = CountingTrie(sole)

        def out() -> Iterator[pa.RecordBatch]:
            rows = list(trie.rows())
            for k in range(0, len(rows), 50_000):
                yield _made(rows[k : k + 50_000], names)

        for batch in batches:
            for doc, value, bad in _values(batch):
                if bad is None:
                    trie.add(value, doc)
                    if trie.size > trie_nodes:
                        yield from out()
                        trie = CountingTrie(sole)
        yield from out()

    return count


def scan(df: DataFrame, trie_nodes: int | None = None, sole: bool = False) -> DataFrame:
    """Partial counts (COUNTS): one pass, a counting trie per task. Counts add up, so a full trie is simply handed out;
    ``trie_nodes`` says when, at about 500 bytes a node. ``sole`` adds the type of arrays that are alone at their path."""
    return mapped(df.select("doc_id", "json"), _count(trie_nodes or TRIE_NODES, sole), COUNTS + (", sole string" if sole else ""))


def _type(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows = []
        for doc, value, bad in _values(batch):
            if bad is not None:
                rows.append((doc, None, None, None, None, bad))
                continue
            nodes = sorted(f"{pos}:{kind}" for pos, _, _, _, kind in nodes_of(value))
            deep = max(d + (k == "Rec") for _, _, _, d, k in nodes_of(value))
            rows.append((doc, render(infer_value(value)), len(nodes), hashlib.md5(",".join(nodes).encode()).hexdigest(), deep, None))
        if rows:
            yield _made(rows, ("doc_id", "type_text", "n_nodes", "signature", "depth", "bad"))


def infer_types(df: DataFrame) -> DataFrame:
    """One row per value, without a shuffle: its type as text, nodes, signature (equal exactly for equal types), depth
    of nested records, or why it is ill-formed (malformed, duplicate_key, empty)."""
    return mapped(df.select("doc_id", "json"), _type, TYPED)


def shape_of(value: object) -> tuple[str, int]:
    """Text that is equal exactly for values of equal type, and how many nodes the type has: one walk, nothing rendered."""
    count = 0

    def shape(v: object) -> str:
        nonlocal count
        count += 1
        if isinstance(v, dict):
            return "{" + ",".join([f"{k!r}:{shape(v[k])}" for k in sorted(v)]) + "}"
        if isinstance(v, list):
            return "[" + ",".join(map(shape, v)) + "]"
        return _LEAF.get(type(v), "n")

    return shape(value), count


_LEAF = {str: "s", bool: "b", type(None): "0"}
#: Distinct types that a task holds before it hands out its counts.
TYPES_HELD = 100_000
PROFILE = "part string, tag string, key string, kind string, n_nodes long, n long, first long"


def profile(df: DataFrame, order: str = "doc_id", part: str | None = None) -> DataFrame:
    """What types and what paths there are, from one scan that parses each value once.

    Rows with tag ``type``: key (equal for equal types), n_nodes, n values; rows with tag ``path``: key (a path), kind, n.
    ``first`` is the least value of the order column among those counted; counts are per ``part`` if one is named.
    """
    own = F.col(part).cast("string") if part else F.lit(None).cast("string")
    rows = df.select(own.alias("part"), F.col(order).cast("long").alias("first"), "json")
    return mapped(rows, _profile, PROFILE).groupBy("part", "tag", "key", "kind").agg(F.max("n_nodes").alias("n_nodes"), F.sum("n").alias("n"), F.min("first").alias("first"))


def _profile(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    names, kinds = ("part", "tag", "key", "kind", "n_nodes", "n", "first"), [pa.string()] * 4 + [pa.int64()] * 3
    types: dict[tuple, list] = {}
    tries: dict[str | None, CountingTrie] = {}

    def out() -> Iterator[pa.RecordBatch]:
        rows = [(part, "type", hashlib.md5(shape.encode()).hexdigest(), None, nodes, n, first) for (part, shape), (nodes, n, first) in types.items()]
        rows += [(part, "path", path, kind, None, n, first) for part, trie in tries.items() for path, _, _, _, kind, n, first in trie.rows()]
        types.clear()
        tries.clear()
        for k in range(0, len(rows), 50_000):
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows[k : k + 50_000]), kinds)], names=list(names))

    size = 0
    for batch in batches:
        for part, first, text in zip(*(c.to_pylist() for c in batch.columns)):
            try:
                value = load_json(text)
            except BadValue:
                continue
            shape, nodes = shape_of(value)
            held = types.get((part, shape))
            if held is None:
                types[part, shape] = [nodes, 1, first]
                size += len(shape) // 100 + 1
            else:
                held[1] += 1
                held[2] = first if held[2] is None else held[2] if first is None else min(first, held[2])
            trie = tries.get(part)
            if trie is None:
                trie = tries[part] = CountingTrie()
            trie.add(value, first)
        if size > TYPES_HELD or sum(t.size for t in tries.values()) > TRIE_NODES:
            yield from out()
            size = 0
    yield from out()


def kind_sql(v: str) -> str:
    """The kind of a VARIANT in Spark SQL."""
    s = f"schema_of_variant({v})"
    return f"CASE WHEN {s} LIKE 'OBJECT%' THEN 'Rec' WHEN {s} LIKE 'ARRAY%' THEN 'Arr' WHEN {s} = 'VOID' THEN 'Null' WHEN {s} = 'BOOLEAN' THEN 'Bool' WHEN {s} = 'STRING' THEN 'Str' ELSE 'Num' END"


_STEP = r"""CASE WHEN e.key IS NULL THEN '[*]' WHEN e.key RLIKE '^[A-Za-z0-9_]+\\z' THEN concat('.', e.key) ELSE concat('."', replace(replace(e.key, '\\', '\\\\'), '"', '\\"'), '"') END"""


def _parsed(json: "F.Column", before: str, behind: str) -> "F.Column":
    return F.try_parse_json(F.concat(F.lit(before), json, F.lit(behind))).isNotNull()


def well_begun(json: str = "json") -> "F.Column":
    """Whether a text is well-formed up to where an array around it ends, so that all its tokens are unless it ends early."""
    text = F.col(json)
    return _parsed(text, "[", "]") & ~(text.contains("\\u") & text.rlike(LONE_SURROGATE))


def well_formed(json: str = "json") -> "F.Column":
    """What the scan takes for a value, in Spark's functions. VARIANT parsing stops after the first value; text behind it
    breaks at least one of two ways to wrap the whole, as an element and as a field."""
    return well_begun(json) & _parsed(F.col(json), '{"v":', "}")


#: Tokens of a well-formed text without escaped quotes: keys, strings, numbers, booleans. Its groups hold what stays.
TOKEN = r'("[^"]*+"\s*+:)|(")[^"]*+(")|-?[0-9][-+.0-9eE]*+|(?:tru|fals)(e)'


def plain_shape(json: str = "json") -> "F.Column":
    """A well-begun text with its strings empty, its numbers 0 and its booleans true: the same keys, kinds and lengths, so
    the same nodes, and well-formed exactly if the text is. Control characters, which a string in it can't hold, stand for
    escapes and mark tokens."""
    text = F.replace(F.replace(F.col(json), F.lit("\\\\"), F.lit("\x02b")), F.lit('\\"'), F.lit("\x02q"))
    text = F.regexp_replace(text, TOKEN, "$1$2$3$4\x03")
    for old, new in ((":\x03", ":"), ('""\x03', '""'), ("e\x03", "true"), ("\x03", "0"), ("\x02q", '\\"'), ("\x02b", "\\\\")):
        text = F.replace(text, F.lit(old), F.lit(new))
    return text


def recursive(df: DataFrame) -> DataFrame:
    """Counts by a recursive query over VARIANT: JVM only, a job per level, no stream.

    A recursion writes all its rows and runs its first step twice. So values of one shape go through it once, with their
    number and least id, and shapes are written before; that is exact, and helps as far as shapes repeat. Rows of leaves
    don't carry their VARIANT, which holds all keys of the value.
    Spark stops a recursion at spark.sql.cteRecursionRowLimit rows (a million if not set) with an error, unless the query
    asks for all rows, as LIMIT ALL does here, and at a hundred levels unless it names more; so nothing has to be set.
    """
    path = scratch(df.sparkSession, "shapes")
    shapes = df.where(well_begun()).groupBy(plain_shape().alias("json")).agg(F.count(F.lit(1)).alias("n"), F.min("doc_id").alias("first_doc"))
    shapes.write.parquet(path)
    return df.sparkSession.sql(
        f"""WITH RECURSIVE t(n, first_doc, path, parent, is_field, depth, kind, v) MAX RECURSION LEVEL 1001 AS (
          SELECT n, first_doc, '$', CAST(NULL AS STRING), false, 0, {kind_sql("v")}, v FROM (SELECT n, first_doc, parse_json(json) AS v FROM {{shapes}}) s
          UNION ALL
          SELECT n, first_doc, path, parent, is_field, depth, kind, CASE WHEN kind IN ('Rec', 'Arr') THEN v END FROM (
            SELECT t.n, t.first_doc, concat(t.path, {_STEP}) AS path, t.path AS parent, e.key IS NOT NULL AS is_field, t.depth + CASE WHEN e.key IS NULL THEN 0 ELSE 1 END AS depth, {kind_sql("e.value")} AS kind, e.value AS v FROM t, LATERAL variant_explode(t.v) e) s)
        SELECT path, parent, is_field, depth, kind, sum(n) AS n, min(first_doc) AS first_doc FROM (SELECT * FROM t LIMIT ALL) n GROUP BY ALL""",
        shapes=df.sparkSession.read.parquet(path).where(well_formed()),
    )


def levels(df: DataFrame, depth: int | None = None) -> DataFrame:
    """Partial counts by one lateral explode per level, unioned: JVM only, fit for streams.

    Values may nest ``depth`` levels at most; deeper nodes fail the query when it runs, so no path is dropped in
    silence. Without a depth a batch is written level by level until one is empty, and a stream gets LEVELS.
    """
    if depth is None:
        depth = LEVELS if df.isStreaming else None
    at = df.where(well_formed()).selectExpr("doc_id", "'$' AS path", "CAST(NULL AS STRING) AS parent", "false AS is_field", "0 AS depth", "try_parse_json(json) AS v")
    every, k, home = None, -1, None if depth is not None else scratch(df.sparkSession, "levels")
    while True:
        k += 1
        if home:
            # each level is written once and read for its counts and for the level below, so no value is parsed again
            at.write.parquet(f"{home}-{k}")
            at = df.sparkSession.read.parquet(f"{home}-{k}")
            if at.isEmpty():
                break
        here = at.selectExpr("path", "parent", "is_field", "depth", f"{kind_sql('v')} AS kind", "doc_id")
        every = here if every is None else every.unionAll(here)
        if k == depth:
            deeper = at.where("schema_of_variant(v) LIKE 'OBJECT<_%' OR schema_of_variant(v) LIKE 'ARRAY<_%'")
            deeper = deeper.where(f"NOT (schema_of_variant(v) IN ('OBJECT<>', 'ARRAY<VOID>') AND to_json(v) IN ('{{}}', '[]'))")
            deeper = deeper.selectExpr("path", "parent", "is_field", "depth", f"CAST(raise_error(concat('more than {depth} levels of nesting at ', path)) AS STRING) AS kind", "doc_id")
            every = every.unionAll(deeper)
            break
        at = at.alias("t").lateralJoin(df.sparkSession.tvf.variant_explode(F.col("t.v").outer()).alias("e")).selectExpr("t.doc_id AS doc_id", f"concat(t.path, {_STEP}) AS path", "t.path AS parent", "e.key IS NOT NULL AS is_field", "t.depth + CASE WHEN e.key IS NULL THEN 0 ELSE 1 END AS depth", "e.value AS v")
    if every is None:
        every = at.selectExpr("path", "parent", "is_field", "depth", "CAST(NULL AS STRING) AS kind", "doc_id")
    return every.groupBy("path", "parent", "is_field", "depth", "kind").agg(F.count(F.lit(1)).alias("n"), F.min("doc_id").alias("first_doc"))
