"""DuckDB text for the twins of the queries: node tables, censuses and schemas of the collections."""

from __future__ import annotations

from shapefuse.workloads.collections import sql_of

KIND = "CASE j.type WHEN 'OBJECT' THEN 'Rec' WHEN 'ARRAY' THEN 'Arr' WHEN 'NULL' THEN 'Null' WHEN 'BOOLEAN' THEN 'Bool' WHEN 'VARCHAR' THEN 'Str' ELSE 'Num' END"
STAR = r"regexp_replace(j.fullkey, '\[[0-9]+\]', '[*]', 'g')"
LAST = r"(\.[A-Za-z0-9_]+|\[\*\])$"


def nodes(source: str, keep: str = "c.doc_id") -> str:
    """A node table of (doc_id, json) rows given as SQL text."""
    return f"""(SELECT {keep}, j.fullkey AS pos_path, {STAR} AS path, CASE WHEN j.fullkey = '$' THEN NULL ELSE regexp_replace({STAR}, '{LAST}', '') END AS parent,
      length({STAR}) - length(replace({STAR}, '.', '')) AS depth, {KIND} AS kind FROM ({source}) c, json_tree(c.json) j)"""


def of(name: str) -> str:
    return nodes(sql_of(name))


def schema_from(node_table: str) -> str:
    """path, parent, kind, depth, is_field, occurrences, parent_records, optional, first_doc."""
    return f"""(WITH s AS (SELECT path, parent, kind, depth, count(*) AS occurrences, min(doc_id) AS first_doc FROM {node_table} n GROUP BY path, parent, kind, depth),
      a AS (SELECT path, CAST(sum(occurrences) AS BIGINT) AS every FROM s GROUP BY path), r AS (SELECT path, occurrences AS records FROM s WHERE kind = 'Rec')
      SELECT s.*, s.path <> '$' AND s.path NOT LIKE '%[*]' AS is_field, r.records AS parent_records, a.every,
        s.path <> '$' AND s.path NOT LIKE '%[*]' AND coalesce(a.every < r.records, false) AS optional
      FROM s JOIN a ON s.path = a.path LEFT JOIN r ON s.parent = r.path)"""


def schema(name: str) -> str:
    return schema_from(of(name))


def signatures(name: str) -> str:
    return f"""(SELECT doc_id, count(*) AS n_nodes, md5(string_agg(pos_path || ':' || kind, ',' ORDER BY pos_path || ':' || kind)) AS signature FROM {of(name)} n GROUP BY doc_id)"""


def fused(name: str) -> str:
    return f"(SELECT CAST(sum(2 * k - 1) AS BIGINT) AS fused_size FROM (SELECT path, count(DISTINCT kind) AS k FROM {of(name)} n GROUP BY path) p)"


def types(name: str) -> str:
    return f"(SELECT signature, min(n_nodes) AS n_nodes, count(*) AS n, min(doc_id) AS first_doc FROM {signatures(name)} s GROUP BY signature)"
