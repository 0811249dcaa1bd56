"""Test collections of JSON values, built from the given tables: one SELECT each that Spark and DuckDB both run.

A dialect supplies the few functions whose names differ. Every collection has doc_id BIGINT and json STRING.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@dataclass(frozen=True)
class Dialect:
    name: str

    def listed(self, value: str, order: str) -> str:
        """The values of a group with commas between them, in an order."""
        return f"listagg({value}, ',') WITHIN GROUP (ORDER BY {order})" if self.name == "spark" else f"string_agg({value}, ',' ORDER BY {order})"

    def joined(self, array: str) -> str:
        return f"array_join(transform({array}, x -> cast(x AS STRING)), ',')" if self.name == "spark" else f"array_to_string({array}, ',')"

    def div(self, a: str, b: str) -> str:
        return f"({a} div {b})" if self.name == "spark" else f"({a} // {b})"

    def group1(self, text: str, pattern: str) -> str:
        return f"regexp_extract({text}, '{pattern}', 1)"

    def row_json(self, alias: str) -> str:
        return "to_json(struct(*), map('timestampFormat', 'yyyy-MM-dd HH:mm:ss'))" if self.name == "spark" else f"cast(to_json({alias}) AS VARCHAR)"


SPARK, DUCK = Dialect("spark"), Dialect("duckdb")


def _s(x: str) -> str:
    return f"CAST({x} AS STRING)"


def _money(x: str) -> str:
    return f"CAST(CAST({x} AS DECIMAL(18,2)) AS STRING)"


def regular(d: Dialect) -> str:
    return f"""SELECT CAST(o_orderkey AS BIGINT) AS doc_id, concat('{{"id":', {_s("o_orderkey")}, ',"state":"', o_orderstatus, '","total":', {_money("o_totalprice")},
      ',"created":"', {_s("CAST(o_orderdate AS DATE)")}, '","closed":', CASE WHEN o_orderstatus = 'F' THEN '"done"' ELSE 'null' END,
      ',"milestone":', CASE WHEN o_orderkey % 10 = 0 THEN 'null' ELSE concat('{{"title":"m","prio":"', o_orderpriority, '"', CASE WHEN o_orderkey % 7 = 0 THEN ',"due":"d"' ELSE '' END, '}}') END,
      ',"user":{{"id":', {_s("c_custkey")}, ',"login":"', c_name, '","balance":', {_money("c_acctbal")}, ',"segment":"', c_mktsegment, '"',
      CASE WHEN c_acctbal < 0 THEN ',"flagged":true' ELSE '' END, ',"place":{{"nation":"', n_name, '","region":{{"id":', {_s("r_regionkey")}, ',"name":"', r_name, '"',
      CASE WHEN r_regionkey = 0 THEN ',"note":null' ELSE '' END, '}}}}}}}}') AS json
    FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"""


def feed(d: Dialect) -> str:
    tag = lambda k, pos: f'{{"text":"t{k}"{pos}}}'
    tags = [tag(0, ',"pos":[1,2]'), tag(1, ""), tag(2, ',"pos":[]')]
    cases = " ".join(f"WHEN {n} THEN '{','.join(tags[:n])}'" for n in range(4))
    return f"""SELECT CAST(event_id AS BIGINT) AS doc_id, CASE WHEN event_id % 97 = 0 THEN
      concat('{{"delete":{{"status":{{"id":', {_s("event_id")}, ',"id_str":"', {_s("event_id")}, '","user_id":', {_s("user_id")}, ',"user_id_str":"', {_s("user_id")}, '"}}}}}}')
    ELSE concat('{{"id":', {_s("event_id")}, ',"ts":"', {_s("CAST(ts AS DATE)")}, '","value":', {_money("value")}, ',"user":{{"id":', {_s("user_id")}, ',"verified":', CASE WHEN user_id % 2 = 0 THEN 'true' ELSE 'false' END,
      ',"url":', CASE WHEN user_id % 3 = 0 THEN 'null' ELSE '"u"' END, '}},"entities":{{"tags":[', CASE event_id % 4 {cases} END, ']}}',
      CASE event_type WHEN 'view' THEN concat(',"geo":', CASE WHEN event_id % 2 = 0 THEN 'null' ELSE '{{"lat":1.5,"lon":2.5}}' END)
        WHEN 'click' THEN ',"target":{{"href":"h","rank":1}}' WHEN 'purchase' THEN ',"price":9.5,"items":[{{"sku":1,"qty":2}}]'
        WHEN 'signup' THEN ',"ref":"r"' ELSE ',"code":500,"trace":["a","b"]' END, '}}') END AS json FROM events"""


def keyed_claims(d: Dialect) -> str:
    return f"""SELECT CAST(l_orderkey AS BIGINT) AS doc_id, concat('{{"id":"Q', {_s("l_orderkey")}, '","type":"item","labels":{{"', CASE l_orderkey % 4 WHEN 0 THEN 'de' WHEN 1 THEN 'en' WHEN 2 THEN 'es' ELSE 'fr' END,
      '":{{"value":"v"}}}},"claims":{{', {d.listed("claim", "l_partkey")}, '}}}}') AS json FROM (
      SELECT l_orderkey, l_partkey, concat('"P', {_s("l_partkey")}, '":[', repeat(concat(element, ','), CAST(n - 1 AS INT)), element, ']') AS claim FROM (
        SELECT l_orderkey, l_partkey, count(*) AS n, concat('{{"mainsnak":{{"datavalue":{{"value":{{"amount":1,"unit":"u"}},"type":"quantity"}},"snaktype":"value"}},"rank":"normal"',
          CASE WHEN min(l_returnflag) = 'R' THEN ',"qualifiers":{{"flag":"R"}}' ELSE '' END, '}}') AS element FROM lineitem GROUP BY l_orderkey, l_partkey) g) h GROUP BY l_orderkey"""


def _copies(element: str, n: str) -> str:
    return f"CASE WHEN {n} = 0 THEN '' ELSE concat(repeat(concat({element}, ','), CAST({n} - 1 AS INT)), {element}) END"


def articles(d: Dialect, text: str = "'a lead'") -> str:
    keyword = """concat('{"name":"subject","value":"v","rank":', CASE WHEN d.doc_id % 2 = 0 THEN '"1"' ELSE '1' END, '}')"""
    media = """'{"url":"u","width":10,"legacy":{"thumb":{"size":{"px":{"pt":{"w":1,"h":2}}}}}}'"""
    return f"""SELECT CAST(d.doc_id AS BIGINT) AS doc_id, concat('{{"id":"a', {_s("d.doc_id")}, '","type":"article","section":{{"name":"', source, '","desk":', CASE WHEN d.doc_id % 5 = 0 THEN 'null' ELSE '"d"' END,
      '}},"headline":{{"main":"m"', CASE d.doc_id % 3 WHEN 0 THEN ',"kicker":"k","content_kicker":"c"' WHEN 1 THEN ',"print_headline":"p"' ELSE '' END,
      '}},"word_count":', CASE WHEN d.doc_id % 4 = 0 THEN '"12"' ELSE '12' END, ',"byline":', CASE d.doc_id % 6 WHEN 0 THEN 'null' WHEN 1 THEN '[]' ELSE
        concat('{{"original":"o","person":[{{"rank":1,"name":{{"first":"f"', CASE WHEN d.doc_id % 2 = 0 THEN ',"last":"l"' ELSE '' END, '}}}}]}}') END,
      ',"lead":"', {text}, '","keywords":[', {_copies(keyword, "(n_chars % 23)")}, '],"multimedia":[', {_copies(media, "(n_chars % 5)")}, '],"quality":',
      CASE WHEN l.doc_id IS NULL THEN 'null' ELSE concat('{{"score":', {_s("quality")}, ',"toxic":', CASE WHEN toxic = 1 THEN 'true' ELSE 'false' END, '}}') END, '}}') AS json
    FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id"""


def mixed(d: Dialect) -> str:
    element = """CASE l_linenumber % 3 WHEN 0 THEN CAST(CAST(l_quantity AS INT) AS STRING) WHEN 1 THEN concat('"', l_returnflag, '"') ELSE concat('{"l":"', l_linestatus, '"}') END"""
    return f"""SELECT CAST(o_orderkey AS BIGINT) AS doc_id, concat('[', coalesce(body, ''), CASE WHEN o_orderkey % 50 = 0 THEN concat(CASE WHEN body IS NULL THEN '' ELSE ',' END, '[1,[true]]') ELSE '' END, ']') AS json
    FROM orders LEFT JOIN (SELECT l_orderkey, {d.listed("element", "l_linenumber, l_partkey, l_suppkey, l_extendedprice")} AS body FROM (SELECT *, {element} AS element FROM lineitem) e GROUP BY l_orderkey) g ON o_orderkey = l_orderkey"""


def props(d: Dialect) -> str:
    return "SELECT CAST(event_id AS BIGINT) AS doc_id, props AS json FROM events"


def chats(d: Dialect) -> str:
    turn = """concat('{"role":"', role, '","n":', CAST(turn AS STRING), CASE WHEN role = 'system' THEN ',"pinned":true' ELSE '' END, '}')"""
    return f"""SELECT CAST(conv_id AS BIGINT) AS doc_id, concat('{{"conv_id":', {_s("conv_id")}, ',"turns":[', {d.listed("element", "turn, role")}, ']}}') AS json
    FROM (SELECT *, {turn} AS element FROM conversations) e GROUP BY conv_id"""


def vectors(d: Dialect) -> str:
    return f"""SELECT CAST(vec_id AS BIGINT) AS doc_id, concat('{{"id":', {_s("vec_id")}, ',"label":', {_s("label")}, ',"embedding":[', {d.joined("embedding")}, ']}}') AS json FROM embeddings"""


def table_rows(d: Dialect) -> str:
    return " UNION ALL ".join(f"""SELECT CAST(0 AS BIGINT) AS doc_id, concat('{{"table":"{t}","row":', {d.row_json(t)}, '}}') AS json FROM {t}""" for t in TABLES)


def urls(d: Dialect) -> str:
    keys = ["page", "ref", "utm_source"]
    value = {k: d.group1("url", f"[?&]{k}=([^&#]*)") for k in keys}
    has = {k: f"(url LIKE '%?{k}=%' OR url LIKE '%&{k}=%')" for k in keys}
    parts = ", ".join(f"""CASE WHEN {has[k]} THEN concat('"{k}":"', {value[k]}, '",') ELSE '' END""" for k in keys)
    inner = f"concat({parts})"
    return f"""SELECT CAST(page_id AS BIGINT) AS doc_id, concat('{{"id":', {_s("page_id")}, ',"query":{{', CASE WHEN {inner} = '' THEN '' ELSE substring({inner}, 1, CAST(length({inner}) - 1 AS INT)) END, '}}',
      CASE WHEN url LIKE '%#%' THEN concat(',"fragment":"', {d.group1("url", "#(.*)$")}, '"') ELSE '' END, '}}') AS json FROM pages"""


def dirty(d: Dialect) -> str:
    return f"""SELECT doc_id, CASE WHEN doc_id % 101 = 0 THEN substring(json, 1, CAST(length(json) - 1 AS INT)) WHEN doc_id % 103 = 0 THEN concat('{{"id":1,"id":2,', substring(json, 2))
      WHEN doc_id % 107 = 0 THEN '' WHEN doc_id % 113 = 0 THEN concat(json, ' x') WHEN doc_id % 127 = 0 THEN concat('{{"', chr(92), 'ud800":1}}') WHEN doc_id % 109 = 0 THEN CASE doc_id % 4 WHEN 0 THEN 'null' WHEN 1 THEN 'true' WHEN 2 THEN '5' ELSE '"s"' END ELSE json END AS json FROM ({feed(d)}) c"""


#: Why rows of C11 are ill-formed, in SQL over doc_id; null for the rest.
DIRTY_REASON = "CASE WHEN doc_id % 101 = 0 THEN 'malformed' WHEN doc_id % 103 = 0 THEN 'duplicate_key' WHEN doc_id % 107 = 0 THEN 'empty' WHEN doc_id % 113 = 0 OR doc_id % 127 = 0 THEN 'malformed' END"

COLLECTIONS = {"C1": regular, "C2": feed, "C3": keyed_claims, "C4": articles, "C5": mixed, "C6": props, "C7": chats, "C8": vectors, "C9": table_rows, "C10": urls, "C11": dirty}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def run_sql(spark: SparkSession, sf_dir: str, query: str) -> DataFrame:
    """A query over the given tables. They are views of a session of their own, so none of the caller's are touched."""
    import re

    session = spark.newSession()
    for key in ("spark.sql.shuffle.partitions", "spark.sql.session.timeZone"):
        session.conf.set(key, spark.conf.get(key))
    for t in TABLES:
        if re.search(rf"\b{t}\b", query):
            table(session, sf_dir, t).createOrReplaceTempView(t)
    return session.sql(query)


def collection(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """(doc_id, json) of a collection C1 to C11."""
    return run_sql(spark, sf_dir, COLLECTIONS[name](SPARK))


def sql_of(name: str) -> str:
    """The same collection for DuckDB."""
    return COLLECTIONS[name](DUCK)


def long_articles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """C4 with whole document texts as leads, for measuring speed."""
    escaped = r"""replace(replace(replace(replace(text, '\\', '\\\\'), '"', '\\"'), '\n', '\\n'), '\t', '\\t')"""
    return run_sql(spark, sf_dir, articles(SPARK, escaped)).where(F.col("json").isNotNull())
