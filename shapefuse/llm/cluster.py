"""Cutting lineage in the shared folder, and joins that survive one very large group."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from shapefuse.ship import delete_at_end, mapped, shared_folder

#: No key with fewer rows than this is treated as a hot one.
HEAVY_ROWS = 1000
#: At most so many keys can be hot, whatever the data: a hot key has at least 1/HEAVY_KEYS of the grouped rows.
HEAVY_KEYS = 1000


def shared_dir(spark: SparkSession) -> str:
    """The checkpoint folder that all executors share. A temporary one is made only in local mode, where none is named."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(shared_folder(spark))
        delete_at_end(spark, sc.getCheckpointDir())
    return spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    """Write df to the shared folder and go on from there, so that a lost executor costs no earlier stage."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def fresh(df: DataFrame, *names: str) -> list[str]:
    """Names like these that no column of df has, whatever its columns are called."""
    taken, out = {c.lower() for c in df.columns}, []
    for n in names:
        while n.lower() in taken:
            n += "_"
        taken.add(n.lower())
        out.append(n)
    return out


def col(name: str) -> "F.Column":
    """The column of exactly this name, dots and all."""
    return F.col("`" + name.replace("`", "``") + "`")


def own_hash(df: DataFrame, seed: int = 0) -> "F.Column":
    """A hash of all of a row's columns that can be hashed: a task that runs again deals its rows out alike."""
    return F.xxhash64(*[col(c) for c, kind in df.dtypes if "map<" not in kind and "variant" not in kind], F.lit(seed))


def hot_keys(rows: DataFrame, key: str) -> DataFrame | None:
    """(k, parts) of the keys that hold so many rows that one task shouldn't have them all: the HEAVY_KEYS largest at most,
    which is all that ever comes to the driver. None where there are none."""
    counts = rows.where(col(key).isNotNull()).groupBy(col(key).alias("k")).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= HEAVY_ROWS)
    found = counts.orderBy(F.desc("n"), "k").limit(HEAVY_KEYS).collect()
    if not found:
        return None
    return rows.sparkSession.createDataFrame([(r["k"], -(-r["n"] // HEAVY_ROWS)) for r in found], T.StructType([T.StructField("k", counts.schema["k"].dataType), T.StructField("parts", T.IntegerType())]))


def salted_join(rows: DataFrame, table: DataFrame, key: str, how: str = "inner", hot: DataFrame | None = None) -> DataFrame:
    """rows joined with a table on one column that both have; no task gets all rows of a hot key.

    Rows of a hot key (those of ``hot_keys``, unless given) are dealt to parts of about HEAVY_ROWS by their own hash, and
    the table's rows of that key are copied to every part. Null keys match nothing.
    """
    hot = hot_keys(rows, key) if hot is None else hot
    if hot is None:
        return rows.join(table.hint("merge"), key, how)
    k, parts, salt = fresh(rows, "k", "parts", "salt")
    listed = F.broadcast(hot.select(F.col("k").alias(k), F.col("parts").alias(parts)))
    left = rows.join(listed, col(key) == F.col(k), "left").withColumn(salt, F.coalesce(F.pmod(own_hash(rows, 11), F.col(parts)), F.lit(0)).cast("int")).drop(k, parts)
    k, parts = fresh(table, "k", "parts")
    listed = F.broadcast(hot.select(F.col("k").alias(k), F.col("parts").alias(parts)))
    right = table.join(listed, col(key) == F.col(k), "left").withColumn(salt, F.explode(F.sequence(F.lit(0), F.coalesce(F.col(parts), F.lit(1)) - 1))).drop(k, parts)
    return left.join(right.hint("merge"), [key, salt], how).drop(salt)


def attach_groups(rows: DataFrame, groups: DataFrame, key: str, size: str) -> DataFrame:
    """Left join of rows to groups (one row per key; ``size`` counts the rows of the key).

    Keys that hold at least 1/HEAVY_KEYS of the grouped rows are joined by broadcast: there are at most HEAVY_KEYS
    of them. Rows of these keys then get a key of their own, so no task of the remaining shuffle join holds them all.
    ``groups`` should come from ``cut``: it is read three times; its columns are few and of bounded size. Null keys
    match nothing. Columns of groups but the key must not be among those of rows.
    """
    total = groups.agg(F.sum(size)).first()[0] or 0
    least = max(HEAVY_ROWS, total // HEAVY_KEYS)
    names = [c for c in groups.columns if c != key]
    pack = F.struct(*[col(c) for c in names])
    hk, lk, hot, cold, jk = fresh(rows, "hk", "lk", "hot", "cold", "jk")
    heavy = groups.where(col(size) >= least).select(col(key).alias(hk), pack.alias(hot))
    light = groups.where(col(size) < least).select(col(key).cast("string").alias(lk), pack.alias(cold))
    spread = F.concat(F.lit("\u0001"), own_hash(rows).cast("string"))
    out = rows.join(F.broadcast(heavy), col(key) == F.col(hk), "left")
    out = out.withColumn(jk, F.when(F.col(hot).isNotNull() | col(key).isNull(), spread).otherwise(col(key).cast("string")))
    out = out.join(light, F.col(jk) == F.col(lk), "left")
    both = F.coalesce(hot, cold)
    return out.select(*[col(c) for c in rows.columns], *[both[c].alias(c) for c in names])


#: Bits of the filter that ``likely`` uses, a megabyte each 2**23.
FILTER_BITS = 1 << 24


def flag_likely(rows: DataFrame, key: str, ids: DataFrame, id_: str, flag: str) -> DataFrame:
    """rows with a boolean column: true where the key is among ids, and of other rows for few, while there are fewer ids
    than FILTER_BITS.

    The filter is a bitmap of at most FILTER_BITS bits, so its broadcast is bounded; with more ids than that it
    lets more rows through, and the join that must follow still decides.
    """
    bit = lambda c: F.pmod(F.xxhash64(c), F.lit(FILTER_BITS))
    p, b, m = fresh(rows, "p", "b", "m")
    marks = ids.select(bit(col(id_)).alias("q")).groupBy(F.bitmap_bucket_number("q").alias(b)).agg(F.bitmap_construct_agg(F.bitmap_bit_position("q")).alias(m))
    out = rows.withColumn(p, F.when(col(key).isNotNull(), bit(col(key)))).join(F.broadcast(marks), F.bitmap_bucket_number(p) == F.col(b), "left")
    at = F.bitmap_bit_position(p)
    byte = F.conv(F.hex(F.substring(F.col(m), F.floor(at / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
    held = F.coalesce(F.getbit(byte, F.pmod(at, F.lit(8)).cast("int")) == 1, F.lit(False))
    return out.select(*[col(c) for c in rows.columns], held.alias(flag))


def likely(rows: DataFrame, key: str, ids: DataFrame, id_: str) -> DataFrame:
    """Rows whose key may be among ids: all that are, and few others (see flag_likely)."""
    (flag,) = fresh(rows, "flag")
    return flag_likely(rows, key, ids, id_, flag).where(F.col(flag)).drop(flag)


#: Edges that one task joins into components; more go through the shuffles of ``contract``.
LOCAL_EDGES = 1_000_000


def components(edges: DataFrame, a: str = "a", b: str = "b", local_edges: int = LOCAL_EDGES) -> DataFrame:
    """(node, comp) for all nodes of undirected edges; comp is the smallest node that can be reached."""
    left = cut(edges.select(F.col(a).alias("x"), F.col(b).alias("y")).where("x != y").distinct())
    if left.count() <= local_edges:
        return cut(mapped(left.coalesce(1), _union_find, "node long, comp long"))
    return contract(left)


def _union_find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    root: dict[int, int] = {}

    def find(x: int) -> int:
        while (up := root.setdefault(x, x)) != x:
            root[x] = x = root.setdefault(up, up)
        return x

    for batch in batches:
        for x, y in zip(*(c.to_pylist() for c in batch.columns)):
            x, y = find(x), find(y)
            root[max(x, y)] = min(x, y)
    yield pa.RecordBatch.from_arrays([pa.array(list(root), pa.int64()), pa.array([find(x) for x in root], pa.int64())], names=["node", "comp"])


def contract(left: DataFrame) -> DataFrame:
    """Components of any number of (x, y) edges.

    Each round hooks every component to its smallest neighbour, follows those pointers, renames the edges and drops
    those inside a component. Only minima are aggregated, so a node with very many edges is no burden to a task.
    """
    found = None
    while not left.isEmpty():
        both = left.unionByName(left.select(F.col("y").alias("x"), F.col("x").alias("y")))
        up = cut(both.groupBy("x").agg(F.least("x", F.min("y")).alias("p")))
        for _ in range(3):
            up = up.join(up.select(F.col("x").alias("p"), F.col("p").alias("q")).hint("merge"), "p").select("x", F.col("q").alias("p"))
        up = cut(up)
        if found is None:
            found = up.select(F.col("x").alias("node"), F.col("p").alias("comp"))
        else:
            found = found.join(up.hint("merge"), found["comp"] == up["x"], "left").select("node", F.coalesce("p", "comp").alias("comp"))
        found = cut(found)
        ends = left.join(up.select("x", F.col("p").alias("px")).hint("merge"), "x").join(up.select(F.col("x").alias("y"), F.col("p").alias("py")).hint("merge"), "y")
        left = cut(ends.where("px != py").select(F.least("px", "py").alias("x"), F.greatest("px", "py").alias("y")).distinct())
    if found is None:
        return left.select(F.col("x").alias("node"), F.col("y").alias("comp"))
    return found
