"""Contiguous shards of near-equal bytes from a global prefix sum. DataFrame functions only."""

from __future__ import annotations

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from shapefuse.llm.cluster import col

#: Ranges that a shuffle partition gets on average, and ranges of the order at least and at most.
RANGES_PER_PARTITION, LEAST_RANGES, MOST_RANGES = 4, 64, 1 << 16
#: Parts of a range whose order value very many rows share, by the leading bits of the texts' CRC.
PART_BITS = 6


def _ranges(df: DataFrame) -> tuple["F.Column", "F.Column"]:
    """The range of a row, which is how many of the cut points, quantiles of ``o``, lie below its value, and its part.

    A value that is a quantile twice has more rows than a range should: these rows, and those without a value, are
    dealt to parts by their CRC, which is what they are sorted by next.
    """
    spark = df.sparkSession
    n = min(MOST_RANGES, max(LEAST_RANGES, RANGES_PER_PARTITION * int(spark.conf.get("spark.sql.shuffle.partitions", "200"))))
    found = df.agg(F.percentile_approx("o", [k / n for k in range(1, n)], 100 * n if n <= 4096 else 10 * n).alias("q")).first()["q"] or []
    part = F.shiftright("crc", 32 - PART_BITS).cast("int")
    points = sorted(set(found))
    if not points:
        return F.lit(0), part
    # over every 4096th point, then over every 64th of those behind it, then over the 64 behind that, not over all
    below = lambda some: F.size(F.filter(some, lambda c: c < F.col("o")))
    at = F.lit(0)
    for step in (4096, 64, 1):
        some = F.array(*[F.lit(p) for p in points[step - 1 :: step]])
        if step < len(points):
            at = (at + below(F.slice(some, F.floor(at / step).cast("int") + 1, 64)) * step).cast("int")
    often = [p for p in points if found.count(p) > 1] if len(points) < len(found) else []
    hot = F.col("o").isin(often) if often else F.lit(False)
    return F.when(F.col("o").isNull(), F.lit(-1)).otherwise(at), F.when(F.col("o").isNull() | hot, part).otherwise(0)


def number(rows: DataFrame, shards: int) -> DataFrame:
    """rows (o, size, crc and others) with ``shard`` and ``slot``, in the order of o, crc and size.

    Rows are cut into ranges of ``o`` at its quantiles; the sums of all ranges (a few times MOST_RANGES rows at most,
    whatever the input) give each range its global offset, and a window inside each range does the rest. No task sees
    more than one range at a time, and the table of sums is the only broadcast. Nulls in ``o`` come first. Rows alike
    in all three are interchangeable.
    """
    at, part = _ranges(rows)
    marked = rows.withColumn("range", at).withColumn("part", part)
    sums = marked.groupBy("range", "part").agg(F.sum("size").alias("bytes"), F.count(F.lit(1)).alias("rows"))
    ahead = Window.orderBy("range", "part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sums.select(
        F.col("range").alias("r"),
        F.col("part").alias("p"),
        F.coalesce(F.sum("bytes").over(ahead), F.lit(0)).alias("bytes_ahead"),
        F.coalesce(F.sum("rows").over(ahead), F.lit(0)).alias("rows_ahead"),
        F.sum("bytes").over(Window.partitionBy()).alias("total"),
    )

    def placed(some: DataFrame) -> DataFrame:
        within = Window.partitionBy("range", "part").orderBy(F.col("o").asc_nulls_first(), "crc", "size")
        out = some.withColumn("run", F.coalesce(F.sum("size").over(within.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).withColumn("nth", F.row_number().over(within) - 1)
        out = out.join(F.broadcast(offsets), (F.col("range") == F.col("r")) & (F.col("part") == F.col("p")))
        out = out.withColumn("before", F.col("bytes_ahead") + F.col("run")).withColumn("row_before", F.col("rows_ahead") + F.col("nth"))
        return out.withColumn("shard", F.least(F.lit(shards - 1), F.expr(f"(before * {shards}) div total")).cast("int"))

    # one row a shard, from narrow rows: the rows ahead of its first one turn ranks over all rows into slots
    firsts = placed(marked.select("o", "size", "crc", "range", "part")).groupBy("shard").agg(F.min("row_before").alias("first")).withColumnRenamed("shard", "of")
    out = placed(marked).join(F.broadcast(firsts), F.col("shard") == F.col("of"))
    return out.withColumn("slot", F.col("row_before") - F.col("first")).select(*rows.columns, "shard", "slot")


def _size(text: str) -> "F.Column":
    return F.coalesce(F.octet_length(col(text)), F.lit(0)).cast("long") + 1


def _crc(text: str) -> "F.Column":
    return F.crc32(F.coalesce(col(text), F.lit("")))


def shard_by_bytes(df: DataFrame, shards: int = 8, order: "str | F.Column" = "doc_id", text: str = "text") -> DataFrame:
    """All columns of df, and ``size`` (UTF-8 bytes of the text plus 1), ``shard`` (0 to shards-1) and ``slot``.

    A row goes to the shard in whose equal part of the total its first byte lies, so shards are contiguous in the
    order (a column or an expression), and each one's bytes differ from the target by less than its largest row.
    ``slot`` counts from 0 in each shard without gaps. Null and empty texts have size 1; an empty table gives an empty
    result; repeated rows are rows of their own; rows without an order value come first. Columns of df named like a
    result column are replaced, any other names are kept as they are. A very long text is one row like any other.
    """
    df = df.drop(*[c for c in ("size", "shard", "slot") if c in df.columns])
    by = col(order) if isinstance(order, str) else order
    rows = df.select(F.struct(*[col(c) for c in df.columns]).alias("row"), by.alias("o"), _size(text).alias("size"), _crc(text).alias("crc"))
    return number(rows, shards).select("row.*", "size", "shard", "slot")


def file_order(df: DataFrame) -> "F.Column | None":
    """Where each row lies in the files that df was read from: files by the number Spark gave them, then rows. None where
    df isn't read from such files."""
    try:
        place = df.select(df["_metadata"]["file_name"].alias("f"), df["_metadata"]["row_index"].alias("r"))
        if place.where(~F.col("f").rlike(r"^part-\d+-")).limit(1).count():
            return None
    except AnalysisException:
        return None
    name = df["_metadata"]["file_name"]
    file = F.regexp_extract(name, r"^part-(\d+)-", 1).cast("long") * 4096 + F.coalesce(F.regexp_extract(name, r"-c(\d+)", 1).try_cast("long"), F.lit(0))
    return file * F.lit(1 << 32) + df["_metadata"]["row_index"]


def shard_report(sharded: DataFrame) -> DataFrame:
    """Rows and bytes of each shard."""
    return sharded.groupBy("shard").agg(F.count(F.lit(1)).alias("rows"), F.sum("size").alias("bytes"))


def op7_sharding(docs: DataFrame) -> DataFrame:
    rows = docs.select("doc_id", F.col("doc_id").alias("o"), _size("text").alias("size"), _crc("text").alias("crc"))
    return number(rows, 8).select("doc_id", "size", F.col("crc").alias("text_crc32"), F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
