"""Bounded samples of labelled rows to learn from, and the rows held out from learning."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def held_out(key: str, parts: int, part: int) -> "F.Column":
    """Rows whose crc32 of the id as text leaves this remainder. A null id counts as empty text."""
    return F.pmod(F.crc32(F.coalesce(F.col(key).cast("string"), F.lit(""))), F.lit(parts)) == part


def share(key: str, wanted: int, there: int, seed: int) -> "F.Column":
    """True for about ``wanted`` of ``there`` rows, by a hash of the id; for all where there are no more."""
    if there <= wanted:
        return F.lit(True)
    return F.pmod(F.xxhash64(F.coalesce(F.col(key).cast("string"), F.lit("")), F.lit(seed)), F.lit(1 << 30)) < int(wanted / there * (1 << 30))


def labels_of(labels: DataFrame, label: str, key: str = "doc_id") -> DataFrame:
    """(key, y): one label per id outside the fourth that is held out. Of several labels of an id the largest counts."""
    rows = labels.where(F.col(key).isNotNull() & F.col(label).isNotNull() & ~held_out(key, 4, 2))
    return rows.groupBy(key).agg(F.max(F.col(label).cast("int")).alias("y"))
