"""Gets this package to the Python workers of whatever session is given."""

from __future__ import annotations

import re
import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

_sent: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Adds the package to the session's Python files, once for each application."""
    sc = spark.sparkContext
    if sc.applicationId in _sent:
        return
    root = Path(__file__).resolve().parent
    path = Path(tempfile.mkdtemp()) / "shapefuse_src.zip"
    with zipfile.ZipFile(path, "w", zipfile.ZIP_DEFLATED) as out:
        for p in sorted(root.rglob("*.py")):
            out.write(p, p.relative_to(root.parent))
    sc.addPyFile(str(path))
    _sent.add(sc.applicationId)


def mapped(df: DataFrame, function, schema) -> DataFrame:
    """mapInArrow with a function of this package. Columns may have any names: Spark's own method takes no dots or back
    quotes in them, so such columns go by other names on the way."""
    ship(df.sparkSession)
    odd = {c: f"odd_{i}_{uuid.uuid4().hex}" for i, c in enumerate(df.columns) if not re.fullmatch(r"\w+", c)}
    if not odd:
        return df.mapInArrow(function, schema)
    names = df.columns
    plain = df.toDF(*[odd.get(c, c) for c in names])
    if not isinstance(schema, T.StructType):
        return plain.mapInArrow(_renamed(function, names, {}), schema)
    made = T.StructType([T.StructField(odd.get(f.name, f.name), f.dataType, f.nullable) for f in schema.fields])
    return plain.mapInArrow(_renamed(function, names, odd), made).toDF(*schema.names)


def _renamed(function, names: list[str], odd: dict[str, str]):
    def run(batches):
        for batch in function(b.rename_columns(names) for b in batches):
            yield batch.rename_columns([odd.get(n, n) for n in batch.schema.names])

    return run


def shared_folder(spark: SparkSession) -> str:
    """The folder in spark.checkpoint.dir that driver and executors share. Where none is named, a temporary one in local
    mode; on a cluster that would lie on each machine's own disk, so it is an error."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named
    if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    path = tempfile.mkdtemp(prefix="shapefuse-")
    delete_at_end(spark, path)
    return path


def delete_at_end(spark: SparkSession, path: str) -> None:
    """Makes a folder that Hadoop deletes when the application ends, after an error too."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    store = at.getFileSystem(spark._jsc.hadoopConfiguration())
    store.mkdirs(at)
    store.deleteOnExit(at)


def scratch(spark: SparkSession, name: str) -> str:
    """A path in the shared folder that isn't there yet, deleted when the application ends."""
    home = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
    delete_at_end(spark, home)
    return f"{home}/{name}"
