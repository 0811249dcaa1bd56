"""Times schema inference: prints one JSON line.

BENCH_SF_DIR (default /root/testdata/sf0.1) and BENCH_CPUS say what and on how many cores. The collections are written
as Parquet first, which isn't timed, as the study times typing and merging of stored values.
"""

from __future__ import annotations

import json
import os
import shutil
import sys
import tempfile
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", str(os.cpu_count() or 4))
#: Strategies that merge terms touch the merged type for every value, so the keyed collection is left to the censuses.
TERMS = ("fold_tree", "distinct_fold")
HEADLINE = ("type_size_summary", "compaction", "union_size", "partition_schemas", "field_report", "run_collapse", "nonmembers", "projected_load", "schema_growth", "stream_census")


def main() -> None:
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    from shapefuse.fusion.strategies import census, infer_schema
    from shapefuse.measures import census_size
    from shapefuse.queries import all_queries
    from shapefuse.workloads.collections import collection, long_articles
    from shapefuse.workloads.samplers import leading, random_prefix

    spark = SparkSession.builder.master(f"local[{CPUS}]").config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "8g")).config("spark.sql.shuffle.partitions", CPUS).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").config("spark.sql.files.maxPartitionBytes", "4m").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    spark.conf.set("spark.sql.cteRecursionRowLimit", "-1")
    home = tempfile.mkdtemp(prefix="bench-")
    queries, facts = {}, {}

    def timed(name: str, run) -> None:
        began = time.time()
        run()
        queries[name] = round(time.time() - began, 3)

    try:
        made = {}
        for c in ("C1", "C2", "C3", "C4", "C4_long"):
            df = long_articles(spark, SF) if c == "C4_long" else collection(spark, SF, c)
            df.repartition(4 * int(CPUS)).write.parquet(f"{home}/{c}")
            made[c] = spark.read.parquet(f"{home}/{c}")
        # about the million values of the study's largest subsets (a fifth of that for the long articles); each copy of the
        # keyed collection has keys of its own, as new data would
        for c, times in (("C1", 7), ("C2", 10), ("C3", 7), ("C4_long", 20)):
            copies = made[c].crossJoin(spark.range(times).withColumnRenamed("id", "k"))
            json_ = F.expr("""replace(json, '"P', concat('"P', k, '_'))""") if c == "C3" else F.col("json")
            copies.select((F.col("doc_id") * times + F.col("k")).alias("doc_id"), json_.alias("json")).write.parquet(f"{home}/{c}_1M")
        large = {f"{c}_1M": spark.read.parquet(f"{home}/{c}_1M") for c in ("C1", "C2", "C3", "C4_long")}
        subsets = {}
        for c, df in large.items():
            for label, n in (("1K", 1000), ("10K", 10_000), ("100K", 100_000)):
                name = c.replace("1M", label)
                random_prefix(df, n).repartition(4 * int(CPUS)).write.parquet(f"{home}/{name}")
                subsets[name] = spark.read.parquet(f"{home}/{name}")
        infer_schema(made["C2"]).table.collect()  # starts the Python workers
        for c, df in (made | subsets | large).items():
            size = df.agg(F.count(F.lit(1)), F.sum(F.octet_length("json"))).first()
            timed(f"infer_{c}", lambda df=df: census(df).write.format("noop").mode("overwrite").save())
            s = queries[f"infer_{c}"]
            facts[c] = {"values": size[0], "mb": round(size[1] / 1e6, 1), "fused_size": census_size(census(df)).first()[0], "values_per_s": round(size[0] / s), "mb_per_s": round(size[1] / 1e6 / s, 1)}
        for strategy in ("census_levels", "census_sql", "persisted_two_step", "partition_isolated", *TERMS):
            for c in ("C1", "C2", "C4"):
                timed(f"{strategy}_{c}", lambda c=c, k=strategy: infer_schema(made[c], k).table.collect())
        total = made["C4_long"].count()
        for part in (1, 5, 10, 24):
            df = leading(made["C4_long"], total * part // 24)
            timed(f"scale_C4_{part}of24", lambda df=df: census(df).collect())
        for part in range(4):  # each part of the articles alone
            timed(f"part_C4_{part}", lambda k=part: census(made["C4_long"].where(f"doc_id * 4 div {total} = {k}")).collect())
        # input that lies in two pieces, as the study's did at first, against parts that are counted apart, over the large articles
        timed("badly_spread_C4", lambda: census(large["C4_long_1M"].coalesce(2)).collect())
        timed("parts_apart_C4", lambda: infer_schema(large["C4_long_1M"], "partition_isolated").table.collect())
        every = all_queries()
        for name in HEADLINE:
            timed(name, lambda f=every[name]: f(spark, SF).write.format("noop").mode("overwrite").save())
    finally:
        shutil.rmtree(home, ignore_errors=True)
    print(json.dumps({"metric": "total_seconds", "value": round(sum(queries.values()), 2), "unit": "sec", "queries": queries, "sf": SF, "cpus": CPUS, "collections": facts}))
    spark.stop()


if __name__ == "__main__":
    main()
