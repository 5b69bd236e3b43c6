"""Times the workload shapes by every method and prints one JSON line.

The facts are the given tables repeated until they have as many rows as the published ones, 1 M for the one-table fact and
10 M for sales, in files enough for all cores. Each number is the second of two runs into a sink that
keeps nothing; a first run over three seconds counts by itself. ``ratios`` sets methods side by
side the way the published tables do: ``insert`` is the reference of those that write their tables.
"""

from __future__ import annotations

import json
import os
import tempfile
import time
from collections.abc import Callable
from statistics import geometric_mean

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from partwhole.sources.storage import employee, insert, sales, sales_lines
from partwhole.workloads import METHODS as ALL_METHODS
from partwhole.workloads import WORKLOADS, run_method

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
METHODS = [m for m in ALL_METHODS if m != "layout_none"]
ROWS = {employee: 1_000_000, sales_lines: 10_000_000, sales: 10_000_000}


def timed(make: Callable[[], DataFrame]) -> float:
    for _ in range(2):
        began = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        took = time.perf_counter() - began
        if took > 3:
            break
    return round(took, 3)


def repeated(fact: DataFrame, rows: int) -> DataFrame:
    """At least ``rows`` rows: the whole fact, over and over, written once."""
    times = -(-rows // max(1, fact.count()))
    copies = fact.sparkSession.range(times).select(F.col("id").alias("_copy"))
    return insert(fact.crossJoin(F.broadcast(copies)).drop("_copy").repartition(4 * int(CPUS)))


def main() -> None:
    builder = SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "8g")
    spark = builder.config("spark.checkpoint.dir", os.environ.get("BENCH_SHARED_DIR") or tempfile.mkdtemp(prefix="partwhole-bench-")).getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    given = {f: f(spark, SF_DIR) for f in ROWS}
    large = {f: repeated(given[f], n) for f, n in ROWS.items()}
    for m in METHODS:  # code is compiled once, before anything is timed
        timed(lambda m=m: run_method(given[employee], WORKLOADS["e2"], m))
    for f, name in ((employee, "e2"), (sales_lines, "s3"), (sales, "s4r")):
        timed(lambda f=f, name=name: run_method(large[f], WORKLOADS[name], "vertical"))
    queries = {}
    for name, w in WORKLOADS.items():
        for m in METHODS:
            queries[f"w_{name}_{m}"] = timed(lambda w=w, m=m: run_method(large[w.fact], w, m))
    at = lambda s, m: queries[f"w_{s}_{m}"]
    pairs = [("olap", "vertical"), ("layout_diff", "insert"), ("update", "insert"), ("totals_from_fact", "insert"), ("shared_scan", "insert"), ("h_from_fact", "h_from_vertical"), ("h_from_cells", "h_from_vertical")]
    across = [m for m in METHODS if m.startswith("h_")]
    ratios = {s: {f"{a}/{b}": round(at(s, a) / at(s, b), 2) for a, b in pairs} | {"olap_horizontal/horizontal": round(at(s, "olap_horizontal") / min(at(s, m) for m in across), 2)} for s in WORKLOADS}
    means = {k: round(geometric_mean(r[k] for r in ratios.values()), 2) for k in ratios["e1"]}
    best = sum(at(s, "vertical") for s in WORKLOADS)
    print(json.dumps({"metric": "vertical percentages, all workload shapes at the published row counts", "value": round(best, 3), "unit": "sec", "queries": queries, "ratios": ratios, "mean_ratios": means, "rows": {f.__name__: large[f].count() for f in ROWS}, "sf": SF_DIR.rstrip("/").rpartition("sf")[2]}))


if __name__ == "__main__":
    main()
