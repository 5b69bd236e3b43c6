"""What a plan costs: time, scans, exchanges, aggregates, tables and bytes written, and how exact its shares are."""

from __future__ import annotations

import re
import time
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass
from statistics import median

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators.horizontal import MAX_SLOTS
from .operators.vertical import cells, join_totals, keys_of, measures, vertical
from .plans.sqltext import to_spark_sql
from .sources.storage import Kept, insert
from .spec import Horizontal, PercentQuery, Vertical, share


@dataclass(frozen=True)
class CostReport:
    """Counts are of the plan that ran, reused exchanges left out; bytes are of the measured runs alone."""

    seconds: float
    scans: int
    exchanges: int
    aggregates: int
    python: int
    shuffle_bytes: int = 0
    spill_bytes: int = 0
    peak_memory: int = 0


def plan_text(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def final_plan(df: DataFrame) -> str:
    """The plan as it ran, after all adaptive changes; runs ``df``."""
    df._jdf.queryExecution().toRdd().count()
    return plan_text(df).split("== Initial Plan ==")[0]


def stages(spark: SparkSession) -> dict[int, object]:
    """Finished and running stages the session still lists, by number."""
    listed = spark.sparkContext._jsc.sc().statusStore().stageList(None, False, False, spark.sparkContext._gateway.new_array(spark._jvm.double, 0), None)
    return {s.stageId(): s for s in (listed.apply(i) for i in range(listed.size()))}


def measure_run(make: Callable[[], DataFrame], repeats: int = 3) -> CostReport:
    """Median wall time into a sink that keeps nothing, counts of the plan that ran, and bytes of one run."""
    times, spark, before = [], None, set()
    for _ in range(repeats):
        df = make()
        spark = df.sparkSession
        before = set(stages(spark))
        began = time.perf_counter()
        df.write.format("noop").mode("overwrite").save()
        times.append(time.perf_counter() - began)
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(10_000)
    own = [s for k, s in stages(spark).items() if k not in before]
    text = final_plan(make())
    count = lambda p: len(re.findall(p, text))
    return CostReport(
        median(times), count(r"FileScan|Scan parquet"), count(r"(?<!Reused)Exchange "), count(r"HashAggregate\(|SortAggregate\("), count(r"Python|Pandas|InArrow"),
        sum(s.shuffleWriteBytes() for s in own), sum(s.diskBytesSpilled() for s in own), max([0, *(s.peakExecutionMemory() for s in own)]),
    )


def scans_of(df: DataFrame, path: str) -> int:
    """How often the plan that runs reads files under ``path``, such as the fact, or the written cells."""
    return sum(path in line for line in final_plan(df).splitlines() if "FileScan" in line)


def slot_tests(rows: int, slots: int, dispatch: str) -> float:
    """Tests that sending ``rows`` rows to ``slots`` columns takes."""
    return {"case": rows * slots, "first_match": rows * (slots + 1) / 2, "hash": rows}[dispatch]


def aggregations(groupings: int) -> int:
    """Aggregations for that many different total groupings: one for the cells and one for each."""
    return groupings + 1


def statements(q: PercentQuery, strategy: str, table: str = "fact") -> int:
    """SQL statements that a plan takes."""
    return len(to_spark_sql(table, q, strategy))


def temporary(fact: DataFrame, group_by: tuple[str, ...], terms: list[Vertical], **options) -> tuple[int, int]:
    """``(tables, bytes)`` that a vertical plan writes on its way to the result."""
    kept = Kept(fact.sparkSession)
    vertical(fact, group_by, terms, kept=kept, **options)
    out = kept.written, kept.bytes
    kept.release()
    return out


def cell_scans(materialize: str) -> int:
    """Scans of the written cells: for totals, for the division, and for ``update`` once more to write them anew."""
    return {"none": 0, "insert": 2, "update": 3}[materialize]


def width(fact: DataFrame, t: Horizontal, limit: int = MAX_SLOTS) -> tuple[int, int]:
    """``(columns, parts)`` of a horizontal result under a limit on columns."""
    n = len(t.domain) if t.domain is not None else fact.select(*t.by).distinct().count()
    return n, -(-n // limit)


def reduction(fact: DataFrame, result: DataFrame) -> float:
    return result.count() / max(1, fact.count())


def largest_error(result: DataFrame, groups: tuple[str, ...], pct: str) -> float:
    """Largest distance of a group's sum of shares from 1; groups of NULLs do not count."""
    sums = result.groupBy(*groups).agg(F.sum(pct).alias("s")).where("s IS NOT NULL")
    return sums.agg(F.max(F.abs(F.col("s") - 1))).first()[0] or 0.0


def phases(fact: DataFrame, group_by: tuple[str, ...], term: Vertical, update: bool = False) -> dict[str, float]:
    """Share of the time spent on cells, totals and result when each step is written, as ``{step: share}``.

    With ``update`` the result replaces the table of cells: files cannot change in
    place, so all columns of all cells are written again.
    """
    groups, named = keys_of(group_by, term), measures([term])
    times = {}

    def step(name: str, make: Callable[[], DataFrame]) -> DataFrame:
        began = time.perf_counter()
        out = insert(make())
        times[name] = time.perf_counter() - began
        return out

    column = named[term.measure, term.decimal]
    held = step("cells", lambda: cells(fact, group_by, [term]))
    totals = step("totals", lambda: held.groupBy(*groups).agg(F.sum(column).alias("_whole")))
    divided = join_totals(held, totals, groups).withColumn(term.alias, share(F.col(column), F.col("_whole")))
    step("result", lambda: divided if update else divided.select(*group_by, term.alias))
    return {k: v / sum(times.values()) for k, v in times.items()}


def concurrent(spark: SparkSession, makes: dict[str, Callable[[], DataFrame]], fair: bool = True) -> dict[str, float]:
    """Seconds of each query when all are submitted at once, each in a scheduler pool of its own if ``fair``.

    Pools share the cores evenly where the session was started with ``spark.scheduler.mode=FAIR``.
    """

    def one(item: tuple[str, Callable[[], DataFrame]]) -> tuple[str, float]:
        name, make = item
        spark.sparkContext.setLocalProperty("spark.scheduler.pool", name if fair else None)
        began = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        return name, time.perf_counter() - began

    with ThreadPoolExecutor(len(makes)) as pool:
        return dict(pool.map(inheritable_thread_target(spark)(one), makes.items()))


def speedup(baseline: CostReport, other: CostReport) -> float:
    return baseline.seconds / other.seconds
