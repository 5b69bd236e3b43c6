"""Percentages over streams, with event-time windows and watermarks.

A window's denominators are final once the watermark passes it, so append mode is
exact for rows that are not late; late rows are dropped by the watermark and counted.
Results go to files, so nothing but progress reaches the driver.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..sources.storage import scratch
from ..spec import amount, share


def stream(spark: SparkSession, sf_dir: str, name: str = "events", ts: str = "ts", delay: str = "1 day") -> DataFrame:
    """A table as a stream; timestamps without zone become ones with, as watermarks need."""
    path = f"{sf_dir}/{name}.parquet"
    return stream_of(spark, staged(spark, path), ts, delay)


def stream_of(spark: SparkSession, folder: str, ts: str = "ts", delay: str = "1 day", files_per_batch: int | None = None) -> DataFrame:
    """The files of a folder as a stream, in the order of their times; ``files_per_batch`` makes batches of so many."""
    reader = spark.readStream.schema(spark.read.parquet(folder).schema).option("pathGlobFilter", "*.parquet")
    raw = (reader.option("maxFilesPerTrigger", files_per_batch) if files_per_batch else reader).parquet(folder)
    return raw.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, delay)


def staged(spark: SparkSession, path: str) -> str:
    """A file source wants a folder: a lone file is copied into one."""
    hpath = spark._jvm.org.apache.hadoop.fs.Path(path)
    fs = hpath.getFileSystem(spark._jsc.hadoopConfiguration())
    if fs.getFileStatus(hpath).isDirectory():
        return path
    folder = scratch(spark)
    spark.read.parquet(path).write.parquet(folder)
    return folder


def in_batches(spark: SparkSession, frames: list[DataFrame]) -> str:
    """A folder to which the frames were added one after the other, a file each."""
    folder = scratch(spark)
    for f in frames:
        f.coalesce(1).write.mode("append").parquet(folder)
    return folder


@dataclass(frozen=True)
class Drained:
    """What a stream wrote, and how many rows its watermark dropped as late."""

    result: DataFrame
    late: int


def drain(df: DataFrame, mode: str = "append") -> Drained:
    """Runs a stream over what there is. Append mode goes to a file sink; in complete mode every batch writes the whole result to a folder of its own and the last one counts."""
    spark, folder = df.sparkSession, scratch(df.sparkSession)
    writer = df.writeStream.outputMode(mode).option("checkpointLocation", scratch(spark)).trigger(availableNow=True)
    last = [f"{folder}/none"]
    if mode == "append":
        query = writer.format("parquet").option("path", folder).start()
    else:

        def keep(batch: DataFrame, number: int) -> None:
            last[0] = f"{folder}/{number}"
            batch.write.mode("overwrite").parquet(last[0])

        query = writer.foreachBatch(keep).start()
    query.awaitTermination()
    late = sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in p["stateOperators"])
    at = folder if mode == "append" else last[0]
    if mode != "append" and last[0].endswith("/none"):
        return Drained(spark.createDataFrame([], df.schema), late)
    return Drained(spark.read.schema(df.schema).parquet(at), late)


def drained(df: DataFrame, mode: str = "append") -> DataFrame:
    """What a stream gives over what there is."""
    return drain(df, mode).result


def summed(events: DataFrame, value: str):
    return amount(events, value, None if value == "1" else (18, 2))


def windowed_cells(events: DataFrame, by: str, value: str, window) -> DataFrame:
    return events.groupBy(window.alias("win"), by).agg(F.sum(summed(events, value)).alias("part"))


def vertical_per_window(events: DataFrame, by: str, value: str, window) -> DataFrame:
    """``start, by, pct``: two chained stateful aggregations, cells and then the window's total with its cells."""
    held = windowed_cells(events, by, value, window).groupBy("win").agg(F.sum("part").alias("whole"), F.collect_list(F.struct(by, "part")).alias("held"))
    flat = held.select(F.col("win.start").alias("start"), "whole", F.inline("held"))
    return flat.select(F.col("start").cast("timestamp_ntz").alias("start"), by, share(F.col("part"), F.col("whole")).alias("pct"))


def horizontal_per_window(events: DataFrame, by: str, value: str, window, domain: list[str]) -> DataFrame:
    """``start, one column per declared value``: a single stateful aggregation."""
    number = summed(events, value)
    sums = [F.sum(F.when(F.col(by) == d, number)).alias(f"_{d}") for d in domain]
    wide = events.groupBy(window.alias("win")).agg(*sums, F.sum(number).alias("_whole"))
    return wide.select(F.col("win.start").cast("timestamp_ntz").alias("start"), *[share(F.coalesce(F.col(f"_{d}"), F.lit(0)), F.col("_whole")).alias(f"pct__{d}") for d in domain])


def sessions(events: DataFrame, key: str, gap: str, ts: str = "ts") -> DataFrame:
    """``start, key, n``: rows of each key without a pause of ``gap``."""
    held = events.groupBy(F.session_window(ts, gap).alias("win"), key).agg(F.count(F.lit(1)).alias("n"))
    return held.select(F.col("win.start").cast("timestamp_ntz").alias("start"), key, "n")


def deduplicated(events: DataFrame, key: str) -> DataFrame:
    """The first row of every key within the watermark."""
    return events.dropDuplicatesWithinWatermark([key])


def running_percent(events: DataFrame, by: str, value: str) -> DataFrame:
    """Shares of all rows so far. Every batch changes every denominator, so the cells are kept whole and divided when read."""
    cells = events.groupBy(by).agg(F.sum(summed(events, value)).alias("part"))
    held = drained(cells, "complete")
    whole = held.agg(F.sum("part").alias("whole"))
    return held.crossJoin(F.broadcast(whole)).select(by, share(F.col("part"), F.col("whole")).alias("pct"))


def tracked_share(events: DataFrame, group: str, by: str, target: str) -> DataFrame:
    """``group, seen, hits, pct`` after every batch: the running share of rows whose ``by`` is ``target``, kept as state for each group (update mode)."""

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        seen, hits = state.get if state.exists else (0, 0)
        for f in frames:
            seen, hits = seen + len(f), hits + int((f[by] == target).sum())
        state.update((seen, hits))
        yield pd.DataFrame({group: [key[0]], "seen": [seen], "hits": [hits], "pct": [hits / seen if seen else None]})

    kind = events.schema[group].dataType.simpleString()
    return events.select(group, by).groupBy(group).applyInPandasWithState(step, f"{group} {kind}, seen long, hits long, pct double", "seen long, hits long", "update", GroupStateTimeout.NoTimeout)


def drain_updates(df: DataFrame, keys: list[str], rank: str) -> DataFrame:
    """The last state of every key of a stream in update mode: batches are added to one folder, the highest ``rank`` of a key counts."""
    spark, folder = df.sparkSession, scratch(df.sparkSession)

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("append").parquet(folder)

    df.writeStream.outputMode("update").option("checkpointLocation", scratch(spark)).trigger(availableNow=True).foreachBatch(keep).start().awaitTermination()
    rows = spark.read.schema(df.schema).parquet(folder)
    rest = [c for c in df.columns if c not in (*keys, rank)]
    return rows.groupBy(*keys).agg(F.max(F.struct(rank, *rest)).alias("last")).select(*keys, "last.*")
