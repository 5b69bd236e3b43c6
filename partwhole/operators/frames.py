"""Operators around percentage queries, as DataFrame plans."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def theta_join(a: DataFrame, b: DataFrame, condition: Column) -> DataFrame:
    """Any condition; ``b`` must be small, as every pair of rows is tested."""
    return a.join(F.broadcast(b), condition)


def range_join(points: DataFrame, bands: DataFrame, value: str, lo: str, hi: str, width: float) -> DataFrame:
    """Points with the bands they fall into (lo <= value < hi): bins of ``width`` are the join key, so no pair outside a bin meets."""
    cut = bands.withColumn("_bin", F.explode(F.sequence(F.floor(F.col(lo) / width), F.ceil(F.col(hi) / width) - 1)))
    return points.withColumn("_bin", F.floor(F.col(value) / width)).join(cut, "_bin").where((F.col(value) >= F.col(lo)) & (F.col(value) < F.col(hi))).drop("_bin")


def interval_join(a: DataFrame, b: DataFrame, keys: list[str], at: str, until: str, seconds: int) -> DataFrame:
    """Rows of ``b`` whose ``until`` lies within ``seconds`` after ``at`` of a row of ``a`` with the same keys; time bins join the key."""
    second = lambda c: F.unix_seconds(F.col(c).cast("timestamp"))
    bin_of = lambda c: F.floor(second(c) / seconds)
    left = a.withColumn("_bin", F.explode(F.array(bin_of(at), bin_of(at) + 1)))
    gap = second(until) - second(at)
    return left.join(b.withColumn("_bin", bin_of(until)), [*keys, "_bin"]).where(gap.between(0, seconds)).drop("_bin")


def asof_join(left: DataFrame, right: DataFrame, keys: list[str], at: str, value: str) -> DataFrame:
    """``left`` with the latest ``value`` of ``right`` at or before ``at`` for the same keys: one union and one window, no join."""
    both = left.withColumn("_v", F.lit(None).cast(right.schema[value].dataType)).withColumn("_left", F.lit(1))
    other = right.select(*keys, at, F.col(value).alias("_v")).withColumn("_left", F.lit(0))
    w = Window.partitionBy(*keys).orderBy(at, "_left").rowsBetween(Window.unboundedPreceding, 0)
    return both.unionByName(other, allowMissingColumns=True).withColumn(f"last_{value}", F.last("_v", True).over(w)).where("_left = 1").drop("_v", "_left")


def compare_results(a: DataFrame, b: DataFrame, keys: list[str], value: str, tolerance: float = 1e-12) -> DataFrame:
    """Rows that only one result has, or whose values differ by more than ``tolerance``."""
    x = a.select(*[F.col(k).alias(f"a_{k}") for k in keys], F.col(value).alias("a_value"), F.lit(1).alias("in_a"))
    y = b.select(*[F.col(k).alias(f"b_{k}") for k in keys], F.col(value).alias("b_value"), F.lit(1).alias("in_b"))
    on = [F.col(f"a_{k}").eqNullSafe(F.col(f"b_{k}")) for k in keys]
    same = F.col("a_value").eqNullSafe(F.col("b_value")) | (F.abs(F.col("a_value") - F.col("b_value")) <= tolerance)
    return x.join(y, on, "full").where("in_a IS NULL OR in_b IS NULL OR " + "NOT coalesce(a_value <=> b_value, false)").where(F.col("in_a").isNull() | F.col("in_b").isNull() | ~F.coalesce(same, F.lit(False)))


def running_share(v: DataFrame, keys: list[str], order: list, pct: str = "pct") -> DataFrame:
    """Cumulative share within a 100 % group."""
    w = Window.partitionBy(*keys).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    return v.withColumn("running", F.round(F.sum(pct).over(w), 9))


def top_cells(v: DataFrame, keys: list[str], order: list, k: int) -> DataFrame:
    """The ``k`` first cells of every group."""
    return v.withColumn("rank", F.row_number().over(Window.partitionBy(*keys).orderBy(*order))).where(F.col("rank") <= k)


def round_to_100(v: DataFrame, keys: list[str], order: list, pct: str = "pct", digits: int = 0) -> DataFrame:
    """Shares as whole units of 10^-digits percent that add up to exactly 100 %: largest remainders are rounded up."""
    unit = 100 * 10**digits
    scaled = F.round(F.col(pct) * unit, 9)
    down = v.withColumn("_down", F.floor(scaled)).withColumn("_rest", F.round(scaled - F.floor(scaled), 9))
    w = Window.partitionBy(*keys)
    nth = F.row_number().over(w.orderBy(F.desc("_rest"), *order))
    return down.withColumn("units", F.when(nth <= F.lit(unit) - F.sum("_down").over(w), F.col("_down") + 1).otherwise(F.col("_down")).cast("long")).drop("_down", "_rest")


def as_percent_text(pct: Column, digits: int = 0) -> Column:
    return F.concat(F.round(pct * 100, digits).cast(f"decimal(18,{digits})").cast("string"), F.lit("%"))
