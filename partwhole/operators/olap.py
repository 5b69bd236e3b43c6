"""Baselines with window functions, and operators related to percentages."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import NumericType

from ..rules import total_keys
from ..spec import Aggregate, Horizontal, Vertical, amount, kind_of, rolled, share
from .horizontal import fits, names, several
from .vertical import join_totals, vertical


def olap_detail(fact: DataFrame, group_by: tuple[str, ...], t: Vertical) -> DataFrame:
    """Sum windows over detail rows, then duplicates removed: every row is shuffled and sorted."""
    g = total_keys(group_by, t.by)
    rows = fact.select(*group_by, amount(fact, t.measure, t.decimal).alias("_m"))
    part = F.sum("_m").over(Window.partitionBy(*group_by))
    whole = F.sum("_m").over(Window.partitionBy(*g)) if g else F.sum("_m").over(Window.partitionBy(F.lit(0)))
    return rows.select(*group_by, share(part, whole).alias(t.alias)).distinct()


def olap_over_aggregate(fact: DataFrame, group_by: tuple[str, ...], t: Vertical) -> DataFrame:
    """The fair modern form: a window over grouped rows."""
    g = total_keys(group_by, t.by)
    rows = fact.groupBy(*group_by).agg(F.sum(amount(fact, t.measure, t.decimal)).alias("_m"))
    return over_groups(rows, group_by, g, t.alias)


def over_groups(rows: DataFrame, keys: tuple[str, ...], g: tuple[str, ...], alias: str) -> DataFrame:
    """Shares of ``_m`` within the groups ``g``; the total of everything is one row and is broadcast, no window gathers all rows."""
    if not g:
        whole = rows.agg(F.sum("_m").alias("_whole"))
        return join_totals(rows, whole, ()).select(*keys, share(F.col("_m"), F.col("_whole")).alias(alias))
    return rows.select(*keys, share(F.col("_m"), F.sum("_m").over(Window.partitionBy(*g))).alias(alias))


def olap_horizontal(fact: DataFrame, group_by: tuple[str, ...], t: Horizontal) -> DataFrame:
    """Detail windows, then one column per declared combination."""
    v = olap_detail(fact, (*group_by, *t.by), Vertical(t.measure, t.by if group_by else None, "_pct"))
    live = F.max(F.col("_pct").isNotNull())
    parts = [F.when(live, F.coalesce(F.max(F.when(fits(t.by, x), F.col("_pct"))), F.lit(0.0))).alias(c) for x, c in zip(t.domain, names(t, t.domain), strict=True)]
    return v.groupBy(*group_by).agg(*parts)


def unpivot_shares(wide: DataFrame, keys: tuple[str, ...], t: Horizontal) -> DataFrame:
    """A horizontal result as rows ``keys, slot, share``."""
    return wide.unpivot(list(keys), names(t, t.domain), "slot", "share")


def transpose_rows(df: DataFrame, keys: tuple[str, ...], slot: str, value: str, values: list) -> DataFrame:
    """Rows to columns without aggregation: (keys, slot) must be unique."""
    return df.groupBy(*keys).pivot(slot, values).agg(F.first(value))


def sample_percent(fact: DataFrame, group_by: tuple[str, ...], t: Vertical, fraction: float, seed: int = 11) -> DataFrame:
    """Ratio estimate of vertical percentages from a row sample; sampling is the feature."""
    return olap_over_aggregate(fact.sample(False, fraction, seed), group_by, t)


def cube_percent(fact: DataFrame, dims: tuple[str, ...], measure: str, roll: bool = False) -> DataFrame:
    """Every node of the cube (or rollup) with its share of the grand total."""
    rows = fact.select(*dims, amount(fact, measure).alias("_m"))
    every = (rows.rollup(*dims) if roll else rows.cube(*dims)).agg(F.grouping_id().cast("int").alias("level"), F.sum("_m").alias("_m"))
    top = rows.agg(F.sum("_m").alias("_all"))
    return every.crossJoin(F.broadcast(top)).select(*dims, "level", share(F.col("_m"), F.col("_all")).alias("pct"))


def mixed(fact: DataFrame, group_by: tuple[str, ...], t: Horizontal) -> DataFrame:
    """Vertical rows beside the horizontal row of their group, from one pass over the fact's cells."""
    rows = fact.groupBy(*group_by, *t.by).agg(F.sum(amount(fact, t.measure, t.decimal)).alias("_m"))
    w = Window.partitionBy(*group_by)
    whole = F.sum("_m").over(w)
    parts = [share(F.coalesce(F.sum(F.when(fits(t.by, x), F.col("_m"))).over(w), F.lit(0)), whole).alias(c) for x, c in zip(t.domain, names(t, t.domain), strict=True)]
    return rows.select(*group_by, *t.by, share(F.col("_m"), whole).alias("vertical"), *parts)


def horizontal_agg(fact: DataFrame, group_by: tuple[str, ...], fn: str, measure: str, by: tuple[str, ...], domain: tuple[tuple, ...]) -> DataFrame:
    """sum, count, avg, min or max per combination, as columns; absent cells are NULL (0 for count). ``min`` and ``max`` of what is no number keep their type."""
    one = {"sum": F.sum, "count": F.count, "min": F.min, "max": F.max}
    number = F.expr(measure) if fn == "count" else amount(fact, measure) if fn in ("sum", "avg") else F.expr(measure)
    value = lambda x: F.when(fits(by, x), number)
    form = lambda x: F.try_divide(F.sum(value(x)).cast("double"), F.count(value(x)).cast("double")) if fn == "avg" else one[fn](value(x)).cast("bigint") if fn == "count" else one[fn](value(x)).cast("double") if isinstance(kind_of(fact, measure), NumericType) else one[fn](value(x))
    cols = names(Horizontal(measure, by, fn), domain)
    return fact.groupBy(*group_by).agg(*[form(x).alias(c) for x, c in zip(domain, cols, strict=True)])


def both(fact: DataFrame, group_by: tuple[str, ...], down: list[Vertical], across: list[Horizontal], aggregates: list[Aggregate] = (), scale: int = 1, same_columns: str = "error") -> DataFrame:
    """Vertical and horizontal terms of one grouping: a row for each of its groups, with its share of a larger group and its own split into columns.

    One pass over the fact to cells at all columns, written once; both kinds of terms come from them.
    """
    from ..sources.storage import insert

    by = tuple(dict.fromkeys(c for t in across for c in t.by))
    used = {m: f"_v{i}" for i, m in enumerate(dict.fromkeys((t.measure, t.decimal) for t in (*down, *across)))}
    parts = {a.alias: rolled(fact, a, f"_a{k}") for k, a in enumerate(aggregates)}
    held = insert(fact.groupBy(*group_by, *by).agg(*[F.sum(amount(fact, *m)).alias(c) for m, c in used.items()], *[c.alias(n) for r in parts.values() for n, c in r.parts.items()]))
    rows = vertical(held, group_by, [Vertical(used[t.measure, t.decimal], t.by, t.alias) for t in down], scale=scale, same_columns=same_columns)
    wide = several(held, group_by, [Horizontal(used[t.measure, t.decimal], t.by, t.alias, t.domain) for t in across], scale=scale)
    out = join_totals(rows, wide, group_by)
    if aggregates:
        plain = held.groupBy(*group_by).agg(*[c.alias(n) for r in parts.values() for n, c in r.again.items()])
        out = join_totals(out, plain.select(*group_by, *[parts[a.alias].result.alias(a.alias) for a in aggregates]), group_by)
    return out


def shared_summaries(fact: DataFrame, queries: dict[str, tuple[tuple[str, ...], Vertical]]) -> dict[str, DataFrame]:
    """Several vertical queries over one summary at the union of their keys, written once."""
    from ..sources.storage import insert

    keys = tuple(dict.fromkeys(k for g, _ in queries.values() for k in g))
    used = {m: f"_m{i}" for i, m in enumerate(dict.fromkeys((t.measure, t.decimal) for _, t in queries.values()))}
    held = insert(fact.groupBy(*keys).agg(*[F.sum(amount(fact, *m)).alias(c) for m, c in used.items()]))

    def one(g: tuple[str, ...], t: Vertical) -> DataFrame:
        return over_groups(held.groupBy(*g).agg(F.sum(used[t.measure, t.decimal]).alias("_m")), g, total_keys(g, t.by), t.alias)

    return {name: one(*q) for name, q in queries.items()}


def union_all(frames: list[DataFrame]) -> DataFrame:
    return reduce(lambda a, b: a.unionByName(b), frames)
