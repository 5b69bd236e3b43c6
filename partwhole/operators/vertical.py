"""Vertical percentages: one share per cell, by several interchangeable plans.

The fact is aggregated once to cells (partial sums before the shuffle). Totals
are distributive, so they come from cells; plans differ in how they meet again.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..rules import total_keys
from ..sources.storage import Kept, Versions, buckets_for
from ..spec import Aggregate, Vertical, amount, ordinary, share

STRATEGIES = ("agg_window", "totals_from_cells", "totals_from_fact", "derived_single_stmt", "shared_scan", "array_regroup")
SUM, TOTAL, OF = "_sum_{}", "_total_{}{}", "_of_{}"


def measures(terms: list[Vertical]) -> dict[tuple, str]:
    """Each distinct measure (with what it is summed as) and the column of its sums."""
    return {m: SUM.format(i) for i, m in enumerate(dict.fromkeys((t.measure, t.decimal) for t in terms))}


def column_of(named: dict[tuple, str], t: Vertical) -> str:
    return named[t.measure, t.decimal]


def sums_of(fact: DataFrame, named: dict[tuple, str]) -> list[Column]:
    return [F.sum(amount(fact, *m)).alias(c) for m, c in named.items()]


def cells(fact: DataFrame, keys: tuple[str, ...], terms: list[Vertical], aggregates: list[Aggregate] = ()) -> DataFrame:
    """Sums at the finest level, with the ordinary aggregates of the same grouping."""
    return fact.groupBy(*keys).agg(*sums_of(fact, measures(terms)), *[ordinary(fact, a) for a in aggregates])


def null_safe(keys: tuple[str, ...], left: str = "", right: str = "_of_") -> Column:
    return reduce(lambda a, b: a & b, (F.col(left + k).eqNullSafe(F.col(right + k)) for k in keys))


def join_totals(left: DataFrame, totals: DataFrame, keys: tuple[str, ...], how: str = "auto") -> DataFrame:
    """Cells with the totals of their group; NULL keys match. ``how``: auto, broadcast, merge or shuffle_hash."""
    if not keys:
        return left.crossJoin(F.broadcast(totals))  # one row
    other = totals.withColumnsRenamed({k: OF.format(k) for k in keys})
    other = other if how == "auto" else other.hint(how)
    return left.join(other, null_safe(keys)).drop(*[OF.format(k) for k in keys])


def join_indexed(left: DataFrame, totals: DataFrame, keys: tuple[str, ...]) -> DataFrame:
    """Plain equality keeps the buckets; the rows with a NULL key join null-safe on the side."""
    whole = reduce(lambda a, b: a & b, (F.col(k).isNotNull() for k in keys))
    other = totals.withColumnsRenamed({k: OF.format(k) for k in keys})
    plain = reduce(lambda a, b: a & b, (F.col(k) == F.col(OF.format(k)) for k in keys))
    drop = [OF.format(k) for k in keys]
    return left.where(whole).join(other.hint("merge"), plain).drop(*drop).unionByName(join_totals(left.where(~whole), totals, keys))


def keys_of(group_by: tuple[str, ...], t: Vertical, same_columns: str = "error") -> tuple[str, ...]:
    if same_columns == "hundred" and t.by and set(t.by) == set(group_by):
        return tuple(group_by)
    return total_keys(group_by, t.by)


def groupings(group_by: tuple[str, ...], terms: list[Vertical], same_columns: str = "error") -> list[tuple[str, ...]]:
    """The different 100 % groupings of the terms."""
    return list(dict.fromkeys(keys_of(group_by, t, same_columns) for t in terms))


def total(groups: list[tuple[str, ...]], group: tuple[str, ...], column: str) -> str:
    """Name of the total of ``column`` in a 100 % grouping, by the grouping's number."""
    return TOTAL.format(groups.index(group), column)


def totals_of(base: DataFrame, groups: list[tuple[str, ...]], group: tuple[str, ...], named: dict[tuple, str]) -> DataFrame:
    return base.groupBy(*group).agg(*[F.sum(c).alias(total(groups, group, c)) for c in named.values()])


def vertical(fact: DataFrame, group_by: tuple[str, ...], terms: list[Vertical], aggregates: list[Aggregate] = (), strategy: str = "agg_window", join: str = "auto", materialize: str = "none", layout: str = "none", scale: int = 1, same_columns: str = "error", kept: Kept | None = None) -> DataFrame:
    """Rows ``group_by, terms, aggregates``: one per cell, NULL where the group's sum is zero or NULL.

    NULL measures are skipped by the sums (a cell of NULLs only has share NULL);
    NULL dimension values are values. No rows give no rows.

    ``materialize="insert"`` writes cells, totals and result as three tables; ``"update"`` writes
    cells and totals and then rewrites the cells with the shares in place of the sums. An index
    (``layout``) needs written tables, so without ``materialize`` it means ``"insert"``. Tables on the way are dropped
    once the result is written; ``kept`` counts them. Totals from cells that carry more than one sum come from written cells too:
    two plans over one aggregate would scan the fact twice.
    """
    if strategy not in STRATEGIES:
        raise ValueError(f"unknown strategy {strategy}")
    if strategy == "derived_single_stmt":
        return derived(fact, group_by, terms, aggregates, scale, same_columns)
    named, groups, extra = measures(terms), groupings(group_by, terms, same_columns), [a.alias for a in aggregates]
    stored = Kept(fact.sparkSession) if kept is None else kept
    writes = materialize in ("insert", "update") or layout != "none"
    if strategy == "shared_scan":
        base, totals = shared_scan(fact, group_by, groups, named, aggregates, stored)
    else:
        base = cells(fact, group_by, terms, aggregates)
        if writes or strategy == "totals_from_cells" and (len(named) + len(extra) > 1 or len(groups) > 1):
            base = stored.insert(base)
        if strategy == "totals_from_fact":
            totals = {g: fact.groupBy(*g).agg(*[F.sum(amount(fact, *m)).alias(total(groups, g, c)) for m, c in named.items()]) for g in groups}
        else:
            totals = {g: totals_of(base, groups, g, named) for g in groups}
    if not writes and strategy == "array_regroup" and len(groups) == 1 and groups[0]:
        rows = regroup(base, groups, group_by, named, extra)
    elif not writes and strategy == "agg_window":
        rows = windowed(base, groups, named)
    else:
        rows = with_totals(base, totals, groups, group_by, stored if writes else None, layout, join)
    shares = [share(F.col(column_of(named, t)), F.col(total(groups, keys_of(group_by, t, same_columns), column_of(named, t))), scale).alias(t.alias) for t in terms]
    out = rows.select(*group_by, *shares, *extra)
    if not writes:
        return out
    result = rewritten(base, rows, out, named) if materialize == "update" else Kept(fact.sparkSession).insert(out)
    if kept is None:
        stored.release()
    return result


def with_totals(base: DataFrame, totals: dict, groups: list[tuple[str, ...]], group_by: tuple[str, ...], stored: Kept | None, layout: str, join: str) -> DataFrame:
    """Cells joined with the totals of every grouping; ``stored`` writes the totals, and indexes both sides as ``layout`` says."""
    rows, buckets = base, buckets_for(base.count()) if layout != "none" else 0
    if layout == "same" and groups[0]:
        rows = stored.bucketed(rows, list(groups[0]), buckets)
    elif layout == "different":
        rows = stored.bucketed(rows, list(group_by), buckets)
    for g in groups:
        t = totals[g] if stored is None else stored.insert(totals[g])
        if layout != "none" and g:
            rows = join_indexed(rows, stored.bucketed(t, list(g), buckets), g)
        else:
            rows = join_totals(rows, t, g, join)
    return rows


def rewritten(base: DataFrame, rows: DataFrame, out: DataFrame, named: dict[tuple, str]) -> DataFrame:
    """The table of cells with shares in place of its sums: every column of every cell is written again, and the version before is deleted."""
    held = Versions(base)
    before = list(named.values())
    shares = [c for c in out.columns if c not in base.columns]
    spare = [F.lit(None).cast("double").alias(c) for c in before[len(shares) :]]
    keep = [c for c in base.columns if c not in before]
    in_place = out.select(*keep, *[F.col(s).alias(c) for s, c in zip(shares, before, strict=False)], *spare, *shares[len(before) :])
    return held.rewrite(in_place).withColumnsRenamed(dict(zip(before, shares, strict=False))).select(*out.columns)


def windowed(base: DataFrame, groups: list[tuple[str, ...]], named: dict[tuple, str]) -> DataFrame:
    """Totals by a window over cells; the total of everything is one row and is broadcast."""
    for g in groups:
        if g:
            base = base.withColumns({total(groups, g, c): F.sum(c).over(Window.partitionBy(*g)) for c in named.values()})
        else:
            base = join_totals(base, totals_of(base, groups, g, named), g)
    return base


def shared_scan(fact: DataFrame, group_by: tuple[str, ...], groups: list[tuple[str, ...]], named: dict[tuple, str], aggregates: list[Aggregate], stored: Kept) -> tuple[DataFrame, dict]:
    """Cells and all totals from one pass with grouping sets, told apart by their grouping id and written once."""
    n = len(group_by)
    sets = [[F.col(k) for k in g] for g in dict.fromkeys([tuple(group_by), *groups])]
    both = stored.insert(fact.groupingSets(sets, *group_by).agg(F.grouping_id(*group_by).alias("_level"), *sums_of(fact, named), *[ordinary(fact, a) for a in aggregates]))
    level = lambda g: sum(1 << (n - 1 - i) for i, k in enumerate(group_by) if k not in g)
    pick = lambda g: both.where(F.col("_level") == level(g))
    return pick(group_by).drop("_level"), {g: pick(g).select(*g, *[F.col(c).alias(total(groups, g, c)) for c in named.values()]) for g in groups}


def regroup(base: DataFrame, groups: list[tuple[str, ...]], group_by: tuple[str, ...], named: dict[tuple, str], extra: list[str]) -> DataFrame:
    """Totals and the cells of a group in one aggregate, then unfolded; a group must fit in a row."""
    group = groups[0]
    rest = [k for k in group_by if k not in group]
    packed = F.collect_list(F.struct(*rest, *named.values(), *extra)).alias("_cells")
    folded = base.groupBy(*group).agg(packed, *[F.sum(c).alias(total(groups, group, c)) for c in named.values()])
    return folded.select(*group, *[total(groups, group, c) for c in named.values()], F.inline("_cells"))


def as_view(fact: DataFrame, use: Callable[[str], DataFrame]) -> DataFrame:
    """``use`` of a temporary view of ``fact`` under a name of its own; the view goes once the frame is made."""
    view = f"partwhole_{uuid.uuid4().hex}"
    fact.createOrReplaceTempView(view)
    try:
        return use(view)
    finally:
        fact.sparkSession.catalog.dropTempView(view)


def derived(fact: DataFrame, group_by: tuple[str, ...], terms: list[Vertical], aggregates: list[Aggregate], scale: int, same_columns: str) -> DataFrame:
    """One SQL statement with a derived table for each level."""
    from ..plans.sqltext import typed, vertical_statement

    return as_view(fact, lambda view: fact.sparkSession.sql(vertical_statement(view, group_by, terms, aggregates, scale, same_columns, typed(fact))))
