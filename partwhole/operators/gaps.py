"""Missing rows: combinations of a 100 % group that have no row in the fact.

The grid is made of cells, which are written once: the fact is scanned once however many sides need it.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.storage import insert
from ..spec import Aggregate, Vertical, literal, share
from .vertical import cells, column_of, groupings, join_totals, keys_of, measures, null_safe, total, totals_of


def grid(cells: DataFrame, groups: tuple[str, ...], by: tuple[str, ...], kind: str | DataFrame = "observed") -> DataFrame:
    """Existing 100 % groups times the combinations of ``by``: those observed, the full cross, or a given frame.

    Its rows are result rows of the filled query, groups times combinations; no
    detail row takes part.
    """
    if isinstance(kind, DataFrame):
        slots = kind.select(*by).distinct()
    elif kind == "cross":
        slots = reduce(lambda a, b: a.crossJoin(b), (cells.select(c).distinct() for c in by))
    elif kind == "observed":
        slots = cells.select(*by).distinct()
    else:
        raise ValueError(f"unknown grid {kind}")
    return cells.select(*groups).distinct().crossJoin(slots) if groups else slots


def split(group_by: tuple[str, ...], terms: list[Vertical]) -> tuple[tuple[str, ...], tuple[str, ...]]:
    """Columns that no term splits by, and those that some term does (all, where one has no BY)."""
    by = set(group_by) if any(t.by is None for t in terms) else {c for t in terms for c in t.by}
    return tuple(k for k in group_by if k not in by), tuple(k for k in group_by if k in by)


def on_grid(base: DataFrame, groups: tuple[str, ...], by: tuple[str, ...], kind: str | DataFrame) -> DataFrame:
    """Every row of the grid, with its cell where there is one (``_there``)."""
    keys = (*groups, *by)
    held = base.withColumn("_there", F.lit(True)).withColumnsRenamed({k: f"_of_{k}" for k in keys})
    return grid(base, groups, by, kind).join(held, null_safe(keys), "left").drop(*[f"_of_{k}" for k in keys])


def missing_cells(fact: DataFrame, groups: tuple[str, ...], by: tuple[str, ...], kind: str | DataFrame = "observed") -> DataFrame:
    """Grid rows without a row in the fact."""
    keys = (*groups, *by)
    return on_grid(insert(fact.select(*keys).distinct()), groups, by, kind).where("_there IS NULL").select(*keys)


def filled(fact: DataFrame, group_by: tuple[str, ...], terms: list[Vertical], aggregates: list[Aggregate] = (), how: str = "post", kind: str | DataFrame = "observed", scale: int = 1, same_columns: str = "error") -> DataFrame:
    """Vertical percentages on the whole grid.

    ``post`` gives an absent cell the share 0, or NULL where its group's total is zero or NULL. ``pre`` gives what
    a fact with one more row for each absent cell would: measure 0, but a row-count measure
    counts that row. Of the ordinary aggregates an absent cell has count 0 and else NULL.
    """
    named, sets = measures(terms), groupings(group_by, terms, same_columns)
    base = insert(cells(fact, group_by, terms, aggregates))
    groups, by = split(group_by, terms)
    rows = on_grid(base, groups, by, kind)
    if how not in ("post", "pre"):
        raise ValueError(f"unknown fill {how}")
    absent = {c: int(m) if how == "pre" and literal(m) else 0 for (m, _), c in named.items()}
    counts = [a.alias for a in aggregates if a.fn in ("count", "count_distinct")]
    rows = rows.withColumns({c: F.when(F.col("_there"), F.col(c)).otherwise(F.lit(v)) for c, v in (absent | dict.fromkeys(counts, 0)).items()})
    source = rows if how == "pre" else base
    if how == "pre":
        rows = source = insert(rows)
    for g in sets:
        totals = totals_of(source, sets, g, named)
        if g:
            other = totals.withColumnsRenamed({k: f"_of_{k}" for k in g})
            rows = rows.join(other, null_safe(g), "left").drop(*[f"_of_{k}" for k in g])
        else:
            rows = join_totals(rows, totals, g)
    shares = [share(F.col(column_of(named, t)), F.col(total(sets, keys_of(group_by, t, same_columns), column_of(named, t))), scale).alias(t.alias) for t in terms]
    return rows.select(*group_by, *shares, *[a.alias for a in aggregates])


def fill_post(fact: DataFrame, group_by: tuple[str, ...], t: Vertical, kind: str | DataFrame = "observed", **options) -> DataFrame:
    """Vertical percentages with 0 for absent cells, NULL where the group's total is zero or NULL."""
    return filled(fact, group_by, [t], how="post", kind=kind, **options)


def prefilled_fact(fact: DataFrame, group_by: tuple[str, ...], by: tuple[str, ...], measure: str, kind: str | DataFrame = "observed") -> DataFrame:
    """The fact with one row of measure 0 per absent cell, flagged ``_filled``, for many queries on it. Row counts over it count those rows too."""
    groups = tuple(k for k in group_by if k not in by)
    gaps = missing_cells(fact, groups, by, kind).withColumn(measure, F.lit(0).cast(fact.schema[measure].dataType)).withColumn("_filled", F.lit(True))
    return fact.select(*group_by, measure).withColumn("_filled", F.lit(False)).unionByName(gaps)
