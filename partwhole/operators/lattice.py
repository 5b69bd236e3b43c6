"""Several vertical terms with different 100 % groups, computed along the lattice of dimensions."""

from __future__ import annotations

from math import prod

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.storage import insert
from ..spec import Aggregate, Vertical, share
from .vertical import cells, column_of, groupings, join_totals, keys_of, measures, total, vertical

#: Other ways to the same rows, by the vertical plan that takes them.
PLANS = {"windows": "agg_window", "from_cells": "totals_from_cells", "from_fact": "totals_from_fact", "grouping_sets": "shared_scan"}


def plan_lattice(cell_keys: tuple[str, ...], nodes: list[tuple[str, ...]], ndv: dict[str, int] | None = None) -> list[tuple[tuple[str, ...], tuple[str, ...]]]:
    """``(node, parent)`` in an order to compute: each from its smallest superset that is planned before it."""
    size = lambda n: prod((ndv or {}).get(k, 10) for k in n)
    done, plan = [tuple(cell_keys)], []
    for node in sorted(dict.fromkeys(map(tuple, nodes)), key=lambda n: (-len(n), -size(n), n)):
        parent = min((d for d in done if set(node) <= set(d)), key=lambda d: (size(d), len(d), d))
        plan.append((node, parent))
        done.append(node)
    return plan


def lattice(fact: DataFrame, group_by: tuple[str, ...], terms: list[Vertical], how: str = "bottom_up", ndv: dict[str, int] | None = None, aggregates: list[Aggregate] = (), scale: int = 1, same_columns: str = "error") -> DataFrame:
    """Vertical terms by ``how``: bottom_up, from_cells, from_fact, grouping_sets or windows. m groupings cost m + 1 aggregations."""
    if how in PLANS:
        return vertical(fact, group_by, terms, aggregates, strategy=PLANS[how], scale=scale, same_columns=same_columns)
    if how != "bottom_up":
        raise ValueError(f"unknown lattice plan {how}")
    named, groups = measures(terms), groupings(group_by, terms, same_columns)
    base = insert(cells(fact, group_by, terms, aggregates))
    level = {tuple(group_by): base}
    for node, parent in plan_lattice(group_by, groups, ndv):
        if node not in level:
            level[node] = level[parent].groupBy(*node).agg(*[F.sum(c).alias(c) for c in named.values()])
    rows = base
    for g in groups:
        rows = join_totals(rows, level[g].select(*g, *[F.col(c).alias(total(groups, g, c)) for c in named.values()]), g)
    shares = [share(F.col(column_of(named, t)), F.col(total(groups, keys_of(group_by, t, same_columns), column_of(named, t))), scale).alias(t.alias) for t in terms]
    return rows.select(*group_by, *shares, *[a.alias for a in aggregates])
