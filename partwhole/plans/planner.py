"""Chooses and runs the plan of a percentage query."""

from __future__ import annotations

import re
from dataclasses import dataclass
from math import prod

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators.gaps import filled
from ..operators.horizontal import horizontal, rejoin, several
from ..operators.lattice import lattice
from ..operators.olap import both
from ..operators.vertical import groupings, join_totals, keys_of, vertical
from ..rules import validate
from ..spec import Aggregate, Horizontal, PercentQuery, Vertical, ordinary

FEW_VALUES = 20  # a column with at most so many distinct values is of low cardinality
CASE_SLOTS = 4  # up to here one test per slot and row costs no more than a second aggregation
ROWS_PER_TASK = 200_000  # cells that one task should have to sort

#: Options and the kinds of terms they go with; others are an error, as is an option without such a term.
DOWN = {"vertical_strategy", "join", "materialize", "layout", "same_columns", "fill", "grid", "lattice", "ordered"}
ACROSS = {"horizontal_strategy", "dispatch", "shape", "max_columns", "other_slot"}
ANY = {"policy", "scale", "stats"}


@dataclass(frozen=True)
class Choice:
    strategy: str
    reason: str
    join: str = "auto"


def choose_horizontal(policy: str, by_ndv: list[int], n: float = 0, slots: int = 0, cells: float = 0) -> Choice:
    """``paper``: straight from the fact for at most two low-cardinality BY columns. ``cost``: tests per row against a pass over cells."""
    if policy == "paper":
        few = len(by_ndv) <= 2 and all(v <= FEW_VALUES for v in by_ndv)
        return Choice("from_fact" if few else "from_vertical", f"{len(by_ndv)} BY columns, distinct values {by_ndv}")
    if policy != "cost":
        raise ValueError(f"unknown policy {policy}")
    direct, staged = n * max(slots, 1), n * (CASE_SLOTS + 0.5) + cells * max(slots, 1)
    if n and cells:
        return Choice("from_fact" if direct <= staged and slots <= FEW_VALUES else "from_cells", f"tests {direct:.3g} against {staged:.3g}")
    return Choice("from_fact" if slots <= CASE_SLOTS else "from_cells", f"{slots} slots")


def choose_vertical(terms: list[Vertical], group_by: tuple[str, ...], distinct: dict[str, int] | None = None, tasks: int = 200) -> Choice:
    """A window over cells, unless its groups are too few to keep the tasks busy: then totals are broadcast to the cells where they are."""
    groups = groupings(group_by, terms, "hundred")
    if groups == [()]:
        return Choice("totals_from_cells", "one total row: a window would gather all cells in one task")
    if distinct:
        cells = prod(distinct.get(k, 1) for k in group_by)
        fewest = min(prod(distinct.get(k, 1) for k in g) for g in groups)
        if fewest < tasks and cells > fewest * ROWS_PER_TASK:
            return Choice("totals_from_cells", f"{fewest} groups for {cells} cells: totals are broadcast, cells stay where they are", "broadcast")
    return Choice("agg_window", "one scan, totals as a window over cells")


def ndv(fact: DataFrame, cols: tuple[str, ...]) -> list[int]:
    row = fact.agg(*[F.approx_count_distinct(c).alias(c) for c in cols]).first()
    return [row[c] for c in cols]


def estimated_rows(fact: DataFrame) -> float:
    """Rows of the fact by the optimizer's statistics, without a job; 0 where it knows nothing."""
    stats = fact._jdf.queryExecution().optimizedPlan().stats()
    if stats.rowCount().isDefined():
        return float(str(stats.rowCount().get()))
    size = float(str(stats.sizeInBytes()))
    return 0 if size > 1e18 else size / max(1, fact._jdf.schema().defaultSize())


def kinds(q: PercentQuery) -> tuple[list[Vertical], list[Horizontal], list[Aggregate]]:
    return tuple([t for t in q.terms if isinstance(t, k)] for k in (Vertical, Horizontal, Aggregate))


def check_options(q: PercentQuery) -> None:
    """Raises for an option that is unknown, or that the terms of the query leave without effect."""
    down, across, _ = kinds(q)
    o = q.options
    for name in o:
        if name not in DOWN | ACROSS | ANY:
            raise ValueError(f"unknown option {name}")
        if name in DOWN and not down or name in ACROSS and not across:
            raise ValueError(f"option {name} has no term to go with")
    clash = [("fill", {"vertical_strategy", "lattice", "join", "materialize", "layout"}), ("lattice", {"vertical_strategy", "join", "materialize", "layout"})]
    for name, others in clash:
        if o.get(name, "none") != "none" and (found := others & o.keys()):
            raise ValueError(f"option {name} has a plan of its own, without {', '.join(sorted(found))}")
    if down and across and (found := (o.keys() & (DOWN | ACROSS)) - {"same_columns"}):
        raise ValueError(f"vertical and horizontal terms together have one plan, without {', '.join(sorted(found))}")
    if len(across) > 1 and (found := {"horizontal_strategy", "shape", "max_columns"} & o.keys()):
        raise ValueError(f"several horizontal terms have one plan, without {', '.join(sorted(found))}")


def choose(fact: DataFrame, q: PercentQuery) -> Choice:
    """The strategy that :func:`run` takes for the query, and why."""
    down, across, _ = kinds(q)
    o = q.options
    stats = o.get("stats", {})
    if down and across:
        return Choice("both", "vertical and horizontal terms from cells at all columns")
    if down:
        for name in ("fill", "lattice", "vertical_strategy"):
            if o.get(name, "none") not in ("none", "auto"):
                return Choice(o[name] if name != "fill" else f"fill_{o[name]}", f"option {name}", o.get("join", "auto"))
        return choose_vertical(down, q.group_by, stats.get("distinct"), int(fact.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    if len(across) > 1:
        return Choice("one pass", f"{len(across)} terms share it")
    if across:
        if o.get("horizontal_strategy", "auto") != "auto":
            return Choice(o["horizontal_strategy"], "option horizontal_strategy")
        t, policy = across[0], o.get("policy", "cost")
        wide = len(t.domain) if t.domain is not None else CASE_SLOTS + 1
        n = stats.get("rows") or estimated_rows(fact)
        groups = prod(stats.get("distinct", {}).get(k, FEW_VALUES) for k in q.group_by)
        return choose_horizontal(policy, ndv(fact, t.by) if policy == "paper" else [], n, wide, stats.get("cells") or min(n, groups * wide))
    return Choice("aggregate", "no percentage")


def ordering(text: str) -> Column:
    """A sort column from ``name [ASC | DESC]``."""
    m = re.fullmatch(r"(.+?)(?:\s+(ASC|DESC))?", text.strip(), re.IGNORECASE | re.DOTALL)
    column = F.expr(m[1])
    return column.desc() if (m[2] or "").upper() == "DESC" else column.asc()


def run(fact: DataFrame, q: PercentQuery) -> DataFrame | list[DataFrame]:
    """The result of a validated query. Options are honoured or raise; with ``max_columns`` it is a list of parts, all filtered and ordered alike."""
    validate(q)
    check_options(q)
    o, group_by = q.options, q.group_by
    rows = fact.where(q.where) if q.where else fact
    down, across, plain = kinds(q)
    scale, same = o.get("scale", 1), o.get("same_columns", "error")
    choice = choose(rows, q)
    if down and across:
        out = both(rows, group_by, down, across, plain, scale, same)
    elif down:
        if o.get("fill", "none") != "none":
            out = filled(rows, group_by, down, plain, o["fill"], o.get("grid", "observed"), scale, same)
        elif o.get("lattice", "none") != "none":
            out = lattice(rows, group_by, down, o["lattice"], aggregates=plain, scale=scale, same_columns=same)
        else:
            out = vertical(rows, group_by, down, plain, choice.strategy, o.get("join", choice.join), o.get("materialize", "none"), o.get("layout", "none"), scale, same)
    elif len(across) > 1:
        out = several(rows, group_by, across, plain, o.get("dispatch", "hash"), scale, o.get("other_slot", False))
    elif across:
        dispatch = o.get("dispatch", "hash" if choice.strategy == "from_cells" else "case")
        out = horizontal(rows, group_by, across[0], plain, choice.strategy, dispatch, o.get("shape", "columns"), o.get("max_columns"), scale, o.get("other_slot", False))
    else:
        out = rows.groupBy(*group_by).agg(*[ordinary(rows, a) for a in plain])
    if isinstance(out, list):
        return [arranged(p, q, down, True) for p in having_parts(out, q)]
    return arranged(out.where(q.having) if q.having else out, q, down)


def having_parts(parts: list[DataFrame], q: PercentQuery) -> list[DataFrame]:
    """Parts of a split result without the groups that HAVING drops, judged on the whole row."""
    if not q.having:
        return parts
    whole = rejoin(parts, q.group_by).where(q.having).select(*q.group_by)
    return [join_totals(p, whole, q.group_by) for p in parts]


def arranged(out: DataFrame, q: PercentQuery, down: list[Vertical], part: bool = False) -> DataFrame:
    """``out`` in the order asked for; a part of a split result by those columns that it has."""
    if q.order_by:
        order = [ordering(c) for c in q.order_by if not part or c.split()[0] in out.columns]
    elif q.options.get("ordered") and down:
        order = [F.col(c) for c in dict.fromkeys((*keys_of(q.group_by, down[0], "hundred"), *q.group_by))]
    else:
        order = []
    return out.orderBy(*order) if order else out


def explain_percent(fact: DataFrame, q: PercentQuery) -> str:
    """The choice that ``run`` makes, its reason, and the formatted plan (of every part)."""
    c = choose(fact.where(q.where) if q.where else fact, q)
    made = run(fact, q)
    mode = fact.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted")
    plans = [f._jdf.queryExecution().explainString(mode) for f in (made if isinstance(made, list) else [made])]
    return f"{c.strategy}: {c.reason}\n" + "\n".join(plans)
