"""The experiment workloads on the given tables, each by every method."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from .operators.horizontal import horizontal
from .operators.olap import olap_detail, olap_horizontal
from .operators.vertical import vertical
from .sources.storage import EMPLOYEE_SQL, SALES_LINES_SQL, SALES_SQL, employee, sales, sales_lines
from .spec import Horizontal, Vertical


@dataclass(frozen=True)
class Workload:
    """``cents`` are whole numbers, so sums are exact in any order."""

    fact: object
    sql: str
    groups: tuple[str, ...]
    by: tuple[str, ...]
    measure: str = "cents"

    @property
    def keys(self) -> tuple[str, ...]:
        return (*self.groups, *self.by)

    def term(self) -> Vertical:
        return Vertical(self.measure, self.by if self.groups else None)

    def across(self) -> Horizontal:
        return Horizontal(self.measure, self.by, "pct", domain(self.by))


WORKLOADS = {
    "e1": Workload(employee, EMPLOYEE_SQL, (), ("linestatus",)),
    "e2": Workload(employee, EMPLOYEE_SQL, ("linestatus",), ("returnflag",)),
    "e3": Workload(employee, EMPLOYEE_SQL, ("linestatus",), ("linenumber", "returnflag")),
    "e4": Workload(employee, EMPLOYEE_SQL, ("linestatus", "linenumber"), ("quantity", "returnflag")),
    "s1": Workload(sales_lines, SALES_LINES_SQL, (), ("dweek",)),
    "s2": Workload(sales_lines, SALES_LINES_SQL, ("month",), ("dweek",)),
    "s3": Workload(sales_lines, SALES_LINES_SQL, ("dept",), ("dweek", "month")),
    "s4": Workload(sales_lines, SALES_LINES_SQL, ("dept", "store"), ("dweek", "month")),
    "s4r": Workload(sales, SALES_SQL, ("brand", "city"), ("dweek", "month")),
}
#: Declared breakdown values, so that results have one schema whatever rows there are. Fixed values.
DOMAINS = {
    "linestatus": ("F", "O"),
    "returnflag": ("A", "N", "R"),
    "linenumber": tuple(range(1, 8)),
    "quantity": tuple(range(1, 51)),
    "dweek": tuple(range(1, 8)),
    "month": tuple(range(1, 13)),
}


def domain(by: tuple[str, ...]) -> tuple[tuple, ...]:
    out: list[tuple] = [()]
    for c in by:
        out = [(*a, v) for a in out for v in DOMAINS[c]]
    return tuple(out)


#: Options by method. From ``insert`` on all write their tables, and each differs from ``insert`` in one thing only.
VERTICAL_METHODS = {
    "vertical": {"strategy": "agg_window"},
    "from_cells": {"strategy": "totals_from_cells"},
    "insert": {"strategy": "totals_from_cells", "materialize": "insert", "layout": "same"},
    "layout_diff": {"strategy": "totals_from_cells", "materialize": "insert", "layout": "different"},
    "layout_none": {"strategy": "totals_from_cells", "materialize": "insert"},
    "update": {"strategy": "totals_from_cells", "materialize": "update", "layout": "same"},
    "totals_from_fact": {"strategy": "totals_from_fact", "materialize": "insert", "layout": "same"},
    "shared_scan": {"strategy": "shared_scan", "materialize": "insert", "layout": "same"},
}
HORIZONTAL_METHODS = {
    "h_from_vertical": {"strategy": "from_vertical", "dispatch": "case"},
    "h_from_fact": {"strategy": "from_fact", "dispatch": "case"},
    "h_from_cells": {"strategy": "from_cells", "dispatch": "hash"},
}
BASELINES = ("olap", "olap_horizontal")
METHODS = (*VERTICAL_METHODS, *HORIZONTAL_METHODS, *BASELINES)


def run_method(fact: DataFrame, w: Workload, method: str) -> DataFrame:
    """The workload over ``fact`` by one of METHODS."""
    if method in VERTICAL_METHODS:
        options = dict(VERTICAL_METHODS[method])
        if not w.groups and options["strategy"] == "agg_window":
            options["strategy"] = "totals_from_cells"
        return vertical(fact, w.keys, [w.term()], **options)
    if method in HORIZONTAL_METHODS:
        return horizontal(fact, w.groups, w.across(), **HORIZONTAL_METHODS[method])
    if method == "olap_horizontal":
        return olap_horizontal(fact, w.groups, w.across())
    return olap_detail(fact, w.keys, w.term())


def run_workload(spark: SparkSession, sf_dir: str, name: str, method: str) -> DataFrame:
    w = WORKLOADS[name]
    return run_method(w.fact(spark, sf_dir), w, method)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return run_workload(spark, sf_dir, "e2", "vertical")
