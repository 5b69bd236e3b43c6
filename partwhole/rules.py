"""Usage rules of percentage queries."""

from __future__ import annotations

from .spec import Aggregate, Horizontal, PercentQuery, PercentRuleError, Vertical


def total_keys(group_by: tuple[str, ...], by: tuple[str, ...] | None) -> tuple[str, ...]:
    """Names of the 100 % groups of a vertical term."""
    return () if by is None else tuple(k for k in group_by if k not in by)


def validate(q: PercentQuery) -> None:
    """Raises :class:`PercentRuleError` with the id of the broken rule."""
    vertical = [t for t in q.terms if isinstance(t, Vertical)]
    horizontal = [t for t in q.terms if isinstance(t, Horizontal)]
    if len(set(q.group_by)) != len(q.group_by):
        raise PercentRuleError("V5", "a grouping column is listed twice")
    if vertical and not q.group_by:
        raise PercentRuleError("V1", "a vertical percentage needs grouping columns")
    for t in vertical:
        if t.by is None:
            continue
        if not t.by or not set(t.by) <= set(q.group_by):
            raise PercentRuleError("V2", "BY must be a non-empty part of the grouping columns")
        if set(t.by) == set(q.group_by) and q.options.get("same_columns", "error") == "error":
            raise PercentRuleError("S1", "BY equals the grouping columns; same_columns='hundred' makes every row 100 %")
    if q.options.get("ordered") and len({t.by for t in vertical}) > 1:
        raise PercentRuleError("V5", "groups are contiguous for all terms only if they share BY")
    for t in horizontal:
        if not t.by:
            raise PercentRuleError("H2", "a horizontal percentage needs BY")
        if set(t.by) & set(q.group_by):
            raise PercentRuleError("H2", "BY and the grouping columns must not overlap")
    for t in q.terms:
        if isinstance(t, Aggregate) and t.fn not in ("sum", "count", "avg", "min", "max", "count_distinct"):
            raise PercentRuleError("V3", f"unknown aggregate {t.fn}")
    names = [t.alias for t in q.terms]
    if len(set(names)) != len(names):
        raise PercentRuleError("V4", "two terms have one alias")
