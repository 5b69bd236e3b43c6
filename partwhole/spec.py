"""What a percentage query asks for, apart from how it is evaluated."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: How measures of type double or float are summed unless a term says otherwise: digits in all, and after the point.
DOUBLE_AS = (38, 12)


class PercentRuleError(ValueError):
    """A query that breaks usage rule ``rule``."""

    def __init__(self, rule: str, text: str):
        super().__init__(f"{rule}: {text}")
        self.rule = rule


@dataclass(frozen=True)
class Vertical:
    """One share per row: cell sum over the sum of its 100 % group.

    ``by`` lists what a group is split into; the group is named by the rest of
    the grouping columns. Without ``by`` all rows are one group. ``decimal``
    (precision, scale) is what the measure is summed as.
    """

    measure: str = "1"
    by: tuple[str, ...] | None = None
    alias: str = "pct"
    decimal: tuple[int, int] | None = None


@dataclass(frozen=True)
class Horizontal:
    """All shares of one 100 % group in one row, a column per combination of ``by`` values.

    ``domain`` declares the combinations; without it they are read from the data.
    """

    measure: str = "1"
    by: tuple[str, ...] = ()
    alias: str = "pct"
    domain: tuple[tuple, ...] | None = None
    decimal: tuple[int, int] | None = None


@dataclass(frozen=True)
class Aggregate:
    """An ordinary aggregate of the same grouping: sum, count, avg, min, max or count_distinct."""

    fn: str
    measure: str = "1"
    alias: str = "agg"
    decimal: tuple[int, int] | None = None


@dataclass(frozen=True)
class PercentQuery:
    """A whole query; ``options`` go to the planner."""

    group_by: tuple[str, ...] = ()
    terms: tuple = ()
    where: str | None = None
    having: str | None = None
    order_by: tuple[str, ...] = ()
    options: dict = field(default_factory=dict)


def literal(measure: str) -> bool:
    return measure.strip().lstrip("-").isdigit()


def kind_of(fact: DataFrame, measure: str) -> T.DataType:
    return T.LongType() if literal(measure) else fact.select(F.expr(measure)).schema[0].dataType


def amount(fact: DataFrame, measure: str, decimal: tuple[int, int] | None = None) -> Column:
    """What is summed for a measure over ``fact``, in a type whose sums do not depend on the order of rows.

    Whole numbers and decimals stay what they are; text is an error. Doubles become decimals of
    ``DOUBLE_AS``, and one that loses digits by it raises instead of being rounded away.
    With ``decimal`` the measure is cast to that, rounding as asked for.
    """
    kind = kind_of(fact, measure)
    value = F.lit(int(measure)) if literal(measure) else F.expr(measure)
    if decimal:
        return value.cast(f"decimal({decimal[0]},{decimal[1]})")
    if isinstance(kind, T.IntegralType):
        return value.cast("long")
    if isinstance(kind, T.DecimalType):
        return value
    if not isinstance(kind, T.FractionalType):
        raise TypeError(f"{measure} is {kind.simpleString()}, not a number")
    exact = value.cast("double").cast(f"decimal({DOUBLE_AS[0]},{DOUBLE_AS[1]})")
    kept = value.isNull() | (F.abs(exact.cast("double") - value.cast("double")) <= F.abs(value.cast("double")) * 1e-9)
    return F.when(kept, exact).otherwise(F.raise_error(F.lit(f"{measure} has digits beyond decimal{DOUBLE_AS}: state decimal=(precision, scale)")).cast(f"decimal({DOUBLE_AS[0]},{DOUBLE_AS[1]})"))


def share(part: Column, whole: Column, scale: int = 1) -> Column:
    """Division in double; NULL where the whole is zero or NULL."""
    return F.try_divide(part.cast("double") * scale if scale != 1 else part.cast("double"), whole.cast("double"))


@dataclass(frozen=True)
class Rolled:
    """An ordinary aggregate as columns of partial results, how they add up, and what they give in the end."""

    parts: dict[str, Column]
    again: dict[str, Column]
    result: Column


def rolled(fact: DataFrame, a: Aggregate, name: str) -> Rolled:
    """``a`` over ``fact`` by way of cells; partial columns begin with ``name``.

    Numbers come out as doubles, counts as longs; ``min`` and ``max`` of other types keep their type, and
    ``count`` takes any type. ``count_distinct`` keeps the set of values.
    """
    col, value = F.col, F.lit(1) if literal(a.measure) else F.expr(a.measure)
    if a.fn == "count":
        return Rolled({name: F.count(value)}, {name: F.sum(name)}, F.coalesce(name, F.lit(0)))
    if a.fn in ("min", "max"):
        form = F.min if a.fn == "min" else F.max
        number = isinstance(kind_of(fact, a.measure), T.NumericType)
        return Rolled({name: form(value)}, {name: form(name)}, col(name).cast("double") if number else col(name))
    if a.fn == "sum":
        return Rolled({name: F.sum(amount(fact, a.measure, a.decimal))}, {name: F.sum(name)}, col(name).cast("double"))
    if a.fn == "avg":
        n = f"{name}_n"
        parts = {name: F.sum(amount(fact, a.measure, a.decimal)), n: F.count(value)}
        return Rolled(parts, {name: F.sum(name), n: F.sum(n)}, F.try_divide(col(name).cast("double"), col(n).cast("double")))
    return Rolled({name: F.collect_set(value)}, {name: F.array_distinct(F.flatten(F.collect_list(name)))}, F.size(name).cast("long"))


def ordinary(fact: DataFrame, a: Aggregate) -> Column:
    """The aggregate straight over rows, in a form that gives the same bits in any order of them."""
    if a.fn == "count_distinct":
        return F.count_distinct(F.lit(1) if literal(a.measure) else F.expr(a.measure)).alias(a.alias)
    if a.fn == "avg":
        r = rolled(fact, a, "_x")
        return F.try_divide(r.parts["_x"].cast("double"), r.parts["_x_n"].cast("double")).alias(a.alias)
    form = rolled(fact, a, "_x").parts["_x"]
    number = a.fn == "sum" or a.fn in ("min", "max") and isinstance(kind_of(fact, a.measure), T.NumericType)
    return (form.cast("double") if number else form).alias(a.alias)
