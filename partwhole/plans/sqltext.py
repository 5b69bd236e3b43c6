"""SQL text: an extended SELECT read into a query, and plain Spark SQL written for a plan.

Grammar of the extension::

    SELECT item, ... FROM source [WHERE p] [GROUP BY cols] [HAVING p] [ORDER BY col [ASC | DESC], ...]
    source := name | (SELECT ...) [[AS] name]
    item := expression [[AS] alias] over grouping columns and calls
    call := vertical_pct(expr [BY cols]) | horizontal_pct(expr BY cols) | fn(expr) | count(DISTINCT expr)

HAVING may use calls, too. A horizontal call stands alone and gives one column for each slot, where it stands.
"""

from __future__ import annotations

import datetime
import decimal
import re
import uuid
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from ..rules import validate
from ..spec import DOUBLE_AS, Aggregate, Horizontal, PercentQuery, Vertical, kind_of, literal

CLAUSES = ("SELECT", "FROM", "WHERE", "GROUP BY", "HAVING", "ORDER BY")
CALLS = ("vertical_pct", "horizontal_pct", "sum", "count", "avg", "min", "max")
NAME = re.compile(r"[A-Za-z_]\w*|`[^`]+`")


def depths(text: str) -> list[int]:
    """Nesting of every character in parentheses; -1 within quotes."""
    out, depth, quote = [], 0, ""
    for c in text:
        if quote:
            out.append(-1)
            quote = "" if c == quote else quote
            continue
        if c in "'\"`":
            quote = c
            out.append(-1)
            continue
        if c == ")":
            depth -= 1
        out.append(depth)
        if c == "(":
            depth += 1
    if quote or depth:
        raise ValueError("unbalanced quotes or parentheses")
    return out


def split_top(text: str) -> list[str]:
    """Parts between commas outside parentheses and quotes."""
    at = [i for i, (c, d) in enumerate(zip(text, depths(text), strict=True)) if c == "," and d == 0]
    return [text[a + 1 : b].strip() for a, b in zip([-1, *at], [*at, len(text)], strict=True)]


def clauses(text: str) -> dict[str, str]:
    """The clauses of a SELECT, by keywords outside parentheses and quotes; they must come in their order."""
    text = text.strip().rstrip(";").strip()
    depth = depths(text)
    found = []
    for m in re.finditer(r"\b(SELECT|FROM|WHERE|GROUP\s+BY|HAVING|ORDER\s+BY|LIMIT|UNION|JOIN)\b", text, re.IGNORECASE):
        if depth[m.start()] == 0:
            found.append((re.sub(r"\s+", " ", m[1].upper()), m.start(), m.end()))
    order = [CLAUSES.index(k) if k in CLAUSES else -1 for k, _, _ in found]
    if not order or order[:2] != [0, 1] or -1 in order or sorted(set(order)) != order or found[0][1]:
        raise ValueError("not a percentage query")
    ends = [s for _, s, _ in found[1:]] + [len(text)]
    return {k: text[e:end].strip() for (k, _, e), end in zip(found, ends, strict=True)}


def calls(text: str) -> list[tuple[int, int, str, str]]:
    """``(start, end, function, arguments)`` of the outermost calls of aggregates in an expression."""
    out, at, depth = [], 0, depths(text)
    for m in re.finditer(r"\b(\w+)\s*\(", text):
        if m.start() < at or depth[m.start()] < 0 or m[1].lower() not in CALLS:
            continue
        level, end = depth[m.end() - 1], m.end()
        while not (text[end] == ")" and depth[end] == level):
            end += 1
        out.append((m.start(), end + 1, m[1].lower(), text[m.end() : end].strip()))
        at = end + 1
    return out


def columns(text: str) -> tuple[str, ...]:
    out = tuple(c.strip() for c in split_top(text)) if text else ()
    for c in out:
        if not re.fullmatch(NAME, c):
            raise ValueError(f"{c} is not a column name")
    return tuple(c.strip("`") for c in out)


@dataclass(frozen=True)
class Parsed:
    """An extended SELECT: its source, the query, and the items in their order (an expression over result columns and its name; no name for slots)."""

    source: str
    query: PercentQuery
    items: tuple[tuple[str, str | None], ...]


def term(fn: str, body: str, name: str) -> Vertical | Horizontal | Aggregate:
    """The term of one call."""
    level = depths(body)
    by = [m for m in re.finditer(r"\s+BY\s+", body, re.IGNORECASE) if level[m.start()] == 0]
    if len(by) > 1 or by and fn not in ("vertical_pct", "horizontal_pct"):
        raise ValueError(f"BY has no meaning in {fn}({body})")
    measure = body[: by[0].start()].strip() if by else body
    listed = columns(body[by[0].end() :]) if by else None
    if not measure:
        raise ValueError(f"{fn} needs an expression")
    if fn == "vertical_pct":
        return Vertical(measure, listed, name)
    if fn == "horizontal_pct":
        return Horizontal(measure, listed or (), name)
    if fn == "count" and (m := re.fullmatch(r"DISTINCT\s+(.+)", measure, re.IGNORECASE | re.DOTALL)):
        return Aggregate("count_distinct", m[1], name)
    return Aggregate(fn, "1" if measure == "*" else measure, name)


def read(text: str) -> Parsed:
    """Parses an extended SELECT; what is not understood raises."""
    c = clauses(text)
    group, terms, items = columns(c.get("GROUP BY", "")), [], []

    def named(fn: str, body: str, alias: str | None = None) -> str:
        made = term(fn, body, alias or f"_call{len(terms)}")
        if alias is None and (same := [t for t in terms if type(t) is type(made) and {**vars(t), "alias": ""} == {**vars(made), "alias": ""}]):
            return same[0].alias
        terms.append(made)
        return made.alias

    def over(expression: str) -> str:
        for a, b, fn, body in reversed(calls(expression)):
            if fn == "horizontal_pct":
                raise ValueError("a horizontal call stands alone")
            expression = expression[:a] + f"`{named(fn, body)}`" + expression[b:]
        return expression

    for k, item in enumerate(split_top(c["SELECT"])):
        depth = depths(item)
        m = re.fullmatch(r"(.+?)\s+AS\s+(\w+|`[^`]+`)", item, re.IGNORECASE | re.DOTALL) or re.fullmatch(r"(.*[\w)`'\"])\s+(\w+|`[^`]+`)", item, re.DOTALL)
        if m and (depth[m.start(2)] not in (0, -1) or m[2].upper() in ("END", "NULL", "TRUE", "FALSE")):
            m = None
        expression, alias = (m[1].strip(), m[2].strip("`")) if m else (item, None)
        found = calls(expression)
        if len(found) == 1 and found[0][:2] == (0, len(expression)):
            name = named(found[0][2], found[0][3], alias or f"{found[0][2]}_{k}")
            items.append((f"`{name}`", None if found[0][2] == "horizontal_pct" else name))
            if found[0][2] == "horizontal_pct":
                items[-1] = (name, None)
        elif found:
            items.append((over(expression), alias or f"expr_{k}"))
        elif re.fullmatch(NAME, expression):
            if expression.strip("`") not in group:
                raise ValueError(f"{expression} is not a grouping column")
            items.append((f"`{expression.strip('`')}`", alias or expression.strip("`")))
        else:
            items.append((expression, alias or f"expr_{k}"))
    having = over(c["HAVING"]) if "HAVING" in c else None
    order = tuple(split_top(c["ORDER BY"])) if "ORDER BY" in c else ()
    q = PercentQuery(group, tuple(terms), c.get("WHERE"), having, order)
    validate(q)
    return Parsed(c["FROM"], q, tuple(items))


def parse(text: str) -> tuple[str, PercentQuery]:
    """Source and query of an extended SELECT."""
    got = read(text)
    return got.source, got.query


def source_frame(spark: SparkSession, source: str) -> DataFrame:
    """A table or view by name, or a subquery in parentheses."""
    m = re.fullmatch(r"(\(.*\))\s*(?:(?:AS\s+)?\w+)?", source, re.IGNORECASE | re.DOTALL)
    if m:
        return spark.sql(m[1].strip()[1:-1])
    if not re.fullmatch(rf"({NAME.pattern})(\.({NAME.pattern}))*", source):
        raise ValueError(f"{source} is neither a table nor a subquery")
    return spark.table(source)


def percent_sql(spark: SparkSession, text: str, **options) -> DataFrame:
    """Runs an extended SELECT; columns come in the order of its items."""
    from .planner import arranged, kinds, run

    got = read(text)
    q = got.query
    if "max_columns" in options:
        raise ValueError("a SELECT has one result: max_columns splits it")
    out = run(source_frame(spark, got.source), PercentQuery(q.group_by, q.terms, q.where, q.having, (), options))
    other = {t.alias for t in q.terms if not isinstance(t, Horizontal)} | set(q.group_by)
    shown = []
    for expression, name in got.items:
        if name is None:
            shown += [f"`{c}`" for c in out.columns if c not in other and (c == expression or c.startswith(f"{expression}__"))]
        else:
            shown.append(f"{expression} AS `{name}`")
    ordered = arranged(out, PercentQuery(q.group_by, q.terms, order_by=renamed(q.order_by, got.items)), kinds(q)[0])
    return ordered.selectExpr(*shown)


def renamed(order: tuple[str, ...], items: tuple[tuple[str, str | None], ...]) -> tuple[str, ...]:
    """Sort columns that name an item of the SELECT, by its expression."""
    by_name = {name: expression for expression, name in items if name}
    out = []
    for text in order:
        m = re.fullmatch(r"(.+?)(\s+(?:ASC|DESC))?", text.strip(), re.IGNORECASE | re.DOTALL)
        out.append(by_name.get(m[1].strip("`"), m[1]) + (m[2] or ""))
    return tuple(out)


Amount = Callable[[str, tuple[int, int] | None], str]


def amount_sql(measure: str, decimals: tuple[int, int] | None = None) -> str:
    """The summed expression over columns that hold whole cents, the way a measure is stated for DuckDB."""
    if literal(measure):
        return f"CAST({measure} AS BIGINT)"
    return f"CAST({measure} AS DECIMAL({', '.join(map(str, decimals or (18, 2)))}))"


def typed(fact: DataFrame) -> Amount:
    """Spark SQL for the summed expression of measures over ``fact``, by their types."""

    def text(measure: str, decimals: tuple[int, int] | None = None) -> str:
        kind = kind_of(fact, measure)
        if decimals is None and isinstance(kind, T.IntegralType):
            return f"CAST({measure} AS BIGINT)"
        if decimals is None and isinstance(kind, T.DecimalType):
            return f"({measure})"
        return f"CAST({measure} AS DECIMAL({', '.join(map(str, decimals or DOUBLE_AS))}))"

    return text


def aggregate_sql(a: Aggregate, amount: Amount = amount_sql) -> str:
    if a.fn == "count":
        return f"count({a.measure}) AS {a.alias}"
    if a.fn == "count_distinct":
        return f"count(DISTINCT {a.measure}) AS {a.alias}"
    x = amount(a.measure, a.decimal)
    forms = {"sum": f"CAST(sum({x}) AS DOUBLE)", "min": f"CAST(min({x}) AS DOUBLE)", "max": f"CAST(max({x}) AS DOUBLE)", "avg": f"CAST(sum({x}) AS DOUBLE) / nullif(CAST(count({x}) AS DOUBLE), 0)"}
    return f"{forms[a.fn]} AS {a.alias}"


def vertical_statement(table: str, group_by: tuple[str, ...], terms: list[Vertical], aggregates: list[Aggregate] = (), scale: int = 1, same_columns: str = "error", amount: Amount = amount_sql) -> str:
    """One statement: a derived table of cells and one of totals per 100 % grouping, both from the fact."""
    from ..operators.vertical import keys_of

    keys = ", ".join(group_by)
    sums = ", ".join(f"sum({amount(t.measure, t.decimal)}) AS part_{i}" for i, t in enumerate(terms))
    joins, out = "", []
    for i, t in enumerate(terms):
        g = keys_of(group_by, t, same_columns)
        names = "".join(f"{k} AS of_{k}, " for k in g)
        group = f" GROUP BY {', '.join(g)}" if g else ""
        on = " AND ".join(f"c.{k} <=> t{i}.of_{k}" for k in g) or "true"
        joins += f" JOIN (SELECT {names}sum({amount(t.measure, t.decimal)}) AS whole_{i} FROM {table}{group}) t{i} ON {on}"
        by = f" * {scale}" if scale != 1 else ""
        out.append(f"try_divide(CAST(part_{i} AS DOUBLE){by}, CAST(whole_{i} AS DOUBLE)) AS {t.alias}")
    extra = "".join(f", {aggregate_sql(a, amount)}" for a in aggregates)
    shown = ", ".join([f"c.{k}" for k in group_by] + out + [a.alias for a in aggregates])
    return f"SELECT {shown} FROM (SELECT {keys}, {sums}{extra} FROM {table} GROUP BY {keys}) c{joins}"


GENERATED = ("totals_from_cells", "totals_from_fact", "derived_single_stmt", "insert", "update", "from_fact", "from_cells", "from_vertical")


def to_spark_sql(table: str, q: PercentQuery, strategy: str | None = None, spark: SparkSession | None = None) -> list[str]:
    """The statements of a plan in plain Spark SQL, to be run in their order; the last one is the result.

    Vertical: ``totals_from_cells`` (temporary views), ``totals_from_fact`` or ``derived_single_stmt`` (one statement),
    ``insert`` (tables of cells, totals and result) and ``update`` (the table of cells is made anew with the
    shares and takes the old one's name: files cannot change in place). Horizontal: ``from_cells``, ``from_vertical`` and
    ``from_fact``. Slots that are not declared are fed back: with ``spark`` they are read from the table
    first. Without, an undeclared domain is an error. ``spark`` also gives the measures' types; without,
    they are taken for money of two decimals. Names of views and tables are new each time.
    """
    from ..operators.horizontal import slots

    down = [t for t in q.terms if isinstance(t, Vertical)]
    across = [t for t in q.terms if isinstance(t, Horizontal)]
    plain = [t for t in q.terms if isinstance(t, Aggregate)]
    if down and across or len(across) > 1 or q.options:
        raise ValueError("statements are written for vertical terms, or for one horizontal term, without options")
    strategy = strategy or ("from_cells" if across else "totals_from_cells")
    if strategy not in GENERATED or (strategy.startswith("from_") != bool(across)):
        raise ValueError(f"no statements for {strategy}")
    tag = uuid.uuid4().hex[:12]
    rows = f"(SELECT * FROM {table}{f' WHERE {q.where}' if q.where else ''})"
    amount = typed(spark.table(table)) if spark else amount_sql
    order = f" ORDER BY {', '.join(q.order_by)}" if q.order_by else ""
    wrap = lambda s: f"SELECT * FROM ({s}){f' WHERE {q.having}' if q.having else ''}{order}" if q.having or order else s
    if down:
        *before, last = vertical_statements(rows, q.group_by, down, plain, strategy, amount, tag)
    else:
        t = across[0]
        if t.domain is None and spark is None:
            raise ValueError("slots must be declared, or read with spark")
        found = t.domain if t.domain is not None else slots(spark.table(table).where(q.where) if q.where else spark.table(table), t.by)
        *before, last = horizontal_statements(rows, q.group_by, t, found, plain, strategy, amount, tag)
    return [*before, wrap(last)]


def vertical_statements(rows: str, keys: tuple[str, ...], terms: list[Vertical], plain: list[Aggregate], strategy: str, amount: Amount, tag: str) -> list[str]:
    from ..operators.vertical import keys_of

    if strategy in ("totals_from_fact", "derived_single_stmt"):
        return [vertical_statement(rows, keys, terms, plain, amount=amount)]
    stored = strategy in ("insert", "update")
    make = (lambda n, s: f"CREATE TABLE {n} USING parquet AS {s}") if stored else (lambda n, s: f"CREATE OR REPLACE TEMPORARY VIEW {n} AS {s}")
    cells, listed = f"cells_{tag}", ", ".join(keys)
    sums = ", ".join(f"sum({amount(t.measure, t.decimal)}) AS part_{i}" for i, t in enumerate(terms))
    extra = "".join(f", {aggregate_sql(a, amount)}" for a in plain)
    out = [make(cells, f"SELECT {listed}, {sums}{extra} FROM {rows} GROUP BY {listed}")]
    joins = ""
    for i, t in enumerate(terms):
        g = keys_of(keys, t)
        out.append(make(f"totals_{tag}_{i}", f"SELECT {''.join(f'{k} AS of_{k}, ' for k in g)}sum(part_{i}) AS whole_{i} FROM {cells}{' GROUP BY ' + ', '.join(g) if g else ''}"))
        joins += f" JOIN totals_{tag}_{i} t{i} ON {' AND '.join(f'c.{k} <=> t{i}.of_{k}' for k in g) or 'true'}"
    shares = ", ".join(f"try_divide(CAST(c.part_{i} AS DOUBLE), CAST(whole_{i} AS DOUBLE)) AS {t.alias}" for i, t in enumerate(terms))
    shown = f"SELECT {', '.join(f'c.{k}' for k in keys)}, {shares}{''.join(f', c.{a.alias}' for a in plain)} FROM {cells} c{joins}"
    if strategy == "insert":
        return [*out, make(f"result_{tag}", shown), f"SELECT * FROM result_{tag}"]
    if strategy == "update":
        return [*out, make(f"cells_{tag}_next", shown), f"DROP TABLE {cells}", f"ALTER TABLE cells_{tag}_next RENAME TO {cells}", f"SELECT * FROM {cells}"]
    return [*out, shown]


def horizontal_statements(rows: str, keys: tuple[str, ...], t: Horizontal, found: tuple[tuple, ...], plain: list[Aggregate], strategy: str, amount: Amount, tag: str) -> list[str]:
    from ..operators.horizontal import names

    listed, cell = ", ".join(keys), ", ".join((*keys, *t.by))
    group = f" GROUP BY {listed}" if keys else ""
    lead = f"{listed}, " if keys else ""
    view = lambda n, s: f"CREATE OR REPLACE TEMPORARY VIEW {n}_{tag} AS {s}"
    tests = [" AND ".join(f"{c} <=> {constant(v)}" for c, v in zip(t.by, values, strict=True)) for values in found]
    cols = [f"`{c}`" for c in names(t, found)]
    ratio = lambda part, whole: f"try_divide(CAST({part} AS DOUBLE), CAST({whole} AS DOUBLE))"
    extra = "".join(f", {aggregate_sql(a, amount)}" for a in plain)
    if strategy == "from_fact":
        m = amount(t.measure, t.decimal)
        shares = ", ".join(f"{ratio(f'coalesce(sum(CASE WHEN {x} THEN {m} END), 0)', f'sum({m})')} AS {c}" for x, c in zip(tests, cols, strict=True))
        return [f"SELECT {lead}{shares}{extra} FROM {rows}{group}"]
    out = [
        view("cells", f"SELECT {cell}, sum({amount(t.measure, t.decimal)}) AS part FROM {rows} GROUP BY {cell}"),
        view("totals", f"SELECT {lead}sum(part) AS whole FROM cells_{tag}{group}"),
        view("slots", f"SELECT DISTINCT {', '.join(t.by)} FROM cells_{tag}"),
    ]
    on = lambda a, b: " AND ".join(f"{a}.{k} <=> {b}.{k}" for k in keys) or "true"
    if strategy == "from_vertical":
        own = ", ".join(f"c.{k}" for k in (*keys, *t.by))
        out.append(view("shares", f"SELECT {own}, {ratio('c.part', 't.whole')} AS pct, t.whole FROM cells_{tag} c JOIN totals_{tag} t ON {on('c', 't')}"))
        spread = ", ".join(f"CASE WHEN max(whole) <> 0 THEN coalesce(max(CASE WHEN {x} THEN pct END), 0D) END AS {c}" for x, c in zip(tests, cols, strict=True))
        last = f"SELECT {lead}{spread} FROM shares_{tag}{group}"
    else:
        spread = ", ".join(f"coalesce(sum(CASE WHEN {x} THEN part END), 0) AS slot_{i}" for i, x in enumerate(tests))
        out.append(view("spread", f"SELECT {lead}{spread} FROM cells_{tag}{group}"))
        shares = ", ".join(f"{ratio(f'slot_{i}', 'whole')} AS {c}" for i, c in enumerate(cols))
        last = f"SELECT {''.join(f's.{k}, ' for k in keys)}{shares} FROM spread_{tag} s JOIN totals_{tag} t ON {on('s', 't')}"
    if plain:
        out.append(view("plain", f"SELECT {lead}{extra[2:]} FROM {rows}{group}"))
        last = f"SELECT h.*{''.join(f', p.{a.alias}' for a in plain)} FROM ({last}) h JOIN plain_{tag} p ON {on('h', 'p')}"
    return [*out, last]


def constant(v) -> str:
    """A value as a Spark SQL literal."""
    if v is None:
        return "NULL"
    if isinstance(v, bool):
        return str(v).lower()
    if isinstance(v, datetime.datetime):
        return f"TIMESTAMP'{v.isoformat(sep=' ')}'" if v.tzinfo else f"TIMESTAMP_NTZ'{v.isoformat(sep=' ')}'"
    if isinstance(v, datetime.date):
        return f"DATE'{v.isoformat()}'"
    if isinstance(v, decimal.Decimal):
        return f"{v}BD"
    if isinstance(v, float):
        return f"CAST('{v!r}' AS DOUBLE)"
    return "'" + v.replace("\\", "\\\\").replace("'", "\\'") + "'" if isinstance(v, str) else str(v)


def slot_name(alias: str, values: tuple) -> str:
    """``alias__v1_v2`` with everything but letters and digits as one underscore; NULL is ``null``."""
    return alias + "__" + "_".join(re.sub(r"\W+", "_", "null" if v is None else str(v)) for v in values)
