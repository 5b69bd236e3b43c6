"""All queries of the engine by name, with DuckDB SQL that gives the same rows.

The SQL is independent of the engine's plans: a plain aggregate with a window
over it for vertical results, filtered sums for horizontal ones.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions.udfs import PercentRows, largest_share, slot_text
from .operators import frames, gaps, olap
from .operators.horizontal import horizontal, rejoin, several
from .operators.lattice import lattice
from .operators.vertical import STRATEGIES, cells, join_totals, vertical
from .plans import planner
from .plans.sqltext import aggregate_sql, amount_sql, percent_sql, slot_name, to_spark_sql
from .rules import total_keys
from .sources.storage import EMPLOYEE_SQL, SALES_LINES_SQL, SALES_SQL, employee, load, roundtrip, sales, sales_lines, write_bucketed, write_partitioned
from .spec import Aggregate, Horizontal, PercentQuery, Vertical, share
from .streaming import streams
from .workloads import HORIZONTAL_METHODS, METHODS, WORKLOADS, domain, run_workload

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def add(name: str, query: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        ORACLES[name] = sql


WHOLE = ("cents",)  # columns of whole numbers


def measure_sql(t: Vertical | Horizontal) -> str:
    """A measure in DuckDB: whole numbers and decimals as they are, money columns as what they hold, cents."""
    if t.measure in WHOLE or t.measure.startswith("CAST("):
        return t.measure
    return amount_sql(t.measure, t.decimal)


def vsql(src: str, keys: tuple[str, ...], terms: list[Vertical], aggregates: list[Aggregate] = (), where: str = "", scale: int = 1, groups: list | None = None) -> str:
    names = ", ".join(keys)
    sums = ", ".join(f"sum({measure_sql(t)}) AS s{i}" for i, t in enumerate(terms))
    extra = "".join(f", {aggregate_sql(a)}" for a in aggregates)
    times = f" * {scale}" if scale != 1 else ""

    def pct(i: int, t: Vertical) -> str:
        g = groups[i] if groups else total_keys(keys, t.by)
        over = f"PARTITION BY {', '.join(g)}" if g else ""
        return f"CAST(s{i} AS DOUBLE){times} / nullif(CAST(sum(s{i}) OVER ({over}) AS DOUBLE), 0) AS {t.alias}"

    shares = ", ".join(pct(i, t) for i, t in enumerate(terms))
    return (
        f"SELECT {names}, {shares}{''.join(', ' + a.alias for a in aggregates)} FROM (SELECT {names}, {sums}{extra} FROM {src} AS f {where} "
        f"GROUP BY {names}) AS c"
    )


def hsql(src: str, keys: tuple[str, ...], terms: list[Horizontal], aggregates: list[Aggregate] = (), where: str = "") -> str:
    lit = lambda v: "NULL" if v is None else f"'{v}'" if isinstance(v, str) else str(v)
    cols = []
    for t in terms:
        m = measure_sql(t)
        for values in t.domain:
            test = " AND ".join(f"{c} IS NOT DISTINCT FROM {lit(v)}" for c, v in zip(t.by, values, strict=True))
            cols.append(f"CAST(coalesce(sum({m}) FILTER ({test}), 0) AS DOUBLE) / nullif(CAST(sum({m}) AS DOUBLE), 0) AS {slot_name(t.alias, values)}")
    cols += [aggregate_sql(a) for a in aggregates]
    group = f"GROUP BY {', '.join(keys)}" if keys else ""
    return f"SELECT {', '.join([*keys, *cols])} FROM {src} AS f {where} {group}"


# Facts of the worked examples and of NULL and zero cases.
EXAMPLE = [("CA", "San Francisco", 13), ("CA", "San Francisco", 3), ("CA", "San Francisco", 67), ("CA", "Los Angeles", 23), ("TX", "Houston", 5), ("TX", "Houston", 35), ("TX", "Houston", 10), ("TX", "Houston", 14), ("TX", "Dallas", 53), ("TX", "Dallas", 32)]
WEEK = {2: (175, 150, 200, 225, 400, 600, 750), 4: (None, 360, 360, 360, 720, 800, 1400), 7: (128, 128, 64, 64, 128, 560, 528)}
DAYS = tuple((d,) for d in ("Mon", "Tue", "Wed", "Thu", "Fri", "Sat", "Sun"))
WEEK_ROWS = [(s, d[0], a) for s, amounts in WEEK.items() for d, a in zip(DAYS, amounts, strict=True) if a is not None]


def values_sql(rows: list[tuple], cols: str) -> str:
    lit = lambda v: f"'{v}'" if isinstance(v, str) else str(v)
    return f"(SELECT * FROM (VALUES {', '.join('(' + ', '.join(map(lit, r)) + ')' for r in rows)}) AS v({cols}))"


PLACES_SQL = "(SELECT r_name AS state, n_name AS city, l_extendedprice AS amount FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"


def places(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The example's fact on given tables: nations in their regions stand for cities in their states."""
    line, supplier, nation, region = (load(spark, sf_dir, t) for t in ("lineitem", "supplier", "nation", "region"))
    joined = line.join(supplier, F.col("l_suppkey") == F.col("s_suppkey")).join(nation, F.col("s_nationkey") == F.col("n_nationkey")).join(region, F.col("n_regionkey") == F.col("r_regionkey"))
    return joined.select(F.col("r_name").alias("state"), F.col("n_name").alias("city"), F.col("l_extendedprice").alias("amount"))


WEEK_SQL = f"(SELECT l_suppkey % 100 AS store, ([{', '.join(repr(d) for d, in DAYS)}])[isodow(l_shipdate)] AS day, l_extendedprice AS amount FROM lineitem)"


def week(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The weekday example's fact on a given table: line items by store and day of shipping."""
    day = F.element_at(F.array(*[F.lit(d) for d, in DAYS]), F.weekday("l_shipdate") + 1)
    return load(spark, sf_dir, "lineitem").select(F.expr("l_suppkey % 100").alias("store"), day.alias("day"), F.col("l_extendedprice").alias("amount"))


def changed(column: str, expr: str) -> tuple[Callable, str]:
    """The employee fact with one column replaced, and its SQL."""
    return (lambda s, d: employee(s, d).withColumn(column, F.expr(expr))), f"(SELECT * REPLACE ({expr} AS {column}) FROM {EMPLOYEE_SQL} AS e)"


E2, E3 = ("linestatus", "returnflag"), ("linestatus", "linenumber", "returnflag")
PRICE = Vertical("price", ("returnflag",))
STATUS = Horizontal("price", ("returnflag",), "pct", domain(("returnflag",)))
PRICE3 = Vertical("price", ("linenumber", "returnflag"))
ALL = [Aggregate(f, "price", f"{f}_price") for f in ("sum", "count", "avg", "min", "max")]

# Vertical plans: all give the rows of one SQL text.
for s in STRATEGIES:
    add(
        f"v_{s.removesuffix('_single_stmt')}",
        lambda sp, d, s=s: vertical(employee(sp, d), E3, [Vertical("price", ("linenumber", "returnflag"))], strategy=s),
        vsql(EMPLOYEE_SQL, E3, [Vertical("price", ("linenumber", "returnflag"))]),
    )
for n, o in {"insert": {"materialize": "insert"}, "update": {"materialize": "update"}, "layout_same": {"layout": "same"}, "layout_diff": {"layout": "different"}, "layout_none": {"materialize": "insert"}, "join_broadcast": {"join": "broadcast"}, "join_merge": {"join": "merge"}, "join_shuffle_hash": {"join": "shuffle_hash"}}.items():
    add(f"v_{n}", lambda sp, d, o=o: vertical(employee(sp, d), E2, [PRICE], strategy="totals_from_cells", **o), vsql(EMPLOYEE_SQL, E2, [PRICE]))


def v(name: str, keys: tuple[str, ...], terms: list[Vertical], aggregates: list[Aggregate] = (), fact=employee, src: str = EMPLOYEE_SQL, **options) -> None:
    add(
        name,
        lambda sp, d: vertical(fact(sp, d), keys, terms, aggregates, **options),
        vsql(src, keys, terms, aggregates, scale=options.get("scale", 1)),
    )


add(
    "v_example",
    lambda sp, d: vertical(places(sp, d), ("state", "city"), [Vertical("amount", ("city",))]),
    vsql(PLACES_SQL, ("state", "city"), [Vertical("amount", ("city",))]),
)
v("v_grand_total", ("returnflag",), [Vertical("price")], strategy="totals_from_cells")
v("v_rowcount", E2, [Vertical("1", ("returnflag",))])
EXACT = "CAST(price AS DECIMAL(18,2)) * (1 - CAST(discount AS DECIMAL(18,2)))"
add(
    "v_expr",
    lambda sp, d: vertical(employee(sp, d), E2, [Vertical(EXACT, ("returnflag",))]),
    vsql(EMPLOYEE_SQL, E2, [Vertical(EXACT, ("returnflag",))]),
)
v("v_by1", E3, [Vertical("price", ("returnflag",))])
v("v_by2", E3, [Vertical("price", ("linenumber", "returnflag"))])
for n, c, e in (("null_measure", "price", "nullif(quantity, 1)"), ("null_cell", "price", "CASE WHEN returnflag = 'A' AND linestatus = 'F' THEN NULL ELSE price END"), ("null_group", "price", "CASE WHEN linestatus = 'F' THEN NULL ELSE price END"), ("null_dim", "returnflag", "nullif(returnflag, 'A')"), ("zero_total", "price", "CASE WHEN linestatus = 'F' THEN 0 ELSE price END")):
    f, q = changed(c, e)
    v(f"v_{n}", E2, [PRICE], fact=f, src=q)
    add(f"v_{n}_joined", lambda sp, d, f=f: vertical(f(sp, d), E2, [PRICE], strategy="totals_from_cells", layout="same"), vsql(q, E2, [PRICE]))
v("v_signed", ("c_nationkey", "c_mktsegment"), [Vertical("c_acctbal", ("c_mktsegment",))], fact=lambda s, d: load(s, d, "customer"), src="customer")
add(
    "v_same_columns",
    lambda sp, d: vertical(employee(sp, d), E2, [Vertical("price", E2)], same_columns="hundred"),
    vsql(EMPLOYEE_SQL, E2, [Vertical("price", E2)], groups=[E2]),
)
v("v_with_aggs", E2, [PRICE], ALL)
v("v_multi_measure", E2, [PRICE, Vertical("1", ("returnflag",), "rows_pct")])
MULTI = [Vertical("price", ("returnflag",), "a"), Vertical("price", ("linenumber", "returnflag"), "b"), Vertical("price", None, "c")]
v("v_multi_by", E3, MULTI, strategy="totals_from_cells")
v("v_scale_100", E2, [PRICE], scale=100)
TWENTIETH = "CAST(quantity AS DOUBLE) / 20000"  # finer than a cent
add(
    "v_fine_measure",
    lambda sp, d: vertical(employee(sp, d), E2, [Vertical(TWENTIETH, ("returnflag",))]),
    vsql(EMPLOYEE_SQL, E2, [Vertical("CAST(quantity AS DECIMAL(9,0)) * CAST(0.00005 AS DECIMAL(9,5))", ("returnflag",))]),
)
LARGE = "CAST(quantity AS DOUBLE) * 144115188075855872"  # a power of two: whole, and over what two decimals hold
add(
    "v_large_measure",
    lambda sp, d: vertical(employee(sp, d), E2, [Vertical(LARGE, ("returnflag",), decimal=(38, 0))]).withColumn("pct", F.round("pct", 12)),
    f"SELECT linestatus, returnflag, round(pct, 12) AS pct FROM ({vsql(EMPLOYEE_SQL, E2, [Vertical('CAST(quantity AS DECIMAL(38,0))', ('returnflag',))])})",
)
add(
    "v_decimal_option",
    lambda sp, d: vertical(employee(sp, d), E2, [Vertical("price * discount", ("returnflag",), decimal=(18, 4))]),
    vsql(EMPLOYEE_SQL, E2, [Vertical("CAST(price AS DECIMAL(18,2)) * CAST(discount AS DECIMAL(9,2))", ("returnflag",))]),
)
CLASH = [Vertical("cents", ("c",), "x"), Vertical("cents", ("a_b", "c"), "y"), Vertical("cents", ("a", "b", "c"), "z")]
CLASH_KEYS, CLASH_SQL = ("a", "b", "a_b", "c"), f"(SELECT linestatus AS a, returnflag AS b, linenumber AS a_b, quantity % 2 AS c, cents FROM {EMPLOYEE_SQL} AS e)"
for s in ("agg_window", "totals_from_cells", "shared_scan", "derived_single_stmt"):
    add(
        f"v_multi_by_clash_{s.split('_')[0]}",
        lambda sp, d, s=s: vertical(employee(sp, d).selectExpr("linestatus AS a", "returnflag AS b", "linenumber AS a_b", "quantity % 2 AS c", "cents"), CLASH_KEYS, CLASH, strategy=s),
        vsql(CLASH_SQL, CLASH_KEYS, CLASH),
    )
TEXTS = [Aggregate("count", "linestatus", "n"), Aggregate("min", "linestatus", "least"), Aggregate("count_distinct", "linenumber", "lines"), Aggregate("avg", "price", "mean")]
TEXTS_SQL = (
    "count(linestatus) AS n, min(linestatus) AS least, count(DISTINCT linenumber) AS lines, "
    "CAST(sum(CAST(price AS DECIMAL(18,2))) AS DOUBLE) / count(price) AS mean"
)
for s in ("agg_window", "totals_from_cells", "shared_scan", "array_regroup"):
    add(
        f"v_text_aggs_{s.split('_')[0]}",
        lambda sp, d, s=s: vertical(employee(sp, d), E2, [PRICE], TEXTS, strategy=s),
        f"SELECT * FROM ({vsql(EMPLOYEE_SQL, E2, [PRICE])}) JOIN (SELECT linestatus, returnflag, {TEXTS_SQL} FROM {EMPLOYEE_SQL} AS e "
        f"GROUP BY ALL) USING (linestatus, returnflag)",
    )
for s in ("totals_from_cells", "totals_from_fact", "shared_scan"):
    for m in ("insert", "update"):
        add(
            f"v_{m}_{s}",
            lambda sp, d, s=s, m=m: vertical(employee(sp, d), E3, MULTI, ALL, strategy=s, materialize=m),
            vsql(EMPLOYEE_SQL, E3, MULTI, ALL),
        )
add(
    "v_lattice_with_aggs",
    lambda sp, d: lattice(employee(sp, d), E3, MULTI, "bottom_up", aggregates=ALL, scale=100),
    vsql(EMPLOYEE_SQL, E3, MULTI, ALL, scale=100),
)
add(
    "v_broadcast_totals",
    lambda sp, d: planner.run(employee(sp, d), PercentQuery(E3, (PRICE3,), options={"stats": {"distinct": {"linestatus": 2, "linenumber": 7, "returnflag": 10**6}}})),
    vsql(EMPLOYEE_SQL, E3, [PRICE3]),
)
add("v_ordered", lambda sp, d: planner.run(employee(sp, d), PercentQuery(E2, (PRICE,), options={"ordered": True})), vsql(EMPLOYEE_SQL, E2, [PRICE]))
add(
    "v_where_having",
    lambda sp, d: planner.run(employee(sp, d), PercentQuery(E2, (PRICE,), where="quantity > 10", having="pct > 0.3")),
    f"SELECT * FROM ({vsql(EMPLOYEE_SQL, E2, [PRICE], where='WHERE quantity > 10')}) WHERE pct > 0.3",
)
for how in ("bottom_up", "from_cells", "from_fact", "grouping_sets", "windows"):
    add(
        "v_lattice_" + how.replace("grouping_sets", "gsets"),
        lambda sp, d, how=how: lattice(employee(sp, d), E3, MULTI, how),
        vsql(EMPLOYEE_SQL, E3, MULTI),
    )


def _text(sp: SparkSession, d: str) -> DataFrame:
    employee(sp, d).createOrReplaceTempView("partwhole_employee")
    return percent_sql(sp, "SELECT linestatus, returnflag, vertical_pct(price BY returnflag) AS pct, sum(price) AS total FROM partwhole_employee WHERE quantity > 5 GROUP BY linestatus, returnflag")


def _generated(sp: SparkSession, d: str) -> DataFrame:
    employee(sp, d).createOrReplaceTempView("partwhole_employee")
    *views, last = to_spark_sql("partwhole_employee", PercentQuery(E2, (PRICE,)))
    for statement in views:
        sp.sql(statement)
    return sp.sql(last)


add("q_percent_sql", _text, vsql(EMPLOYEE_SQL, E2, [PRICE], [Aggregate("sum", "price", "total")], where="WHERE quantity > 5"))
add("q_generated_sql", _generated, vsql(EMPLOYEE_SQL, E2, [PRICE]))


def statement(sp: SparkSession, d: str, text: str, **options) -> DataFrame:
    """An extended SELECT over the employee fact."""
    employee(sp, d).createOrReplaceTempView("partwhole_employee")
    return percent_sql(sp, text, **options)


def generated(sp: SparkSession, d: str, q: PercentQuery, strategy: str) -> DataFrame:
    """The statements of a plan, run one after the other."""
    employee(sp, d).createOrReplaceTempView("partwhole_employee")
    *before, last = to_spark_sql("partwhole_employee", q, strategy, sp)
    for text in before:
        sp.sql(text)
    return sp.sql(last)


add(
    "q_subquery",
    lambda sp, d: statement(sp, d, "SELECT vertical_pct(cents BY returnflag) AS pct, linestatus AS status, returnflag FROM (SELECT * FROM partwhole_employee WHERE quantity > 5) AS q GROUP BY linestatus, returnflag ORDER BY status DESC"),
    f"SELECT linestatus AS status, returnflag, pct FROM ({vsql(EMPLOYEE_SQL, E2, [Vertical('cents', ('returnflag',))], where='WHERE quantity > 5')})",
)
add(
    "q_expressions",
    lambda sp, d: statement(sp, d, "SELECT returnflag, sum(cents) / count(*) AS mean, 100 * vertical_pct(cents BY returnflag) AS percent, linestatus, count(DISTINCT linenumber) lines FROM partwhole_employee GROUP BY linestatus, returnflag HAVING count(*) > 10 AND vertical_pct(cents BY returnflag) > 0.1"),
    f"SELECT returnflag, s / n AS mean, 100 * pct AS percent, linestatus, lines "
    f"FROM (SELECT linestatus, returnflag, CAST(sum(cents) AS DOUBLE) AS s, count(*) AS n, count(DISTINCT linenumber) AS lines "
    f"FROM {EMPLOYEE_SQL} AS e GROUP BY ALL) JOIN ({vsql(EMPLOYEE_SQL, E2, [Vertical('cents', ('returnflag',))])}) USING (linestatus, returnflag) "
    f"WHERE n > 10 AND pct > 0.1",
)
add(
    "q_horizontal",
    lambda sp, d: statement(sp, d, "SELECT max(price) AS top, horizontal_pct(cents BY returnflag) AS pct, linestatus FROM partwhole_employee GROUP BY linestatus HAVING sum(cents) > 0 ORDER BY linestatus"),
    f"SELECT * FROM ({hsql(EMPLOYEE_SQL, ('linestatus',), [Horizontal('cents', ('returnflag',), 'pct', domain(('returnflag',)))])}) "
    f"JOIN (SELECT linestatus, max(price) AS top FROM {EMPLOYEE_SQL} AS e GROUP BY 1) USING (linestatus)",
)
for s in ("totals_from_cells", "totals_from_fact", "insert", "update"):
    add(
        f"q_generated_{s}",
        lambda sp, d, s=s: generated(sp, d, PercentQuery(E3, (PRICE3, Vertical("1", None, "rows_pct"), *ALL), "quantity > 3"), s),
        vsql(EMPLOYEE_SQL, E3, [PRICE3, Vertical("1", None, "rows_pct")], ALL, where="WHERE quantity > 3"),
    )
for s in ("from_cells", "from_vertical", "from_fact"):
    add(
        f"q_generated_{s}",
        lambda sp, d, s=s: generated(sp, d, PercentQuery(("linestatus",), (Horizontal("price", ("linenumber", "returnflag")), *ALL)), s),
        hsql(EMPLOYEE_SQL, ("linestatus",), [Horizontal("price", ("linenumber", "returnflag"), "pct", domain(("linenumber", "returnflag")))], ALL),
    )

# Missing rows.
EV = ("user_id", "day", "event_type")
EV_SQL = "(SELECT user_id, CAST(ts AS DATE) AS day, event_type, value FROM events)"


def daily(sp: SparkSession, d: str) -> DataFrame:
    return load(sp, d, "events").select("user_id", F.to_date("ts").alias("day"), "event_type", "value")


def fill_sql(grid: str, groups: tuple[str, ...]) -> str:
    """Cells of events per user, day and type on a grid, 0 where absent and NULL where the group has no share."""
    on = " AND ".join(f"g.{k} = r.{k}" for k in EV)
    over = f"PARTITION BY {', '.join('g.' + k for k in groups)}"
    return (
        f"SELECT {', '.join('g.' + k for k in EV)}, CASE WHEN r.user_id IS NOT NULL THEN r.pct WHEN max(CASE WHEN r.pct IS NOT NULL THEN 1 END) OVER ({over}) = 1 THEN 0.0 END AS pct "
        f"FROM ({grid}) g LEFT JOIN ({vsql(EV_SQL, EV, [Vertical('value', ('day', 'event_type'))])}) r ON {on}"
    )


DAY_TYPE = Vertical("value", ("day", "event_type"))
OBSERVED = f"SELECT * FROM (SELECT DISTINCT user_id FROM events), (SELECT DISTINCT day, event_type FROM {EV_SQL} AS e)"
CROSS = f"SELECT * FROM (SELECT DISTINCT user_id FROM events), (SELECT DISTINCT day FROM {EV_SQL} AS e), (SELECT DISTINCT event_type FROM events)"
add("v_fill_post", lambda sp, d: gaps.fill_post(daily(sp, d), EV, DAY_TYPE), fill_sql(OBSERVED, ("user_id",)))
add("v_fill_cross", lambda sp, d: gaps.fill_post(daily(sp, d), EV, DAY_TYPE, "cross"), fill_sql(CROSS, ("user_id",)))
add(
    "v_fill_pre",
    lambda sp, d: vertical(gaps.prefilled_fact(daily(sp, d), EV, ("day", "event_type"), "value"), EV, [DAY_TYPE]),
    fill_sql(OBSERVED, ("user_id",)),
)
PRE = (
    f"(SELECT user_id, day, event_type FROM {EV_SQL} AS e UNION ALL SELECT * FROM ({OBSERVED}) AS g WHERE NOT EXISTS (SELECT 1 FROM {EV_SQL} AS x "
    f"WHERE x.user_id = g.user_id AND x.day = g.day AND x.event_type = g.event_type))"
)
add(
    "v_fill_pre_rowcount",
    lambda sp, d: vertical(gaps.prefilled_fact(daily(sp, d), EV, ("day", "event_type"), "value"), EV, [Vertical("1", ("day", "event_type"))]),
    vsql(PRE, EV, [Vertical("1", ("day", "event_type"))]),
)

FILL_TWO = [Vertical("value", ("day", "event_type"), "pct"), Vertical("1", ("event_type",), "n_pct")]
FILL_AGGS = [Aggregate("count", "1", "n"), Aggregate("sum", "value", "total")]


def filled_sql(pre: bool) -> str:
    """Two terms and two aggregates on the observed grid: cells are left-joined to it and totals made of what is then there."""
    on = " AND ".join(f"g.{k} = c.{k}" for k in EV)
    n = "coalesce(c.r, 1)" if pre else "coalesce(c.r, 0)"
    rows = (
        f"SELECT {', '.join('g.' + k for k in EV)}, coalesce(c.s, 0) AS s, {n} AS r, coalesce(c.n, 0) AS n, c.total FROM ({OBSERVED}) g LEFT "
        f"JOIN (SELECT {', '.join(EV)}, sum(CAST(value AS DECIMAL(18,2))) AS s, count(*) AS r, count(1) AS n, "
        f"CAST(sum(CAST(value AS DECIMAL(18,2))) AS DOUBLE) AS total FROM {EV_SQL} AS e GROUP BY ALL) c ON {on}"
    )
    return (
        f"SELECT {', '.join(EV)}, CAST(s AS DOUBLE) / nullif(CAST(sum(s) OVER (PARTITION BY user_id) AS DOUBLE), 0) AS pct, "
        f"CAST(r AS DOUBLE) / nullif(CAST(sum(r) OVER (PARTITION BY user_id, day) AS DOUBLE), 0) AS n_pct, n, total FROM ({rows})"
    )


for how in ("post", "pre"):
    add(
        f"v_fill_{how}_terms",
        lambda sp, d, how=how: planner.run(daily(sp, d), PercentQuery(EV, (*FILL_TWO, *FILL_AGGS), options={"fill": how})),
        filled_sql(how == "pre"),
    )

# Horizontal plans.
WIDE = Horizontal("cents", ("linenumber", "quantity"), "pct", domain(("linenumber", "quantity")))
H3 = Horizontal("price", ("linenumber", "returnflag"), "pct", domain(("linenumber", "returnflag")))


def h(name: str, keys: tuple[str, ...], t: Horizontal, aggregates: list[Aggregate] = (), fact=employee, src: str = EMPLOYEE_SQL, **options) -> None:
    add(name, lambda sp, d: horizontal(fact(sp, d), keys, t, aggregates, **options), hsql(src, keys, [t], aggregates))


for s in ("from_fact", "from_vertical", "from_cells"):
    h(f"h_{s}", ("linestatus",), H3, strategy=s)
for s in ("case", "first_match", "hash"):
    h(f"h_dispatch_{s}", ("linestatus",), H3, dispatch=s)
h("h_fact_hash", ("linestatus",), STATUS, strategy="from_fact", dispatch="hash")
h("h_fact_first_match", ("linestatus",), STATUS, strategy="from_fact", dispatch="first_match")
DAY = Horizontal("amount", ("day",), "pct", DAYS)
add(
    "h_example",
    lambda sp, d: horizontal(week(sp, d), ("store",), DAY, [Aggregate("sum", "amount", "total")]),
    hsql(WEEK_SQL, ("store",), [DAY], [Aggregate("sum", "amount", "total")]),
)
h("h_grand_total", (), STATUS)
h("h_by1", ("linestatus",), STATUS)
h("h_by2", ("linestatus",), H3)
BY3 = Horizontal("price", ("linestatus", "returnflag", "linenumber"), "pct", domain(("linestatus", "returnflag", "linenumber")))
h("h_by3", (), BY3)
h("h_rowcount", ("linestatus",), Horizontal("1", ("returnflag",), "pct", domain(("returnflag",))))
TYPES = tuple((t,) for t in ("click", "view", "purchase", "signup", "error"))
add(
    "h_absent_cell",
    lambda sp, d: horizontal(employee(sp, d).where("NOT (linestatus = 'F' AND returnflag = 'N')"), ("linestatus",), STATUS),
    hsql(f"(SELECT * FROM {EMPLOYEE_SQL} AS e WHERE NOT (linestatus = 'F' AND returnflag = 'N'))", ("linestatus",), [STATUS]),
)
for n, c, e in (("zero_total", "price", "CASE WHEN linestatus = 'F' THEN 0 ELSE price END"), ("null_total", "price", "CASE WHEN linestatus = 'F' THEN NULL ELSE price END")):
    f, q = changed(c, e)
    for s in ("from_fact", "from_vertical", "from_cells"):
        h(
            f"h_{n}" + ("" if s == "from_cells" else f"_{s}"),
            ("linestatus",),
            STATUS,
            fact=f,
            src=q,
            strategy=s,
            dispatch="hash" if s == "from_cells" else "case",
        )
f, q = changed("returnflag", "nullif(returnflag, 'A')")
h("h_null_slot", ("linestatus",), Horizontal("price", ("returnflag",), "pct", ((None,), ("N",), ("R",))), fact=f, src=q)
h("h_with_sum", ("linestatus",), STATUS, [Aggregate("sum", "price", "total")])
h("h_with_aggs", ("linestatus",), STATUS, ALL)
TWO = [STATUS, Horizontal("1", ("linenumber",), "line", domain(("linenumber",)))]
add("h_multi_by", lambda sp, d: several(employee(sp, d), ("linestatus",), TWO), hsql(EMPLOYEE_SQL, ("linestatus",), TWO))
add(
    "h_multi_by_aggs",
    lambda sp, d: planner.run(employee(sp, d), PercentQuery(("linestatus",), (*TWO, *ALL))),
    hsql(EMPLOYEE_SQL, ("linestatus",), TWO, ALL),
)
add("h_multi_by_case", lambda sp, d: several(employee(sp, d), ("linestatus",), TWO, dispatch="case"), hsql(EMPLOYEE_SQL, ("linestatus",), TWO))
add(
    "h_multi_by_undeclared",
    lambda sp, d: several(employee(sp, d), ("linestatus",), [Horizontal("price", ("returnflag",)), Horizontal("1", ("linenumber",), "line")]),
    hsql(EMPLOYEE_SQL, ("linestatus",), TWO),
)
add(
    "h_vertical_partition",
    lambda sp, d: rejoin(horizontal(employee(sp, d), ("linestatus",), H3, max_columns=8), ("linestatus",)),
    hsql(EMPLOYEE_SQL, ("linestatus",), [H3]),
)
add(
    "h_policy_paper",
    lambda sp, d: planner.run(employee(sp, d), PercentQuery(("linestatus",), (STATUS,), options={"policy": "paper"})),
    hsql(EMPLOYEE_SQL, ("linestatus",), [STATUS]),
)
add("h_auto", lambda sp, d: planner.run(employee(sp, d), PercentQuery(("linestatus",), (H3,))), hsql(EMPLOYEE_SQL, ("linestatus",), [H3]))
MAPPED = f"SELECT linestatus, returnflag AS slot, pct FROM ({vsql(EMPLOYEE_SQL, E2, [PRICE])})"
add(
    "h_shape_map",
    lambda sp, d: horizontal(employee(sp, d), ("linestatus",), STATUS, shape="map").select("linestatus", F.explode("pct").alias("slot", "pct")),
    MAPPED,
)
add(
    "h_wide_map",
    lambda sp, d: horizontal(load(sp, d, "part"), ("p_type",), Horizontal("p_retailprice", ("p_brand", "p_size")), shape="map").select("p_type", F.size("pct").alias("slots")),
    "SELECT p_type, CAST(count(DISTINCT p_brand || '_' || p_size) AS INTEGER) AS slots FROM part GROUP BY p_type",
)
add(
    "h_shape_array",
    lambda sp, d: horizontal(employee(sp, d), ("linestatus",), STATUS, shape="array").select("linestatus", F.inline("pct")),
    f"SELECT linestatus, returnflag, coalesce(pct, 0) AS pct FROM (SELECT * FROM (SELECT DISTINCT linestatus "
    f"FROM {EMPLOYEE_SQL} AS a), (SELECT unnest(['A', 'N', 'R']) AS returnflag)) AS g LEFT "
    f"JOIN ({vsql(EMPLOYEE_SQL, E2, [PRICE])}) USING (linestatus, returnflag)",
)
add(
    "h_map_with_aggs",
    lambda sp, d: horizontal(employee(sp, d), ("linestatus",), H3, ALL, shape="map").select("linestatus", F.element_at("pct", "3_R").alias("third"), *[a.alias for a in ALL]),
    f"SELECT linestatus, pct__3_R AS third, {', '.join(a.alias for a in ALL)} FROM ({hsql(EMPLOYEE_SQL, ('linestatus',), [H3], ALL)})",
)
for s in ("from_fact", "from_cells", "from_vertical"):
    for x in ("case", "first_match", "hash"):
        add(
            f"h_aggs_{s}_{x}",
            lambda sp, d, s=s, x=x: horizontal(employee(sp, d), ("linestatus",), H3, ALL, s, x),
            hsql(EMPLOYEE_SQL, ("linestatus",), [H3], ALL),
        )
    add(
        f"h_split_aggs_{s}",
        lambda sp, d, s=s: rejoin(horizontal(employee(sp, d), ("linestatus",), H3, ALL, s, max_columns=5), ("linestatus",)),
        hsql(EMPLOYEE_SQL, ("linestatus",), [H3], ALL),
    )
    add(
        f"h_undeclared_{s}",
        lambda sp, d, s=s: horizontal(employee(sp, d), ("linestatus",), Horizontal("price", ("linenumber", "returnflag")), ALL, s),
        hsql(EMPLOYEE_SQL, ("linestatus",), [H3], ALL),
    )
add("h_pivot_wide", lambda sp, d: horizontal(employee(sp, d), ("linestatus",), WIDE), hsql(EMPLOYEE_SQL, ("linestatus",), [WIDE]))
add(
    "h_split_having",
    lambda sp, d: rejoin(planner.run(employee(sp, d), PercentQuery(("linenumber",), (STATUS, Aggregate("sum", "price", "total")), having="total > 0 AND pct__N > 0.4", order_by=("linenumber DESC",), options={"max_columns": 2})), ("linenumber",)),
    f"SELECT * FROM ({hsql(EMPLOYEE_SQL, ('linenumber',), [STATUS], [Aggregate('sum', 'price', 'total')])}) WHERE total > 0 AND pct__N > 0.4",
)
UNPIVOT = (
    f"SELECT linestatus, 'pct__' || returnflag AS slot, coalesce(pct, 0) AS share FROM (SELECT * FROM (SELECT DISTINCT linestatus "
    f"FROM {EMPLOYEE_SQL} AS a), (SELECT unnest(['A', 'N', 'R']) AS returnflag)) AS g LEFT "
    f"JOIN ({vsql(EMPLOYEE_SQL, E2, [PRICE])}) USING (linestatus, returnflag)"
)
add("h_unpivot_roundtrip", lambda sp, d: olap.unpivot_shares(horizontal(employee(sp, d), ("linestatus",), STATUS), ("linestatus",), STATUS), UNPIVOT)
add(
    "h_domain_other",
    lambda sp, d: horizontal(employee(sp, d), ("linestatus",), Horizontal("price", ("returnflag",), "pct", (("A",), ("N",))), dispatch="case", other_slot=True),
    f"SELECT linestatus, {', '.join(f'''CAST(coalesce(sum(CAST(price AS DECIMAL(18,2))) FILTER ({c}), 0) AS DOUBLE) / CAST(sum(CAST(price AS DECIMAL(18,2))) AS DOUBLE) AS {n}''' for n, c in (('pct__A', chr(39).join(('returnflag = ', 'A', ''))), ('pct__N', chr(39).join(('returnflag = ', 'N', ''))), ('pct__other', chr(39).join(('returnflag = ', 'R', '')))))} "
    f"FROM {EMPLOYEE_SQL} AS e GROUP BY linestatus",
)

for s in ("from_fact", "from_cells", "from_vertical"):
    add(
        f"h_other_{s}",
        lambda sp, d, s=s: horizontal(employee(sp, d), ("linestatus",), Horizontal("price", ("returnflag",), "pct", (("A",), ("N",))), strategy=s, other_slot=True),
        ORACLES["h_domain_other"],
    )

# Baselines and related operators.
add(
    "o_detail",
    lambda sp, d: olap.olap_detail(employee(sp, d), E3, Vertical("price", ("linenumber", "returnflag"))),
    vsql(EMPLOYEE_SQL, E3, [Vertical("price", ("linenumber", "returnflag"))]),
)
add("o_over_agg", lambda sp, d: olap.olap_over_aggregate(employee(sp, d), E3, Vertical("price", ("linenumber", "returnflag"))), ORACLES["o_detail"])
add("o_horizontal", lambda sp, d: olap.olap_horizontal(employee(sp, d), ("linestatus",), STATUS), hsql(EMPLOYEE_SQL, ("linestatus",), [STATUS]))
SUMS = (
    f"SELECT linestatus, {', '.join(f'CAST(sum(CAST(price AS DECIMAL(18,2))) FILTER (returnflag = {chr(39)}{x}{chr(39)}) AS DOUBLE) AS {x}' for x in 'ANR')} "
    f"FROM {EMPLOYEE_SQL} AS e GROUP BY linestatus"
)
add(
    "r_pivot",
    lambda sp, d: employee(sp, d).groupBy("linestatus").pivot("returnflag", ["A", "N", "R"]).agg(F.sum(F.col("price").cast("decimal(18,2)")).cast("double")),
    SUMS,
)
add(
    "r_transpose",
    lambda sp, d: olap.transpose_rows(employee(sp, d).groupBy(*E2).agg(F.sum(F.col("price").cast("decimal(18,2)")).cast("double").alias("s")), ("linestatus",), "returnflag", "s", ["A", "N", "R"]),
    SUMS,
)
add(
    "r_unpivot",
    lambda sp, d: olap.unpivot_shares(horizontal(employee(sp, d), ("linestatus",), STATUS, strategy="from_fact", dispatch="case"), ("linestatus",), STATUS),
    UNPIVOT,
)
add("r_sample", lambda sp, d: olap.sample_percent(employee(sp, d), E2, PRICE, 0.5))


def cube_sql(kind: str) -> str:
    return (
        f"SELECT linestatus, returnflag, CAST(grouping(linestatus, returnflag) AS INTEGER) AS level, "
        f"CAST(sum(CAST(price AS DECIMAL(18,2))) AS DOUBLE) / (SELECT CAST(sum(CAST(price AS DECIMAL(18,2))) AS DOUBLE) "
        f"FROM {EMPLOYEE_SQL} AS a) AS pct FROM {EMPLOYEE_SQL} AS e GROUP BY {kind}(linestatus, returnflag)"
    )


add("r_cube", lambda sp, d: olap.cube_percent(employee(sp, d), E2, "price"), cube_sql("CUBE"))
add("r_rollup", lambda sp, d: olap.cube_percent(employee(sp, d), E2, "price", roll=True), cube_sql("ROLLUP"))
add(
    "x_mixed",
    lambda sp, d: olap.mixed(employee(sp, d), ("linestatus",), STATUS),
    f"SELECT a.linestatus, a.returnflag, a.pct AS vertical, h.pct__A, h.pct__N, h.pct__R FROM ({vsql(EMPLOYEE_SQL, E2, [PRICE])}) a "
    f"JOIN ({hsql(EMPLOYEE_SQL, ('linestatus',), [STATUS])}) h USING (linestatus)",
)
add(
    "x_mixed_query",
    lambda sp, d: planner.run(employee(sp, d), PercentQuery(("linestatus", "linenumber"), (Vertical("price", ("linenumber",), "v"), STATUS, *ALL))),
    f"SELECT * FROM ({vsql(EMPLOYEE_SQL, ('linestatus', 'linenumber'), [Vertical('price', ('linenumber',), 'v')])}) "
    f"JOIN ({hsql(EMPLOYEE_SQL, ('linestatus', 'linenumber'), [STATUS], ALL)}) USING (linestatus, linenumber)",
)
for fn in ("sum", "count", "avg", "min", "max"):
    x = "CAST(price AS DECIMAL(18,2))"
    form = {"avg": "CAST(sum({x}) FILTER ({t}) AS DOUBLE) / nullif(CAST(count({x}) FILTER ({t}) AS DOUBLE), 0)", "count": "count({x}) FILTER ({t})"}.get(fn, f"CAST({fn}({{x}}) FILTER ({{t}}) AS DOUBLE)")
    cols = ", ".join(form.format(x=x, t=f"returnflag = '{r}'") + f" AS {fn}__{r}" for r in "ANR")
    add(
        "x_horizontal_agg" + ("" if fn == "sum" else f"_{fn}"),
        lambda sp, d, fn=fn: olap.horizontal_agg(employee(sp, d), ("linestatus",), fn, "price", ("returnflag",), domain(("returnflag",))),
        f"SELECT linestatus, {cols} FROM {EMPLOYEE_SQL} AS e GROUP BY linestatus",
    )
SHARED = {"a": (E2, PRICE), "b": (("linenumber",), Vertical("1", None))}
add(
    "x_shared_summary",
    lambda sp, d: (lambda r: r["a"].select(F.concat_ws("|", *E2).alias("cell"), "pct").unionByName(r["b"].select(F.col("linenumber").cast("string").alias("cell"), "pct")))(olap.shared_summaries(employee(sp, d), SHARED)),
    f"SELECT linestatus || '|' || returnflag AS cell, pct FROM ({vsql(EMPLOYEE_SQL, E2, [PRICE])}) "
    f"UNION ALL SELECT CAST(linenumber AS VARCHAR), pct FROM ({vsql(EMPLOYEE_SQL, ('linenumber',), [Vertical('1', None)])})",
)

# Experiment workloads, each by every method.
for name, w in WORKLOADS.items():
    for m in METHODS:
        across = m in HORIZONTAL_METHODS or m == "olap_horizontal"
        add(
            f"w_{name}_{m}",
            lambda sp, d, name=name, m=m: run_workload(sp, d, name, m),
            hsql(w.sql, w.groups, [w.across()]) if across else vsql(w.sql, w.keys, [w.term()]),
        )
OTHER = {
    "events_mix": ("events", ("user_id", "event_type"), Vertical("1", ("event_type",))),
    "documents_lang": ("documents", ("source", "lang"), Vertical("n_chars", ("lang",))),
    "orders_priority": ("orders", ("o_orderstatus", "o_orderpriority"), Vertical("o_totalprice", ("o_orderpriority",))),
    "customer_segment": ("customer", ("c_nationkey", "c_mktsegment"), Vertical("c_acctbal", ("c_mktsegment",))),
    "part_type": ("part", ("p_brand", "p_type"), Vertical("p_retailprice", ("p_type",))),
    "conversations_role": ("conversations", ("conv_id", "role"), Vertical("1", ("role",))),
}
for name, (table, keys, t) in OTHER.items():
    add(f"w_{name}", lambda sp, d, a=(table, keys, t): vertical(load(sp, d, a[0]), a[1], [a[2]]), vsql(table, keys, [t]))
add(
    "w_labels_quality",
    lambda sp, d: vertical(load(sp, d, "labels").join(load(sp, d, "documents").select("doc_id", "lang"), "doc_id"), ("lang", "quality"), [Vertical("1", ("quality",))]),
    vsql("(SELECT lang, quality FROM labels JOIN documents USING (doc_id))", ("lang", "quality"), [Vertical("1", ("quality",))]),
)

# Surrounding operators.
add("s_scan_parquet", lambda sp, d: load(sp, d, "region"), "SELECT * FROM region")
for fmt in ("csv", "json", "orc", "parquet"):
    add(f"s_{fmt}_roundtrip", lambda sp, d, fmt=fmt: roundtrip(load(sp, d, "nation"), fmt), "SELECT * FROM nation")
add(
    "s_partitioned_write",
    lambda sp, d: write_partitioned(load(sp, d, "lineitem").withColumn("year", F.year("l_shipdate")), ["year"]).where("year = 1996").groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n")),
    "SELECT l_returnflag, count(*) AS n FROM lineitem WHERE year(l_shipdate) = 1996 GROUP BY ALL",
)
add(
    "s_bucketed_write",
    lambda sp, d: write_bucketed(cells(employee(sp, d), E2, [PRICE]).withColumnRenamed("_sum_0", "s"), ["linestatus"]).select(*E2, F.col("s").cast("double")),
    f"SELECT linestatus, returnflag, CAST(sum(CAST(price AS DECIMAL(18,2))) AS DOUBLE) AS s FROM {EMPLOYEE_SQL} AS e GROUP BY ALL",
)
add(
    "f_where",
    lambda sp, d: load(sp, d, "lineitem").where("l_quantity > 49 AND l_returnflag = 'R'").select("l_orderkey", "l_partkey", "l_quantity"),
    "SELECT l_orderkey, l_partkey, l_quantity FROM lineitem WHERE l_quantity > 49 AND l_returnflag = 'R'",
)
add(
    "f_having",
    lambda sp, d: vertical(employee(sp, d), E3, [Vertical("price", ("returnflag",))]).where("pct > 0.34"),
    f"SELECT * FROM ({vsql(EMPLOYEE_SQL, E3, [Vertical('price', ('returnflag',))])}) WHERE pct > 0.34",
)
TEST = "p_size IN (1, 2, 3) AND p_retailprice BETWEEN 900 AND 1500 AND p_name LIKE '%a%' AND p_brand IS NOT NULL"
add("f_in_between_like_null", lambda sp, d: load(sp, d, "part").where(TEST).select("p_partkey"), f"SELECT p_partkey FROM part WHERE {TEST}")
add(
    "p_project_expr",
    lambda sp, d: load(sp, d, "lineitem").where("l_quantity = 1").select("l_orderkey", F.expr(EXACT.replace("price", "l_extendedprice").replace("discount", "l_discount")).cast("double").alias("net")),
    f"SELECT l_orderkey, CAST({EXACT.replace('price', 'l_extendedprice').replace('discount', 'l_discount')} AS DOUBLE) AS net FROM lineitem "
    f"WHERE l_quantity = 1",
)
CASE = "CASE WHEN l_quantity < 10 THEN 'few' WHEN l_quantity < 40 THEN 'some' ELSE 'many' END"
add(
    "p_case_when",
    lambda sp, d: load(sp, d, "lineitem").groupBy(F.expr(CASE).alias("size")).agg(F.count(F.lit(1)).alias("n")),
    f"SELECT {CASE} AS size, count(*) AS n FROM lineitem GROUP BY 1",
)
add(
    "j_star",
    lambda sp, d: sales(sp, d).groupBy("state", "brand").agg(F.sum(F.col("price").cast("decimal(18,2)")).cast("double").alias("s")),
    f"SELECT state, brand, CAST(sum(CAST(price AS DECIMAL(18,2))) AS DOUBLE) AS s FROM {SALES_SQL} AS f GROUP BY ALL",
)
for how in ("broadcast", "merge", "shuffle_hash"):
    add(
        "j_" + how.replace("merge", "sort_merge"),
        lambda sp, d, how=how: (lambda c: join_totals(c, c.groupBy("linestatus").agg(F.sum("_sum_0").alias("t")), ("linestatus",), how).select(*E2, F.col("t").cast("double")))(cells(employee(sp, d), E2, [PRICE])),
        f"SELECT linestatus, returnflag, CAST(sum(sum(CAST(price AS DECIMAL(18,2)))) OVER (PARTITION BY linestatus) AS DOUBLE) AS t "
        f"FROM {EMPLOYEE_SQL} AS e GROUP BY linestatus, returnflag",
    )
f, q = changed("linestatus", "nullif(linestatus, 'F')")
add("j_null_safe", lambda sp, d, f=f: vertical(f(sp, d), E2, [PRICE], strategy="totals_from_cells", join="merge"), vsql(q, E2, [PRICE]))
add(
    "j_cross_grid",
    lambda sp, d: gaps.grid(load(sp, d, "customer"), ("c_nationkey",), ("c_mktsegment",)),
    "SELECT * FROM (SELECT DISTINCT c_nationkey FROM customer), (SELECT DISTINCT c_mktsegment FROM customer)",
)
add(
    "j_anti",
    lambda sp, d: gaps.missing_cells(daily(sp, d), ("user_id",), ("day", "event_type")),
    f"SELECT * FROM ({OBSERVED}) EXCEPT SELECT user_id, day, event_type FROM {EV_SQL} AS e",
)
add(
    "j_semi",
    lambda sp, d: load(sp, d, "customer").join(load(sp, d, "orders").where("o_totalprice > 300000"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey"),
    "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice > 300000)",
)
add(
    "j_left_fill",
    lambda sp, d: load(sp, d, "orders").join(load(sp, d, "lineitem").groupBy("l_orderkey").agg(F.count(F.lit(1)).alias("n")), F.col("o_orderkey") == F.col("l_orderkey"), "left").select("o_orderkey", F.coalesce("n", F.lit(0)).alias("n")),
    "SELECT o_orderkey, count(l_orderkey) AS n FROM orders LEFT JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1",
)
add(
    "j_full",
    lambda sp, d: frames.compare_results(vertical(employee(sp, d), E2, [PRICE]), olap.olap_detail(employee(sp, d).where("returnflag <> 'A' OR linestatus <> 'F'"), E2, PRICE), list(E2), "pct").select("a_linestatus", "a_returnflag", F.coalesce("in_a", F.lit(0)).alias("in_a"), F.coalesce("in_b", F.lit(0)).alias("in_b")),
    "SELECT 'F' AS a_linestatus, unnest(['A', 'N', 'R']) AS a_returnflag, 1 AS in_a, unnest([0, 1, 1]) AS in_b",
)
BANDS = [(0, 10, "s"), (10, 30, "m"), (30, 60, "l")]
add(
    "j_nested_loop_theta",
    lambda sp, d: frames.theta_join(load(sp, d, "part"), sp.createDataFrame(BANDS, "lo int, hi int, band string"), F.expr("p_size >= lo AND p_size < hi")).groupBy("band").agg(F.count(F.lit(1)).alias("n")),
    f"SELECT band, count(*) AS n FROM part JOIN {values_sql(BANDS, 'lo, hi, band')} b ON p_size >= lo AND p_size < hi GROUP BY 1",
)
PRICES = [(0, 900, "low"), (900, 1300, "mid"), (1200, 3000, "high")]
add(
    "j_range",
    lambda sp, d: frames.range_join(load(sp, d, "part"), sp.createDataFrame(PRICES, "lo int, hi int, band string"), "p_retailprice", "lo", "hi", 100).groupBy("band").agg(F.count(F.lit(1)).alias("n")),
    f"SELECT band, count(*) AS n FROM part JOIN {values_sql(PRICES, 'lo, hi, band')} b ON p_retailprice >= lo AND p_retailprice < hi GROUP BY 1",
)


def _interval(sp: SparkSession, d: str) -> DataFrame:
    e = load(sp, d, "events")
    first = e.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click"), F.col("ts").alias("t0"))
    return frames.interval_join(first, e.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase"), F.col("ts").alias("t1")), ["user_id"], "t0", "t1", 3600).select("user_id", "click", "purchase")


add(
    "j_interval",
    _interval,
    "SELECT a.user_id, a.event_id AS click, b.event_id AS purchase FROM events a "
    "JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND CAST(floor(epoch(b.ts)) AS BIGINT) - CAST(floor(epoch(a.ts)) AS BIGINT) BETWEEN 0 AND 3600",
)
add(
    "j_asof",
    lambda sp, d: (lambda e: frames.asof_join(e.where("event_type = 'purchase'").select("user_id", "ts", "event_id"), e.where("event_type = 'click'").groupBy("user_id", "ts").agg(F.max("event_id").alias("prior")), ["user_id"], "ts", "prior").select("event_id", F.coalesce("last_prior", F.lit(-1)).alias("last_prior")))(load(sp, d, "events")),
    "SELECT p.event_id, coalesce(c.prior, -1) AS last_prior FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT "
    "JOIN (SELECT user_id, ts, max(event_id) AS prior FROM events WHERE event_type = 'click' "
    "GROUP BY 1, 2) c ON p.user_id = c.user_id AND p.ts >= c.ts",
)
add(
    "a_sum_partial_final",
    lambda sp, d: employee(sp, d).groupBy(*E2).agg(F.sum(F.col("price").cast("decimal(18,2)")).cast("double").alias("s")),
    f"SELECT linestatus, returnflag, CAST(sum(CAST(price AS DECIMAL(18,2))) AS DOUBLE) AS s FROM {EMPLOYEE_SQL} AS e GROUP BY ALL",
)
add(
    "a_count_avg_min_max",
    lambda sp, d: planner.run(employee(sp, d), PercentQuery(("linestatus",), tuple(ALL))),
    f"SELECT linestatus, {', '.join(map(aggregate_sql, ALL))} FROM {EMPLOYEE_SQL} AS e GROUP BY 1",
)
add(
    "a_count_distinct",
    lambda sp, d: load(sp, d, "orders").groupBy("o_orderstatus").agg(F.count_distinct("o_custkey").alias("n")),
    "SELECT o_orderstatus, count(DISTINCT o_custkey) AS n FROM orders GROUP BY 1",
)
add("a_approx_distinct", lambda sp, d: load(sp, d, "lineitem").agg(F.approx_count_distinct("l_partkey", 0.02).alias("n")))
add("a_percentile", lambda sp, d: load(sp, d, "events").groupBy("event_type").agg(F.percentile_approx("value", 0.5, 1000).alias("median")))
add(
    "a_filtered",
    lambda sp, d: load(sp, d, "events").groupBy("event_type").agg(F.sum(F.when(F.col("value") > 50, 1)).alias("n")),
    "SELECT event_type, CAST(count(*) FILTER (value > 50) AS BIGINT) AS n FROM events GROUP BY 1",
)
add(
    "a_stats",
    lambda sp, d: employee(sp, d).groupBy("linestatus").agg(F.round(F.stddev("price"), 4).alias("sd"), F.round(F.corr("price", "quantity"), 6).alias("r"), F.round(F.covar_samp("price", "quantity"), 2).alias("cov")),
    f"SELECT linestatus, round(stddev_samp(price), 4) AS sd, round(corr(price, quantity), 6) AS r, round(covar_samp(price, quantity), 2) AS cov "
    f"FROM {EMPLOYEE_SQL} AS e GROUP BY 1",
)
add(
    "a_grouping_sets",
    lambda sp, d: vertical(employee(sp, d), E2, [PRICE, Vertical("price", None, "all_pct")], strategy="shared_scan"),
    vsql(EMPLOYEE_SQL, E2, [PRICE, Vertical("price", None, "all_pct")]),
)
add(
    "a_collect",
    lambda sp, d: load(sp, d, "orders").groupBy("o_orderstatus").agg(F.array_join(F.array_sort(F.collect_set("o_orderpriority")), ",").alias("p")),
    "SELECT o_orderstatus, array_to_string(list_sort(list(DISTINCT o_orderpriority)), ',') AS p FROM orders GROUP BY 1",
)
V3 = vsql(EMPLOYEE_SQL, E3, [Vertical("price", ("linenumber", "returnflag"))])


def v3(sp: SparkSession, d: str) -> DataFrame:
    return vertical(employee(sp, d), E3, [Vertical("price", ("linenumber", "returnflag"))])


ORDER = ["linenumber", "returnflag"]
BYKEY = "PARTITION BY linestatus ORDER BY linenumber, returnflag"
add(
    "w_running_share",
    lambda sp, d: frames.running_share(v3(sp, d), ["linestatus"], ORDER),
    f"SELECT *, round(sum(pct) OVER ({BYKEY} ROWS UNBOUNDED PRECEDING), 9) AS running FROM ({V3})",
)
WIN = lambda: Window.partitionBy("linestatus").orderBy("linenumber")
add(
    "w_rank_dense_rownum_ntile",
    lambda sp, d: v3(sp, d).select(*E3, F.rank().over(WIN()).alias("r"), F.dense_rank().over(WIN()).alias("dr"), F.row_number().over(WIN().orderBy(*ORDER)).alias("rn"), F.ntile(4).over(WIN().orderBy(*ORDER)).alias("q")),
    f"SELECT linestatus, linenumber, returnflag, CAST(rank() OVER (PARTITION BY linestatus ORDER BY linenumber) AS INTEGER) AS r, "
    f"CAST(dense_rank() OVER (PARTITION BY linestatus ORDER BY linenumber) AS INTEGER) AS dr, CAST(row_number() OVER ({BYKEY}) AS INTEGER) AS rn, "
    f"CAST(ntile(4) OVER ({BYKEY}) AS INTEGER) AS q FROM ({V3})",
)
FULL = lambda: Window.partitionBy("linestatus").orderBy(*ORDER)
add(
    "w_lag_lead_first_last",
    lambda sp, d: v3(sp, d).select(*E3, F.lag("pct").over(FULL()).alias("before"), F.lead("pct").over(FULL()).alias("after"), F.first("pct").over(FULL()).alias("first"), F.last("pct").over(FULL().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("last")),
    f"SELECT linestatus, linenumber, returnflag, lag(pct) OVER ({BYKEY}) AS before, lead(pct) OVER ({BYKEY}) AS after, "
    f"first_value(pct) OVER ({BYKEY}) AS first, last_value(pct) OVER ({BYKEY} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS last "
    f"FROM ({V3})",
)
add(
    "w_range_frame",
    lambda sp, d: load(sp, d, "events").groupBy("event_type", F.datediff("ts", F.lit("2024-01-01")).alias("day")).agg(F.count(F.lit(1)).alias("n")).select("event_type", "day", F.sum("n").over(Window.partitionBy("event_type").orderBy("day").rangeBetween(-6, 0)).alias("week")),
    "SELECT event_type, day, CAST(sum(n) OVER (PARTITION BY event_type ORDER BY day RANGE BETWEEN 6 PRECEDING AND CURRENT ROW) AS BIGINT) AS week "
    "FROM (SELECT event_type, CAST(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS INTEGER) AS day, count(*) AS n FROM events "
    "GROUP BY ALL)",
)
add(
    "w_percent_rank_cume_dist",
    lambda sp, d: v3(sp, d).select(*E3, F.round(F.percent_rank().over(FULL()), 9).alias("pr"), F.round(F.cume_dist().over(FULL()), 9).alias("cd")),
    f"SELECT linestatus, linenumber, returnflag, round(percent_rank() OVER ({BYKEY}), 9) AS pr, round(cume_dist() OVER ({BYKEY}), 9) AS cd "
    f"FROM ({V3})",
)
add("o_sort", lambda sp, d: v3(sp, d).orderBy(*E3), V3)
add("o_limit", lambda sp, d: v3(sp, d).orderBy(*E3).limit(5), f"SELECT * FROM ({V3}) ORDER BY linestatus, linenumber, returnflag LIMIT 5")
add(
    "o_topk",
    lambda sp, d: frames.top_cells(v3(sp, d), ["linestatus"], [F.desc("pct"), *ORDER], 3),
    f"SELECT * FROM (SELECT *, CAST(row_number() OVER (PARTITION BY linestatus ORDER BY pct DESC, linenumber, returnflag) AS INTEGER) AS rank "
    f"FROM ({V3})) WHERE rank <= 3",
)
add(
    "o_largest_remainder",
    lambda sp, d: frames.round_to_100(v3(sp, d), ["linestatus"], ORDER).select(*E3, "units"),
    f"SELECT linestatus, linenumber, returnflag, CAST(d + CASE WHEN row_number() OVER (PARTITION BY linestatus "
    f"ORDER BY r DESC, linenumber, returnflag) <= 100 - sum(d) OVER (PARTITION BY linestatus) THEN 1 ELSE 0 END AS BIGINT) AS units "
    f"FROM (SELECT *, floor(round(pct * 100, 9)) AS d, round(round(pct * 100, 9) - floor(round(pct * 100, 9)), 9) AS r FROM ({V3}))",
)


def keys_pair(sp: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    return load(sp, d, "customer").select(F.col("c_custkey").alias("k")), load(sp, d, "orders").select(F.col("o_custkey").alias("k"))


A, B = "SELECT c_custkey AS k FROM customer", "SELECT o_custkey AS k FROM orders"
for n, call, op in (("union", lambda a, b: a.unionByName(b).distinct(), "UNION"), ("union_all", lambda a, b: a.unionByName(b), "UNION ALL"), ("intersect", lambda a, b: a.intersect(b), "INTERSECT"), ("intersect_all", lambda a, b: a.intersectAll(b), "INTERSECT ALL"), ("except", lambda a, b: a.subtract(b), "EXCEPT"), ("except_all", lambda a, b: b.exceptAll(a), None)):
    add(f"t_{n}", lambda sp, d, call=call: call(*keys_pair(sp, d)), f"{A} {op} {B}" if op else f"{B} EXCEPT ALL {A}")
add(
    "x_string",
    lambda sp, d: load(sp, d, "part").select("p_partkey", F.upper(F.substring("p_name", 1, 5)).alias("u"), F.concat_ws("_", "p_brand", "p_size").alias("slot"), F.length(F.trim("p_name")).alias("n"), F.split("p_name", " ")[0].alias("w")),
    "SELECT p_partkey, upper(substring(p_name, 1, 5)) AS u, concat_ws('_', p_brand, p_size) AS slot, CAST(length(trim(p_name)) AS INTEGER) AS n, "
    "split_part(p_name, ' ', 1) AS w FROM part",
)
add(
    "x_regex",
    lambda sp, d: load(sp, d, "documents").select("doc_id", F.regexp_extract("text", "([A-Za-z]+)", 1).alias("w"), F.regexp_count("text", F.lit("[0-9]+")).alias("n")),
    "SELECT doc_id, regexp_extract(text, '([A-Za-z]+)', 1) AS w, CAST(len(regexp_extract_all(text, '[0-9]+')) AS INTEGER) AS n FROM documents",
)
add(
    "x_date",
    lambda sp, d: load(sp, d, "orders").groupBy(F.year("o_orderdate").alias("y"), F.quarter("o_orderdate").alias("q"), (F.weekday("o_orderdate") + 1).alias("dw")).agg(F.count(F.lit(1)).alias("n")),
    "SELECT CAST(year(o_orderdate) AS INTEGER) AS y, CAST(quarter(o_orderdate) AS INTEGER) AS q, CAST(isodow(o_orderdate) AS INTEGER) AS dw, "
    "count(*) AS n FROM orders GROUP BY ALL",
)
add(
    "x_math_guard",
    lambda sp, d: load(sp, d, "lineitem").groupBy("l_linenumber").agg(share(F.sum(F.col("l_tax").cast("decimal(18,2)")), F.sum(F.when(F.col("l_linenumber") > 3, F.col("l_discount").cast("decimal(18,2)")).otherwise(0))).alias("ratio")),
    "SELECT l_linenumber, CAST(sum(CAST(l_tax AS DECIMAL(18,2))) AS DOUBLE) / nullif(CAST(sum(CASE WHEN l_linenumber > 3 THEN CAST(l_discount AS DECIMAL(18,2)) ELSE 0 END) AS DOUBLE), 0) AS ratio "
    "FROM lineitem GROUP BY 1",
)
add(
    "x_array",
    lambda sp, d: load(sp, d, "embeddings").select("label", F.posexplode("embedding").alias("i", "x")).where("x > 0").groupBy("label", "i").agg(F.count(F.lit(1)).alias("n")),
    "SELECT label, CAST(i - 1 AS INTEGER) AS i, count(*) AS n FROM (SELECT label, unnest(embedding) AS x, generate_subscripts(embedding, 1) AS i "
    "FROM embeddings) WHERE x > 0 GROUP BY ALL",
)
add(
    "x_map",
    lambda sp, d: horizontal(employee(sp, d), ("linestatus",), STATUS, shape="map").select("linestatus", F.element_at("pct", "A").alias("a")),
    f"SELECT linestatus, pct AS a FROM ({vsql(EMPLOYEE_SQL, E2, [PRICE])}) WHERE returnflag = 'A'",
)
add(
    "x_json",
    lambda sp, d: load(sp, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("bigint").alias("k")),
    "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events",
)
add(
    "x_percent_text",
    lambda sp, d: vertical(places(sp, d), ("state", "city"), [Vertical("amount", ("city",))]).select("state", "city", frames.as_percent_text(F.col("pct")).alias("text")),
    f"SELECT state, city, CAST(round(pct * 100) AS BIGINT) || '%' AS text FROM ({vsql(PLACES_SQL, ('state', 'city'), [Vertical('amount', ('city',))])})",
)
add(
    "u_udf",
    lambda sp, d: employee(sp, d).select("returnflag", "linenumber").distinct().select(slot_text("returnflag", F.col("linenumber").cast("string")).alias("slot")),
    f"SELECT DISTINCT returnflag || '_' || linenumber AS slot FROM {EMPLOYEE_SQL} AS e",
)
add(
    "u_udaf",
    lambda sp, d: v3(sp, d).groupBy("linestatus").agg(F.round(largest_share("pct"), 9).alias("top")),
    f"SELECT linestatus, round(max(pct) / sum(pct), 9) AS top FROM ({V3}) GROUP BY 1",
)
add(
    "u_udtf",
    lambda sp, d: sales_lines(sp, d).groupBy("store").agg(F.count_distinct("dept").alias("n")).lateralJoin(PercentRows(F.col("n").outer())).select("store", "part", "pct"),
    f"SELECT store, CAST(unnest(range(1, n + 1)) AS INTEGER) AS part, CAST(1 AS DOUBLE) / n AS pct FROM (SELECT store, count(DISTINCT dept) AS n FROM {SALES_LINES_SQL} AS f GROUP BY 1)",
)

# Streams over events, drained; SQL over all rows where no row is late.
WINS = "SELECT date_trunc('day', ts) AS start, event_type, value FROM events"
TYPED = vsql(f"({WINS})", ("start", "event_type"), [Vertical("value", ("event_type",))])


def events(sp: SparkSession, d: str) -> DataFrame:
    return streams.stream(sp, d, delay="1 hour")


def closed(sql: str, length: str) -> str:
    """Rows of windows that end an hour before the last event: those that append mode has given out."""
    return f"SELECT * FROM ({sql}) WHERE start + INTERVAL '{length}' <= (SELECT max(ts) - INTERVAL '1 hour' FROM events)"


DAILY = lambda: F.window("ts", "1 day")
EVENT_TYPES = ("click", "view", "purchase", "signup", "error")
SLIDES = (
    "SELECT time_bucket(INTERVAL '6 hours', ts, TIMESTAMP '2024-01-01') - k * INTERVAL '6 hours' AS start, event_type, value "
    "FROM events, (SELECT unnest(range(4)) AS k)"
)
add("st_tumbling", lambda sp, d: streams.drained(streams.vertical_per_window(events(sp, d), "event_type", "value", DAILY())), closed(TYPED, "1 day"))
add(
    "st_sliding",
    lambda sp, d: streams.drained(streams.vertical_per_window(events(sp, d), "event_type", "value", F.window("ts", "1 day", "6 hours"))),
    closed(vsql(f"({SLIDES})", ("start", "event_type"), [Vertical("value", ("event_type",))]), "1 day"),
)
SESSIONS = """WITH e AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL '2 hours' THEN 0 ELSE 1 END AS fresh FROM events),
    s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e)
    SELECT min(ts) AS start, user_id, count(*) AS n FROM s GROUP BY user_id, k HAVING max(ts) + INTERVAL '2 hours' <= (SELECT max(ts) - INTERVAL '1 hour' FROM events)"""
add("st_session", lambda sp, d: streams.drained(streams.sessions(events(sp, d), "user_id", "2 hours")), SESSIONS)


def late(sp: SparkSession, d: str) -> DataFrame:
    """All events in order of time, and in batches after them an hour of them once more: rows that come long after the watermark has passed."""
    e = load(sp, d, "events")
    again = e.where("ts < TIMESTAMP_NTZ'2024-01-05 00:00:00'")
    folder = streams.in_batches(sp, [e, e.where("event_id < 0"), again, again.limit(0)])
    return streams.stream_of(sp, folder, delay="1 hour", files_per_batch=1)


def twice(sp: SparkSession, d: str) -> DataFrame:
    """All events, each sent twice, a batch apart."""
    e = load(sp, d, "events")
    return streams.stream_of(sp, streams.in_batches(sp, [e, e]), delay="60 days", files_per_batch=1)


add(
    "st_late",
    lambda sp, d: streams.drained(streams.vertical_per_window(late(sp, d), "event_type", "1", DAILY())),
    closed(vsql(f"({WINS})", ("start", "event_type"), [Vertical("1", ("event_type",))]), "1 day"),
)
add(
    "st_dedup",
    lambda sp, d: streams.drained(streams.deduplicated(twice(sp, d), "event_id").select("event_id", "event_type")),
    "SELECT event_id, event_type FROM events",
)
add(
    "st_tracker",
    lambda sp, d: streams.drain_updates(streams.tracked_share(twice(sp, d), "user_id", "event_type", "click"), ["user_id"], "seen"),
    "SELECT user_id, CAST(2 * count(*) AS BIGINT) AS seen, CAST(2 * count(*) FILTER (event_type = 'click') AS BIGINT) AS hits, "
    "CAST(count(*) FILTER (event_type = 'click') AS DOUBLE) / count(*) AS pct FROM events GROUP BY 1",
)
add(
    "st_horizontal",
    lambda sp, d: streams.drained(streams.horizontal_per_window(events(sp, d), "event_type", "value", DAILY(), list(EVENT_TYPES)), "complete"),
    hsql(f"({WINS})", ("start",), [Horizontal("value", ("event_type",), "pct", tuple((t,) for t in EVENT_TYPES))]),
)
add("st_running", lambda sp, d: streams.running_percent(events(sp, d), "event_type", "value"), vsql("events", ("event_type",), [Vertical("value")]))
