"""Worked examples, usage rules, semantics of NULL and zero, and equality of plans."""

from __future__ import annotations

from fractions import Fraction

import pytest
from pyspark.sql import functions as F

from partwhole.catalog import EXAMPLE, WEEK, DAYS, WEEK_ROWS
from partwhole.metrics import aggregations, cell_scans, concurrent, final_plan, largest_error, measure_run, phases, plan_text, slot_tests, speedup, statements, temporary, width
from partwhole.operators import frames, gaps
from partwhole.operators.horizontal import horizontal, names, rejoin, several, slots
from partwhole.operators.lattice import lattice, plan_lattice
from partwhole.operators.olap import both, olap_detail, olap_horizontal
from partwhole.operators.vertical import STRATEGIES, vertical
from partwhole.plans.planner import choose, choose_horizontal, choose_vertical, estimated_rows, explain_percent, run
from partwhole.plans.sqltext import constant, parse, percent_sql, slot_name, to_spark_sql
from partwhole.sources.storage import Kept, Versions, employee
from partwhole.spec import Aggregate, Horizontal, PercentQuery, PercentRuleError, Vertical
from partwhole.streaming import streams

SF = "/root/testdata/sf0.001"
CITY = Vertical("amount", ("city",))


@pytest.fixture(scope="module")
def cities(spark):
    return spark.createDataFrame(EXAMPLE, "state string, city string, amount int").cache()


@pytest.fixture(scope="module")
def week(spark):
    return spark.createDataFrame(WEEK_ROWS, "store int, day string, amount int").cache()


def rows(df, *keys):
    return {tuple(r[k] for k in keys): r for r in df.collect()}


@pytest.mark.parametrize("strategy", STRATEGIES)
def test_cities(cities, strategy):
    got = {k: r.pct for k, r in rows(vertical(cities, ("state", "city"), [CITY], strategy=strategy), "state", "city").items()}
    want = {("CA", "Los Angeles"): Fraction(23, 106), ("CA", "San Francisco"): Fraction(83, 106), ("TX", "Dallas"): Fraction(85, 149), ("TX", "Houston"): Fraction(64, 149)}
    assert got == {k: pytest.approx(float(v), abs=1e-15) for k, v in want.items()}


def test_percent_text(cities):
    v = vertical(cities, ("state", "city"), [CITY]).select("city", frames.as_percent_text(F.col("pct")).alias("t"))
    assert {r.city: r.t for r in v.collect()} == {"Los Angeles": "22%", "San Francisco": "78%", "Dallas": "57%", "Houston": "43%"}


@pytest.mark.parametrize(("strategy", "dispatch"), [("from_cells", "hash"), ("from_cells", "case"), ("from_cells", "first_match"), ("from_fact", "case"), ("from_fact", "hash"), ("from_vertical", "case")])
def test_week(week, strategy, dispatch):
    t = Horizontal("amount", ("day",), "p", DAYS)
    got = rows(horizontal(week, ("store",), t, [Aggregate("sum", "amount", "total")], strategy=strategy, dispatch=dispatch), "store")
    for store, amounts in WEEK.items():
        r, total = got[(store,)], sum(a or 0 for a in amounts)
        assert r.total == total
        assert [r[f"p__{d}"] for d, in DAYS] == pytest.approx([(a or 0) / total for a in amounts])
    assert got[(4,)]["p__Mon"] == 0


RULES = [
    ("V1", (), (CITY,), {}),
    ("V2", ("state", "city"), (Vertical("amount", ("zip",)),), {}),
    ("V2", ("state",), (Vertical("amount", ()),), {}),
    ("S1", ("city",), (CITY,), {}),
    ("V3", ("state",), (Aggregate("mode", "amount"),), {}),
    ("V4", ("state", "city"), (CITY, CITY), {}),
    ("V5", ("state", "state"), (), {}),
    ("V5", ("state", "city"), (CITY, Vertical("1", None, "b")), {"ordered": True}),
    ("H2", ("state",), (Horizontal("amount", ()),), {}),
    ("H2", ("state",), (Horizontal("amount", ("state",)),), {}),
]


@pytest.mark.parametrize(("rule", "group", "terms", "options"), RULES)
def test_broken_rules(cities, rule, group, terms, options):
    with pytest.raises(PercentRuleError) as e:
        run(cities, PercentQuery(group, terms, options=options))
    assert e.value.rule == rule


def test_kept_rules(cities):
    q = PercentQuery(("state", "city"), (CITY, Vertical("1", None, "n"), Aggregate("max", "amount", "top")))
    assert run(cities, q).count() == 4
    same = run(cities, PercentQuery(("state", "city"), (Vertical("amount", ("city", "state")),), options={"same_columns": "hundred"}))
    assert {r.pct for r in same.collect()} == {1.0}
    assert run(cities, PercentQuery((), (Horizontal("amount", ("state",)),))).count() == 1


@pytest.fixture(scope="module")
def nulls(spark):
    data = [("a", "x", 5), ("a", "y", -5), ("b", "x", None), ("b", "y", None), ("c", None, 3), ("c", "x", 1), (None, "x", 2), (None, None, 6), ("d", "x", None), ("d", "y", 4)]
    return spark.createDataFrame(data, "g string, k string, m int").cache()


WANT = {("a", "x"): None, ("a", "y"): None, ("b", "x"): None, ("b", "y"): None, ("c", None): 0.75, ("c", "x"): 0.25, (None, "x"): 0.25, (None, None): 0.75, ("d", "x"): None, ("d", "y"): 1.0}


@pytest.mark.parametrize("options", [{"strategy": s} for s in STRATEGIES] + [{"strategy": "totals_from_cells", "layout": x} for x in ("same", "different")] + [{"strategy": "totals_from_cells", "join": x} for x in ("broadcast", "merge", "shuffle_hash")] + [{"materialize": "update"}])
def test_null_and_zero(nulls, options):
    got = vertical(nulls, ("g", "k"), [Vertical("m", ("k",))], **options)
    assert {(r.g, r.k): r.pct for r in got.collect()} == WANT


@pytest.mark.parametrize(("strategy", "dispatch"), [("from_cells", "hash"), ("from_cells", "first_match"), ("from_fact", "case"), ("from_vertical", "case")])
def test_horizontal_null_and_zero(nulls, strategy, dispatch):
    t = Horizontal("m", ("k",), "p", ((None,), ("x",), ("y",)))
    got = {r.g: (r.p__null, r.p__x, r.p__y) for r in horizontal(nulls, ("g",), t, strategy=strategy, dispatch=dispatch).collect()}
    assert got == {"a": (None,) * 3, "b": (None,) * 3, "c": (0.75, 0.25, 0), None: (0.75, 0.25, 0), "d": (0, 0, 1)}  # the absent share of d/x is 0 across and NULL down


def test_empty(nulls):
    none = nulls.where("false")
    assert vertical(none, ("g", "k"), [Vertical("m", ("k",))]).count() == 0
    assert horizontal(none, ("g",), Horizontal("m", ("k",), "p", (("x",),))).count() == 0


def test_fill(cities, nulls):
    fact = cities.unionByName(cities.sparkSession.createDataFrame([("CA", "Dallas", 0)], "state string, city string, amount int"))
    post = {(r.state, r.city): r.pct for r in gaps.fill_post(fact, ("state", "city"), CITY).collect()}
    assert len(post) == 8 and post[("TX", "Los Angeles")] == 0
    pre = {(r.state, r.city): r.pct for r in vertical(gaps.prefilled_fact(fact, ("state", "city"), ("city",), "amount"), ("state", "city"), [CITY]).collect()}
    assert pre == post
    n = gaps.prefilled_fact(fact, ("state", "city"), ("city",), "amount")
    assert n.count() == fact.count() + n.where("_filled").count()
    dead = {(r.g, r.k): r.pct for r in gaps.fill_post(nulls, ("g", "k"), Vertical("m", ("k",))).collect()}
    assert dead[("a", None)] is None and dead[("c", "y")] == 0
    given = fact.sparkSession.createDataFrame([("Reno",), ("Dallas",)], "city string")
    assert gaps.fill_post(fact, ("state", "city"), CITY, given).count() == 4


def test_lattice(cities):
    assert plan_lattice(("a", "b", "c"), [("a",), ("a", "b"), ()], {"a": 2, "b": 3, "c": 5}) == [(("a", "b"), ("a", "b", "c")), (("a",), ("a", "b")), ((), ("a",))]
    terms = [CITY, Vertical("amount", None, "all")]
    want = sorted(lattice(cities, ("state", "city"), terms, "windows").collect())
    for how in ("bottom_up", "from_cells", "from_fact", "grouping_sets"):
        assert sorted(lattice(cities, ("state", "city"), terms, how).collect()) == want
    assert aggregations(2) == 3


def test_split_and_map(week):
    t = Horizontal("amount", ("day",), "p", DAYS)
    parts = horizontal(week, ("store",), t, max_columns=3)
    assert [len(p.columns) - 1 for p in parts] == [3, 3, 1]
    assert sorted(rejoin(parts, ("store",)).collect()) == sorted(horizontal(week, ("store",), t).collect())
    as_map = {r.store: r.p for r in horizontal(week, ("store",), t, shape="map").collect()}
    assert sum(as_map[7].values()) == pytest.approx(1) and as_map[4]["Mon"] == 0  # declared
    read = {r.store: r.p for r in horizontal(week, ("store",), Horizontal("amount", ("day",), "p"), shape="map").collect()}
    assert "Mon" not in read[4] and read[7] == as_map[7]
    with pytest.raises(ValueError):
        slots(week, ("day",), 3)
    assert slot_name("p", ("a b", None, 3)) == "p__a_b_null_3"


def test_policy():
    assert choose_horizontal("paper", [2, 7]).strategy == "from_fact"
    assert choose_horizontal("paper", [100, 4]).strategy == "from_vertical"
    assert choose_horizontal("paper", [5, 4, 3]).strategy == "from_vertical"
    assert choose_horizontal("cost", [], 1e6, 20, 40).strategy == "from_cells" and choose_horizontal("cost", [], 1e6, 2, 2).strategy == "from_fact"
    assert (slot_tests(10, 4, "case"), slot_tests(10, 4, "first_match"), slot_tests(10, 4, "hash")) == (40, 25, 10)


def test_text(cities, spark):
    cities.createOrReplaceTempView("cities")
    out = percent_sql(spark, "SELECT state, city, vertical_pct(amount BY city) AS p, count(*) AS n FROM cities GROUP BY state, city ORDER BY state, city")
    assert [r.n for r in out.collect()] == [1, 3, 2, 4]
    wide = percent_sql(spark, "SELECT state, horizontal_pct(amount BY city) AS p FROM cities WHERE state = 'TX' GROUP BY state")
    assert wide.columns == ["state", "p__Dallas", "p__Houston"]
    for bad in ("DELETE FROM cities", "SELECT amount, sum(amount) FROM cities GROUP BY state", "SELECT state FROM cities GROUP BY state LIMIT 3", "SELECT state, sum(amount BY city) FROM cities GROUP BY state", "SELECT state, 1 + horizontal_pct(amount BY city) FROM cities GROUP BY state", "SELECT (state FROM cities GROUP BY state", "SELECT state FROM cities WHERE x = 'a GROUP BY state"):
        with pytest.raises(ValueError):
            parse(bad)
    named = percent_sql(spark, "SELECT vertical_pct(amount BY city) * 100 AS p, city AS town, upper(state) AS st FROM (SELECT * FROM cities) c GROUP BY state, city ORDER BY town DESC")
    assert named.columns == ["p", "town", "st"] and [r.town for r in named.collect()] == ["San Francisco", "Los Angeles", "Houston", "Dallas"]
    assert len(to_spark_sql("cities", PercentQuery(("state",), (Horizontal("amount", ("city",), "p", (("Dallas",),)),)))) == 5
    assert "agg_window" in explain_percent(cities, PercentQuery(("state", "city"), (CITY,)))


def test_scans_and_invariants(spark):
    from partwhole.sources.storage import employee

    keys, t = ("linestatus", "returnflag"), Vertical("price", ("returnflag",))
    fact = employee(spark, SF)
    assert measure_run(lambda: vertical(fact, keys, [t]), 1).scans == 1
    assert plan_text(vertical(fact, keys, [t], strategy="totals_from_fact")).count("FileScan") == 2
    v = vertical(fact, keys, [t])
    assert largest_error(v, ("linestatus",), "pct") < 1e-12
    assert "Python" not in plan_text(v)
    assert "l_tax" not in plan_text(v) and "l_extendedprice" in plan_text(v)
    exact = {(r.linestatus, r.returnflag): r.pct for r in v.collect()}
    assert exact == {(r.linestatus, r.returnflag): r.pct for r in olap_detail(fact, keys, t).collect()}
    back = {(r.returnflag, r.linestatus): r.pct for r in vertical(fact, keys[::-1], [t]).collect()}
    assert back == {k[::-1]: x for k, x in exact.items()}
    h = Horizontal("price", ("returnflag",), "pct", (("A",), ("N",), ("R",)))
    assert sorted(olap_horizontal(fact, ("linestatus",), h).collect()) == sorted(horizontal(fact, ("linestatus",), h).collect())


def test_brute_force(spark):
    from partwhole.sources.storage import employee

    fact = employee(spark, SF)
    part, whole = {}, {}
    for r in fact.select("linestatus", "linenumber", "returnflag", "price").collect():
        cents = round(r.price * 100)
        k = (r.linestatus, r.linenumber, r.returnflag)
        part[k] = part.get(k, 0) + cents
        whole[k[0]] = whole.get(k[0], 0) + cents
    got = vertical(fact, ("linestatus", "linenumber", "returnflag"), [Vertical("price", ("linenumber", "returnflag"))])
    assert {tuple(r)[:3]: r.pct for r in got.collect()} == {k: pytest.approx(float(Fraction(v, whole[k[0]])), abs=1e-15) for k, v in part.items()}


def test_round_to_100(week):
    v = vertical(week, ("store", "day"), [Vertical("amount", ("day",))])
    assert {r.s for r in frames.round_to_100(v, ["store"], ["day"]).groupBy("store").agg(F.sum("units").alias("s")).collect()} == {100}


def test_measures(spark, cities):
    for update in (False, True):
        shares = phases(cities, ("state", "city"), CITY, update)
        assert list(shares) == ["cells", "totals", "result"] and sum(shares.values()) == pytest.approx(1)
    a = measure_run(lambda: vertical(cities, ("state", "city"), [CITY]), 1)
    assert speedup(a, a) == 1 and a.exchanges >= 1 and a.aggregates >= 2 and 0 < a.shuffle_bytes < 100_000 and a.spill_bytes == 0 < a.peak_memory
    tables, size = temporary(cities, ("state", "city"), [CITY], strategy="totals_from_cells", materialize="insert")
    assert tables == 2 and size > 0 and cell_scans("update") == cell_scans("insert") + 1
    assert temporary(cities, ("state", "city"), [CITY], strategy="totals_from_cells", materialize="insert", layout="same")[0] == 4
    h = Horizontal("amount", ("city",), "p", (("Dallas",), ("Houston",)))
    assert statements(PercentQuery(("state",), (h,)), "from_vertical") == 5 and statements(PercentQuery(("state",), (h,)), "from_fact") == 1
    assert width(cities, Horizontal("amount", ("city",))) == (4, 1) and width(cities, h, 1) == (2, 2)
    took = concurrent(spark, {n: (lambda: vertical(cities, ("state", "city"), [CITY])) for n in "abc"})
    assert set(took) == {"a", "b", "c"} and min(took.values()) > 0


def test_exact_measures(spark):
    fact = spark.createDataFrame([("g", "x", 0.014, 1e17, 7), ("g", "y", 0.006, 3e17, 9)], "g string, k string, fine double, large double, n int")
    get = lambda m, **o: [r.p for r in vertical(fact, ("g", "k"), [Vertical(m, ("k",), "p", **o)]).orderBy("k").collect()]
    assert get("fine") == [0.7, 0.3] and get("large") == [0.25, 0.75] and get("n") == [7 / 16, 9 / 16] and get("fine / 10") == [0.7, 0.3]
    assert get("fine", decimal=(18, 2)) == [0.5, 0.5]  # asked for
    assert get("fine * fine * fine * fine", decimal=(38, 18)) == pytest.approx([0.014**4 / (0.014**4 + 0.006**4), 0.006**4 / (0.014**4 + 0.006**4)])
    with pytest.raises(Exception, match="digits beyond"):
        get("fine / 10000000000")
    with pytest.raises(TypeError):
        get("k")


def test_names(spark):
    rows = [("g", "a", 1), ("g", "A", 2), ("g", "a b", 3), ("g", "a_b", 4), (None, "a", 5)]
    fact = spark.createDataFrame(rows, "g string, k string, m int")
    t = Horizontal("m", ("k",), "p")
    assert names(t, (("A",), ("a",), ("a b",), ("a_b",))) == ["p__A", "p__a_2", "p__a_b", "p__a_b_2"]
    for strategy in ("from_fact", "from_cells", "from_vertical"):
        for dispatch in ("case", "first_match", "hash"):
            got = {r.g: tuple(r)[1:] for r in horizontal(fact, ("g",), t, strategy=strategy, dispatch=dispatch).collect()}
            assert got == {"g": (0.2, 0.1, 0.3, 0.4), None: (0, 1, 0, 0)}
    pairs = spark.createDataFrame([("a_b", "c", 1), ("a", "b_c", 3), (None, "null", 0), ("null", None, 4)], "x string, y string, m int")
    held = horizontal(pairs, (), Horizontal("m", ("x", "y"), "p"), shape="map").first().p
    assert held == {"a\\_b_c": 0.125, "a_b\\_c": 0.375, "null_\\null": 0, "\\null_null": 0.5}
    declared = Horizontal("m", ("x", "y"), "p", (("a", "b_c"), ("z", "z")))
    assert horizontal(pairs, (), declared, shape="map").first().p == {"a_b\\_c": 0.375, "z_z": 0}
    assert [tuple(r) for r in horizontal(pairs, (), declared, shape="array").first().p] == [("a", "b_c", 0.375), ("z", "z", 0)]


def test_options(cities):
    q = lambda *terms, **o: PercentQuery(("state", "city"), terms, options=o)
    wide = Horizontal("amount", ("city",), "h")
    for bad in (q(CITY, fills="post"), q(CITY, fill="sideways"), q(CITY, fill="post", join="merge"), q(CITY, max_columns=2), q(CITY, lattice="x"), q(CITY, vertical_strategy="x"), PercentQuery(("state",), (wide,), options={"join": "merge"}), PercentQuery(("state",), (wide,), options={"policy": "x"}), PercentQuery(("state",), (wide, Horizontal("1", ("city",), "n")), options={"shape": "map"}), PercentQuery(("state",), (Vertical("amount"), wide), options={"join": "merge"})):
        with pytest.raises(ValueError):
            run(cities, bad)
    filled = {(r.state, r.city): (r.pct, r.n, r.top) for r in run(cities, q(CITY, Aggregate("count", "1", "n"), Aggregate("max", "amount", "top"), fill="post", scale=100)).collect()}
    assert len(filled) == 8 and filled["CA", "Dallas"] == (0, 0, None) and filled["TX", "Dallas"] == (pytest.approx(8500 / 149), 2, 53)
    pre = {(r.state, r.city): r.n for r in run(cities, q(CITY, Vertical("1", ("city",), "n"), fill="pre")).collect()}
    assert pre["CA", "Dallas"] == pytest.approx(1 / 6) and pre["TX", "Houston"] == pytest.approx(4 / 8)
    many = run(cities, q(CITY, Aggregate("sum", "amount", "s"), lattice="bottom_up"))
    assert many.columns == ["state", "city", "pct", "s"]
    mixed = run(cities, PercentQuery(("state",), (Vertical("amount", None, "v"), Horizontal("1", ("city",), "h"), Aggregate("max", "amount", "top"))))
    got = {r.state: (r.v, r.h__Dallas, r.top) for r in mixed.collect()}
    assert got == {"CA": (106 / 255, 0, 67), "TX": (149 / 255, 2 / 6, 53)}
    assert "from_fact" in explain_percent(cities, PercentQuery(("state",), (wide,), options={"horizontal_strategy": "from_fact"})) and "fill_post" in explain_percent(cities, q(CITY, fill="post"))
    lines = employee(cities.sparkSession, SF)
    assert 600 < estimated_rows(lines) < 600_000
    by = lambda n, **o: choose(lines, PercentQuery(("linestatus",), (Horizontal("cents", ("linenumber",), "h", tuple((i,) for i in range(n))),), options=o)).strategy
    assert (by(3), by(12)) == ("from_fact", "from_cells") and by(5, stats={"rows": 100, "cells": 100}) == "from_fact"
    few = choose_vertical([CITY], ("state", "city"), {"state": 2, "city": 10**7})
    assert (few.strategy, few.join) == ("totals_from_cells", "broadcast") and choose_vertical([CITY], ("state", "city"), {"state": 2, "city": 10}).strategy == "agg_window"


def test_one_scan(spark):
    """The fact is read once by the plan that gives the result, or not at all where cells were written before."""
    fact, keys = employee(spark, SF), ("linestatus", "returnflag")
    t, aggs = Vertical("cents", ("returnflag",)), [Aggregate(f, "price", f) for f in ("sum", "count", "avg", "min", "max")]
    h = Horizontal("cents", ("returnflag",), "h", (("A",), ("N",), ("R",)))
    scans = lambda df: sum("lineitem.parquet" in x for x in final_plan(df).splitlines() if "FileScan" in x)
    for strategy in STRATEGIES:
        assert scans(vertical(fact, keys, [t], aggs, strategy=strategy)) == {"totals_from_fact": 2, "derived_single_stmt": 2, "totals_from_cells": 0, "shared_scan": 0}.get(strategy, 1)
    for strategy in ("from_fact", "from_cells", "from_vertical"):
        for dispatch in ("case", "first_match", "hash"):
            assert scans(horizontal(fact, ("linestatus",), h, aggs, strategy, dispatch)) == 1
    assert scans(several(fact, ("linestatus",), [h, Horizontal("1", ("linenumber",), "n", tuple((i,) for i in range(1, 8)))])) == 1
    assert scans(both(fact, keys, [t], [Horizontal("1", ("linenumber",), "n", ((1,), (2,)))], aggs)) == 0
    for how in ("post", "pre"):
        assert scans(gaps.filled(fact, keys, [t], aggs, how)) == 0


def test_update_rewrites_cells(cities):
    table = Versions(cities.groupBy("state", "city").agg(F.sum("amount").alias("s")))
    before = table.read().count()
    after = table.rewrite(table.read().withColumn("s", F.lit(0.5)))
    assert table.number == 1 and {r.s for r in after.collect()} == {0.5} and table.read().count() == before
    kept = Kept(cities.sparkSession)
    terms = [CITY, Vertical("1", None, "n")]
    aggs = [Aggregate("max", "amount", "top")]
    want = sorted(vertical(cities, ("state", "city"), terms, aggs).collect())
    assert sorted(vertical(cities, ("state", "city"), terms, aggs, "totals_from_cells", materialize="update", layout="same", kept=kept).collect()) == want
    names = [t.name for t in cities.sparkSession.catalog.listTables()]
    assert set(kept.names) <= set(names)
    kept.release()
    vertical(cities, ("state", "city"), terms, aggs, "totals_from_cells", layout="different")
    assert not [t.name for t in cities.sparkSession.catalog.listTables() if t.name.startswith("partwhole_") and not t.isTemporary and t.name in names]


def test_late_rows(spark):
    from partwhole.catalog import late

    got = streams.drain(streams.vertical_per_window(late(spark, SF), "event_type", "1", F.window("ts", "1 day")))
    sent = spark.read.parquet(f"{SF}/events.parquet").where("ts < TIMESTAMP_NTZ'2024-01-05 00:00:00'").count()
    assert got.late >= 1 and sent > 0
    once = streams.drain(streams.vertical_per_window(streams.stream(spark, SF, delay="1 hour"), "event_type", "1", F.window("ts", "1 day")))
    assert once.late == 0 and sorted(map(tuple, once.result.collect())) == sorted(map(tuple, got.result.collect()))


def test_constants(spark):
    import datetime
    import decimal

    values = [None, True, "it's \\ a", 3, 1.5, decimal.Decimal("2.50"), datetime.date(2024, 1, 2), datetime.datetime(2024, 1, 2, 3, 4, 5)]
    got = spark.sql("SELECT " + ", ".join(map(constant, values))).first()
    assert list(got) == values
    day = spark.createDataFrame([("a", datetime.date(2024, 1, 1), 1), ("a", datetime.date(2024, 1, 2), 3)], "g string, d date, m int")
    day.createOrReplaceTempView("days")
    for strategy in ("from_cells", "from_vertical", "from_fact"):
        *before, last = to_spark_sql("days", PercentQuery(("g",), (Horizontal("m", ("d",), "p"),)), strategy, spark)
        for text in before:
            spark.sql(text)
        assert tuple(spark.sql(last).first()) == ("a", 0.25, 0.75)
    with pytest.raises(ValueError):
        to_spark_sql("days", PercentQuery(("g",), (Horizontal("m", ("d",), "p"),)))


def test_sample_estimates(spark):
    from partwhole.operators.olap import sample_percent

    fact, t = employee(spark, SF), Vertical("cents", ("returnflag",))
    true = {(r.linestatus, r.returnflag): r.pct for r in vertical(fact, ("linestatus", "returnflag"), [t]).collect()}
    near = {(r.linestatus, r.returnflag): r.pct for r in sample_percent(fact, ("linestatus", "returnflag"), t, 0.5).collect()}
    assert near.keys() == true.keys() and max(abs(near[k] - true[k]) for k in true) < 0.1


def test_jdbc(spark):
    from partwhole.sources.storage import load, read_jdbc

    url, driver = "jdbc:derby:memory:partwhole;create=true", "org.apache.derby.jdbc.EmbeddedDriver"
    rows = load(spark, SF, "customer").select("c_custkey", "c_nationkey", "c_acctbal")
    rows.write.jdbc(url, "customer_copy", mode="overwrite", properties={"driver": driver})
    got = read_jdbc(spark, url, "customer_copy", "c_custkey", 1, 150, 4, driver=driver)
    assert got.rdd.getNumPartitions() == 4 and sorted(map(tuple, got.collect())) == sorted(map(tuple, rows.collect()))
