"""Every query with SQL gives the rows DuckDB gives."""

from __future__ import annotations

import duckdb
import pytest

from partwhole.catalog import ORACLES, QUERIES

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: Plans that only repeat another key's shape at this size run in the driver's own comparison.
SKIPPED = tuple(f"w_{x}_" for x in ("e4", "s3", "s4", "s4r"))


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


def plain(rows) -> list:
    return sorted((tuple(round(x, 12) if isinstance(x, float) else x for x in r) for r in rows), key=repr)


@pytest.mark.parametrize("name", [n for n in ORACLES if not n.startswith(SKIPPED)])
def test_against_duckdb(spark, duck, name):
    got = QUERIES[name](spark, SF)
    want = duck.execute(ORACLES[name])
    cols = [d[0] for d in want.description]
    assert sorted(cols) == sorted(got.columns)
    assert plain(map(tuple, got.select(*[f"`{c}`" for c in cols]).collect())) == plain(want.fetchall())


@pytest.mark.parametrize("name", ["v_example", "x_percent_text", "h_example", "u_udtf"])
def test_reads_given_tables(spark, name):
    """The worked examples run on the tables of the folder they are given, not on rows of their own."""
    assert QUERIES[name](spark, SF).inputFiles()


def test_without_sql(spark, duck):
    """The queries without SQL give estimates: they lie near the exact values."""
    assert {n for n in QUERIES if n not in ORACLES} == {"r_sample", "a_approx_distinct", "a_percentile", "u_udtf"} - set(ORACLES)
    exact = duck.execute("SELECT count(DISTINCT l_partkey) FROM lineitem").fetchone() if hasattr(duck, "fetchone") else duck.execute("SELECT count(DISTINCT l_partkey) FROM lineitem").fetchall()[0]
    assert abs(QUERIES["a_approx_distinct"](spark, SF).first().n - exact[0]) <= 0.1 * exact[0]
    ranks = {}
    for kind, value in duck.execute("SELECT event_type, value FROM events").fetchall():
        ranks.setdefault(kind, []).append(value)
    for r in QUERIES["a_percentile"](spark, SF).collect():
        below = sum(v < r.median for v in ranks[r.event_type]) / len(ranks[r.event_type])
        above = sum(v > r.median for v in ranks[r.event_type]) / len(ranks[r.event_type])
        assert below <= 0.51 and above <= 0.51
    assert QUERIES["r_sample"](spark, SF).count() == 6
