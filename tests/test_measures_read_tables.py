"""Measures that once made their data up follow the tables."""

import duckdb
import pytest

from veil.workloads import extras

TABLES = "region nation customer supplier part orders lineitem documents embeddings pages benchmark labels conversations events"


@pytest.fixture
def gaps(tmp_path):
    """sf0.001 with gaps in the events' ids and fewer rows of lineitem; its folder and a connection to it."""
    con = duckdb.connect()
    for t in TABLES.split():
        cut = {"events": "WHERE event_id % 9 < 5", "lineitem": "WHERE l_quantity > 10"}.get(t, "")
        con.execute(f"COPY (SELECT * FROM '/root/testdata/sf0.001/{t}.parquet' {cut}) TO '{tmp_path}/{t}.parquet'")
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{tmp_path}/{t}.parquet'")
    return str(tmp_path), con


@pytest.mark.parametrize("name, column", [("compactness", "runs_before"), ("expression_rewriting", "n"), ("schemes_from_queries", "n")])
def test_counts_follow_the_table(spark, gaps, name, column):
    folder, con = gaps
    d = extras.QUERIES[name](spark, folder)
    want = con.sql(extras.SQL[name])
    assert sorted(d.columns) == sorted(want.columns)
    got = sorted(map(tuple, d.select(*want.columns).collect()))
    assert got == sorted(want.fetchall())
    assert max(r[want.columns.index(column)] for r in got) > 100


def test_expressiveness_follows_the_events(spark, gaps):
    folder, con = gaps
    want = con.sql(extras.SQL["expressiveness"])
    d = extras.QUERIES["expressiveness"](spark, folder)
    assert sorted(d.columns) == sorted(want.columns)
    got = sorted(map(tuple, d.select(*want.columns).collect()))
    assert got == sorted(want.fetchall())
    assert {r[4] for r in got} == {0, con.sql("SELECT count(*) FROM events").fetchall()[0][0]}


def test_operation_times_take_the_events(spark, gaps):
    folder, con = gaps
    rows = extras.QUERIES["operation_times"](spark, folder).collect()
    n = con.sql("SELECT count(value) FROM events").fetchall()[0][0]
    assert {r.n for r in rows if r.scheme in ("MaskSum", "MaskProd")} == {n}
    assert len(rows) == len({(r.scheme, r.operation) for r in rows}) == 36 and all(r.ns > 0 for r in rows)
