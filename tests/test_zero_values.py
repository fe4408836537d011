"""A value of zero, which the product scheme refuses, fails no query over events."""

import duckdb
from veil.workloads import extras


def test_events_of_value_zero(spark, tmp_path):
    con = duckdb.connect()
    con.execute(f"COPY (SELECT * REPLACE (CASE WHEN event_id % 50 = 0 THEN 0.0 ELSE value END AS value) FROM '/root/testdata/sf0.001/events.parquet') TO '{tmp_path}/events.parquet'")
    for t in "region nation customer supplier part orders lineitem documents embeddings pages benchmark labels conversations".split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '/root/testdata/sf0.001/{t}.parquet'")
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet'")
    for name in ("compaction_telescoping", "maskprod_operations", "masksum_operations"):
        d = extras.QUERIES[name](spark, str(tmp_path))
        want = con.sql(extras.SQL[name])
        columns = want.columns
        assert sorted(map(tuple, d.select(*columns).collect())) == sorted(want.fetchall()), name
