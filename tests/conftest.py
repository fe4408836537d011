import sys
from pathlib import Path

import pytest
from pyspark.sql import SparkSession

sys.path.insert(0, str(Path(__file__).resolve().parent.parent))

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def spark():
    s = (
        SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false")
        .config("spark.driver.memory", "4g").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    s.sparkContext.setLogLevel("ERROR")
    yield s
    s.stop()


@pytest.fixture(scope="session")
def duck():
    import os

    import duckdb

    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        p = f"{SF}/{t}.parquet"
        con.execute(f"create view {t} as select * from '{p + '/*.parquet' if os.path.isdir(p) else p}'")
    return con


@pytest.fixture(scope="session")
def same(duck):
    """Asserts that a DataFrame has the rows of a DuckDB query."""

    def check(df, sql):
        names = sorted(df.columns)
        rel = duck.sql(sql)
        assert sorted(rel.columns) == names
        import duckdb

        tidy = lambda r: tuple(round(x, 6) if isinstance(x, float) else x for x in r)
        ours = sorted(map(tidy, map(tuple, df.select(*names).collect())), key=repr)
        theirs = sorted(map(tidy, rel.select(*[duckdb.ColumnExpression(n) for n in names]).fetchall()), key=repr)
        assert ours == theirs

    return check
