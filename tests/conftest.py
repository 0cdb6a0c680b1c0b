import os
import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).resolve().parents[1]))
DATA = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def spark():
    from pyspark.sql import SparkSession

    session = (
        SparkSession.builder.master(f"local[{os.environ.get('TEST_CPUS', '4')}]")
        .config("spark.sql.shuffle.partitions", "4")
        .config("spark.driver.memory", "6g")
        .config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    session.sparkContext.setLogLevel("ERROR")
    yield session
    session.stop()


@pytest.fixture(scope="session")
def duck():
    """DuckDB with the smallest tables as views."""
    import duckdb

    con = duckdb.connect()
    con.execute("SET timezone = 'UTC'")
    for path in Path(DATA).glob("*.parquet"):
        con.execute(f"CREATE VIEW {path.stem} AS SELECT * FROM '{path}'")
    return con


@pytest.fixture(scope="session")
def same(spark, duck):
    """Compares a registered query with its SQL on the smallest tables."""

    def check(run, sql):
        df = run(spark, DATA)
        names = sorted(df.columns)
        tidy = lambda v: round(v, 6) if isinstance(v, float) else tuple(v) if isinstance(v, list) else v
        got = sorted((tuple(tidy(r[c]) for c in names) for r in df.collect()), key=repr)
        found = duck.sql(sql)
        places = [found.columns.index(c) for c in names]
        want = sorted((tuple(tidy(r[i]) for i in places) for r in found.fetchall()), key=repr)
        assert got == want

    return check
