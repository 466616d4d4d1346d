import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).parents[1]))


@pytest.fixture(scope="session")
def spark():
    from pyspark.sql import SparkSession

    session = (
        SparkSession.builder.master("local[4]")
        .config("spark.sql.shuffle.partitions", "4")
        .config("spark.driver.memory", "6g")
        .config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.sql.streaming.metricsEnabled", "false")
        .getOrCreate()
    )
    session.sparkContext.setLogLevel("ERROR")
    yield session
    session.stop()


@pytest.fixture(scope="session")
def sf():
    return "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def duck(sf):
    import duckdb

    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return con


def same_rows(df, con, sql):
    """Both sides as sorted rows with columns by name, doubles to six digits."""

    def tidy(v):
        return round(v, 6) if isinstance(v, float) else tuple(map(str, v)) if isinstance(v, list) else v

    def rows(names, data):
        order = sorted(range(len(names)), key=lambda i: names[i])
        return sorted(names), sorted((tuple(tidy(r[i]) for i in order) for r in data), key=repr)

    out = con.execute(sql)
    assert rows(df.columns, df.collect()) == rows([c[0] for c in out.description], out.fetchall())
