import os
import sys

import pytest

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))


@pytest.fixture(scope="session")
def spark():
    from pyspark.sql import SparkSession

    session = (
        SparkSession.builder.master("local[4]")
        .config("spark.sql.shuffle.partitions", "4")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.driver.memory", "6g")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    session.sparkContext.setLogLevel("ERROR")
    yield session
    session.stop()


TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="session")
def oracle():
    """Rows of a DuckDB query over the tables of a folder, in an order of their own."""
    import duckdb

    def ask(sf_dir, sql):
        con = duckdb.connect()
        for t in TABLES:
            con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
        rel = con.sql(sql)
        order = sorted(range(len(rel.columns)), key=lambda k: rel.columns[k])
        return sorted(repr(tuple(plain(r[k]) for k in order)) for r in rel.fetchall())

    return ask


def plain(v):
    if isinstance(v, (list, tuple)):
        return tuple(plain(x) for x in v)
    if isinstance(v, bytearray):
        return bytes(v)
    if isinstance(v, float):
        return round(v, 6)
    return v


@pytest.fixture(scope="session")
def rows():
    return lambda df: sorted(repr(tuple(plain(v) for v in r)) for r in df.select(*sorted(df.columns)).collect())


SF = "/root/testdata/sf0.001"
