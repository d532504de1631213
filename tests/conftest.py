import os
import sys

import pytest

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def spark():
    from pyspark.sql import SparkSession

    s = (
        SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "4g").config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider").getOrCreate()
    )
    s.sparkContext.setLogLevel("ERROR")
    yield s


@pytest.fixture(scope="session")
def sf():
    return SF


@pytest.fixture(scope="session")
def trees(spark):
    from grovespan.api import load_tree

    held = {}

    def get(name, mode="inline"):
        if (name, mode) not in held:
            held[name, mode] = load_tree(spark, SF, name, mode).persist()
        return held[name, mode]

    return get


def duck(sql, sf=SF):
    import duckdb

    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con.execute(sql).fetchall(), [d[0] for d in con.description]


def same(df, sql):
    """Whether a DataFrame and SQL give the same rows, columns by name."""
    rows, names = duck(sql)
    order = sorted(names)
    assert sorted(df.columns) == order
    want = sorted((tuple(r[names.index(n)] for n in order) for r in rows), key=repr)
    got = sorted((tuple(r[n] for n in order) for r in df.collect()), key=repr)
    assert got == want
