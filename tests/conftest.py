import sys
from pathlib import Path

import duckdb
import pytest
from pyspark.sql import SparkSession

sys.path.insert(0, str(Path(__file__).resolve().parents[1]))

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="session")
def spark():
    s = (
        SparkSession.builder.master("local[4]")
        .config("spark.sql.shuffle.partitions", "4")
        .config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.memory", "4g")
        .getOrCreate()
    )
    s.sparkContext.setLogLevel("ERROR")
    return s


@pytest.fixture(scope="session")
def duck():
    c = duckdb.connect()
    for t in TABLES:
        path = Path(f"{SF}/{t}.parquet")
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{path}{'/*.parquet' if path.is_dir() else ''}'")
    return c


def _plain(x):
    if isinstance(x, float):
        return "null" if x != x else str(round(x, 6) + 0.0)
    return "null" if x is None else str(float(x)) if isinstance(x, int) and not isinstance(x, bool) else str(x)


def rows_of(df):
    names = sorted(df.columns)
    return names, sorted(tuple(_plain(v) for v in r) for r in df.select(*names).collect())


def sql_rows(duck, sql):
    cursor = duck.execute(sql)
    names = [d[0] for d in cursor.description]
    order = sorted(range(len(names)), key=names.__getitem__)
    return sorted(names), sorted(tuple(_plain(r[i]) for i in order) for r in cursor.fetchall())


@pytest.fixture
def same(duck):
    def check(df, sql):
        assert rows_of(df) == sql_rows(duck, sql)

    return check
