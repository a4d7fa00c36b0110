import os
import sys

import pytest

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def spark():
    from pyspark.sql import SparkSession

    conf = {"spark.master": "local[4]", "spark.sql.shuffle.partitions": "4", "spark.ui.enabled": "false", "spark.ui.showConsoleProgress": "false", "spark.sql.session.timeZone": "UTC"}
    s = SparkSession.builder.config(map=conf).getOrCreate()
    s.sparkContext.setLogLevel("ERROR")
    yield s


@pytest.fixture(scope="session")
def sf():
    return SF


def same(spark, name, sf_dir, run, sql):
    """Rows of a query and of its SQL in DuckDB, as sorted lists of rounded values in column-name order."""
    import duckdb

    con = duckdb.connect()
    for f in os.listdir(sf_dir):
        con.sql(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM '{sf_dir}/{f}'")
    df = run(spark, sf_dir)
    r = con.sql(sql)
    cols = sorted(df.columns)
    assert cols == sorted(r.columns), name

    def flat(v):
        if isinstance(v, float):
            return repr(round(v, 6) + 0.0)
        if isinstance(v, (list, tuple)):
            return [flat(x) for x in v]
        return str(float(v)) if type(v).__name__ == "Decimal" else str(v)

    got = sorted(str([flat(row[c]) for c in cols]) for row in df.collect())
    want = sorted(str([flat(v) for v in row]) for row in r.select(*[f'"{c}"' for c in cols]).fetchall())
    assert got == want, name


@pytest.fixture
def check(spark, sf):
    return lambda name, run, sql: same(spark, name, sf, run, sql)
