import os
import sys
from pathlib import Path

import pytest

ROOT = Path(__file__).resolve().parents[1]
sys.path.insert(0, str(ROOT))
os.environ["PYTHONPATH"] = f"{ROOT}:{os.environ.get('PYTHONPATH', '')}"

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def spark(tmp_path_factory):
    from pyspark.sql import SparkSession

    session = (
        SparkSession.builder.master("local[4]")
        .config("spark.sql.shuffle.partitions", "4")
        .config("spark.ui.enabled", "false")
        .config("spark.driver.memory", "4g")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.warehouse.dir", str(tmp_path_factory.mktemp("warehouse")))
        .config("spark.checkpoint.dir", f"file://{tmp_path_factory.mktemp('shared')}")
        .getOrCreate()
    )
    session.sparkContext.setLogLevel("ERROR")
    yield session
    session.stop()


@pytest.fixture(scope="session")
def duck():
    import duckdb

    con = duckdb.connect()
    for p in Path(SF).iterdir():
        con.sql(f"CREATE VIEW {p.stem} AS SELECT * FROM '{p}{'/*.parquet' if p.is_dir() else ''}'")
    return con


@pytest.fixture(scope="session")
def same_rows(spark, duck):
    """Runs a query and its SQL on the smallest tables and compares rows."""
    import decimal

    def norm(v):
        if isinstance(v, (float, decimal.Decimal)):
            return None if v != v else round(float(v), 6)
        return repr(v) if isinstance(v, (list, dict)) else v

    def check(query, sql):
        df = query(spark, SF)
        cols = sorted(df.columns)
        a = sorted((tuple(norm(r[c]) for c in cols) for r in df.collect()), key=repr)
        r = duck.sql(sql)
        assert sorted(r.columns) == cols
        b = sorted((tuple(norm(x[r.columns.index(c)]) for c in cols) for x in r.fetchall()), key=repr)
        assert a == b

    return check
