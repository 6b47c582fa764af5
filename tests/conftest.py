import os
import sys
from pathlib import Path

import pytest

ROOT = Path(__file__).resolve().parent.parent
sys.path.insert(0, str(ROOT))
os.environ["PYTHONPATH"] = os.pathsep.join([str(ROOT), *filter(None, [os.environ.get("PYTHONPATH")])])
SMALL = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="session")
def spark(tmp_path_factory):
    from pyspark.sql import SparkSession

    session = (
        SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.driver.memory", "4g")
        .config("spark.sql.session.timeZone", "UTC").config("spark.checkpoint.dir", str(tmp_path_factory.mktemp("shared"))).config("spark.sql.warehouse.dir", str(tmp_path_factory.mktemp("warehouse"))).getOrCreate()
    )
    session.sparkContext.setLogLevel("ERROR")
    yield session
    session.stop()


@pytest.fixture(scope="session")
def duck():
    import duckdb

    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"create view {t} as select * from '{SMALL}/{t}.parquet'")
    return c


def same(frame, sql, duck):
    """Whether a DataFrame has the columns and rows of a query, in any order."""
    got, want = frame.collect(), duck.sql(sql)
    assert sorted(frame.columns) == sorted(want.columns)
    near = lambda v: round(v, 6) if isinstance(v, float) else v
    order = lambda columns: [columns.index(c) for c in sorted(columns)]
    a, b = order(frame.columns), order(want.columns)
    rows = lambda found, at: sorted((tuple(near(r[i]) for i in at) for r in found), key=repr)
    assert rows(got, a) == rows(want.fetchall(), b)
