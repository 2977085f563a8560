from __future__ import annotations

import os
import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).parent.parent))
os.environ.setdefault("TZ", "UTC")

SF = "/root/testdata/sf0.01"
SMALL = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="session")
def spark(tmp_path_factory):
    from pyspark.sql import SparkSession

    s = (
        SparkSession.builder.master("local[4]")
        .config("spark.sql.shuffle.partitions", "4")
        .config("spark.driver.memory", "4g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.sql.warehouse.dir", str(tmp_path_factory.mktemp("warehouse")))
        .getOrCreate()
    )
    s.sparkContext.setLogLevel("ERROR")
    s.sparkContext.setCheckpointDir(str(tmp_path_factory.mktemp("checkpoints")))
    yield s
    s.stop()


@pytest.fixture(scope="session")
def duck():
    import duckdb

    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return c


def same_rows(df, con, sql: str) -> None:
    """Equal column names and equal rows in any order."""
    import math

    def plain(x):
        x = x.item() if hasattr(x, "item") else x
        return None if isinstance(x, float) and math.isnan(x) else int(x) if isinstance(x, float) and x == int(x) else x

    rows = [tuple(r) for r in df.collect()]
    result = con.execute(sql)
    names, other = [d[0] for d in result.description], result.fetchall()
    cols = sorted(df.columns)
    assert cols == sorted(names)
    mine = sorted((tuple(plain(r[df.columns.index(c)]) for c in cols) for r in rows), key=repr)
    theirs = sorted((tuple(plain(r[names.index(c)]) for c in cols) for r in other), key=repr)
    assert mine == theirs
