import sys
from pathlib import Path

import pytest
from pyspark.sql import SparkSession

sys.path.insert(0, str(Path(__file__).resolve().parents[1]))

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def spark():
    session = (
        SparkSession.builder.master("local[4]")
        .config("spark.sql.shuffle.partitions", "4")
        .config("spark.driver.memory", "6g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.checkpoint.dir", "/tmp/checkpoints/areasearch-tests")
        .getOrCreate()
    )
    session.sparkContext.setLogLevel("OFF")
    return session


@pytest.fixture(scope="session")
def sf():
    return SF


@pytest.fixture(scope="session")
def duck():
    import duckdb

    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return con


def same_rows(frame, other) -> bool:
    """Equal rows of two pandas frames in any order, numbers to seven digits."""

    def plain(p):
        p = p[sorted(p.columns)].copy()
        for c in p.columns:
            if p[c].dtype.kind == "f":
                p[c] = p[c].round(7) + 0.0
            p[c] = p[c].astype(str).where(p[c].notna(), "null")
        return p.sort_values(list(p.columns)).reset_index(drop=True)

    return sorted(frame.columns) == sorted(other.columns) and len(frame) == len(other) and bool((plain(frame).values == plain(other).values).all())
