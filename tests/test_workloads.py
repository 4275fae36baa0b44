"""Every workload that has SQL gives the rows DuckDB gives, at the smallest scale."""

import glob
import math
import os

import duckdb
import pandas as pd
import pytest

from foldspan.workloads import registry

registry.load()
SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for f in glob.glob(f"{SF}/*.parquet"):
        c.execute(f"create view {os.path.basename(f)[:-8]} as select * from '{f}'")
    return c


def plain(v):
    if v is None or v is pd.NaT or isinstance(v, float) and math.isnan(v):
        return None
    if hasattr(v, "isoformat"):
        return str(pd.Timestamp(v))
    return v.item() if hasattr(v, "item") else v


def rows(frame):
    frame = frame[sorted(frame.columns)]
    return sorted((tuple(map(plain, r)) for r in frame.itertuples(index=False)), key=repr)


@pytest.mark.parametrize("name", sorted(registry.ORACLE_SQL))
def test_same_rows(spark, con, name):
    got, want = registry.QUERIES[name](spark, SF).toPandas(), con.execute(registry.ORACLE_SQL[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    assert rows(got) == rows(want)


def test_drift_recovers(spark):
    curve = registry.QUERIES["mine_drift"](spark, "/root/testdata/sf0.01").toPandas()
    last = curve[curve["chunk"] == curve["chunk"].max()].set_index("mode")["accuracy"]
    assert last["static"] < 0.3 and last["window"] > 0.8 and last["ensemble"] > 0.8


def test_forest_is_a_forest(spark):
    f = registry.QUERIES["graph_forest"](spark, "/root/testdata/sf0.01").toPandas()
    assert len(f) == 24 and len(set(f["src"]) | set(f["dst"])) == 25
