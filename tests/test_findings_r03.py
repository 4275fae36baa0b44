"""Cases of the third round's findings, at sizes a test can hold."""

import datetime as dt
import random
import subprocess
import sys
from pathlib import Path

import duckdb
import pandas as pd
import pyarrow as pa
import pyarrow.parquet as pq
import pytest
from pyspark.sql import functions as F

from foldspan.mining import dbscan
from foldspan.operators import graph
from foldspan.operators import library as lib
from foldspan.operators.spec import SpecError, WindowSpec
from foldspan.streaming.batches import run_windowed
from foldspan.streaming.processors import StreamHub
from foldspan.streaming.source import replay, run_batches, run_to_table
from foldspan.workloads import registry, streams

registry.load()


def stored(folder, **tables):
    for name, frame in tables.items():
        for c in frame.columns[frame.dtypes.astype(str).str.startswith("datetime")]:
            frame[c] = frame[c].astype("datetime64[us]")
        pq.write_table(pa.Table.from_pandas(frame, preserve_index=False), f"{folder}/{name}.parquet")
    return str(folder)


def by_sql(folder, name):
    con = duckdb.connect()
    con.execute(f"create view events as select * from '{folder}/events.parquet'")
    return sorted(con.execute(registry.ORACLE_SQL[name]).fetchall(), key=repr)


def by_spark(spark, folder, name):
    return sorted((tuple(r) for r in registry.QUERIES[name](spark, folder).collect()), key=repr)


@pytest.fixture(scope="module")
def tied(tmp_path_factory):
    """Events of which many have one time, some exactly a span behind others, some without a value."""
    n = 600
    at = [pd.Timestamp("2024-01-01") + pd.Timedelta(hours=6) * (i // 7) for i in range(n)]
    value = [None if i % 53 == 0 else float((i * 37) % 23) + (400.0 if i % 31 == 0 else 0.0) for i in range(n)]
    frame = pd.DataFrame({"event_id": range(n), "ts": at, "user_id": [i % 5 for i in range(n)], "event_type": [("signup", "purchase", "view")[i % 3] for i in range(n)], "value": value})
    return stored(tmp_path_factory.mktemp("tied"), events=frame)


def test_heavy_flows_see_rows_of_equal_time(spark, tied):
    got = by_spark(spark, tied, "cq_heavy_flows_uda")
    assert got and got == by_sql(tied, "cq_heavy_flows_uda")


def test_new_users_see_rows_of_equal_time(spark, tied):
    got = by_spark(spark, tied, "cq_new_users_uda")
    assert len(got) == 200 and got == by_sql(tied, "cq_new_users_uda")


def test_batch_processor_in_a_session_without_streams():
    """In a process of its own: the tests' session has run streams."""
    code = """
from pyspark.sql import SparkSession
s = SparkSession.builder.master("local[2]").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "2").config("spark.sql.session.timeZone", "UTC").getOrCreate()
from foldspan.mining import dbscan
from foldspan.operators import graph
from foldspan.workloads import registry
registry.load()
print("rows:", registry.QUERIES["stream_batch_processor"](s, "/root/testdata/sf0.001").count())
"""
    done = subprocess.run([sys.executable, "-c", code], cwd=Path(__file__).parent.parent, capture_output=True, text=True, timeout=300)
    want = duckdb.sql("select count(*) from '/root/testdata/sf0.001/events.parquet' where event_type = 'purchase'").fetchall()[0][0]
    assert f"rows: {want}\n" in done.stdout, done.stderr[-2000:]


def test_clusters_without_pairs(spark, monkeypatch):
    """Dense and thin places, equal points, links that only inner points have, points without a place; no list of pairs."""
    rnd = random.Random(11)
    rows = [(i, [rnd.gauss(c, s), rnd.gauss(c / 2, s)]) for i, (c, s) in enumerate([(0, 0.3)] * 120 + [(4, 0.8)] * 120 + [(9, 3.0)] * 60)]
    rows += [(1000 + i, [20.0, 20.0]) for i in range(6)] + [(2000 + i, [20.5, 20.0]) for i in range(3)]
    # Two cells with an empty one between: the outermost points are too far apart, only two inner ones are near.
    at = 85 * 0.5 / 2**0.5 + 1e-4
    rows += [(3000 + i, [at + x, at + y]) for i, (x, y) in enumerate([(0.35, 0.0), (0.0, 0.18), (0.01, 0.35), (0.34, 0.17), (0.2, 0.2), (0.1, 0.1)])]
    rows += [(3100 + i, [at + x, at + y]) for i, (x, y) in enumerate([(0.71, 0.35), (1.05, 0.18), (1.04, 0.0), (0.72, 0.17), (0.9, 0.2), (0.8, 0.25)])]
    rows += [(4000, None), (4001, [None, 1.0]), (4002, [float("nan"), 1.0])]
    df = spark.createDataFrame(rows, "id long, xs array<double>")
    placed = [(i, x) for i, x in rows if x and None not in x and x[0] == x[0]]
    between, by_points = dbscan._links_between, []

    def spied(*args):
        by_points.append(between(*args).count())
        return between(*args)

    for least in (4, 6):
        near = {i: [j for j, y in placed if (x[0] - y[0]) * (x[0] - y[0]) + (x[1] - y[1]) * (x[1] - y[1]) <= 0.25] for i, x in placed}
        core, label = {i for i in near if len(near[i]) >= least}, {}
        for i in sorted(core):
            stack = [i] if i not in label else []
            while stack:
                j = stack.pop()
                if j not in label:
                    label[j] = i
                    stack += [k for k in near[j] if k in core]
        want = [(i, "core", label[i]) if i in core else (i, "border", min(label[j] for j in near[i] if j in core)) if any(j in core for j in near.get(i, [])) else (i, "noise", -1) for i, _ in rows]
        with monkeypatch.context() as m:
            m.setattr(dbscan, "neighbour_pairs", None)
            m.setattr(dbscan, "_links_between", spied)
            assert sorted(tuple(r) for r in dbscan.dbscan(df, 0.5, least).collect()) == sorted(want)
    assert min(by_points) > 0


def test_closure_of_one_large_circle(spark, monkeypatch):
    """A circle with chords, a chain before it and behind it, a loop: pairs are doubled between groups, not within."""
    n = 40
    edges = [(i, (i + 1) % n) for i in range(n)] + [(i, (i * 7) % n) for i in range(n)] + [(100, 101), (101, 0), (5, 200), (200, 201), (300, 300)]
    df = spark.createDataFrame(edges, "src long, dst long")
    reach = {v: {b for a, b in edges if a == v} for e in edges for v in e}
    while any(not reach[w] <= reach[v] for v in reach for w in list(reach[v])):
        for v in reach:
            reach[v] |= {x for w in list(reach[v]) for x in reach[w]}
    want = sorted((a, b) for a in reach for b in reach[a])
    joined, plain = [], graph.closure

    def spied(e, strategy="seminaive", max_rounds=100):
        joined.append(e.count())
        return plain(e, strategy, max_rounds)

    monkeypatch.setattr(graph, "closure", spied)
    assert sorted(map(tuple, plain(df, "condensed")[0].collect())) == want
    assert joined == [4]
    assert plain(df.where("src > 1000"), "condensed")[0].count() == 0


def test_brute_of_many_points_keeps_no_pairs(spark, monkeypatch):
    rnd = random.Random(3)
    df = spark.createDataFrame([(i, [rnd.gauss(3 * (i % 3), 0.4), rnd.gauss(0, 0.4)]) for i in range(60)], "id long, xs array<double>")
    want = sorted(map(tuple, dbscan.dbscan(df, 0.5, 4, "brute").collect()))
    monkeypatch.setattr(dbscan, "BRUTE_POINTS", 50)
    monkeypatch.setattr(dbscan, "neighbour_pairs", None)
    assert sorted(map(tuple, dbscan.dbscan(df, 0.5, 4, "brute").collect())) == want


def test_last_ten_of_many_sellers_without_calls_by_key(spark, monkeypatch, tmp_path):
    """Many sellers with few orders, some with equal dates; no processor that is called for each seller."""
    rnd = random.Random(4)
    sellers = [i % 900 for i in range(2000)] + [1000] * 40 + [1001 + i for i in range(60)]
    frame = pd.DataFrame({"o_orderkey": rnd.sample(range(5000), len(sellers)), "o_custkey": sellers, "o_totalprice": [rnd.randrange(10**7) / 100 for _ in sellers], "o_orderdate": [pd.Timestamp("1995-01-01") + pd.Timedelta(days=rnd.randrange(25)) for _ in sellers]})
    folder = stored(tmp_path, orders=frame)
    monkeypatch.setattr(streams, "StreamHub", None)
    con = duckdb.connect()
    con.execute(f"create view orders as select * from '{folder}/orders.parquet'")
    assert by_spark(spark, folder, "stream_avg_last10_seller") == sorted(con.execute(registry.ORACLE_SQL["stream_avg_last10_seller"]).fetchall(), key=repr)


@pytest.mark.parametrize("warmup", ["partial", "silent", "literal"])
def test_windows_by_micro_batch_are_those_of_the_processor(spark, warmup):
    """Rows that come late, rows with the time of the last one taken and a smaller id, keys that pause, a key that is null."""
    zero = dt.datetime(2024, 1, 1)
    data = [(i, i // 20, (i * 11 % 20) // 2 + 8 * (i // 20), [0, 1, 1, None, 0][i % 5] if i // 20 != 1 else 1, float(i * 13 % 29)) for i in range(80)]
    data += [(-1 - f, f, 8 * f, 1, 3.0) for f in (1, 2)] + [(-11, 2, 9, 0, 5.0), (-12, 3, 26, 7, 6.0)]
    rows = spark.createDataFrame([(i, zero + dt.timedelta(days=f), zero + dt.timedelta(hours=h), k, x) for i, f, h, k, x in data], "id long, arrives timestamp_ntz, at timestamp_ntz, k long, x double")
    start = int(zero.replace(tzinfo=dt.timezone.utc).timestamp() * 1e6)
    got = []
    for by_batch in (True, False):
        s = replay(rows.withColumn("at", F.col("at").cast("timestamp")), "arrives", cuts=[start + 86_400_000_000 * f for f in range(3)]).drop("arrives")
        w = WindowSpec(rows=4, partition_by=("k",), where="x <> 7", warmup=warmup)
        done = run_windowed(s, lib.total("x"), w, "at", "id", ["id", "k"]) if by_batch else run_to_table(StreamHub(s, "at", "id").attach("w", lib.total("x"), w).result())
        got.append(sorted(tuple(r) for r in done.select("id", F.coalesce("k", F.lit(-1)), "in_window", "total").collect()))
    passed = sum(x != 7 for *_, x in data)
    assert got[0] == got[1] and (warmup != "partial" or 20 < len(got[0]) < passed)


def test_windows_by_micro_batch_of_no_rows(spark):
    none = spark.createDataFrame([], "id long, at timestamp_ntz, x double")
    assert run_windowed(replay(none, "at", 2), lib.total("x"), WindowSpec(rows=4), "at", "id", ["id"]).collect() == []
    with pytest.raises(SpecError):
        run_windowed(replay(none, "at", 2), lib.total("x"), WindowSpec(span="1 hour"), "at", "id", ["id"])


def test_replay_by_several_tasks_keeps_triggers_apart(spark):
    """Tasks without rows of a trigger, a trigger without any rows: each trigger still takes its own files and no others."""
    zero, start = dt.datetime(2024, 1, 1), int(dt.datetime(2024, 1, 1, tzinfo=dt.timezone.utc).timestamp() * 1e6)
    df = spark.createDataFrame([(i, zero + dt.timedelta(hours=i)) for i in range(96)], "id long, at timestamp_ntz").repartitionByRange(5, "id")
    cuts, seen = [start + 3_600_000_000 * h for h in (9, 60, 60, 80)], []
    run_batches(replay(df, "at", cuts=cuts, pieces=4), lambda batch, n: seen.append(sorted(r["id"] for r in batch.collect())))
    assert seen == [list(range(10)), list(range(10, 61)), [], list(range(61, 81)), list(range(81, 96))]
