"""Graphs, time, OLAP, mining and streams on small inputs."""

import datetime as dt

import pytest
from pyspark.sql import functions as F

from foldspan.functions.tablefn import cube_expand, rollup_expand
from foldspan.mining.dbscan import dbscan
from foldspan.mining.itemsets import frequent_itemsets, rules
from foldspan.mining.tree import grow_tree, label_leaves, node_id, predict
from foldspan.operators import graph, library as lib, temporal
from foldspan.operators.spec import AggregateSpec, SpecError, WindowSpec
from foldspan.plans.fixpoint import NotSettled, fixpoint
from foldspan.plans.lower import apply_uda, windowed
from foldspan.streaming.processors import StreamHub, stream_uda
from foldspan.streaming.source import replay, run_to_table, run_until_stable

T0 = dt.datetime(2024, 1, 1)


def pairs(df):
    return sorted(map(tuple, df.collect()))


CYCLE = [(1, 2, 1.0), (2, 3, 1.0), (3, 1, 5.0), (3, 3, 0.5), (4, 5, 2.0), (1, 3, 4.0)]


def test_closure_strategies_agree(spark):
    e = spark.createDataFrame(CYCLE, "src int, dst int, weight double")
    want = sorted([(a, b) for a in (1, 2, 3) for b in (1, 2, 3)] + [(4, 5)])
    for s in ("seminaive", "doubling", "dfs"):
        assert pairs(graph.closure(e, s)[0].select("src", "dst")) == want
    acyclic = e.where("src < dst")
    assert pairs(graph.closure(acyclic, "cte", 5)[0]) == pairs(graph.closure(acyclic)[0].select("src", "dst"))
    with pytest.raises(NotSettled):
        graph.closure(spark.createDataFrame([(i, i + 1) for i in range(20)], "src int, dst int"), max_rounds=3)


def test_shortest_paths(spark):
    e = spark.createDataFrame(CYCLE, "src int, dst int, weight double")
    for s in ("relax", "greedy"):
        assert pairs(graph.shortest_paths(e, 1, s)[0]) == [(1, 0.0), (2, 1.0), (3, 2.0)]
    with pytest.raises(SpecError):
        graph.shortest_paths(spark.createDataFrame([(1, 2, -1.0)], "src int, dst int, weight double"), 1)


def test_components_and_forest(spark):
    chain = spark.createDataFrame([(i, i + 1, float(i % 5)) for i in range(40)] + [(100, 101, 1.0), (0, 40, 9.0)], "src int, dst int, weight double")
    c = dict(pairs(graph.components(chain)))
    assert {c[i] for i in range(41)} == {0} and c[101] == 100
    forest = pairs(graph.spanning_forest(chain))
    assert len(forest) == 41 and (0, 40, 9.0) not in forest


def test_fixpoint_counts_rounds(spark):
    seed = spark.createDataFrame([(0,)], "n int")
    out, rounds = fixpoint(seed, lambda new, known: new.where("n < 5").select((F.col("n") + 1).alias("n")), ["n"])
    assert pairs(out) == [(i,) for i in range(6)] and rounds == 6


def test_a_small_machine_halts(spark):
    """State and tape rewriting by a fixpoint: the two-state busy beaver writes four ones and stops."""
    rule = {("A", "0"): ("1", 1, "B"), ("A", "1"): ("1", -1, "B"), ("B", "0"): ("1", -1, "A"), ("B", "1"): ("1", 1, "H")}
    rules_df = F.broadcast(spark.createDataFrame([(*k, *v) for k, v in rule.items()], "s string, c string, w string, m int, t string"))
    seed = spark.createDataFrame([(0, "A", 6, "0" * 12)], "step int, state string, head int, tape string")

    def step(new, known):
        cell = F.expr("substring(tape, head + 1, 1)")
        j = new.join(rules_df, (F.col("state") == F.col("s")) & (cell == F.col("c")))
        tape = F.expr("concat(substring(tape, 1, head), w, substring(tape, head + 2))")
        return j.select((F.col("step") + 1).alias("step"), F.col("t").alias("state"), (F.col("head") + F.col("m")).alias("head"), tape.alias("tape"))

    out, _ = fixpoint(seed, step, ["step"])
    last = out.orderBy(F.desc("step")).first()
    assert (last["step"], last["state"], last["tape"].count("1")) == (6, "H", 4)


def intervals(spark, data):
    at = lambda h: T0 + dt.timedelta(hours=h)
    return spark.createDataFrame([(k, at(a), at(b)) for k, a, b in data], "k string, start timestamp_ntz, end timestamp_ntz")


def test_coalescing(spark):
    df = intervals(spark, [("a", 0, 2), ("a", 2, 4), ("a", 1, 3), ("a", 6, 9), ("a", 7, 8), ("a", 6, 9), ("b", 1, 2)])
    want = pairs(intervals(spark, [("a", 0, 4), ("a", 6, 9), ("b", 1, 2)]))
    once = temporal.coalesce_intervals(df, ["k"])
    assert pairs(once) == want and pairs(temporal.coalesce_intervals(once, ["k"])) == want
    uda = apply_uda(df.select("k", F.col("start").alias("b"), F.col("end").alias("e")), temporal.coalesce_spec(), ["k"], ["b", "e"], "fold")
    assert pairs(uda) == want


def test_temporal_join_and_count(spark):
    a, b = intervals(spark, [("x", 0, 50), ("x", 60, 61)]), intervals(spark, [("x", 20, 30), ("x", 49, 70), ("y", 0, 9)])
    assert len(pairs(temporal.temporal_join(a, b, ["k"]))) == 3
    n = {r["from_ts"]: r["n"] for r in temporal.temporal_count(b.where("k = 'x'"), "start", "end").collect()}
    assert list(dict(sorted(n.items())).values()) == [1, 0, 1, 0]


def test_cube_tells_null_from_total(spark):
    df = spark.createDataFrame([("a", 1, 2), (None, 1, 3), ("a", None, 4)], "p string, q int, v int")
    aggs = {"s": (F.sum("v"), F.sum)}
    built = df.cube("p", "q").agg(F.grouping_id().alias("gid"), F.sum("v").alias("s")).select("p", "q", "gid", "s")
    key = lambda r: tuple(map(str, r))
    assert sorted(map(key, cube_expand(df, ["p", "q"], aggs).collect())) == sorted(map(key, built.collect()))
    built = df.rollup("p", "q").agg(F.grouping_id().alias("gid"), F.sum("v").alias("s")).select("p", "q", "gid", "s")
    assert sorted(map(key, rollup_expand(df, ["p", "q"], aggs).collect())) == sorted(map(key, built.collect()))


TRAIN = [("s", "h", 0), ("s", "h", 0), ("o", "h", 1), ("r", "n", 1), ("r", "h", 0), ("r", "n", 1), (None, "n", 1)]


def test_tree(spark):
    df = spark.createDataFrame(TRAIN, "a string, b string, y int")
    key = lambda t: sorted((str(r["path"]), r["depth"], r["col"], round(r["half_gini"], 9), r["rows"]) for r in t.collect())
    levels = grow_tree(df, ["a", "b"], "y")
    assert key(levels) == key(grow_tree(df, ["a", "b"], "y", "recursive")) == key(grow_tree(df, ["a", "b"], "y", "compressed"))
    root = [r for r in levels.collect() if r["depth"] == 0][0]
    assert (root["col"], root["rows"], round(root["half_gini"], 9)) == ("a", 7, round(2 / 3 / 7, 9))
    leaves = label_leaves(df, levels, ["a", "b"], "y")
    assert leaves.agg(F.sum("rows")).first()[0] == 7
    got = predict(df, levels, leaves, ["a", "b"]).collect()
    assert all(r["y"] == r["predicted"] for r in got)
    unseen = predict(spark.createDataFrame([("zzz", "n", 0)], "a string, b string, y int"), levels, leaves, ["a", "b"]).first()
    assert unseen["predicted"] == 1


def test_tree_ties_go_to_the_first_name(spark):
    df = spark.createDataFrame([("x", "x", 0), ("x", "x", 1), ("y", "y", 1), ("y", "y", 1)], "q string, p string, y int")
    assert grow_tree(df, ["q", "p"], "y").where("depth = 0").first()["col"] == "p"
    assert grow_tree(df.where("y = 1"), ["q", "p"], "y").count() == 0


def test_node_ids(spark):
    df = spark.createDataFrame([([("a", "x"), ("b", "y")],)], "path array<struct<col:string,val:string>>")
    codes = F.create_map(F.lit("a=x"), F.lit(2), F.lit("b=y"), F.lit(1))
    assert int(df.select(node_id(F.col("path"), codes, 4)).first()[0]) == (0 * 4 + 2 + 1) * 4 + 1 + 1


def test_itemsets_against_counting(spark):
    import itertools
    import random

    rnd = random.Random(3)
    data = [(b, i) for b in range(60) for i in "abcdef" if rnd.random() < 0.55]
    df = spark.createDataFrame(data, "basket int, item string")
    held = {b: {i for x, i in data if x == b} for b in {x for x, _ in data}}
    want = {}
    for k in range(1, 7):
        for c in itertools.combinations("abcdef", k):
            n = sum(set(c) <= s for s in held.values())
            if n >= 0.2 * len(held):
                want[c] = n
    got = {tuple(r["items"]): r["count"] for r in frequent_itemsets(df, 0.2, 6).collect()}
    assert got == want
    for r in rules(frequent_itemsets(df, 0.2, 3), 0.5).collect():
        a, c = tuple(r["antecedent"]), tuple(sorted(r["antecedent"] + r["consequent"]))
        assert abs(r["confidence"] - want[c] / want[a]) < 1e-9


def test_dbscan_grid_equals_brute(spark):
    import random

    rnd = random.Random(5)
    pts = [(i, [rnd.gauss(c, 0.4), rnd.gauss(c, 0.4)]) for i, c in enumerate([0] * 40 + [5] * 40 + [2.5] * 5)]
    df = spark.createDataFrame(pts, "id long, xs array<double>")
    assert pairs(dbscan(df, 0.5, 4)) == pairs(dbscan(df, 0.5, 4, "brute"))
    assert dbscan(df, 0.5, 4).select("cluster").where("cluster >= 0").distinct().count() >= 2


def test_long_vectors_in_groups(spark, monkeypatch):
    import numpy as np

    from foldspan.mining import dbscan as module

    rng = np.random.default_rng(8)
    rows = [(i, (rng.normal(size=12) + 3 * (i % 3)).tolist()) for i in range(90)]
    df = spark.createDataFrame(rows, "id long, xs array<double>")
    want = sorted((i, j) for i, x in rows for j, y in rows if np.linalg.norm(np.subtract(x, y)) <= 4.0)
    for group in (7, 1024):
        monkeypatch.setattr(module, "GROUP", group)
        assert pairs(module.neighbour_pairs(df, 4.0)) == want


def stream_rows(spark):
    data = [(i, T0 + dt.timedelta(minutes=7 * i), "ab"[i % 2], float(i * 13 % 29)) for i in range(60)]
    return spark.createDataFrame(data, "id long, ts timestamp_ntz, k string, x double")


@pytest.mark.parametrize("files", [1, 5])
def test_stream_equals_batch(spark, files):
    df = stream_rows(spark)
    queries = {"five": WindowSpec(rows=5, partition_by=("k",)), "two": WindowSpec(rows=2, partition_by=("k",)), "hour": WindowSpec(span="1 hour", partition_by=("k",))}
    hub = StreamHub(replay(df, "ts", files), "ts", "id")
    for name, w in queries.items():
        hub.attach(name, lib.mean("x"), w)
    shared, = hub.results()
    got = run_to_table(shared).collect()
    for name, w in queries.items():
        want = sorted((r["id"], r["in_window"], round(r["mean"], 9)) for r in windowed(df, lib.mean("x"), w, ["ts", "id"]).collect())
        assert sorted((r["id"], r["in_window"], round(r["mean"], 9)) for r in got if r["query"] == name) == want


def test_hub_shares_by_filter_and_partitioning(spark):
    hub = StreamHub(stream_rows(spark), "ts", "id")
    hub.attach("a", lib.mean("x"), WindowSpec(rows=10, partition_by=("k",), where="x > 1")).attach("b", lib.mean("x"), WindowSpec(rows=4, partition_by=("k",), where="x>1"))
    hub.attach("c", lib.mean("x"), WindowSpec(rows=4, partition_by=("k",), where="x > 2")).attach("d", lib.mean("x"), WindowSpec(rows=4, where="x > 1"))
    assert len(hub.plan()) == 3 and hub.buffer_bound() == (22, 18)
    assert hub.detach("a").buffer_bound() == (12, 12)


def test_window_without_revise_is_folded(spark):
    df = stream_rows(spark)
    hub = StreamHub(replay(df, "ts", 3), "ts", "id").attach("m", lib.low_high("x"), WindowSpec(rows=4, partition_by=("k",)))
    got = sorted((r["id"], r["low"], r["high"]) for r in run_to_table(hub.results()[0]).collect())
    assert got == sorted((r["id"], r["low"], r["high"]) for r in windowed(df, lib.low_high("x"), WindowSpec(rows=4, partition_by=("k",)), ["ts", "id"]).collect())


def test_stream_needs_an_emitting_spec(spark):
    with pytest.raises(SpecError):
        stream_uda(stream_rows(spark), lib.mean("x"), ["k"], "ts", "id", "mean double")


def test_argmin_ties(spark):
    from foldspan.workloads.aggregates import argmin_pair

    df = spark.createDataFrame([("g", "b", 1.0), ("g", "a", 1.0), ("g", "c", 2.0)], "g string, key string, v double")
    assert apply_uda(df, argmin_pair("key", "v"), ["g"]).first()["key"] == "a"
    assert isinstance(argmin_pair("key", "v"), AggregateSpec)


def test_a_stream_stops_once_stable(spark):
    from foldspan.plans.lower import stop_when_stable

    df = spark.createDataFrame([(i, T0 + dt.timedelta(minutes=i), "k", 10.0 + (50.0 if i < 10 else 0.0)) for i in range(200)], "id long, ts timestamp_ntz, k string, x double")
    spec = lib.mean_every("x", 10)
    emitted = apply_uda(df, spec, order_by=["ts", "id"])
    want = stop_when_stable(emitted, "seen", "mean", 0.1, 2).first()["seen"]
    seen = run_until_stable(stream_uda(replay(df, "ts", 4), spec, ["k"], "ts", "id", "seen long, mean double"), "seen", "mean", 0.1, 2)
    assert seen[-1][0] == want < 200


def test_replay_keeps_time_order(spark):
    """A watermark of an hour drops nothing when files come in time order."""
    df = stream_rows(spark).withColumn("ts", F.col("ts") + F.make_dt_interval(F.lit(0), F.col("id").cast("int")))
    s = replay(df, "ts", 6).withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["id"])
    assert run_to_table(s).count() == 60


def test_filters_that_differ_in_quotes_stay_apart(spark):
    df = stream_rows(spark).withColumn("t", F.when(F.col("id") % 3 == 0, "View").otherwise("view"))
    hub = StreamHub(df, "ts", "id")
    for name, t in (("big", "View"), ("small", "view")):
        hub.attach(name, lib.count("n"), WindowSpec(rows=100, partition_by=("k",), where=f"t = '{t}'"))
    assert len(hub.plan()) == 2
    got = run_to_table(StreamHub(replay(df, "ts", 2), "ts", "id").attach("big", lib.count("n"), WindowSpec(rows=100, where="t = 'View'")).attach("small", lib.count("n"), WindowSpec(rows=100, where="t = 'view'")).result())
    assert {r["query"]: r["n"] for r in got.groupBy("query").agg(F.max("n").alias("n")).collect()} == {"big": 20.0, "small": 40.0}


def test_one_scan_for_all_groups(spark):
    s = replay(stream_rows(spark), "ts", 2)
    hub = StreamHub(s, "ts", "id").attach("a", lib.mean("x"), WindowSpec(rows=3, partition_by=("k",))).attach("b", lib.mean("x"), WindowSpec(rows=5, where="x > 3"))
    plan = hub.result()._jdf.queryExecution().analyzed().toString()
    assert plan.count("StreamingRelation") == 1 and plan.count("TransformWithState") == 1
    got = run_to_table(hub.result()).collect()
    want = {"a": windowed(stream_rows(spark), lib.mean("x"), WindowSpec(rows=3, partition_by=("k",)), ["ts", "id"]), "b": windowed(stream_rows(spark), lib.mean("x"), WindowSpec(rows=5, where="x > 3"), ["ts", "id"])}
    for name, df in want.items():
        assert sorted((r["id"], r["in_window"], round(r["mean"], 9)) for r in got if r["query"] == name) == sorted((r["id"], r["in_window"], round(r["mean"], 9)) for r in df.collect())


@pytest.mark.parametrize("delay,late", [("0 seconds", 1), ("2 hours", 0)])
def test_late_rows(spark, delay, late):
    """Files: 08:00 and 10:00; 09:00 (out of order by an hour); 13:00; 15:30."""
    at = lambda h: dt.datetime(2024, 1, 1) + dt.timedelta(hours=h)
    data = [(0, 0, at(8), 1.0), (1, 0, at(10), 2.0), (2, 1, at(9), 4.0), (3, 2, at(13), 8.0), (4, 3, at(15.5), 16.0)]
    rows = spark.createDataFrame([(i, at(f), t, x) for i, f, t, x in data], "id long, arrives timestamp_ntz, at timestamp, x double")
    zero = int(dt.datetime(2024, 1, 1, tzinfo=dt.timezone.utc).timestamp() * 1e6)
    s = replay(rows, "arrives", cuts=[zero + 3600_000_000 * k for k in range(3)])
    hub = StreamHub(s, "at", "id", delay=delay).attach("w", lib.total("x"), WindowSpec(span="90 minutes"))
    got = {r["id"]: (r["in_window"], r["total"], r["late"]) for r in run_to_table(hub.result()).collect()}
    if late:
        assert got == {0: (1, 1.0, 0), 1: (1, 2.0, 0), 3: (1, 8.0, 1), 4: (1, 16.0, 1)}
    else:  # the last row waits for a later one
        assert got == {0: (1, 1.0, 0), 2: (2, 5.0, 0), 1: (2, 6.0, 0), 3: (1, 8.0, 0)}


def test_custom_revise_is_the_same_on_streams_and_tables(spark):
    own = AggregateSpec("own", "x double", "acc double", {"acc": "x"}, {"acc": "acc + x"}, revise={"acc": "acc + x - coalesce(sum(expired.x), 0) + 100"}, finish={"own": "acc"})
    for w in (WindowSpec(rows=3, partition_by=("k",)), WindowSpec(span="1 hour", partition_by=("k",))):
        hub = StreamHub(replay(stream_rows(spark), "ts", 3), "ts", "id").attach("own", own, w)
        a = {r["id"]: r["own"] for r in run_to_table(hub.result()).collect()}
        assert a == {r["id"]: r["own"] for r in windowed(stream_rows(spark), own, w, ["ts", "id"]).collect()} and max(a.values()) > 300
