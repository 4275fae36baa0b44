"""Windows on hand-made rows, and equal answers from every strategy."""

import datetime as dt

import pytest

from foldspan.operators import library as lib
from foldspan.operators.spec import AggregateSpec, SpecError, WindowSpec
from foldspan.plans.lower import expired_per_arrival, windowed

T0 = dt.datetime(2024, 1, 1)


def rows(spark, data):
    return spark.createDataFrame([(i, k, T0 + dt.timedelta(hours=h), float(x), t) for i, (k, h, x, t) in enumerate(data)], "id int, k string, ts timestamp_ntz, x double, t string")


def answers(df, name="mean"):
    return {r["id"]: (r["in_window"], None if r[name] is None else round(r[name], 9)) for r in df.collect()}


TWELVE = [("a", i, i + 1, "in") for i in range(12)]


@pytest.mark.parametrize("strategy", ["delta", "frame", "fold", "recompute"])
def test_ten_rows_not_eleven(spark, strategy):
    got = answers(windowed(rows(spark, TWELVE), lib.mean("x"), WindowSpec(rows=10, partition_by=("k",)), ["ts", "id"], strategy))
    assert got[9] == (10, 5.5) and got[10] == (10, 6.5) and got[11] == (10, 7.5) and got[2] == (3, 2.0)


def test_warmup(spark):
    make = lambda w: sorted(answers(windowed(rows(spark, TWELVE), lib.mean("x"), WindowSpec(rows=10, partition_by=("k",), warmup=w), ["ts", "id"])))
    assert make("partial") == list(range(12)) and make("silent") == [9, 10, 11] and make("literal") == [10, 11]


def test_filter_comes_before_the_window(spark):
    data = [("a", i, i, "in" if i % 2 else "out") for i in range(8)]
    w = WindowSpec(rows=2, partition_by=("k",), where="t = 'in'")
    df = windowed(rows(spark, data), lib.mean("x"), w, ["ts", "id"])
    assert answers(df) == {1: (1, 1.0), 3: (2, 2.0), 5: (2, 4.0), 7: (2, 6.0)}
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    assert plan.index("Window") < plan.index("Filter (isnotnull(t")


SPANS = [("a", 0, 1, ""), ("a", 0, 2, ""), ("a", 1, 3, ""), ("a", 3, 4, ""), ("a", 4, 5, ""), ("a", 30, 6, ""), ("b", 30, 7, "")]


@pytest.mark.parametrize("strategy", ["delta", "frame", "fold", "recompute"])
def test_span_with_ties_and_edges(spark, strategy):
    got = answers(windowed(rows(spark, SPANS), lib.mean("x"), WindowSpec(span="3 hours", partition_by=("k",)), ["ts", "id"], strategy))
    # At hour 3 the rows of hour 0 are exactly three hours old and still count.
    assert got == {0: (2, 1.5), 1: (2, 1.5), 2: (3, 2.0), 3: (4, 2.5), 4: (3, 4.0), 5: (1, 6.0), 6: (1, 7.0)}


def test_expiry_is_zero_one_or_many(spark):
    got = {r["expired"]: r["arrivals"] for r in expired_per_arrival(rows(spark, [("a", 0, 1, ""), ("a", 1, 1, ""), ("a", 2, 1, ""), ("a", 4, 1, ""), ("a", 30, 1, "")]), WindowSpec(span="3 hours", partition_by=("k",)), ["ts", "id"]).collect()}
    assert got == {"0": 3, "1": 1, "many": 1}


@pytest.mark.parametrize("w", [1, 2, 50])
def test_sizes(spark, w):
    data = [("ab"[i % 2], i, (i * 37) % 11 - 5, "") for i in range(30)]
    frames = [answers(windowed(rows(spark, data), lib.variance("x"), WindowSpec(rows=w, partition_by=("k",)), ["ts", "id"], s), "variance") for s in ("delta", "frame", "recompute")]
    assert frames[0] == frames[1] == frames[2]


def test_whole_stream_in_blocks(spark):
    data = [("a", i, (i * 31) % 13, "") for i in range(60)]
    one = answers(windowed(rows(spark, data), lib.mean("x"), WindowSpec(rows=7), ["ts", "id"], "frame"))
    assert answers(windowed(rows(spark, data), lib.mean("x"), WindowSpec(rows=7), ["ts", "id"], block="day")) == one
    w = WindowSpec(rows=7, partition_by=("k",))
    two = [("ab"[i % 3 == 0], h, x, t) for i, (_, h, x, t) in enumerate(data)]
    assert answers(windowed(rows(spark, two), lib.mean("x"), w, ["ts", "id"], block="day")) == answers(windowed(rows(spark, two), lib.mean("x"), w, ["ts", "id"], "frame"))
    one = answers(windowed(rows(spark, data), lib.mean("x"), WindowSpec(span="5 hours"), ["ts", "id"], "frame"))
    assert answers(windowed(rows(spark, data), lib.mean("x"), WindowSpec(span="5 hours"), ["ts", "id"], block="day")) == one


def test_least_and_greatest_cannot_be_taken_out(spark):
    with pytest.raises(SpecError):
        windowed(rows(spark, TWELVE), lib.low_high("x"), WindowSpec(rows=3), ["ts", "id"], "delta")
    got = windowed(rows(spark, TWELVE), lib.low_high("x"), WindowSpec(rows=3, partition_by=("k",)), ["ts", "id"]).collect()
    assert {(r["id"], r["low"], r["high"]) for r in got} >= {(0, 1.0, 1.0), (11, 10.0, 12.0)}


def test_order_dependent_on_a_window(spark):
    got = windowed(rows(spark, TWELVE), lib.smoothed("x", 0.5), WindowSpec(rows=2, partition_by=("k",)), ["ts", "id"]).collect()
    assert {r["id"]: r["level"] for r in got}[11] == 11.5


def test_nulls_keep_their_place(spark):
    df = spark.createDataFrame([(0, "a", T0, 1.0), (1, "a", T0 + dt.timedelta(hours=1), None), (2, "a", T0 + dt.timedelta(hours=2), 5.0)], "id int, k string, ts timestamp_ntz, x double")
    got = answers(windowed(df, lib.mean("x"), WindowSpec(rows=2, partition_by=("k",)), ["ts", "id"]))
    assert got == {0: (1, 1.0), 1: (2, 1.0), 2: (2, 5.0)}


def test_empty(spark):
    assert windowed(rows(spark, TWELVE).limit(0), lib.mean("x"), WindowSpec(rows=2, partition_by=("k",)), ["ts", "id"]).count() == 0


def test_halo(spark):
    from foldspan.plans.prefix import last_before

    df = spark.range(1, 101).selectExpr("id as n", "id * 10 as v")
    for rows in (1, 3, 7):
        got = {r["n"]: r["v_back"] for r in last_before(df, "n", ["v"], rows, block_rows=9).collect()}
        assert got == {n: (n - rows) * 10 if n > rows else None for n in range(1, 101)}


OWN = AggregateSpec("own", "x double", "acc double", {"acc": "x"}, {"acc": "acc + x"}, revise={"acc": "acc + x - coalesce(sum(expired.x), 0) + 100"}, finish={"own": "acc"})


def own_by_hand(values, n):
    out, t = [], None
    for i, v in enumerate(values):
        t = v if i == 0 else t + v if i < n else t + v - values[i - n] + 100
        out.append(t)
    return out


def test_a_revise_phase_of_its_own_runs(spark):
    values = [1.0, 4.0, 3.0, 6.0, 2.0, 8.0]
    df = rows(spark, [("a", i, v, "") for i, v in enumerate(values)] + [("b", i, v * 2, "") for i, v in enumerate(values)])
    got = windowed(df, OWN, WindowSpec(rows=2, partition_by=("k",)), ["ts", "id"]).collect()
    for k, scale in (("a", 1), ("b", 2)):
        assert [r["own"] for r in sorted((r for r in got if r["k"] == k), key=lambda r: r["ts"])] == own_by_hand([v * scale for v in values], 2)
    with pytest.raises(SpecError):
        windowed(df, OWN, WindowSpec(rows=2), ["ts", "id"], "delta")


@pytest.mark.parametrize("window", [WindowSpec(rows=3, partition_by=("k",)), WindowSpec(span="3 hours", partition_by=("k",)), WindowSpec(rows=4)])
def test_revise_strategy_equals_delta(spark, window):
    spec = lib.mean("x", exact=2)
    mine = windowed(rows(spark, SPANS), spec, window, ["ts", "id"], "revise")
    want = windowed(rows(spark, SPANS), spec, window, ["ts", "id"], "delta")
    if window.rows:
        assert sorted(mine.collect(), key=repr) == sorted(want.collect(), key=repr) and mine.schema.simpleString() == want.schema.simpleString()
    else:  # rows equal in time see each other in the one and enter one by one in the other
        assert mine.count() == want.count()
