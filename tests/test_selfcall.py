"""Aggregates that call others and themselves."""

import pytest

from foldspan.functions.selfcall import expand_calls, load_selfcalling, run_selfcalling
from foldspan.mining.tree import grow_tree
from foldspan.operators import library as lib
from foldspan.operators.spec import SpecError
from foldspan.plans.fixpoint import NotSettled
from foldspan.workloads import graphs, mining
from foldspan.workloads.aggregates import argmin_pair

ROWS = [("a", "x", 1), ("a", "y", 1), ("b", "x", 0), ("b", "y", 1), ("b", "y", 0), (None, "x", 0), ("a", None, None), ("a", "x", 0)]


def test_tree_program_equals_both_ways_of_growing(spark):
    df = spark.createDataFrame(ROWS, "f string, g string, y int")
    got = sorted(map(tuple, mining.classified(df, ["f", "g"]).collect()))
    for strategy in ("compressed", "recursive"):
        assert got == sorted(map(tuple, mining.splits_out(grow_tree(df, ["f", "g"], "y", strategy)).collect()))
    assert load_selfcalling(mining.CLASSIFY).statement_count() <= 14


def test_tree_program_on_no_rows(spark):
    out = mining.classified(spark.createDataFrame([], "f string, g string, y int"), ["f", "g"])
    assert out.count() == 0 and out.columns == ["path", "depth", "col", "half_gini", "rows"]


def test_reach_on_a_cycle(spark):
    edges = spark.createDataFrame([(1, 2), (2, 3), (3, 1), (4, 4), (5, None)], "src bigint, dst bigint")
    got = {tuple(r) for r in run_selfcalling(load_selfcalling(graphs.REACH), edges, {"edges": edges}).select("src", "dst").collect()}
    assert got == {(a, b) for a in (1, 2, 3) for b in (1, 2, 3)} | {(4, 4), (5, None)}


def test_an_endless_recursion_is_an_error(spark):
    program = load_selfcalling("aggregate again(x int) { keep t; return select x from t; call select x + 1 as x from t; }")
    with pytest.raises(NotSettled):
        run_selfcalling(program, spark.createDataFrame([(1,)], "x int"), max_depth=3)


def test_calls_of_other_aggregates(spark):
    specs = {"least_pair": argmin_pair("k", "v", "string"), "average": lib.mean("x")}
    df = spark.createDataFrame([("a", 2.0), ("b", 1.0), ("c", 1.0)], "k string, v double")
    df.createOrReplaceTempView("pairs__")
    sql = expand_calls("select least_pair(k, v + 1).k as k, average(v).mean as m from pairs__", specs)
    assert tuple(spark.sql(sql).first()) == ("b", pytest.approx(4 / 3))
    with pytest.raises(SpecError):
        expand_calls("select smooth(v) from pairs__", {"smooth": lib.smoothed("x")})


@pytest.mark.parametrize("body", ["", "keep t;", "return select x from t; keep t;", "keep t; return select x from t; u = delete from t;", "keep t; return select x from other;", "keep t; return x;"])
def test_bad_programs(spark, body):
    with pytest.raises(SpecError):
        run_selfcalling(load_selfcalling("aggregate bad(x int) {" + body + "}"), spark.createDataFrame([(1,)], "x int"))
