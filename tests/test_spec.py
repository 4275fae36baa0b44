"""Specifications: what the analysis says, and what the phases give on hand-made rows."""

import pytest
from pyspark.sql import functions as F

from foldspan.operators import library as lib
from foldspan.operators.spec import AggregateSpec, Kind, SpecError, WindowSpec, analyse, names_in, rename
from foldspan.plans.lower import apply_uda, choose, explain_uda, stop_when_stable
from foldspan.plans.pyeval import compile_sql


def numbers(spark, values, name="x double"):
    return spark.createDataFrame([(i, v) for i, v in enumerate(values)], f"i int, {name}")


def test_analysis():
    t = analyse(lib.mean("x"))
    assert t.kind is Kind.BLOCKING and t.mergeable and t.invertible
    assert analyse(lib.mean_every("x")).kind is Kind.NON_BLOCKING
    t = analyse(lib.low_high("x"))
    assert t.mergeable and not t.invertible
    t = analyse(lib.smoothed("x"))
    assert not t.mergeable
    assert choose(lib.mean("x")) == "native" and choose(lib.smoothed("x")) == "fold"
    assert choose(lib.low_high("x"), WindowSpec(rows=300)) == "frame" and choose(lib.mean("x", exact=2), WindowSpec(rows=300)) == "delta"
    # Small windows move by frames, and so do sums of doubles, which leave a residue when taken out.
    assert choose(lib.mean("x", exact=2), WindowSpec(rows=3)) == choose(lib.mean("x"), WindowSpec(rows=300)) == "frame"


def test_analysis_is_conservative():
    make = lambda init, step: analyse(AggregateSpec("t", "x double", "s double", {"s": init}, {"s": step}, finish={"s": "s"}))
    assert make("x", "s + x").mergeable
    assert not make("0D", "s + x").mergeable  # the first row would be lost by a sum
    assert not make("x", "s + x * s").mergeable
    assert not make("x", "x - s").mergeable
    assert not make("x", "least(s, x), x").mergeable


def test_malformed():
    with pytest.raises(SpecError):
        AggregateSpec("t", "x int", "a int, b int", {"a": "x"}, {"a": "a"}, finish={"a": "a"})
    with pytest.raises(SpecError):
        AggregateSpec("t", "x int", "a int", {"a": "a + x"}, {"a": "a + x"}, finish={"a": "a"})
    with pytest.raises(SpecError):
        AggregateSpec("t", "x int", "a int", {"a": "x"}, {"a": "a + x"})
    with pytest.raises(SpecError):
        WindowSpec(rows=3, span="1 day")
    with pytest.raises(SpecError):
        WindowSpec(rows=0)


def test_identifiers():
    assert names_in("coalesce(a, 'b c') + s.d * 2") == {"a", "s.d"}
    assert rename("if(x > 0, x, 'x')", {"x": "r.x"}) == "if(r.x > 0, r.x, 'x')"


@pytest.mark.parametrize("lowering", ["native", "fold", "udtf"])
def test_mean_is_true_division(spark, lowering):
    got = apply_uda(numbers(spark, range(1, 13), "x int"), lib.mean("x", kind="int"), order_by=["i"], lowering=lowering).collect()
    assert [r["mean"] for r in got] == [6.5]


@pytest.mark.parametrize("lowering", ["native", "fold", "udtf"])
def test_running_mean(spark, lowering):
    got = apply_uda(numbers(spark, range(1, 13), "x int"), lib.mean_every("x", 5, kind="int"), order_by=["i"], lowering=lowering).collect()
    assert sorted((r["seen"], r["mean"]) for r in got) == [(5, 3.0), (10, 5.5)]


def test_first_row_does_not_emit_by_default(spark):
    rows = numbers(spark, [4.0, 6.0])
    assert [r["seen"] for r in apply_uda(rows, lib.mean_every("x", 1), order_by=["i"]).collect()] == [2]
    assert [r["seen"] for r in apply_uda(rows, lib.mean_every("x", 1), order_by=["i"], lowering="fold").collect()] == [2]


@pytest.mark.parametrize("values,want", [([], None), ([7.25], 7.25), ([None, None], None), ([None, 3.0, 4.0], 3.5)])
def test_nulls_and_empty(spark, values, want):
    got = apply_uda(numbers(spark, values), lib.mean("x")).collect()
    assert [r["mean"] for r in got] == [want]
    assert apply_uda(numbers(spark, []), lib.mean("x"), empty="none").count() == 0


def test_order_dependent(spark):
    rows = numbers(spark, [1.0, 5.0, 2.0, 9.0])
    for lowering in ("fold", "udtf"):
        got = apply_uda(rows, lib.records("x"), order_by=["i"], lowering=lowering).collect()
        assert sorted(r["record"] for r in got) == [1.0, 5.0, 9.0]
        level = apply_uda(rows, lib.smoothed("x", 0.5), order_by=["i"], lowering=lowering).first()["level"]
        assert level == 5.75
    with pytest.raises(SpecError):
        apply_uda(rows, lib.smoothed("x"), order_by=["i"], lowering="native")
    with pytest.raises(SpecError):
        apply_uda(rows, lib.mean_every("x"))


def test_prefix_of_input_gives_prefix_of_output(spark):
    rows = numbers(spark, [float(v % 17) for v in range(60)])
    whole = sorted(map(tuple, apply_uda(rows, lib.mean_every("x", 7), order_by=["i"]).collect()))
    for n in (10, 35, 50):
        part = sorted(map(tuple, apply_uda(rows.where(f"i < {n}"), lib.mean_every("x", 7), order_by=["i"]).collect()))
        assert part == whole[: len(part)] and len(part) == n // 7


def test_emit_and_finish_both_return(spark):
    base = lib.mean_every("x", 2)
    spec = AggregateSpec("both", base.inputs, base.state, base.init, base.step, emit=base.emit, finish={"last": "cast(tsum as double)"})
    rows = numbers(spark, [1.0, 2.0, 3.0])
    for lowering in ("native", "fold"):
        got = apply_uda(rows, spec, order_by=["i"], lowering=lowering).collect()
        assert sorted((r["seen"] or 0, r["last"] or 0.0) for r in got) == [(0, 6.0), (2, 0.0)]


def test_large_groups_go_on_row_by_row(spark):
    rows = numbers(spark, [float(v * 7 % 11) for v in range(1500)])
    for spec in (lib.smoothed("x"), lib.records("x"), lib.mean_every("x", 7)):
        small = apply_uda(rows, spec, order_by=["i"], lowering="fold").collect()
        large = apply_uda(rows, spec, order_by=["i"], lowering="fold", max_group_rows=2).collect()
        assert sorted(small) == sorted(large) and small


def test_blocks_equal_one_window(spark):
    rows = numbers(spark, [float(v * 7 % 23) for v in range(101)])
    plain = apply_uda(rows, lib.mean_every("x", 9), order_by=["i"]).collect()
    blocks = apply_uda(rows, lib.mean_every("x", 9), order_by=["i"], block=F.floor(F.col("i") / 10)).collect()
    assert sorted(plain) == sorted(blocks)


def test_stop_when_stable(spark):
    e = spark.createDataFrame([(1, 10.0), (2, 5.0), (3, 5.01), (4, 5.0), (5, 9.0)], "seen long, mean double")
    assert stop_when_stable(e, "seen", "mean", 0.01, 2).first()["seen"] == 4


def test_statement_count_and_explain(spark):
    assert lib.mean("x").statement_count() == 4
    text = explain_uda(lib.mean("x"), numbers(spark, [1.0]))
    assert "lowering=native" in text and "HashAggregate" in text


EXPRESSIONS = [
    "if(a <> 3, 1, 0)", "not b", "b and a > 1", "b or a > 1", "a = null", "a <=> null", "a % 7", "-a % 7", "x % 2", "round(x)", "round(x, 1)", "round(d)", "abs(a)", "floor(x)", "ceil(x)", "'it''s'",
    "t = 'View'", "t <> 'view'", "concat(t, '-', a)", "t || 'x'", "coalesce(a, 0L) + 1L", "nullif(a, 3)", "least(a, 2)", "greatest(x, 0.5D)", "a / 4", "x * 2 - a", "a in (1, 3)", "a not in (1, null)", "a between -9 and 2",
    "case when a > 1 then 'hi' when a < 0 then 'lo' else 'no' end", "case t when 'View' then 1 end", "cast(x as decimal(18,2))", "cast(x as bigint)", "cast(a as double) / 3", "d + a", "d * d", "upper(t)", "length(t)", "a is null or b is not null",
    "pow(a, 2)", "0.25D * x + (1 - 0.25D) * a", "x = cast('NaN' as double)", "x > 1e300", "cast(b as string)", "1 - 2 - 3", "2 + 3 * 4", "not a = 3", "(a + 1) * 2", "\"it's\"",
]


def test_python_expressions_mean_what_spark_means(spark):
    import math
    from decimal import Decimal

    data = [(3, 2.5, True, "View", Decimal("2.50")), (None, None, None, None, None), (-9, -2.5, False, "view", Decimal("-2.50")), (0, 0.5, None, "", Decimal("0.05")), (1, float("nan"), True, "it's", None), (7, 1.005, None, "ü", Decimal("1.00"))]
    rows = spark.createDataFrame(data, "a long, x double, b boolean, t string, d decimal(18,2)")
    for sql in EXPRESSIONS:
        if sql == "cast(x as bigint)":
            rows_, data_ = rows.where("not isnan(coalesce(x, 0D))"), [r for r in data if r[1] is None or not math.isnan(r[1])]
        else:
            rows_, data_ = rows, data
        want = [r[0] for r in rows_.selectExpr(f"{sql} as v").collect()]
        run = compile_sql(sql)
        if "floor(x)" in sql or "ceil(x)" in sql or "round(x" in sql:
            data_, want = zip(*[(r, w) for r, w in zip(data_, want, strict=True) if r[1] is None or not math.isnan(r[1])], strict=True)
        got = [run(dict(zip("axbtd", r, strict=True))) for r in data_]
        for g, w, r in zip(got, want, data_, strict=True):
            same = g is w if g is None or w is None else g == w or isinstance(g, float) and (math.isnan(g) and math.isnan(w) or math.isclose(g, w, rel_tol=1e-12))
            assert same, (sql, r, g, w)


def test_python_expressions():
    f = lambda sql, **v: compile_sql(sql)(v)
    assert f("a / b", a=1, b=2) == 0.5 and f("a + b", a=None, b=1) is None
    for sql in ("a / b", "a % b"):  # as Spark does
        with pytest.raises(ArithmeticError):
            f(sql, a=1, b=0)
    for sql in ("no_such(a)", "a +", "(a", "a b", "filter(a, x -> x > 1)", "cast(a as map<int,int>)"):
        with pytest.raises(SpecError):
            compile_sql(sql)


def test_letter_case_in_quotes_counts(spark):
    spec = AggregateSpec("seen", "t string", "n bigint", {"n": "if(t = 'A', 1L, 0L)"}, {"n": "n + if(t = 'a', 1L, 0L)"}, finish={"n": "n"})
    assert not analyse(spec).mergeable
    rows = spark.createDataFrame([(0, "A"), (1, "a"), (2, "A"), (3, "a")], "i long, t string")
    assert {apply_uda(rows, spec, order_by=["i"], lowering=how).first()["n"] for how in ("fold", "udtf")} == {3}
    with pytest.raises(SpecError):
        apply_uda(rows, spec, order_by=["i"], lowering="native")


def test_small_values_and_nulls(spark):
    small = numbers(spark, [0.004, 0.004, 0.003])
    for lowering in ("native", "fold", "udtf"):
        assert apply_uda(small, lib.mean("x"), order_by=["i"], lowering=lowering).first()["mean"] == pytest.approx(0.011 / 3)
        assert apply_uda(small, lib.variance("x"), order_by=["i"], lowering=lowering).first()["variance"] == pytest.approx(2e-6 / 9, rel=1e-6)
        some = apply_uda(numbers(spark, [None, 4.0, None, 8.0]), lib.mean_every("x", 2), order_by=["i"], lowering=lowering).collect()
        assert [(r["seen"], r["mean"]) for r in some] == [(2, 4.0), (4, 6.0)]


def test_emission_is_not_quadratic_and_whole(spark):
    rows = spark.range(5000).select(F.col("id").alias("i"), F.col("id").cast("double").alias("x"))
    got = apply_uda(rows, lib.records("x"), order_by=["i"], lowering="fold").collect()
    assert sorted(r["record"] for r in got) == [float(v) for v in range(5000)]
