"""Lowerings of an AggregateSpec: what Spark runs for it.

native   grouped partial aggregates, or window functions; for specifications that merge
delta    running sums and their difference at the window's edge; for those that invert
frame    a moving window frame (re-aggregates the frame for each row)
revise   the revise phase itself, row by row in Python over sorted partitions; for those that say something of their own
fold     a higher-order fold over the ordered rows of a group or frame, held in one array
udtf     an ordered table function in Python, one row at a time
state    a stateful processor (see foldspan.streaming)
recompute a self-join that aggregates every window from scratch

native, delta and the block prefix are meant for any size.  fold holds a group in one task, so with a group above
``max_group_rows`` the ordered rows go to udtf instead, which holds one state whatever the size of a group.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql import Window as W

from foldspan.operators.spec import AggregateSpec, Kind, SpecError, WindowSpec, analyse, rename
from foldspan.plans import prefix
from foldspan.plans.pyeval import compile_sql

MAX_GROUP_ROWS = 1_000_000
#: Rows up to which a moving frame is cheaper than a difference of running sums, and rows of an array that a fold copies.
SMALL_WINDOW, FOLD_ROWS = 32, 256
COMBINE = {"sum": "sum({})", "min": "min({})", "max": "max({})", "every": "bool_and({})", "any": "bool_or({})"}


def choose(spec: AggregateSpec, windows: WindowSpec | None = None) -> str:
    """The cheapest lowering that keeps the meaning.  A revise phase that does more than take expired rows out is run as it
    stands.  Sums of doubles move by frames, since what is taken out of them leaves a residue."""
    t = analyse(spec)
    if windows is None:
        return "native" if t.mergeable else "fold"
    if not t.plain_revise:
        return "revise"
    few = windows.rows is not None and windows.rows <= SMALL_WINDOW
    return "delta" if t.invertible and t.exact and not few else "frame" if t.mergeable else "fold"


def _outputs(results: dict[str, str]) -> list[Column]:
    if set(results) == {"*"}:
        return [F.expr(f"inline({results['*']})")]
    return [F.expr(sql).alias(name) for name, sql in results.items()]


def _fits(df: DataFrame, keys: list[str], most: int) -> bool:
    """Whether no group has more than ``most`` rows."""
    return df.groupBy(*keys).agg(F.count(F.lit(1)).alias("n__")).where(F.col("n__") > most).isEmpty()


# ------------------------------------------------------------------------------------------------ whole groups


def apply_uda(df: DataFrame, spec: AggregateSpec, group_by: list[str] | None = None, order_by: list[str] | None = None, lowering: str | None = None, block: Column | None = None, empty: str = "null", max_group_rows: int = MAX_GROUP_ROWS, also: list[str] | None = None) -> DataFrame:
    """One run of ``spec`` over each group (or over all rows): finish rows, emit rows, or both in that order of columns.

    ``order_by`` is needed by emit and by anything that depends on order; it should be a total order.  ``block`` turns a
    running aggregate without groups into the two-level form of ``plans.prefix``.  ``empty``: without groups, an empty
    input finishes with one row of nulls ('null', as built-in aggregates do) or with none.  ``also`` are columns of the
    row to return beside emitted outputs.
    """
    group_by, order_by = list(group_by or []), list(order_by or [])
    traits, lowering = analyse(spec), lowering or choose(spec)
    if spec.emit and not order_by:
        raise SpecError(f"{spec.name} emits while rows come in, so it needs an order")
    if lowering == "native":
        if not traits.mergeable:
            raise SpecError(f"{spec.name} does not merge; lower it by fold or udtf")
        parts = []
        if spec.finish:
            aggs = [F.expr(COMBINE[how].format(sql)).cast(spec.fields[f]).alias(f) for f, (how, sql) in traits.combine.items()]
            bare = not group_by and empty == "none"
            done = (df.groupBy(*group_by) if group_by else df).agg(*aggs, *[F.count(F.lit(1)).alias("rows__")] * bare)
            done = done.where("rows__ > 0") if bare else done
            parts.append(done.select(*group_by, *_outputs(spec.finish)))
        if spec.emit:
            parts.append(_running(df, spec, group_by, order_by, block, also or []))
        return parts[0] if len(parts) == 1 else parts[0].unionByName(parts[1], allowMissingColumns=True)
    if lowering not in ("fold", "udtf"):
        raise SpecError(f"no lowering {lowering!r} for whole groups")
    if lowering == "fold" and _fits(df, group_by, max_group_rows):
        return _fold(df, spec, group_by, order_by)
    return _udtf(df, spec, group_by, order_by)


def _running(df, spec, group_by, order_by, block, also) -> DataFrame:
    traits = analyse(spec)
    condition, outputs = spec.emit
    if block is not None:
        if not traits.invertible:
            raise SpecError("the block prefix needs fields that are sums")
        sums = {f: F.expr(sql) for f, (_, sql) in traits.combine.items()}
        ran = prefix.running(df, order_by, block, sums | {"row__": F.lit(1).cast("long")}, group_by)
    else:
        w = W.partitionBy(*group_by).orderBy(*order_by)
        upto = w.rowsBetween(W.unboundedPreceding, 0)
        ran = df.withColumns({f: F.expr(COMBINE[how].format(sql)).over(upto) for f, (how, sql) in traits.combine.items()} | {"row__": F.row_number().over(w)})
    if not spec.emit_on_init:
        ran = ran.where("row__ > 1")
    return ran.where(F.expr(condition)).select(*group_by, *also, *_outputs(outputs))


def _struct(spec: AggregateSpec, phase: dict[str, str], to: dict[str, str], more: str = "") -> str:
    return "named_struct(" + ", ".join(f"'{f}', cast({rename(phase[f], to)} as {kind})" for f, kind in spec.fields.items()) + more + ")"


def _fold_sql(spec: AggregateSpec, rows: str) -> str:
    """SQL of a fold over the array ``rows`` (not empty) of structs of the inputs -> struct of the state and out."""
    first = {c: f"{rows}[0].{c}" for c in spec.columns}
    step = {c: f"r.{c}" for c in spec.columns} | {f: f"s.{f}" for f in spec.fields}
    new = {f: f"n.{f}" for f in spec.fields}
    if not spec.emit:
        return f"aggregate(slice({rows}, 2, size({rows})), {_struct(spec, spec.init, first)}, (s, r) -> {_struct(spec, spec.step, step)})"
    condition, outputs = spec.emit
    keep = ", ".join(f"'{f}', n.{f}" for f in spec.fields)
    one = outputs["*"] if set(outputs) == {"*"} else "array(named_struct(" + ", ".join(f"'{k}', {v}" for k, v in outputs.items()) + "))"
    one = rename(one, new)
    given = f"if({rename(condition, new)}, {one}, slice({one}, 1, 0))"
    grow = lambda made, before: f"transform(array({made}), n -> named_struct({keep}, 'out', {before}))[0]"
    start = grow(_struct(spec, spec.init, first), given if spec.emit_on_init else f"slice({one}, 1, 0)")
    # What is emitted grows by copies, so rows are folded FOLD_ROWS at a time and the pieces are put together at the end.
    state = ", ".join(f"'{f}', a.{f}" for f in spec.fields)
    some = f"aggregate(c, named_struct({state}, 'out', slice(a.outs[0], 1, 0)), (s, r) -> {grow(_struct(spec, spec.step, step), f'concat(s.out, {given})')})"
    opened = f"transform(array({start}), n -> named_struct({keep}, 'outs', array(n.out)))[0]"
    rest = f"transform(sequence(2, size({rows}) + 1, {FOLD_ROWS}), i -> slice({rows}, i, {FOLD_ROWS}))"
    done = f"aggregate({rest}, {opened}, (a, c) -> transform(array({some}), n -> named_struct({keep}, 'outs', concat(a.outs, array(n.out))))[0])"
    return f"transform(array({done}), n -> named_struct({keep}, 'out', flatten(n.outs)))[0]"


def _fold(df, spec, group_by, order_by) -> DataFrame:
    """Ordered rows of a group as one sorted array, folded by a higher-order function inside the JVM."""
    made = [F.col(c).alias(f"o{i}__") for i, c in enumerate(order_by)] + [F.col(c).alias(c) for c in spec.columns]
    row = F.struct(*(made or [F.lit(1).alias("o__")]))
    rows = F.array_sort(F.collect_list(row)) if order_by else F.collect_list(row)
    held = (df.groupBy(*group_by) if group_by else df).agg(rows.alias("rows__")).where("size(rows__) > 0")
    state = held.select(*group_by, F.expr(_fold_sql(spec, "rows__")).alias("st__"))
    parts = []
    if spec.finish:
        to = {f: f"st__.{f}" for f in spec.fields}
        parts.append(state.select(*group_by, *_outputs({k: rename(v, to) for k, v in spec.finish.items()})))
    if spec.emit:
        parts.append(state.select(*group_by, F.explode("st__.out").alias("e")).select(*group_by, "e.*"))
    return parts[0] if len(parts) == 1 else parts[0].unionByName(parts[1], allowMissingColumns=True)


class Phases:
    """A specification run row by row in Python."""

    def __init__(self, spec: AggregateSpec):
        comp = lambda d: {k: compile_sql(v) for k, v in (d or {}).items()}
        self.init, self.step, self.finish = comp(spec.init), comp(spec.step), comp(spec.finish)
        self.condition = compile_sql(spec.emit[0]) if spec.emit else None
        self.emit, self.on_init = comp(spec.emit[1]) if spec.emit else {}, spec.emit_on_init
        self.state: dict | None = None

    def push(self, row: dict) -> dict | None:
        """Take one row; the emitted row, if any."""
        first = self.state is None
        env = row if first else {**row, **self.state}
        self.state = {f: run(env) for f, run in (self.init if first else self.step).items()}
        if self.condition and (self.on_init or not first) and self.condition(self.state):
            return {k: run(self.state) for k, run in self.emit.items()}
        return None

    def end(self) -> dict | None:
        return {k: run(self.state) for k, run in self.finish.items()} if self.finish and self.state is not None else None


def _udtf(df, spec, group_by, order_by) -> DataFrame:
    """A polymorphic table function fed with the ordered rows of each group."""
    from pyspark.sql.functions import udtf

    sample = df.limit(0)
    out = {field.name: field.dataType for results in (spec.finish, spec.emit[1] if spec.emit else None) for field in (_result_fields(df, spec, results) if results else [])}
    schema = T.StructType([sample.schema[k] for k in group_by] + [T.StructField(k, v) for k, v in out.items()])
    columns, keys, names = list(spec.columns), list(group_by), list(out)

    class Run:
        def __init__(self):
            self.phases, self.key = Phases(spec), ()

        def eval(self, row):
            self.key = tuple(row[k] for k in keys)
            got = self.phases.push({c.lower(): row[c] for c in columns})
            if got is not None:
                yield (*self.key, *(got.get(n) for n in names))

        def terminate(self):
            got = self.phases.end()
            if got is not None:
                yield (*self.key, *(got.get(n) for n in names))

    table = udtf(Run, returnType=schema)
    argument = df.select(*dict.fromkeys([*group_by, *order_by, *columns])).asTable()
    argument = argument.partitionBy(*group_by) if group_by else argument.withSinglePartition()
    if order_by:
        argument = argument.orderBy(*order_by)
    return table(argument)


# ----------------------------------------------------------------------------------------------------- windows


def windowed(df: DataFrame, spec: AggregateSpec, window: WindowSpec, order_by: list[str], strategy: str | None = None, block: Column | None = None, keep: list[str] | None = None) -> DataFrame:
    """``spec`` over a window of each row that passes the window's filter: the columns ``keep`` (all if left out), in_window
    (rows the window holds) and the spec's outputs.

    ``order_by`` starts with the time column and should be a total order.  Time windows take rows equal in time together,
    as SQL ranges do.  ``block`` is for windows without partitions or with hot ones: a unit of time, or for count windows an
    expression, that cuts the order into blocks (see ``plans.prefix``), so that no task holds a whole partition; rows
    equal in time then enter one by one in ``order_by``.  'revise' is what streams do: rows enter one by one, those equal in
    time too, and the revise phase sees the rows that leave.
    """
    traits, strategy = analyse(spec), strategy or ("delta" if block is not None and analyse(spec).invertible and analyse(spec).plain_revise else choose(spec, window))
    if strategy in ("delta", "frame", "recompute") and not traits.plain_revise:
        raise SpecError(f"{spec.name} has a revise phase of its own, which only the revise strategy runs")
    keep = list(keep or df.columns)
    if isinstance(block, str):
        unit = block
        block = F.date_trunc(unit, order_by[0]) if window.rows else F.date_trunc(unit, "time__")
    rows = df.where(window.where) if window.where else df  # below the window: rejected rows neither enter nor count
    if strategy == "delta" and not traits.invertible:
        raise SpecError(f"{spec.name} cannot take expired rows out again")
    if strategy in ("delta", "frame", "recompute") and not traits.mergeable:
        raise SpecError(f"{spec.name} does not merge; use the fold strategy")
    if strategy == "revise":
        return _revised(rows, spec, window, order_by, keep)
    if window.rows:
        done = _count_window(rows, spec, window, order_by, strategy, block)
        full = F.col("in_window") >= window.rows
        ready = {"partial": F.lit(True), "silent": full, "literal": F.col("nth__") > window.rows}[window.warmup]
    else:
        done = _span_window(rows, spec, window, order_by, strategy, block)
        ready = F.lit(True) if window.warmup == "partial" else F.col("since__") >= F.expr(f"interval {window.span}")
    return done.where(ready).select(*keep, "in_window", *_outputs(spec.window_result))


def _count_window(rows, spec, window, order_by, strategy, block) -> DataFrame:
    traits, n = analyse(spec), window.rows
    w = W.partitionBy(*window.partition_by).orderBy(*order_by)
    if strategy == "fold":
        row = F.struct(*[F.col(c) for c in spec.columns])
        held = rows.withColumn("rows__", F.collect_list(row).over(w.rowsBetween(-(n - 1), 0))).withColumn("nth__", F.row_number().over(w))
        state = held.withColumn("in_window", F.size("rows__").cast("long")).withColumn("st__", F.expr(_fold_sql(spec, "rows__")))
        return state.select(*rows.columns, "in_window", "nth__", "st__.*")
    if strategy == "recompute":
        return _recompute(rows, spec, window, order_by)
    if strategy == "frame":
        frame = w.rowsBetween(-(n - 1), 0)
        fields = {f: F.expr(COMBINE[how].format(sql)).over(frame) for f, (how, sql) in traits.combine.items()}
        return rows.withColumns(fields | {"nth__": F.row_number().over(w), "in_window": F.count(F.lit(1)).over(frame)})
    parts = {f"p_{f}": F.expr(sql) for f, (_, sql) in traits.combine.items()}
    if block is not None:
        by = list(window.partition_by)
        ran = prefix.running(rows, order_by, block, parts | {"nth__": F.lit(1).cast("long")}, by)
        ran = prefix.last_before(ran, "nth__", list(parts), n, by)
        back = {p: F.col(f"{p}_back") for p in parts}
    else:
        upto = w.rowsBetween(W.unboundedPreceding, 0)
        ran = rows.withColumns({p: F.sum(c).over(upto) for p, c in parts.items()} | {"nth__": F.row_number().over(w)})
        back = {p: F.lag(p, n).over(w) for p in parts}
    held = {f: F.col(f"p_{f}") - F.coalesce(back[f"p_{f}"], F.lit(0)) for f in traits.combine}
    return ran.withColumns(held | {"in_window": F.least(F.col("nth__"), F.lit(n)).cast("long")})


def _span_window(rows, spec, window, order_by, strategy, block=None) -> DataFrame:
    traits, at, by = analyse(spec), order_by[0], list(window.partition_by)
    span = F.expr(f"interval {window.span}")
    first = {"since__": F.col(at) - F.min(at).over(W.partitionBy(*by))}
    if strategy == "recompute":
        return _recompute(rows, spec, window, order_by)
    if strategy in ("frame", "fold"):
        low = f"range between interval {window.span} preceding and current row"
        over = f"over (partition by {', '.join(by) or '1'} order by {at} {low})"
        if strategy == "fold":
            cols = ", ".join([*order_by, *spec.columns])
            held = rows.withColumn("rows__", F.expr(f"collect_list(struct({cols})) {over}")).withColumn("rows__", F.array_sort("rows__"))
            state = held.withColumn("in_window", F.size("rows__").cast("long")).withColumn("st__", F.expr(_fold_sql(spec, "rows__")))
            return state.select(*rows.columns, "in_window", "st__.*").withColumns(first)
        fields = {f: F.expr(f"{COMBINE[how].format(sql)} {over}") for f, (how, sql) in traits.combine.items()}
        return rows.withColumns(fields | {"in_window": F.expr(f"count(1) {over}")} | first)
    # Each row arrives with +x and leaves behind its span with -x; at equal times arrivals go first, so a row exactly a
    # span old still counts.  The running sum over both is the window's sum; only arrivals are returned.
    parts = {f"p_{f}": F.expr(sql) for f, (_, sql) in traits.combine.items()}
    come = rows.withColumns(parts | {"time__": F.col(at), "gone__": F.lit(0), "one__": F.lit(1).cast("long")})
    leave = come.withColumns({p: -F.col(p) for p in parts} | {"time__": F.col(at) + span, "gone__": F.lit(1), "one__": F.lit(-1).cast("long")})
    both = come.unionByName(leave)
    if block is not None:
        if window.warmup != "partial":
            raise SpecError("a span in blocks returns rows from the first")
        sums = {f: F.col(f"p_{f}") for f in traits.combine} | {"in_window": F.col("one__")}
        return prefix.running(both, ["time__", "gone__", *order_by[1:]], block, sums, by).where("gone__ = 0")
    upto = W.partitionBy(*by).orderBy("time__", "gone__")
    held = {f: F.sum(f"p_{f}").over(upto) for f in traits.combine}
    return both.withColumns(held | {"in_window": F.sum("one__").over(upto)}).where("gone__ = 0").withColumns(first)


def _revised(rows, spec, window, order_by, keep) -> DataFrame:
    """The phases themselves over each partition in order: a task keeps one window of rows and a state, as a stream does."""
    from foldspan.streaming.processors import WindowRun, _plain

    by, at = list(window.partition_by), order_by[0]
    outputs = _result_fields(rows, spec, spec.window_result)
    columns = list(dict.fromkeys([*keep, *by, *spec.columns]))
    schema = T.StructType([rows.schema[c] for c in keep] + [T.StructField("in_window", T.LongType())] + outputs)
    names = [f.name for f in outputs]

    def run(batches):
        import pyarrow as pa

        run_, key, first, number, held, state = WindowRun(spec, window), None, 0, 0, {}, {}
        for b in batches:
            kept, inside, results = [], [], []
            values = {c: b.column(c).to_pylist() for c in dict.fromkeys([*by, *spec.columns, at])}
            for i in range(b.num_rows):
                now = tuple(values[c][i] for c in by)
                if now != key:
                    key, first, number, held, state = now, 0, 0, {}, {}
                held[number] = {c.lower(): _plain(values[c][i]) for c in spec.columns} | {"__at": values[at][i]}
                got = run_.push(state, held, number)
                for gone in range(first, state["start"]):
                    del held[gone]
                first, number = state["start"], number + 1
                if got is not None:
                    kept.append(i)
                    inside.append(got["in_window"])
                    results.append(got)
            same = b.select(keep).take(pa.array(kept, pa.int64()))
            made = [pa.array(inside, pa.int64()), *[pa.array([r[n] for r in results], t) for n, t in zip(names, kinds, strict=True)]]
            yield pa.RecordBatch.from_arrays([*same.columns, *made], [*keep, "in_window", *names])

    from pyspark.sql.pandas.types import to_arrow_type

    kinds = [to_arrow_type(f.dataType) for f in outputs]
    dealt = rows.select(*dict.fromkeys([*columns, *order_by]))
    dealt = dealt.repartition(*by) if by else dealt.coalesce(1)
    return dealt.sortWithinPartitions(*by, *order_by).mapInArrow(run, schema)


def _result_fields(df: DataFrame, spec: AggregateSpec, results: dict[str, str]) -> list:
    """The types that outputs over the state have."""
    state = df.limit(0).groupBy().agg(*[F.max(F.lit(None).cast(k)).alias(f) for f, k in spec.fields.items()] or [F.count(F.lit(1))])
    return list(state.select(*_outputs(results)).schema)


def _recompute(rows, spec, window, order_by) -> DataFrame:
    """Every window from scratch, by a self-join; the measure of what deltas save."""
    traits, by = analyse(spec), list(window.partition_by)
    w = W.partitionBy(*by).orderBy(*order_by)
    left = rows.withColumn("nth__", F.row_number().over(w)).withColumn("since__", F.col(order_by[0]) - F.min(order_by[0]).over(W.partitionBy(*by)))
    right = left.select(*[F.col(c).alias(f"{c}_r") for c in by], F.col("nth__").alias("nth_r"), F.col(order_by[0]).alias("at_r"), *[F.expr(sql).alias(f"p_{f}") for f, (_, sql) in traits.combine.items()])
    near = (F.col("nth_r") <= F.col("nth__")) & (F.col("nth_r") > F.col("nth__") - window.rows) if window.rows else (F.col("at_r") <= F.col(order_by[0])) & (F.col("at_r") >= F.col(order_by[0]) - F.expr(f"interval {window.span}"))
    for c in by:
        near = near & F.col(c).eqNullSafe(F.col(f"{c}_r"))
    joined = left.join(right, near)
    aggs = [F.expr(COMBINE[how].format(f"p_{f}")).alias(f) for f, (how, _) in traits.combine.items()]
    return joined.groupBy(*left.columns).agg(*aggs, F.count(F.lit(1)).alias("in_window"))


def expired_per_arrival(df: DataFrame, window: WindowSpec, order_by: list[str]) -> DataFrame:
    """How many rows leave the window when each row arrives: expired (0, 1, many) -> arrivals."""
    from foldspan.operators.library import count

    by = list(window.partition_by)
    held = windowed(df, count("n__"), window, order_by)
    w = W.partitionBy(*by).orderBy(*order_by)
    left = held.withColumn("expired", F.coalesce(F.lag("in_window").over(w), F.lit(0)) + 1 - F.col("in_window"))
    kind = F.when(F.col("expired") == 0, "0").when(F.col("expired") == 1, "1").otherwise("many")
    return left.groupBy(kind.alias("expired")).agg(F.count(F.lit(1)).alias("arrivals"), F.max("expired").alias("most"))


def explain_uda(spec: AggregateSpec, df: DataFrame, window: WindowSpec | None = None, **how) -> str:
    """The chosen lowering, why, and Spark's plan."""
    t = analyse(spec)
    head = f"{spec.name}: {t.kind.value}, mergeable={t.mergeable}, invertible={t.invertible}, statements={spec.statement_count()}, lowering={choose(spec, window)}"
    out = windowed(df, spec, window, **how) if window else apply_uda(df, spec, **how)
    return head + "\n" + out._jdf.queryExecution().explainString(out.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def stop_when_stable(emitted: DataFrame, order: str, value: str, rel_tol: float = 0.01, patience: int = 2) -> DataFrame:
    """The first emitted row whose value, and those of the ``patience - 1`` rows before it, moved by at most ``rel_tol`` of
    themselves since the row before: where a caller would stop.  Works on emissions (rows / k), not on the input."""
    w = W.orderBy(order)
    moved = F.abs(F.col(value) - F.lag(value).over(w)) <= rel_tol * F.abs(value)
    steady = F.sum(F.when(moved, 1).otherwise(0)).over(w.rowsBetween(-(patience - 1), 0)) == patience
    return emitted.withColumn("steady__", steady).where("steady__").orderBy(order).limit(1).drop("steady__")


__all__ = ["Kind", "MAX_GROUP_ROWS", "apply_uda", "choose", "expired_per_arrival", "explain_uda", "stop_when_stable", "windowed"]
