"""Measures that need no clock, the expressiveness witness, and functions from other languages."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import functions as F

from foldspan.functions.selfcall import load_selfcalling
from foldspan.functions.tablefn import register_external
from foldspan.operators import library as lib
from foldspan.operators.spec import WindowSpec, analyse
from foldspan.operators.temporal import coalesce_spec
from foldspan.plans.fixpoint import fixpoint
from foldspan.plans.lower import apply_uda, choose
from foldspan.sources.tables import table
from foldspan.streaming.processors import StreamHub
from foldspan.workloads import graphs, mining
from foldspan.workloads.registry import query

SPECS = {"mean": lib.mean("x"), "mean_every": lib.mean_every("x"), "total": lib.total("x"), "count": lib.count(), "variance": lib.variance("x", exact=2), "low_high": lib.low_high("x"), "smoothed": lib.smoothed("x"), "records": lib.records("x"), "coalesce": coalesce_spec()}


@query("measure_specs", """SELECT * FROM (VALUES ('mean', 'blocking', true, true, 4, 'native'), ('mean_every', 'non-blocking', true, true, 3, 'native'), ('total', 'blocking', true, true, 4, 'native'), ('count', 'blocking', true, true, 4, 'native'), ('variance', 'blocking', true, true, 4, 'native'),
    ('low_high', 'blocking', true, false, 3, 'native'), ('smoothed', 'blocking', false, false, 3, 'fold'), ('records', 'non-blocking', false, false, 3, 'fold'), ('coalesce', 'emits and finishes', false, false, 4, 'fold'),
    ('classify', 'calls itself', false, false, 7, 'level by level'), ('reach', 'calls itself', false, false, 3, 'level by level')) AS t(spec, kind, mergeable, invertible, statements, lowering)""")
def _(spark, sf):
    """Program size and what the analysis finds, for each specification of the library."""
    rows = []
    for name, spec in SPECS.items():
        t = analyse(spec)
        rows.append((name, t.kind.value, t.mergeable, t.invertible, spec.statement_count(), choose(spec)))
    for text in (mining.CLASSIFY, graphs.REACH):
        program = load_selfcalling(text)
        rows.append((program.name, "calls itself", False, False, program.statement_count(), "level by level"))
    return spark.createDataFrame(rows, "spec string, kind string, mergeable boolean, invertible boolean, statements int, lowering string")


@query("measure_emission", "SELECT k, CAST(floor((SELECT count(*) FROM events) / k) AS BIGINT) AS emitted, CASE WHEN k <= (SELECT count(*) FROM events) THEN CAST(k AS BIGINT) END AS first_after, (SELECT count(*) FROM events) AS all_rows FROM (VALUES (50), (200)) AS t(k)")
def _(spark, sf):
    """How many rows a non-blocking mean returns, and after how many rows the first; a blocking one returns after all."""
    e = table(spark, sf, "events")
    n = e.agg(F.count(F.lit(1)).alias("all_rows"))
    parts = []
    for k in (50, 200):
        emitted = apply_uda(e, lib.mean_every("value", k, exact=2), order_by=["ts", "event_id"], block=F.date_trunc("day", "ts"))
        parts.append(emitted.agg(F.lit(k).alias("k"), F.count(F.lit(1)).alias("emitted"), F.min("seen").alias("first_after")).crossJoin(n))  # one row by one row
    return parts[0].unionByName(parts[1])


@query("measure_buffers", """WITH p AS (SELECT user_id, count(*) AS n FROM events WHERE event_type = 'purchase' GROUP BY user_id)
    SELECT CAST(sum(least(n, 10) + least(n, 5) + least(n, 3)) AS BIGINT) AS private_rows, CAST(sum(least(n, 10)) AS BIGINT) AS shared_rows, 18 AS private_bound, 10 AS shared_bound FROM p""")
def _(spark, sf):
    """Rows that three windows with one filter and partitioning keep at the end of the stream, apart and together."""
    e = table(spark, sf, "events")
    hub = StreamHub(e, "ts", "event_id")
    sizes = (10, 5, 3)
    for n in sizes:
        hub.attach(str(n), lib.mean("value", exact=2), WindowSpec(rows=n, partition_by=("user_id",), where="event_type = 'purchase'"))
    private, shared = hub.buffer_bound()
    n = e.where("event_type = 'purchase'").groupBy("user_id").agg(F.count(F.lit(1)).alias("n"))
    apart = sum((F.least("n", F.lit(k)) for k in sizes[1:]), F.least("n", F.lit(sizes[0])))
    return n.agg(F.sum(apart).cast("bigint").alias("private_rows"), F.sum(F.least("n", F.lit(max(sizes)))).cast("bigint").alias("shared_rows")).select("*", F.lit(private).alias("private_bound"), F.lit(shared).alias("shared_bound"))


@query("demo_machine", "SELECT 6 AS step, 'H' AS state, 4 AS ones")
def _(spark, sf):
    """A two-state machine on a tape, as a fixpoint over joins: halts after six steps with four ones."""
    return machine_run(spark, [("A", "0", "1", 1, "B"), ("A", "1", "1", -1, "B"), ("B", "0", "1", -1, "A"), ("B", "1", "1", 1, "H")], "0" * 12, 6)


def machine_run(spark, rules, tape, head, start="A"):
    """rules: (state, read, write, move, next state).  The last configuration: step, state, ones."""
    rule = F.broadcast(spark.createDataFrame(rules, "s string, c string, w string, m int, t string"))
    seed = spark.createDataFrame([(0, start, head, tape)], "step int, state string, head int, tape string")

    def step(new, known):
        j = new.join(rule, (F.col("state") == F.col("s")) & (F.expr("substring(tape, head + 1, 1)") == F.col("c")))
        written = F.expr("concat(substring(tape, 1, head), w, substring(tape, head + 2))")
        return j.select((F.col("step") + 1).alias("step"), F.col("t").alias("state"), (F.col("head") + F.col("m")).alias("head"), written.alias("tape"))

    out, _ = fixpoint(seed, step, ["step"])
    return out.orderBy(F.desc("step")).limit(1).select("step", "state", F.length(F.translate("tape", "0", "")).alias("ones"))


@query("tf_external", "SELECT p_partkey, upper(substr(p_name, 1, 3)) || '-' || p_size AS code FROM part")
def _(spark, sf):
    def code(name: pd.Series, size: pd.Series) -> pd.Series:
        return name.str[:3].str.upper() + "-" + size.astype(str)

    register_external(spark, "part_code", code, "string")
    table(spark, sf, "part").createOrReplaceTempView("ext_parts__")
    return spark.sql("SELECT p_partkey, part_code(p_name, p_size) AS code FROM ext_parts__")
