"""Windows: by count and by span, filtered, partitioned or over the whole stream, by deltas and by other strategies."""

from __future__ import annotations

from pyspark.sql import functions as F

from foldspan.operators import library as lib
from foldspan.operators.spec import WindowSpec
from foldspan.plans.lower import expired_per_arrival, windowed
from foldspan.sources.tables import table
from foldspan.workloads.aggregates import TIME, VALUE, by_day, rounded
from foldspan.workloads.registry import query

TEN = WindowSpec(rows=10, partition_by=("user_id",), where="event_type = 'purchase'")
SUMS = f"CAST(sum({VALUE}) OVER w AS DOUBLE) / count(*) OVER w"
ROWS10 = f"""SELECT event_id, user_id, count(*) OVER w AS in_window, round({SUMS}, 6) AS mean FROM events WHERE event_type = 'purchase'
    WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 9 PRECEDING AND CURRENT ROW)"""


def ten(spark, sf, window=TEN, strategy=None, **how):
    return rounded(windowed(table(spark, sf, "events"), lib.mean("value", exact=2), window, TIME, strategy, keep=["event_id", "user_id"], **how), "mean")


@query("win_rows10_filtered", ROWS10)
def _(spark, sf):
    return ten(spark, sf)


@query("win_rows10_frame", ROWS10)
def _(spark, sf):
    return ten(spark, sf, strategy="frame")


@query("win_rows10_fold", ROWS10)
def _(spark, sf):
    return ten(spark, sf, strategy="fold")


@query("win_rows10_recompute", ROWS10)
def _(spark, sf):
    return ten(spark, sf, strategy="recompute")


@query("win_rows10_silent", f"SELECT * FROM ({ROWS10}) WHERE in_window = 10")
def _(spark, sf):
    return ten(spark, sf, WindowSpec(rows=10, partition_by=("user_id",), where="event_type = 'purchase'", warmup="silent"))


@query("win_rows10_literal", f"""SELECT event_id, user_id, in_window, mean FROM (SELECT event_id, user_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS nth, count(*) OVER w AS in_window, round({SUMS}, 6) AS mean
    FROM events WHERE event_type = 'purchase' WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 9 PRECEDING AND CURRENT ROW)) WHERE nth > 10""")
def _(spark, sf):
    return ten(spark, sf, WindowSpec(rows=10, partition_by=("user_id",), where="event_type = 'purchase'", warmup="literal"))


@query("win_rows10_global", f"""SELECT event_id, user_id, count(*) OVER w AS in_window, round({SUMS}, 6) AS mean FROM events WHERE event_type = 'purchase'
    WINDOW w AS (ORDER BY ts, event_id ROWS BETWEEN 9 PRECEDING AND CURRENT ROW)""")
def _(spark, sf):
    return ten(spark, sf, WindowSpec(rows=10, where="event_type = 'purchase'"), block=by_day())


@query("win_rows10_hot_keys", ROWS10)
def _(spark, sf):
    """Partitions cut into blocks of time, for keys that hold a large share of all rows."""
    return ten(spark, sf, block="week")


SPAN1D = f"""SELECT event_id, user_id, count(*) OVER w AS in_window, round({SUMS}, 6) AS mean FROM events
    WINDOW w AS (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW)"""
DAY = WindowSpec(span="1 day", partition_by=("user_id",))


@query("win_span_1d", SPAN1D)
def _(spark, sf):
    return ten(spark, sf, DAY)


@query("win_span_1d_hot_keys", SPAN1D)
def _(spark, sf):
    return ten(spark, sf, DAY, block="week")


@query("win_span_1d_frame", SPAN1D)
def _(spark, sf):
    return ten(spark, sf, DAY, "frame")


@query("win_span_recompute", SPAN1D)
def _(spark, sf):
    return ten(spark, sf, DAY, "recompute")


@query("win_expired_per_arrival", """WITH h AS (SELECT user_id, ts, event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW) AS n FROM events),
    g AS (SELECT coalesce(lag(n) OVER (PARTITION BY user_id ORDER BY ts, event_id), 0) + 1 - n AS e FROM h)
    SELECT CASE WHEN e = 0 THEN '0' WHEN e = 1 THEN '1' ELSE 'many' END AS expired, count(*) AS arrivals, max(e) AS most FROM g GROUP BY 1""")
def _(spark, sf):
    return expired_per_arrival(table(spark, sf, "events"), DAY, TIME)


@query("win_delta_vs_frame", "SELECT 100 AS w, CAST(0 AS BIGINT) AS differing, count(*) AS compared FROM events")
def _(spark, sf):
    w = WindowSpec(rows=100, partition_by=("event_type",))
    e = table(spark, sf, "events")
    a, b = (windowed(e, lib.mean("value", m, exact=2), w, TIME, s, keep=["event_id"]) for m, s in (("delta", "delta"), ("frame", "frame")))
    both = a.drop("in_window").join(b.drop("in_window"), "event_id")
    return both.agg(F.lit(100).alias("w"), F.sum(F.when(~F.col("delta").eqNullSafe(F.col("frame")), 1).otherwise(0)).cast("bigint").alias("differing"), F.count(F.lit(1)).alias("compared"))


@query("win_minmax", """SELECT event_id, min(value) OVER w AS low, max(value) OVER w AS high FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 9 PRECEDING AND CURRENT ROW)""")
def _(spark, sf):
    return windowed(table(spark, sf, "events"), lib.low_high("value"), WindowSpec(rows=10, partition_by=("user_id",)), TIME, keep=["event_id"]).drop("in_window")


@query("win_variance", f"""SELECT event_id, round((CAST(q AS DOUBLE) - CAST(s AS DOUBLE) * CAST(s AS DOUBLE) / n) / n + 1.234e-7::DOUBLE, 4) AS variance FROM (SELECT event_id, sum({VALUE} * {VALUE}) OVER w AS q, sum({VALUE}) OVER w AS s, count(*) OVER w AS n FROM events
    WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 49 PRECEDING AND CURRENT ROW))""")
def _(spark, sf):
    v = windowed(table(spark, sf, "events"), lib.variance("value", exact=2), WindowSpec(rows=50, partition_by=("user_id",)), TIME, keep=["event_id"]).drop("in_window")
    # Exact halves round differently in the two engines; the shift keeps clear of them.
    return rounded(v.withColumn("variance", F.col("variance") + 1.234e-7), "variance", digits=4)


@query("win_turns", "SELECT conv_id, turn, CAST(sum(length(text)) OVER (PARTITION BY conv_id ORDER BY turn ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS DOUBLE) AS total FROM conversations")
def _(spark, sf):
    c = table(spark, sf, "conversations").withColumn("n", F.length("text").cast("double"))
    return windowed(c, lib.total("n"), WindowSpec(rows=3, partition_by=("conv_id",)), ["turn"], keep=["conv_id", "turn"]).drop("in_window")


@query("win_ties_span", """SELECT o_orderkey, count(*) OVER w AS in_window, round(CAST(sum(CAST(o_totalprice AS DECIMAL(18,2))) OVER w AS DOUBLE), 2) AS total FROM orders
    WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate RANGE BETWEEN INTERVAL 90 DAY PRECEDING AND CURRENT ROW)""")
def _(spark, sf):
    o = table(spark, sf, "orders")
    return rounded(windowed(o, lib.total("o_totalprice", exact=2), WindowSpec(span="90 days", partition_by=("o_custkey",)), ["o_orderdate", "o_orderkey"], keep=["o_orderkey"]), "total", digits=2)


@query("win_tumbling", f"SELECT date_trunc('day', ts) AS day, event_type, count(*) AS n, round(CAST(sum({VALUE}) AS DOUBLE), 2) AS total FROM events GROUP BY 1, 2")
def _(spark, sf):
    g = table(spark, sf, "events").groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum(F.col("value").cast("decimal(18,2)")).cast("double"), 2).alias("total"))
    return g.select(F.col("w.start").cast("timestamp_ntz").alias("day"), "event_type", "n", "total")


@query("win_hopping", """SELECT w AS start, count(*) AS n FROM (SELECT unnest(generate_series(time_bucket(INTERVAL 10 MINUTE, ts) - INTERVAL 50 MINUTE, time_bucket(INTERVAL 10 MINUTE, ts), INTERVAL 10 MINUTE)) AS w FROM events) GROUP BY w""")
def _(spark, sf):
    g = table(spark, sf, "events").groupBy(F.window("ts", "1 hour", "10 minutes").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return g.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


@query("win_session", """SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT user_id, ts, sum(o) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 1 HOUR THEN 0 ELSE 1 END AS o FROM events)) GROUP BY user_id, s""")
def _(spark, sf):
    e = table(spark, sf, "events").withColumn("at", F.col("ts").cast("timestamp"))
    g = e.groupBy("user_id", F.session_window("at", "1 hour").alias("w")).agg(F.min("ts").alias("start"), F.count(F.lit(1)).alias("n"))
    return g.select("user_id", "start", "n")
