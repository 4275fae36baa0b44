"""The same answers from streams: replayed tables through stateful processors and watermarked windows."""

from __future__ import annotations

import datetime as dt

from pyspark.sql import functions as F

from foldspan.operators import library as lib
from foldspan.operators.spec import WindowSpec
from foldspan.plans.fixpoint import cut
from foldspan.plans.lower import apply_uda
from foldspan.sources.tables import table
from foldspan.streaming.batches import run_windowed
from foldspan.streaming.processors import StreamHub, stream_uda
from foldspan.streaming.source import replay, run_batches, run_to_table
from foldspan.workloads import aggregates, continuous, windows
from foldspan.workloads.aggregates import rounded
from foldspan.workloads.registry import ORACLE_SQL, query


def events(spark, sf, files=4):
    return replay(table(spark, sf, "events").select("event_id", "ts", "user_id", "event_type", "value"), "ts", files)


@query("stream_mean_every_200", ORACLE_SQL["uda_mean_every_200_by_type"])
def _(spark, sf):
    out = run_to_table(stream_uda(events(spark, sf), lib.mean_every("value", 200, exact=2), ["event_type"], "ts", "event_id", "seen long, mean double"))
    return rounded(out.select("event_type", "seen", "mean"), "mean")


@query("stream_rows10", windows.ROWS10)
def _(spark, sf):
    hub = StreamHub(events(spark, sf), "ts", "event_id").attach("ten", lib.mean("value", exact=2), windows.TEN)
    return rounded(run_to_table(hub.results()[0]).select("event_id", "user_id", "in_window", "mean"), "mean")


@query("stream_span_1d", windows.SPAN1D)
def _(spark, sf):
    hub = StreamHub(events(spark, sf), "ts", "event_id").attach("day", lib.mean("value", exact=2), windows.DAY)
    return rounded(run_to_table(hub.results()[0]).select("event_id", "user_id", "in_window", "mean"), "mean")


@query("stream_shared", f"""SELECT query, count(*) AS answers, round(sum(mean), 3) AS checksum FROM (SELECT 'ten' AS query, mean FROM ({windows.ROWS10}) UNION ALL
    SELECT 'three', round({windows.SUMS}, 6) FROM events WHERE event_type = 'purchase' WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)) GROUP BY query""")
def _(spark, sf):
    three = WindowSpec(rows=3, partition_by=("user_id",), where="event_type='purchase'")
    hub = StreamHub(events(spark, sf), "ts", "event_id").attach("ten", lib.mean("value", exact=2), windows.TEN).attach("three", lib.mean("value", exact=2), three)
    shared, = hub.results()
    out = rounded(run_to_table(shared), "mean")
    return out.groupBy("query").agg(F.count(F.lit(1)).alias("answers"), F.round(F.sum("mean"), 3).alias("checksum"))


@query("stream_batch_processor", windows.ROWS10)
def _(spark, sf):
    """The same processor on a table instead of a stream."""
    e = table(spark, sf, "events").select("event_id", "ts", "user_id", "event_type", "value")
    hub = StreamHub(e, "ts", "event_id").attach("ten", lib.mean("value", exact=2), windows.TEN)
    before = spark.conf.get("spark.sql.streaming.stateStore.providerClass")
    from foldspan.streaming.source import ROCKS

    spark.conf.set("spark.sql.streaming.stateStore.providerClass", ROCKS)
    try:
        done = cut(hub.results()[0])  # runs here, under the provider this processor needs
    finally:
        spark.conf.set("spark.sql.streaming.stateStore.providerClass", before)
    return rounded(done.select("event_id", "user_id", "in_window", "mean"), "mean")


@query("stream_tumbling", ORACLE_SQL["win_tumbling"])
def _(spark, sf):
    """Closed windows leave on a watermark; a last far row closes them all."""
    e = table(spark, sf, "events").select("ts", "event_type", "value")
    far = e.limit(1).withColumns({"ts": F.lit("2100-01-01").cast("timestamp_ntz"), "event_type": F.lit("(end)")})
    s = replay(e.unionByName(far), "ts", 4).withWatermark("ts", "1 hour")
    g = s.groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("value").cast("decimal(18,2)")).alias("s"))
    out = run_to_table(g.select(F.col("w.start").alias("day"), "event_type", "n", F.col("s").cast("double").alias("total")))
    return out.where("event_type <> '(end)'").select(F.col("day").cast("timestamp_ntz").alias("day"), "event_type", "n", F.round("total", 2).alias("total"))


@query("stream_followup", continuous.FOLLOWUP)
def _(spark, sf):
    """A stream-stream join whose watermarks bound what each side keeps."""
    s = events(spark, sf)
    errors = s.where("event_type = 'error'").select(F.col("user_id").alias("u"), F.col("ts").alias("at"), F.col("event_id").alias("error_id")).withWatermark("at", "1 hour")
    bought = s.where("event_type = 'purchase'").select("user_id", "ts", F.col("event_id").alias("purchase_id")).withWatermark("ts", "1 hour")
    near = (F.col("u") == F.col("user_id")) & (F.col("ts") > F.col("at")) & (F.col("ts") <= F.col("at") + F.expr("interval 1 hour"))
    return run_to_table(errors.join(bought, near).select("error_id", "purchase_id"))


@query("stream_selection", continuous.SELECTION)
def _(spark, sf):
    s = replay(table(spark, sf, "lineitem").select("l_suppkey", "l_partkey", "l_extendedprice", "l_shipdate"), "l_shipdate", 3)
    return run_to_table(s.where("l_partkey % 100 = 7").select("l_suppkey", "l_partkey", F.col("l_extendedprice").alias("price")))


@query("stream_currency", ORACLE_SQL["cq_currency"])
def _(spark, sf):
    s = replay(table(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_shipdate"), "l_shipdate", 3)
    price = F.expr(f"cast(cast(l_extendedprice as decimal(18,2)) * cast({continuous.RATE} as decimal(4,3)) as double)")
    return run_to_table(s.select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", price.alias("price")))


@query("stream_local", ORACLE_SQL["cq_local"])
def _(spark, sf):
    """Bids as a stream, joined with stored auctions, sellers and items."""
    s = replay(table(spark, sf, "lineitem").select("l_orderkey", "l_partkey", "l_shipdate"), "l_shipdate", 3)
    nations = table(spark, sf, "nation").where("n_nationkey in (1, 2, 3)")
    sellers = table(spark, sf, "customer").join(F.broadcast(nations), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name")
    opened = table(spark, sf, "orders").join(sellers, F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "n_name")
    kind = table(spark, sf, "part").where("p_type = 'STANDARD'").select("p_partkey")
    joined = s.join(kind, F.col("l_partkey") == F.col("p_partkey")).join(opened, F.col("l_orderkey") == F.col("o_orderkey"))
    return run_to_table(joined.select("o_orderkey", "n_name", "l_partkey"))


@query("stream_avg_last10_seller", continuous.LAST10)
def _(spark, sf):
    s = replay(table(spark, sf, "orders").select("o_orderkey", "o_custkey", "o_orderdate", "o_totalprice"), "o_orderdate", 3, pieces=spark.sparkContext.defaultParallelism)
    ten = WindowSpec(rows=10, partition_by=("o_custkey",))
    return rounded(run_windowed(s, lib.mean("o_totalprice", exact=2), ten, "o_orderdate", "o_orderkey", ["o_orderkey", "o_custkey"]).drop("in_window"), "mean")


@query("stream_new_users", continuous.NEW_USERS)
def _(spark, sf):
    hub = StreamHub(events(spark, sf, 3), "ts", "event_id").attach("new", lib.count("recent"), WindowSpec(span="12 hours", where="event_type = 'signup'"))
    return run_to_table(hub.results()[0]).select("event_id", F.col("recent").cast("bigint").alias("recent"))


@query("stream_highest", continuous.HIGHEST)
def _(spark, sf):
    """Months close on a watermark; a last far row closes them all."""
    line = table(spark, sf, "lineitem").select("l_orderkey", "l_extendedprice", "l_shipdate")
    far = line.limit(1).withColumn("l_shipdate", F.lit("2100-01-01").cast("timestamp_ntz"))
    s = replay(line.unionByName(far), "l_shipdate", 3).withWatermark("l_shipdate", "1 day")
    best = F.max(F.struct(F.col("l_extendedprice").alias("price"), "l_orderkey")).alias("b")
    days = s.groupBy(F.window("l_shipdate", "1 day").alias("w")).agg(best)
    out = run_to_table(days.select(F.col("w.start").alias("day"), "b.price", "b.l_orderkey")).where("day < '2100-01-01'")
    month = out.groupBy(F.date_trunc("month", F.col("day").cast("timestamp_ntz")).cast("timestamp_ntz").alias("month")).agg(F.max(F.struct("price", "l_orderkey")).alias("b"))
    return month.select("month", "b.price", "b.l_orderkey")


# Rows that come in another order than their times: an event of every fifth id comes with the file after its own.
DISORDER = "SELECT *, CASE WHEN ts < TIMESTAMP '2024-01-11' THEN 0 WHEN ts < TIMESTAMP '2024-01-21' THEN 1 ELSE 2 END + CASE WHEN event_id % 5 = 0 THEN 1 ELSE 0 END AS file FROM events WHERE event_type = 'purchase'"
IN_TIME = f"SELECT * FROM (SELECT *, max(ts) OVER (PARTITION BY user_id ORDER BY file RANGE BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS taken FROM ({DISORDER})) WHERE taken IS NULL OR ts >= taken"


@query("stream_late_rows", f"""SELECT event_id, user_id, count(*) OVER w AS in_window, round({windows.SUMS}, 6) AS mean FROM ({IN_TIME}) WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 9 PRECEDING AND CURRENT ROW)""")
def _(spark, sf):
    """Late rows enter no window."""
    e = table(spark, sf, "events").select("event_id", "ts", "user_id", "event_type", "value")
    early = F.when(F.col("ts") < F.lit("2024-01-11").cast("timestamp_ntz"), 0).when(F.col("ts") < F.lit("2024-01-21").cast("timestamp_ntz"), 1).otherwise(2)
    arrives = F.timestamp_seconds(early + F.when(F.col("event_id") % 5 == 0, 1).otherwise(0))
    epoch = dt.datetime(1970, 1, 1, tzinfo=dt.timezone.utc)
    cuts = [int((epoch + dt.timedelta(seconds=k)).timestamp() * 1e6) for k in (0, 1, 2)]
    s = replay(e.withColumns({"at": F.col("ts").cast("timestamp"), "arrives": arrives}), "arrives", cuts=cuts).drop("arrives")
    hub = StreamHub(s.drop("ts").withColumnRenamed("at", "ts"), "ts", "event_id").attach("ten", lib.mean("value", exact=2), windows.TEN)
    return rounded(run_to_table(hub.result()).select("event_id", "user_id", "in_window", "mean"), "mean")


@query("stream_two_groups", f"""SELECT 'ten' AS query, event_id, user_id, in_window, mean FROM ({windows.ROWS10}) UNION ALL SELECT 'day', event_id, user_id, in_window, mean FROM ({windows.SPAN1D})""")
def _(spark, sf):
    """Two filters, one reader and one stateful operator."""
    hub = StreamHub(events(spark, sf), "ts", "event_id").attach("ten", lib.mean("value", exact=2), windows.TEN).attach("day", lib.mean("value", exact=2), windows.DAY)
    return rounded(run_to_table(hub.result()).select("query", "event_id", "user_id", "in_window", "mean"), "mean")


@query("stream_heavy_flows", continuous.HEAVY)
def _(spark, sf):
    hub = StreamHub(events(spark, sf), "ts", "event_id").attach("flow", continuous.flow(), WindowSpec(span="1 day", partition_by=("event_type",)))
    return run_to_table(hub.result()).where("latest > middle + 2 * sqrt(greatest(variance, 0))").select("event_id")


def kept_up(stream, merge):
    """Run a stream to its end; ``merge(table so far or None, batch)`` gives the table after each batch, cut from its lineage."""
    held = []

    def take(batch, number):
        held[:] = [cut(merge(held[0] if held else None, batch))]

    run_batches(stream, take)
    return held[0]


def most_so_far(keys, best):
    """A merge that keeps the greatest ``best`` of each key."""

    def merge(now, batch):
        new = batch.select(*keys, best.alias("best"))
        return (new if now is None else now.unionByName(new)).groupBy(*keys).agg(F.max("best").alias("best"))

    return merge


def bids(spark, sf):
    return replay(table(spark, sf, "lineitem").select("l_orderkey", "l_partkey", "l_extendedprice", "l_shipdate"), "l_shipdate", 3)


@query("stream_short", continuous.SHORT.format(days=30))
def _(spark, sf):
    """The last bid of each auction is kept up while bids come in."""
    last = kept_up(bids(spark, sf), most_so_far(["l_orderkey"], F.col("l_shipdate").cast("timestamp_ntz")))
    both = table(spark, sf, "orders").join(last, F.col("o_orderkey") == F.col("l_orderkey")).withColumnRenamed("best", "closed")
    return both.where("closed >= o_orderdate and closed <= o_orderdate + interval 30 days").select("o_orderkey", F.col("o_orderdate").alias("opened"), "closed")


@query("stream_avg_close_category", continuous.CLOSE)
def _(spark, sf):
    won = kept_up(bids(spark, sf), most_so_far(["l_orderkey"], F.struct(F.col("l_extendedprice").alias("price"), F.col("l_partkey").alias("item"))))
    closed = won.select("best.*").join(table(spark, sf, "part").select("p_partkey", "p_type"), F.col("item") == F.col("p_partkey"))
    return rounded(apply_uda(closed, lib.mean("price", "mean_close", exact=2), ["p_type"]), "mean_close")


@query("stream_hot_item", continuous.HOT)
def _(spark, sf):
    """Counts of days are kept up; the trailing windows are read off them."""

    def merge(now, batch):
        new = batch.groupBy(F.date_trunc("day", "l_shipdate").cast("timestamp_ntz").alias("day"), "l_partkey").agg(F.count(F.lit(1)).alias("n"))
        return new if now is None else now.unionByName(new).groupBy("day", "l_partkey").agg(F.sum("n").alias("n"))

    counts = kept_up(bids(spark, sf), merge)
    sums = continuous.trailing(counts, "n").groupBy("day", "l_partkey").agg(F.sum("n").alias("bids"))
    return aggregates.top_k(sums, ["day"], [F.desc("bids"), F.asc("l_partkey")], 1)
