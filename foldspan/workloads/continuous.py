"""Continuous queries on auctions and network traffic, each by windows or relational operators and some also by nothing but
aggregates with a state of their own.

An order is an auction of its customer, open from its date to its last bid; a line is a bid.  Events are packets.
"""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql import Window as W

from foldspan.operators import library as lib
from foldspan.operators.spec import AggregateSpec, WindowSpec
from foldspan.plans.lower import apply_uda, windowed
from foldspan.sources.tables import table
from foldspan.workloads.aggregates import TIME, VALUE, rounded, top_k
from foldspan.workloads.registry import query

MONEY = "CAST({} AS DECIMAL(18,2))"
BID = MONEY.format("l_extendedprice")
RATE = "0.908"


CURRENCY = f"SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, CAST({BID} * CAST({RATE} AS DECIMAL(4,3)) AS DOUBLE) AS price FROM lineitem"


@query("cq_currency", CURRENCY)
def _(spark, sf):
    price = F.expr(f"cast(cast(l_extendedprice as decimal(18,2)) * cast({RATE} as decimal(4,3)) as double)")
    return table(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", price.alias("price"))


@query("cq_currency_uda", CURRENCY)
def _(spark, sf):
    """A state of one row, returned as it comes."""
    row = {"o": "l_orderkey", "n": "l_linenumber", "p": "l_partkey", "euro": f"cast(cast(l_extendedprice as decimal(18,2)) * cast({RATE} as decimal(4,3)) as double)"}
    spec = AggregateSpec(
        "converted", "l_orderkey bigint, l_linenumber int, l_partkey bigint, l_extendedprice double", "o bigint, n int, p bigint, euro double", row, row,
        emit=("true", {"l_orderkey": "o", "l_linenumber": "n", "l_partkey": "p", "price": "euro"}), emit_on_init=True,
    )
    lines = table(spark, sf, "lineitem").select("l_suppkey", "l_orderkey", "l_linenumber", "l_partkey", "l_extendedprice", "l_shipdate")
    return apply_uda(lines, spec, ["l_suppkey"], ["l_shipdate", "l_orderkey"], "fold")


SELECTION = "SELECT l_suppkey, l_partkey, l_extendedprice AS price FROM lineitem WHERE l_partkey % 100 = 7"


@query("cq_selection", SELECTION)
def _(spark, sf):
    return table(spark, sf, "lineitem").where("l_partkey % 100 = 7").select("l_suppkey", "l_partkey", F.col("l_extendedprice").alias("price"))


@query("cq_selection_uda", SELECTION)
def _(spark, sf):
    row = {"item": "l_partkey", "price": "l_extendedprice"}
    spec = AggregateSpec("chosen", "l_partkey bigint, l_extendedprice double", "item bigint, price double", row, row, emit=("item % 100 = 7", {"l_partkey": "item", "price": "price"}), emit_on_init=True)
    lines = table(spark, sf, "lineitem").select("l_suppkey", "l_partkey", "l_extendedprice", "l_shipdate", "l_orderkey")
    return apply_uda(lines, spec, ["l_suppkey"], ["l_shipdate", "l_orderkey"], "fold")


LOCAL = """SELECT o_orderkey, n_name, l_partkey FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey
    WHERE p_type = 'STANDARD' AND n_nationkey IN (1, 2, 3)"""


def local_sellers(spark, sf):
    """o_orderkey, n_name: auctions of sellers in some nations."""
    nations = table(spark, sf, "nation").where("n_nationkey in (1, 2, 3)")  # 25 rows at any size
    sellers = table(spark, sf, "customer").join(F.broadcast(nations), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name")
    return table(spark, sf, "orders").join(sellers, F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "n_name")


@query("cq_local", LOCAL)
def _(spark, sf):
    kind = table(spark, sf, "part").where("p_type = 'STANDARD'").select("p_partkey")
    bids = table(spark, sf, "lineitem").select("l_orderkey", "l_partkey").join(kind, F.col("l_partkey") == F.col("p_partkey"))
    return bids.join(local_sellers(spark, sf), F.col("l_orderkey") == F.col("o_orderkey")).select("o_orderkey", "n_name", "l_partkey")


@query("cq_local_uda", LOCAL)
def _(spark, sf):
    """Joins as states: what is stored comes first and stays in the state, bids that meet it are returned."""

    def meeting(stored, bids, key, held, carried):
        rows = stored.select(F.col(key[0]).alias("k"), F.col(held).cast("string").alias("side"), F.lit(None).cast("bigint").alias("bid"), F.lit(0).alias("later"))
        rows = rows.unionByName(bids.select(F.col(key[1]).alias("k"), F.lit(None).cast("string").alias("side"), F.col(carried).alias("bid"), F.lit(1).alias("later")))
        spec = AggregateSpec(
            "meeting", "side string, bid bigint, later int", "known string, this bigint, one boolean",
            init={"known": "side", "this": "bid", "one": "later = 1"}, step={"known": "coalesce(known, side)", "this": "bid", "one": "later = 1"}, emit=("one and known is not null", {"side_": "known", "bid_": "this"}),
        )
        return apply_uda(rows, spec, ["k"], ["later", "bid"], "fold")

    kind = table(spark, sf, "part").where("p_type = 'STANDARD'")
    items = meeting(kind, table(spark, sf, "lineitem"), ("p_partkey", "l_partkey"), "p_type", "l_orderkey").select(F.col("k").alias("l_partkey"), F.col("bid_").alias("l_orderkey"))
    return meeting(local_sellers(spark, sf), items, ("o_orderkey", "l_orderkey"), "n_name", "l_partkey").select(F.col("k").alias("o_orderkey"), F.col("side_").alias("n_name"), F.col("bid_").alias("l_partkey"))


SHORT = """SELECT o_orderkey, o_orderdate AS opened, max(l_shipdate) AS closed FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderkey, o_orderdate
    HAVING max(l_shipdate) >= o_orderdate AND max(l_shipdate) <= o_orderdate + INTERVAL {days} DAY"""


def short_auctions(spark, sf, days):
    last = table(spark, sf, "lineitem").groupBy("l_orderkey").agg(F.max("l_shipdate").alias("closed"))
    both = table(spark, sf, "orders").join(last, F.col("o_orderkey") == F.col("l_orderkey"))
    return both.where(f"closed >= o_orderdate and closed <= o_orderdate + interval {days} days").select("o_orderkey", F.col("o_orderdate").alias("opened"), "closed")


@query("cq_short", SHORT.format(days=30))
def _(spark, sf):
    return short_auctions(spark, sf, 30)


@query("cq_short_90", SHORT.format(days=90))
def _(spark, sf):
    return short_auctions(spark, sf, 90)


@query("cq_short_365", SHORT.format(days=365))
def _(spark, sf):
    return short_auctions(spark, sf, 365)


@query("cq_short_uda", SHORT.format(days=30))
def _(spark, sf):
    """Openings and bids in one stream of rows; both times merge, so this runs as partial aggregates."""
    opened = table(spark, sf, "orders").select("o_orderkey", F.col("o_orderdate").alias("opening"), F.lit(None).cast("timestamp_ntz").alias("bid"))
    bids = table(spark, sf, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"), F.lit(None).cast("timestamp_ntz").alias("opening"), F.col("l_shipdate").alias("bid"))
    spec = AggregateSpec(
        "auction", "opening timestamp_ntz, bid timestamp_ntz", "o timestamp_ntz, c timestamp_ntz",
        {"o": "opening", "c": "bid"}, {"o": "least(o, opening)", "c": "greatest(c, bid)"}, finish={"opened": "o", "closed": "c"},
    )
    return apply_uda(opened.unionByName(bids), spec, ["o_orderkey"]).where("closed >= opened and closed <= opened + interval 30 days")


CLOSE = f"""SELECT p_type, round(CAST(sum({MONEY.format('price')}) AS DOUBLE) / count(*), 6) AS mean_close FROM
    (SELECT l_orderkey, max(l_extendedprice) AS price, arg_max(l_partkey, (l_extendedprice, l_partkey)) AS item FROM lineitem GROUP BY l_orderkey) JOIN part ON item = p_partkey GROUP BY p_type"""


def _closed(spark, sf):
    won = table(spark, sf, "lineitem").groupBy("l_orderkey").agg(F.max(F.struct(F.col("l_extendedprice").alias("price"), F.col("l_partkey").alias("item"))).alias("won"))
    return won.select("won.*").join(table(spark, sf, "part").select("p_partkey", "p_type"), F.col("item") == F.col("p_partkey"))


@query("cq_avg_close_category", CLOSE)
def _(spark, sf):
    g = _closed(spark, sf).groupBy("p_type").agg(F.sum(F.col("price").cast("decimal(18,2)")).alias("s"), F.count(F.lit(1)).alias("n"))
    return g.select("p_type", F.round(F.col("s").cast("double") / F.col("n"), 6).alias("mean_close"))


@query("cq_avg_close_category_uda", CLOSE)
def _(spark, sf):
    return rounded(apply_uda(_closed(spark, sf), lib.mean("price", "mean_close", exact=2), ["p_type"]), "mean_close")


LAST10 = """SELECT o_orderkey, o_custkey, round(CAST(sum(CAST(o_totalprice AS DECIMAL(18,2))) OVER w AS DOUBLE) / count(*) OVER w, 6) AS mean FROM orders
    WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 9 PRECEDING AND CURRENT ROW)"""


@query("cq_avg_last10_seller", LAST10)
def _(spark, sf):
    o = table(spark, sf, "orders")
    return rounded(windowed(o, lib.mean("o_totalprice", exact=2), WindowSpec(rows=10, partition_by=("o_custkey",)), ["o_orderdate", "o_orderkey"], keep=["o_orderkey", "o_custkey"]).drop("in_window"), "mean")


@query("cq_avg_last10_seller_uda", LAST10)
def _(spark, sf):
    price = "cast(o_totalprice as decimal(18,2))"
    spec = AggregateSpec(
        "last_ten", "o_orderkey bigint, o_totalprice double", "recent array<decimal(18,2)>, this bigint",
        init={"recent": f"array({price})", "this": "o_orderkey"},
        step={"recent": f"slice(concat(array({price}), recent), 1, 10)", "this": "o_orderkey"},
        emit=("true", {"o_orderkey": "this", "mean": "cast(aggregate(recent, cast(0 as decimal(38,2)), (t, v) -> cast(t + v as decimal(38,2))) as double) / size(recent)"}),
        emit_on_init=True,
    )
    return rounded(apply_uda(table(spark, sf, "orders"), spec, ["o_custkey"], ["o_orderdate", "o_orderkey"], "fold"), "mean")


HOT_DAYS = 7
HOT = f"""WITH c AS (SELECT date_trunc('day', l_shipdate) AS day, l_partkey, count(*) AS n FROM lineitem GROUP BY 1, 2),
    t AS (SELECT d.day, l_partkey, CAST(sum(n) AS BIGINT) AS bids FROM (SELECT DISTINCT day FROM c) d JOIN c ON c.day <= d.day AND c.day > d.day - INTERVAL {HOT_DAYS} DAY GROUP BY 1, 2)
    SELECT CAST(day AS TIMESTAMP) AS day, l_partkey, bids FROM (SELECT *, row_number() OVER (PARTITION BY day ORDER BY bids DESC, l_partkey) AS r FROM t) WHERE r = 1"""


def trailing(counts, column):
    """Counts (day, l_partkey, column) -> one row for each day of the trailing windows they count in, of days that have bids."""
    ahead = F.explode(F.sequence(F.lit(0), F.lit(HOT_DAYS - 1))).alias("ahead")
    spread = counts.select("day", "l_partkey", column, ahead).withColumn("day", F.col("day") + F.make_dt_interval(F.col("ahead"))).drop("ahead")
    return spread.join(counts.select("day").distinct(), "day", "left_semi")


def shipped(spark, sf):
    return table(spark, sf, "lineitem").select(F.date_trunc("day", "l_shipdate").cast("timestamp_ntz").alias("day"), "l_partkey")


@query("cq_hot_item", HOT)
def _(spark, sf):
    """The item with most bids in the HOT_DAYS days up to each day."""
    counts = shipped(spark, sf).groupBy("day", "l_partkey").agg(F.count(F.lit(1)).alias("n"))
    return top_k(trailing(counts, "n").groupBy("day", "l_partkey").agg(F.sum("n").alias("bids")), ["day"], [F.desc("bids"), F.asc("l_partkey")], 1)


@query("cq_hot_item_uda", HOT)
def _(spark, sf):
    daily = apply_uda(shipped(spark, sf), lib.count("n"), ["day", "l_partkey"])
    bids = apply_uda(trailing(daily, "n"), lib.total("n", "bids", "bigint"), ["day", "l_partkey"]).withColumn("bids", F.col("bids").cast("bigint"))
    pair = "named_struct('n', bids, 'k', -l_partkey)"
    hot = AggregateSpec("hottest", "bids bigint, l_partkey bigint", "best struct<n:bigint,k:bigint>", {"best": pair}, {"best": f"greatest(best, {pair})"}, finish={"bids": "best.n", "l_partkey": "-best.k"})
    return apply_uda(bids, hot, ["day"])


HIGHEST = "SELECT date_trunc('month', l_shipdate) AS month, max(l_extendedprice) AS price, arg_max(l_orderkey, (l_extendedprice, l_orderkey)) AS l_orderkey FROM lineitem GROUP BY 1"


@query("cq_highest", HIGHEST)
def _(spark, sf):
    best = F.max(F.struct(F.col("l_extendedprice").alias("price"), "l_orderkey")).alias("b")
    return table(spark, sf, "lineitem").groupBy(F.date_trunc("month", "l_shipdate").cast("timestamp_ntz").alias("month")).agg(best).select("month", "b.price", "b.l_orderkey")


@query("cq_highest_uda", HIGHEST)
def _(spark, sf):
    pair = "named_struct('price', l_extendedprice, 'k', l_orderkey)"
    spec = AggregateSpec("highest", "l_extendedprice double, l_orderkey bigint", "best struct<price:double,k:bigint>", {"best": pair}, {"best": f"greatest(best, {pair})"}, finish={"price": "best.price", "l_orderkey": "best.k"})
    return apply_uda(table(spark, sf, "lineitem").withColumn("month", F.date_trunc("month", "l_shipdate").cast("timestamp_ntz")), spec, ["month"])


def spans(df, at_once, span, keys=()):
    """keys.., ts and the fields of ``at_once`` over the trailing ``span`` of each time: what rows of one time finish with as
    d<field> comes at that time and is taken out behind the span, both ends and all rows of equal time included.  The state is a
    row of sums whatever the span holds, and runs in blocks of an hour."""
    keys, fields = list(keys), at_once.fields
    come = apply_uda(df, at_once, [*keys, "ts"]).withColumn("gone", F.lit(0))
    leave = come.withColumns({f"d{f}": -F.col(f"d{f}") for f in fields} | {"ts": F.col("ts") + F.expr(f"interval {span}"), "gone": F.lit(1)})
    held = AggregateSpec(
        "held", ", ".join(f"d{f} {kind}" for f, kind in fields.items()), ", ".join(f"{f} {kind}" for f, kind in fields.items()),
        init={f: f"d{f}" for f in fields}, step={f: f"{f} + d{f}" for f in fields}, emit=("gone = 0", {f: f for f in fields}), emit_on_init=True,
    )
    return apply_uda(come.unionByName(leave), held, keys, ["ts", "gone"], block=F.date_trunc("hour", "ts"), also=["ts"])


NEW_USERS = "SELECT event_id, count(*) OVER (ORDER BY ts RANGE BETWEEN INTERVAL 12 HOUR PRECEDING AND CURRENT ROW) AS recent FROM events WHERE event_type = 'signup'"


@query("cq_new_users", NEW_USERS)
def _(spark, sf):
    w = WindowSpec(span="12 hours", where="event_type = 'signup'")
    return windowed(table(spark, sf, "events"), lib.count("recent"), w, TIME, block="day", keep=["event_id"]).drop("in_window")


@query("cq_new_users_uda", NEW_USERS)
def _(spark, sf):
    """Sign-ups of each time, which come and leave 12 hours later, in a state of one count."""
    signups = table(spark, sf, "events").where("event_type = 'signup'").select("event_id", "ts")
    held = spans(signups, AggregateSpec("signups", "", "recent bigint", {"recent": "1L"}, {"recent": "recent + 1L"}, finish={"drecent": "recent"}), "12 hours")
    return signups.alias("e").join(held.alias("h"), F.col("e.ts").eqNullSafe(F.col("h.ts"))).select("event_id", "recent")


TRAFFIC = f"""SELECT day, event_type, round(CAST(s AS DOUBLE), 2) AS bytes, round(CAST(s AS DOUBLE) / CAST(sum(s) OVER (PARTITION BY day) AS DOUBLE), 6) AS share FROM (SELECT date_trunc('day', ts) AS day, event_type, sum({VALUE}) AS s FROM events GROUP BY 1, 2)"""


@query("cq_traffic", TRAFFIC)
def _(spark, sf):
    g = table(spark, sf, "events").groupBy(F.date_trunc("day", "ts").cast("timestamp_ntz").alias("day"), "event_type").agg(F.sum(F.col("value").cast("decimal(18,2)")).alias("s"))
    whole = F.sum("s").over(W.partitionBy("day"))
    return g.select("day", "event_type", F.round(F.col("s").cast("double"), 2).alias("bytes"), F.round(F.col("s").cast("double") / whole.cast("double"), 6).alias("share"))


@query("cq_traffic_uda", TRAFFIC)
def _(spark, sf):
    """Bytes of each kind, then a state that holds the kinds of a day and returns them with their shares."""
    daily = table(spark, sf, "events").withColumn("day", F.date_trunc("day", "ts").cast("timestamp_ntz"))
    kinds = apply_uda(daily, lib.total("value", "bytes", exact=2), ["day", "event_type"])
    one, held = "array(named_struct('k', event_type, 'b', bytes))", "array<struct<k:string,b:double>>"
    whole = "cast(aggregate(kinds, cast(0 as decimal(38,2)), (t, r) -> cast(t + cast(r.b as decimal(38,2)) as decimal(38,2))) as double)"
    spec = AggregateSpec(
        "shares", "event_type string, bytes double", f"kinds {held}", {"kinds": f"cast({one} as {held})"}, {"kinds": f"concat(kinds, cast({one} as {held}))"},
        finish={"*": f"transform(kinds, r -> named_struct('event_type', r.k, 'bytes', round(r.b, 2), 'share', round(r.b / {whole}, 6)))"},
    )
    return apply_uda(kinds, spec, ["day"], ["event_type"], "fold")


HEAVY = f"""SELECT event_id FROM (SELECT event_id, value, CAST(s AS DOUBLE) / n AS m, (CAST(q AS DOUBLE) - CAST(s AS DOUBLE) * CAST(s AS DOUBLE) / n) / n AS v FROM (SELECT event_id, value, sum({VALUE} * {VALUE}) OVER w AS q, sum({VALUE}) OVER w AS s, count(*) OVER w AS n FROM events
    WINDOW w AS (PARTITION BY event_type ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW))) WHERE value > m + 2 * sqrt(greatest(v, 0))"""


def flow():
    """Mean, variance and the value that came last."""
    v = lib.variance("value", exact=2)
    return AggregateSpec("flow", v.inputs, v.state + ", this double", v.init | {"this": "value"}, v.step | {"this": "value"}, revise=v.revise | {"this": "value"}, finish=v.finish | {"middle": "cast(tsum as double) / cnt", "latest": "this"})


@query("cq_heavy_flows", HEAVY)
def _(spark, sf):
    v = lib.variance("value", exact=2)
    spec = AggregateSpec("spread", v.inputs, v.state, v.init, v.step, revise=v.revise, finish=v.finish | {"middle": "cast(tsum as double) / cnt"})
    w = windowed(table(spark, sf, "events"), spec, WindowSpec(span="1 day", partition_by=("event_type",)), TIME, keep=["event_id", "value"])
    return w.where("value > middle + 2 * sqrt(greatest(variance, 0))").select("event_id")


@query("cq_heavy_flows_uda", HEAVY)
def _(spark, sf):
    """Sums of each time, which come and leave a day later, in a state of three sums."""
    v = "coalesce(cast(value as decimal(18,2)), cast(0 as decimal(18,2)))"
    one = {"s": v, "q": f"{v} * {v}", "n": "1L"}
    moments = AggregateSpec("moments", "value double", "s decimal(38,2), q decimal(38,4), n bigint", one, {f: f"{f} + {x}" for f, x in one.items()}, finish={"ds": "s", "dq": "q", "dn": "n"})
    e = table(spark, sf, "events").select("event_id", "event_type", "ts", "value")
    held = spans(e, moments, "1 day", ["event_type"])
    flows = e.alias("e").join(held.alias("h"), F.col("e.event_type").eqNullSafe(F.col("h.event_type")) & F.col("e.ts").eqNullSafe(F.col("h.ts")))
    m, square = "cast(s as double) / n", "(cast(q as double) - cast(s as double) * cast(s as double) / n) / n"
    return flows.where(f"value > {m} + 2 * sqrt(greatest({square}, 0))").select("event_id")


FOLLOWUP = """SELECT e.event_id AS error_id, p.event_id AS purchase_id FROM events e JOIN events p ON e.user_id = p.user_id AND p.ts > e.ts AND p.ts <= e.ts + INTERVAL 1 HOUR WHERE e.event_type = 'error' AND p.event_type = 'purchase'"""


@query("cq_followup", FOLLOWUP)
def _(spark, sf):
    e = table(spark, sf, "events")
    errors = e.where("event_type = 'error'").select(F.col("user_id").alias("u"), F.col("ts").alias("at"), F.col("event_id").alias("error_id"))
    bought = e.where("event_type = 'purchase'").select("user_id", "ts", F.col("event_id").alias("purchase_id"))
    near = (F.col("u") == F.col("user_id")) & (F.col("ts") > F.col("at")) & (F.col("ts") <= F.col("at") + F.expr("interval 1 hour"))
    return errors.join(bought, near).select("error_id", "purchase_id")


@query("cq_followup_uda", FOLLOWUP)
def _(spark, sf):
    hold = "if(event_type = 'error', array(named_struct('at', ts, 'k', event_id)), array())"
    kind = "array<struct<at:timestamp_ntz,k:bigint>>"
    recent = "filter(errors, e -> e.at >= ts - interval 1 hour)"
    spec = AggregateSpec(
        "followup", "event_id bigint, ts timestamp_ntz, event_type string", f"errors {kind}, hits {kind}, this bigint",
        init={"errors": f"cast({hold} as {kind})", "hits": f"cast(array() as {kind})", "this": "event_id"},
        step={"errors": f"concat({recent}, cast({hold} as {kind}))", "hits": f"if(event_type = 'purchase', filter({recent}, e -> e.at < ts), cast(array() as {kind}))", "this": "event_id"},
        emit=("size(hits) > 0", {"*": "transform(hits, h -> named_struct('error_id', h.k, 'purchase_id', this))"}),
    )
    return apply_uda(table(spark, sf, "events"), spec, ["user_id"], TIME, "fold").select("error_id", "purchase_id")
