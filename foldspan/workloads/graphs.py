"""Closure, shortest paths, spanning forests, coalescing and other temporal operators."""

from __future__ import annotations

from pyspark.sql import functions as F

from foldspan.functions.selfcall import load_selfcalling, run_selfcalling
from foldspan.operators import graph, temporal
from foldspan.plans import prefix
from foldspan.plans.lower import apply_uda
from foldspan.sources.tables import table
from foldspan.workloads.aggregates import by_day, top_k
from foldspan.workloads.registry import query

TRADE = """trade AS (SELECT src, dst, weight FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY weight DESC, dst) AS r FROM
    (SELECT s_nationkey AS src, c_nationkey AS dst, sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS weight FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey
    WHERE s_nationkey <> c_nationkey GROUP BY 1, 2)) WHERE r <= 2)"""
HANDOFF = """handoff AS (SELECT DISTINCT a AS src, user_id AS dst FROM (SELECT user_id, lag(user_id) OVER w AS a, ts, lag(ts) OVER w AS t FROM events WINDOW w AS (ORDER BY ts, event_id)) WHERE a <> user_id AND ts - t <= INTERVAL 5 SECOND)"""
CLOSURE = "WITH RECURSIVE {edges}, walk AS (SELECT src, dst FROM {name} UNION SELECT w.src, e.dst FROM walk w JOIN {name} e ON w.dst = e.src) SELECT src, dst FROM walk"


def trade(spark, sf):
    lines = table(spark, sf, "lineitem").select("l_orderkey", "l_suppkey", "l_extendedprice")
    joined = lines.join(table(spark, sf, "supplier").select("s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey"))
    sold = table(spark, sf, "orders").select("o_orderkey", "o_custkey").join(table(spark, sf, "customer").select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
    flows = joined.join(sold, F.col("l_orderkey") == F.col("o_orderkey")).where("s_nationkey <> c_nationkey")
    sums = flows.groupBy(F.col("s_nationkey").alias("src"), F.col("c_nationkey").alias("dst")).agg(F.sum(F.col("l_extendedprice").cast("decimal(18,2)")).alias("weight"))
    return top_k(sums, ["src"], [F.desc("weight"), F.asc("dst")], 2)


def handoff(spark, sf):
    e = table(spark, sf, "events").select("event_id", "ts", "user_id")
    numbered = prefix.running(e, ["ts", "event_id"], by_day(), {"n": F.lit(1).cast("long")})
    both = prefix.last_before(numbered, "n", ["user_id", "ts"], 1)
    near = both.where("user_id_back <> user_id and ts - ts_back <= interval 5 seconds")
    return near.select(F.col("user_id_back").alias("src"), F.col("user_id").alias("dst")).distinct()


NATION_CLOSURE = CLOSURE.format(edges=TRADE, name="trade")


@query("graph_closure", NATION_CLOSURE)
def _(spark, sf):
    return graph.closure(trade(spark, sf))[0]


@query("graph_closure_doubling", NATION_CLOSURE)
def _(spark, sf):
    return graph.closure(trade(spark, sf), "doubling")[0]


@query("graph_closure_dfs", NATION_CLOSURE)
def _(spark, sf):
    return graph.closure(trade(spark, sf), "dfs")[0]


REACH = """
aggregate reach(src bigint, dst bigint) {
  keep here;
  return select src, dst from here;
  call once (src, dst) select here.src as src, edges.dst as dst from here join edges on here.dst = edges.src;
}"""


@query("graph_closure_selfcall", NATION_CLOSURE)
def _(spark, sf):
    """An aggregate that calls itself with the neighbours of what it was given."""
    edges = trade(spark, sf).select("src", "dst")
    return run_selfcalling(load_selfcalling(REACH), edges, {"edges": edges}).select("src", "dst")


@query("graph_closure_users", CLOSURE.format(edges=HANDOFF, name="handoff"))
def _(spark, sf):
    return graph.closure(handoff(spark, sf), "condensed")[0]


@query("graph_closure_cte", "WITH RECURSIVE up AS (SELECT DISTINCT src, dst FROM (SELECT least(src, dst) AS src, greatest(src, dst) AS dst FROM (WITH {t} SELECT * FROM trade))), walk AS (SELECT src, dst FROM up UNION SELECT w.src, e.dst FROM walk w JOIN up e ON w.dst = e.src) SELECT src, dst FROM walk".format(t=TRADE))
def _(spark, sf):
    up = trade(spark, sf).select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"))
    return graph.closure(up, "cte", max_rounds=25)[0]


SSSP = f"""WITH RECURSIVE {TRADE}, sp(node, dist) USING KEY (node) AS (SELECT (SELECT min(src) FROM trade) AS node, CAST(0 AS DECIMAL(38,2)) AS dist UNION
    (SELECT e.dst, min(CAST(sp.dist + e.weight AS DECIMAL(38,2))) FROM sp JOIN trade e ON e.src = sp.node LEFT JOIN recurring.sp AS r ON r.node = e.dst WHERE r.dist IS NULL OR sp.dist + e.weight < r.dist GROUP BY e.dst))
    SELECT node, CAST(dist AS DOUBLE) AS dist FROM sp"""


def _sssp(spark, sf, strategy):
    edges = trade(spark, sf)
    source = edges.agg(F.min("src")).first()[0]
    return graph.shortest_paths(edges, source, strategy)[0].select("node", F.col("dist").cast("double").alias("dist"))


@query("graph_sssp", SSSP)
def _(spark, sf):
    return _sssp(spark, sf, "relax")


@query("graph_sssp_greedy", SSSP)
def _(spark, sf):
    return _sssp(spark, sf, "greedy")


@query("graph_components", f"""WITH RECURSIVE {HANDOFF}, b AS (SELECT src, dst FROM handoff UNION SELECT dst, src FROM handoff), r AS (SELECT src AS node, src AS seen FROM b UNION SELECT r.node, b.dst FROM r JOIN b ON r.seen = b.src) SELECT node, min(seen) AS component FROM r GROUP BY node""")
def _(spark, sf):
    return graph.components(handoff(spark, sf))


FOREST = f"""WITH RECURSIVE {TRADE}, e AS (SELECT src, dst, min(weight) AS weight FROM (SELECT least(src, dst) AS src, greatest(src, dst) AS dst, weight FROM trade) GROUP BY 1, 2),
    n AS (SELECT *, row_number() OVER (ORDER BY weight, src, dst) AS id FROM e),
    walk AS (SELECT id, src AS node FROM n UNION SELECT w.id, CASE WHEN f.src = w.node THEN f.dst ELSE f.src END FROM walk w JOIN n f ON f.id < w.id AND (f.src = w.node OR f.dst = w.node))
    SELECT src, dst, CAST(weight AS DOUBLE) AS weight FROM n WHERE NOT EXISTS (SELECT 1 FROM walk w WHERE w.id = n.id AND w.node = n.dst)"""


@query("graph_forest", FOREST)
def _(spark, sf):
    return graph.spanning_forest(trade(spark, sf)).select("src", "dst", F.col("weight").cast("double").alias("weight"))


ISLANDS = """SELECT {k}, min(b) AS "start", max(e) AS "end" FROM (SELECT *, sum(o) OVER (PARTITION BY {k} ORDER BY b, e ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS g FROM (SELECT *, CASE WHEN b <= max(e) OVER (PARTITION BY {k} ORDER BY b, e ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) THEN 0 ELSE 1 END AS o FROM ({rows}))) GROUP BY {k}, g"""
VALID = "SELECT user_id, ts AS b, ts + INTERVAL 6 HOUR AS e FROM events"
OPEN = "SELECT o_custkey, o_orderdate AS b, l_shipdate AS e FROM orders JOIN lineitem ON o_orderkey = l_orderkey WHERE l_shipdate > o_orderdate"


def valid(spark, sf):
    return table(spark, sf, "events").select("user_id", "event_type", F.col("ts").alias("start"), (F.col("ts") + F.expr("interval 6 hours")).alias("end"))


def open_periods(spark, sf):
    o, line = table(spark, sf, "orders").select("o_orderkey", "o_custkey", "o_orderdate"), table(spark, sf, "lineitem").select("l_orderkey", "l_shipdate")
    return o.join(line, F.col("o_orderkey") == F.col("l_orderkey")).where("l_shipdate > o_orderdate").select("o_custkey", F.col("o_orderdate").alias("start"), F.col("l_shipdate").alias("end"))


@query("temporal_coalesce", ISLANDS.format(k="user_id", rows=VALID))
def _(spark, sf):
    return temporal.coalesce_intervals(valid(spark, sf), ["user_id"])


@query("temporal_coalesce_uda", ISLANDS.format(k="user_id", rows=VALID))
def _(spark, sf):
    rows = valid(spark, sf).select("user_id", F.col("start").alias("b"), F.col("end").alias("e"))
    return apply_uda(rows, temporal.coalesce_spec(), ["user_id"], ["b", "e"], "fold").withColumnsRenamed({"period_start": "start", "period_end": "end"})


@query("temporal_coalesce_orders", ISLANDS.format(k="o_custkey", rows=OPEN))
def _(spark, sf):
    return temporal.coalesce_intervals(open_periods(spark, sf), ["o_custkey"])


@query("temporal_count", f"""SELECT o_custkey, t AS from_ts, CAST(sum(d) OVER (PARTITION BY o_custkey ORDER BY t) AS BIGINT) AS n FROM (SELECT o_custkey, t, sum(d) AS d FROM (SELECT o_custkey, b AS t, 1 AS d FROM ({OPEN}) UNION ALL SELECT o_custkey, e, -1 FROM ({OPEN})) GROUP BY o_custkey, t)""")
def _(spark, sf):
    return temporal.temporal_count(open_periods(spark, sf), "start", "end", ["o_custkey"])


@query("temporal_join", """SELECT e.user_id, greatest(e.ts, p.ts) AS "start", least(e.ts, p.ts) + INTERVAL 6 HOUR AS "end" FROM events e JOIN events p ON e.user_id = p.user_id AND e.ts < p.ts + INTERVAL 6 HOUR AND p.ts < e.ts + INTERVAL 6 HOUR WHERE e.event_type = 'error' AND p.event_type = 'purchase'""")
def _(spark, sf):
    v = valid(spark, sf)
    return temporal.temporal_join(v.where("event_type = 'error'").drop("event_type"), v.where("event_type = 'purchase'").drop("event_type"), ["user_id"]).select("user_id", "start", "end")


@query("temporal_as_of", """SELECT p.event_id, (SELECT v.value FROM events v WHERE v.user_id = p.user_id AND v.event_type = 'view' AND v.ts <= p.ts ORDER BY v.ts DESC, v.event_id DESC LIMIT 1) AS value_as_of FROM events p WHERE p.event_type = 'purchase'""")
def _(spark, sf):
    e = table(spark, sf, "events")
    views = e.where("event_type = 'view'").select("user_id", "ts", "value")
    return temporal.as_of(e.where("event_type = 'purchase'").select("event_id", "user_id", "ts"), views, ["user_id"], "ts", ["value"]).select("event_id", "value_as_of")
