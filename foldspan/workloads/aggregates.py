"""Whole-group and running aggregates, table functions, OLAP expanders."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from foldspan.functions.tablefn import cube_expand, links_table, rollup_expand, table_function, to_pairs, words_table
from foldspan.operators import library as lib
from foldspan.operators.spec import AggregateSpec
from foldspan.plans.lower import apply_uda, stop_when_stable
from foldspan.sources.tables import table
from foldspan.workloads.registry import query

TIME = ["ts", "event_id"]


def rounded(df, *names, digits=6):
    return df.withColumns({n: F.round(n, digits) for n in names})


def by_day():
    return F.date_trunc("day", "ts")


VALUE = "CAST(value AS DECIMAL(18,2))"


@query("uda_mean", f"SELECT round(CAST(sum({VALUE}) AS DOUBLE) / count(value), 6) AS mean_value FROM events")
def _(spark, sf):
    return rounded(apply_uda(table(spark, sf, "events"), lib.mean("value", "mean_value", exact=2)), "mean_value")


BY_TYPE = f"SELECT event_type, round(CAST(sum({VALUE}) AS DOUBLE) / count(value), 6) AS mean_value FROM events GROUP BY event_type"


@query("uda_mean_by_type", BY_TYPE)
def _(spark, sf):
    return rounded(apply_uda(table(spark, sf, "events"), lib.mean("value", "mean_value", exact=2), ["event_type"]), "mean_value")


@query("uda_mean_fold", BY_TYPE)
def _(spark, sf):
    return rounded(apply_uda(table(spark, sf, "events"), lib.mean("value", "mean_value", exact=2), ["event_type"], TIME, "fold"), "mean_value")


@query("uda_mean_udtf", BY_TYPE)
def _(spark, sf):
    return rounded(apply_uda(table(spark, sf, "events"), lib.mean("value", "mean_value", exact=2), ["event_type"], TIME, "udtf"), "mean_value")


@query("base_builtin_avg", BY_TYPE)
def _(spark, sf):
    return rounded(table(spark, sf, "events").groupBy("event_type").agg(F.avg("value").alias("mean_value")), "mean_value")


@query("base_handwritten_mean", BY_TYPE)
def _(spark, sf):
    e = table(spark, sf, "events").groupBy("event_type").agg(F.sum(F.col("value").cast("decimal(18,2)")).alias("s"), F.count("value").alias("n"))
    return e.select("event_type", F.round(F.col("s").cast("double") / F.col("n"), 6).alias("mean_value"))


@query("base_pandas_udaf", BY_TYPE)
def _(spark, sf):
    def phases(v: pd.Series) -> float:
        return float(v.mean())

    return rounded(table(spark, sf, "events").groupBy("event_type").agg(F.pandas_udf(phases, "double")("value").alias("mean_value")), "mean_value")


@query("uda_mean_int", "SELECT l_returnflag, round(CAST(sum(l_linenumber) AS DOUBLE) / count(*), 6) AS mean_line FROM lineitem GROUP BY l_returnflag")
def _(spark, sf):
    return rounded(apply_uda(table(spark, sf, "lineitem"), lib.mean("l_linenumber", "mean_line", "int"), ["l_returnflag"]), "mean_line")


EVERY = f"""WITH r AS (SELECT row_number() OVER w AS seen, CAST(sum({VALUE}) OVER w AS DOUBLE) AS s FROM events
    WINDOW w AS (ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)),
    e AS (SELECT seen, s / seen AS m FROM r WHERE seen % {{k}} = 0)"""


@query("uda_mean_every_200", EVERY.format(k=200) + " SELECT seen, round(m, 6) AS mean FROM e")
def _(spark, sf):
    return rounded(apply_uda(table(spark, sf, "events"), lib.mean_every("value", 200, exact=2), order_by=TIME, block=by_day()), "mean")


@query("uda_mean_every_200_by_type", f"""SELECT event_type, seen, round(s / seen, 6) AS mean FROM (SELECT event_type, row_number() OVER w AS seen, CAST(sum({VALUE}) OVER w AS DOUBLE) AS s FROM events
    WINDOW w AS (PARTITION BY event_type ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)) WHERE seen % 200 = 0""")
def _(spark, sf):
    return rounded(apply_uda(table(spark, sf, "events"), lib.mean_every("value", 200, exact=2), ["event_type"], TIME), "mean")


STABLE = " , d AS (SELECT seen, m, CASE WHEN abs(m - lag(m) OVER (ORDER BY seen)) <= 0.01 * abs(m) THEN 1 ELSE 0 END AS ok FROM e), t AS (SELECT seen, m, sum(ok) OVER (ORDER BY seen ROWS BETWEEN 1 PRECEDING AND CURRENT ROW) AS oks FROM d)"


@query("uda_converged", EVERY.format(k=50) + STABLE + f""" SELECT seen, round(m, 6) AS mean, round(seen / (SELECT count(*) FROM events), 6) AS share_read,
    round(abs(m - (SELECT CAST(sum({VALUE}) AS DOUBLE) / count(*) FROM events)), 6) AS error FROM t WHERE oks = 2 ORDER BY seen LIMIT 1""")
def _(spark, sf):
    e = table(spark, sf, "events")
    got = stop_when_stable(apply_uda(e, lib.mean_every("value", 50, exact=2), order_by=TIME, block=by_day()), "seen", "mean")
    final = apply_uda(e, lib.mean("value", "final", exact=2)).crossJoin(e.agg(F.count(F.lit(1)).alias("n")))  # one row by one row
    out = got.crossJoin(final).select("seen", "mean", (F.col("seen") / F.col("n")).alias("share_read"), F.abs(F.col("mean") - F.col("final")).alias("error"))
    return rounded(out, "mean", "share_read", "error")


@query("uda_argmin", "SELECT p_brand, arg_min(p_partkey, (p_retailprice, p_partkey)) AS p_partkey, min(p_retailprice) AS p_retailprice FROM part GROUP BY p_brand")
def _(spark, sf):
    return apply_uda(table(spark, sf, "part"), argmin_pair("p_partkey", "p_retailprice", "bigint"), ["p_brand"])


def argmin_pair(key: str, value: str, key_kind: str = "string") -> AggregateSpec:
    """The least value with its key; equal values go to the least key.  A least over structs, so it merges."""
    pair = f"named_struct('v', {value}, 'k', {key})"
    return AggregateSpec("argmin_pair", f"{key} {key_kind}, {value} double", f"best struct<v:double,k:{key_kind}>", {"best": pair}, {"best": f"least(best, {pair})"}, finish={key: "best.k", value: "best.v"})


@query("uda_upsert_hist", "SELECT p_type, l_returnflag, count(*) AS n, CAST(sum(l_linenumber) AS BIGINT) AS lines FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_type, l_returnflag")
def _(spark, sf):
    joined = table(spark, sf, "lineitem").select("l_partkey", "l_returnflag", "l_linenumber").join(table(spark, sf, "part").select("p_partkey", "p_type"), F.col("l_partkey") == F.col("p_partkey"))
    return upsert_sum(joined, ["p_type", "l_returnflag"], {"n": F.lit(1), "lines": F.col("l_linenumber")})


def upsert_sum(df, keys, deltas):
    """Update-or-insert accumulation of keyed deltas, as a partial aggregate."""
    return df.groupBy(*keys).agg(*[F.sum(c).cast("bigint").alias(n) for n, c in deltas.items()])


PRICE = "CAST(o_totalprice AS DECIMAL(18,2))"


@query("uda_var", f"""SELECT o_orderstatus, round((CAST(q AS DOUBLE) - CAST(s AS DOUBLE) * CAST(s AS DOUBLE) / n) / n, 2) AS variance FROM
    (SELECT o_orderstatus, sum({PRICE} * {PRICE}) AS q, sum({PRICE}) AS s, count(*) AS n FROM orders GROUP BY o_orderstatus)""")
def _(spark, sf):
    return rounded(apply_uda(table(spark, sf, "orders"), lib.variance("o_totalprice", exact=2), ["o_orderstatus"]), "variance", digits=2)


@query("uda_minmax", "SELECT o_orderpriority, min(o_totalprice) AS low, max(o_totalprice) AS high FROM orders GROUP BY o_orderpriority")
def _(spark, sf):
    return apply_uda(table(spark, sf, "orders"), lib.low_high("o_totalprice"), ["o_orderpriority"])


@query("uda_topk", "SELECT o_orderpriority, o_orderkey, o_totalprice FROM (SELECT *, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 3")
def _(spark, sf):
    return top_k(table(spark, sf, "orders"), ["o_orderpriority"], [F.desc("o_totalprice"), F.asc("o_orderkey")], 3).select("o_orderpriority", "o_orderkey", "o_totalprice")


def top_k(df, keys, order, k):
    """The k first rows of each group; the limit is applied within tasks before rows are shuffled."""
    return df.withColumn("rank__", F.row_number().over(W.partitionBy(*keys).orderBy(*order))).where(F.col("rank__") <= k).drop("rank__")


@query("uda_multi_emit", EVERY.format(k=500) + " SELECT what, round(amount, 6) AS amount FROM (SELECT 'seen' AS what, CAST(seen AS DOUBLE) AS amount FROM e UNION ALL SELECT 'mean', m FROM e)")
def _(spark, sf):
    base = lib.mean_every("value", 500, exact=2)
    two = {"*": "array(named_struct('what', 'seen', 'amount', cast(taken as double)), named_struct('what', 'mean', 'amount', cast(tsum as double) / cnt))"}
    spec = AggregateSpec("two_rows", base.inputs, base.state, base.init, base.step, emit=(base.emit[0], two))
    return rounded(apply_uda(table(spark, sf, "events"), spec, order_by=TIME, block=by_day()), "amount")


@query("uda_compose", f"SELECT round(max(m), 6) AS high FROM (SELECT CAST(sum({VALUE}) AS DOUBLE) / count(*) AS m FROM events GROUP BY user_id)")
def _(spark, sf):
    inner = apply_uda(table(spark, sf, "events"), lib.mean("value", "x", exact=2), ["user_id"])
    return rounded(apply_uda(inner, lib.low_high("x")).select("high"), "high")


@query("uda_smoothed", """WITH RECURSIVE o AS (SELECT event_type, value, row_number() OVER (PARTITION BY event_type ORDER BY ts, event_id) AS r FROM events),
    f AS (SELECT event_type, r, value AS level FROM o WHERE r = 1 UNION ALL SELECT o.event_type, o.r, 0.25::DOUBLE * o.value + (1 - 0.25::DOUBLE) * f.level FROM f JOIN o ON o.event_type = f.event_type AND o.r = f.r + 1)
    SELECT event_type, round(arg_max(level, r), 6) AS level FROM f GROUP BY event_type""")
def _(spark, sf):
    return rounded(apply_uda(table(spark, sf, "events"), lib.smoothed("value"), ["event_type"], TIME), "level")


@query("uda_records", "SELECT user_id, value AS record FROM (SELECT *, max(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS best FROM events) WHERE best IS NULL OR value > best")
def _(spark, sf):
    return apply_uda(table(spark, sf, "events"), lib.records("value"), ["user_id"], TIME)


# ------------------------------------------------------------------------------------------------ table functions


@query("tf_pairs", """SELECT doc_id, quality, 'lang' AS col, lang AS val FROM documents JOIN labels USING (doc_id) UNION ALL SELECT doc_id, quality, 'source', source FROM documents JOIN labels USING (doc_id)
    UNION ALL SELECT doc_id, quality, 'len_bucket', CAST(CAST(floor(log2(n_chars)) AS BIGINT) AS VARCHAR) FROM documents JOIN labels USING (doc_id)""")
def _(spark, sf):
    d = table(spark, sf, "documents").select("doc_id", "lang", "source", F.floor(F.log2("n_chars")).alias("len_bucket")).join(table(spark, sf, "labels"), "doc_id")
    return to_pairs(d, ["doc_id"], ["lang", "source", "len_bucket"], "quality")


@query("tf_links", """SELECT page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS link FROM pages""")
def _(spark, sf):
    return links_table(table(spark, sf, "pages"), ["page_id"], "html")


@query("tf_words", "SELECT item_id, unnest(list_filter(string_split_regex(lower(text), '[^a-z0-9]+'), lambda x: x <> '')) AS word FROM benchmark")
def _(spark, sf):
    return words_table(table(spark, sf, "benchmark"), ["item_id"], "text", "[^a-z0-9]+").drop("pos")


@query("tf_words_documents", "SELECT doc_id, CAST(pos - 1 AS INT) AS pos, words[pos] AS word FROM (SELECT doc_id, words, unnest(generate_series(1, len(words))) AS pos FROM (SELECT doc_id, list_filter(string_split_regex(lower(text), '[^a-z0-9]+'), lambda x: x <> '') AS words FROM documents))")
def _(spark, sf):
    return words_table(table(spark, sf, "documents"), ["doc_id"], "text", "[^a-z0-9]+")


@query("tf_sql_function", "SELECT o_orderkey, count(*) AS lines, CAST(max(l_linenumber) AS INT) AS last_line FROM orders JOIN lineitem ON o_orderkey = l_orderkey WHERE o_orderpriority = '1-URGENT' GROUP BY o_orderkey")
def _(spark, sf):
    table(spark, sf, "lineitem").select("l_orderkey", "l_linenumber").createOrReplaceTempView("tf_lines__")
    table(spark, sf, "orders").select("o_orderkey", "o_orderpriority").createOrReplaceTempView("tf_orders__")
    table_function(spark, "lines_of", "k BIGINT", "n BIGINT, last_line INT", "SELECT count(*), max(l_linenumber) FROM tf_lines__ WHERE l_orderkey = k")
    return spark.sql("SELECT o_orderkey, f.n AS lines, f.last_line FROM tf_orders__, LATERAL lines_of(o_orderkey) f WHERE o_orderpriority = '1-URGENT' AND f.n > 0")


# ------------------------------------------------------------------------------------------------------------ OLAP

QTY = "CAST(l_quantity AS DECIMAL(18,2))"
OLAP = "SELECT l_returnflag, l_linestatus, GROUPING(l_returnflag, l_linestatus) AS gid, count(*) AS n, round(CAST(sum({q}) AS DOUBLE), 2) AS qty FROM lineitem GROUP BY {by}"


def _aggs():
    return {"n": (F.count(F.lit(1)), F.sum), "qty": (F.sum(F.col("l_quantity").cast("decimal(18,2)")), F.sum)}


def _olap_out(df):
    return df.select("l_returnflag", "l_linestatus", F.col("gid").cast("bigint").alias("gid"), F.col("n").cast("bigint").alias("n"), F.round(F.col("qty").cast("double"), 2).alias("qty"))


@query("olap_rollup", OLAP.format(q=QTY, by="ROLLUP (l_returnflag, l_linestatus)"))
def _(spark, sf):
    return _olap_out(rollup_expand(table(spark, sf, "lineitem"), ["l_returnflag", "l_linestatus"], _aggs()))


@query("olap_cube", OLAP.format(q=QTY, by="CUBE (l_returnflag, l_linestatus)"))
def _(spark, sf):
    return _olap_out(cube_expand(table(spark, sf, "lineitem"), ["l_returnflag", "l_linestatus"], _aggs()))


@query("base_builtin_cube", OLAP.format(q=QTY, by="CUBE (l_returnflag, l_linestatus)"))
def _(spark, sf):
    c = table(spark, sf, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.grouping_id().alias("gid"), F.count(F.lit(1)).alias("n"), F.sum(F.col("l_quantity").cast("decimal(18,2)")).alias("qty"))
    return _olap_out(c)


@query("olap_sets", OLAP.format(q=QTY, by="GROUPING SETS ((l_returnflag), (l_linestatus))"))
def _(spark, sf):
    table(spark, sf, "lineitem").createOrReplaceTempView("olap_lines__")
    return _olap_out(spark.sql("SELECT l_returnflag, l_linestatus, grouping_id(l_returnflag, l_linestatus) AS gid, count(*) AS n, sum(cast(l_quantity AS decimal(18,2))) AS qty FROM olap_lines__ GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus))"))
