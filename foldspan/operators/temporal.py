"""Valid-time intervals [start, end): coalescing, counting over time, overlap and as-of joins."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from foldspan.operators.spec import AggregateSpec


def coalesce_intervals(df: DataFrame, keys: list[str], start: str = "start", end: str = "end") -> DataFrame:
    """Fewest periods covering the same time for each key; touching intervals join."""
    order = W.partitionBy(*keys).orderBy(start, end)
    before = F.max(end).over(order.rowsBetween(W.unboundedPreceding, -1))
    opens = F.when(before.isNull() | (F.col(start) > before), 1).otherwise(0)
    marked = df.where(F.col(start) < F.col(end)).withColumn("opens__", opens)
    grouped = marked.withColumn("island__", F.sum("opens__").over(order.rowsBetween(W.unboundedPreceding, 0)))
    return grouped.groupBy(*keys, "island__").agg(F.min(start).alias(start), F.max(end).alias(end)).drop("island__")


def coalesce_spec(kind: str = "timestamp_ntz") -> AggregateSpec:
    """Coalescing as an aggregate over intervals in order of start: it emits a period when the next one opens, and the last
    at the end."""
    return AggregateSpec(
        "coalesce", f"b {kind}, e {kind}", f"cb {kind}, ce {kind}, pb {kind}, pe {kind}, closed boolean",
        init={"cb": "b", "ce": "e", "pb": "b", "pe": "e", "closed": "false"},
        step={"cb": "if(b > ce, b, cb)", "ce": "if(b > ce, e, greatest(ce, e))", "pb": "cb", "pe": "ce", "closed": "b > ce"},
        emit=("closed", {"period_start": "pb", "period_end": "pe"}),
        finish={"period_start": "cb", "period_end": "ce"},
    )


def temporal_count(df: DataFrame, start: str, end: str, keys: list[str] | None = None) -> DataFrame:
    """How many intervals hold at each time: keys.., from_ts, n, a row for each time the number may change.

    Arrivals and departures are summed for each time before the running sum, so the ordered step sees one row for each
    distinct time (and key), not for each interval.
    """
    keys = list(keys or [])
    come = df.select(*keys, F.col(start).alias("from_ts"), F.lit(1).alias("d"))
    go = df.select(*keys, F.col(end).alias("from_ts"), F.lit(-1).alias("d"))
    changes = come.unionByName(go).groupBy(*keys, "from_ts").agg(F.sum("d").alias("d"))
    w = W.partitionBy(*keys).orderBy("from_ts").rowsBetween(W.unboundedPreceding, 0)
    return changes.withColumn("n", F.sum("d").over(w)).drop("d")


def temporal_join(left: DataFrame, right: DataFrame, keys: list[str], bucket: str = "day") -> DataFrame:
    """Pairs of rows equal in ``keys`` whose [start, end) overlap, with the common part.

    Both sides are cut at bucket limits and joined on key and bucket, so the join is an equi-join; a pair is reported from
    the bucket its overlap begins in, once.
    """
    def cut(df, side):
        days = F.sequence(F.date_trunc(bucket, "start").cast("timestamp_ntz"), F.date_trunc(bucket, F.col("end") - F.expr("interval 1 microsecond")).cast("timestamp_ntz"), F.expr(f"interval 1 {bucket}"))
        named = df.where("start < end").withColumn("bucket__", F.explode(days))
        return named.withColumnsRenamed({c: f"{c}_{side}" for c in df.columns if c not in keys})

    both = cut(left, "l").join(cut(right, "r"), [*keys, "bucket__"])
    begin, end = F.greatest("start_l", "start_r"), F.least("end_l", "end_r")
    return both.withColumns({"start": begin, "end": end}).where("start < end").where(F.date_trunc(bucket, "start") == F.col("bucket__")).drop("bucket__")


def as_of(left: DataFrame, right: DataFrame, keys: list[str], at: str, values: list[str]) -> DataFrame:
    """Each row of ``left`` with the latest values of ``right`` at or before its time: a union and one ordered pass."""
    r = right.select(*keys, at, F.struct(*values).alias("v__"), F.lit(0).alias("side__"))
    both = left.withColumns({"v__": F.lit(None).cast(r.schema["v__"].dataType), "side__": F.lit(1)}).unionByName(r, allowMissingColumns=True)
    w = W.partitionBy(*keys).orderBy(at, "side__").rowsBetween(W.unboundedPreceding, 0)
    return both.withColumn("v__", F.last("v__", ignorenulls=True).over(w)).where("side__ = 1").select(*left.columns, *[F.col(f"v__.{v}").alias(f"{v}_as_of") for v in values])
