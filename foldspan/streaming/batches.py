"""Count windows on streams, a whole micro-batch at a time.

A state processor is called for each key of each micro-batch, and every row it keeps is a request of its own: on a stream of many
keys with few rows each these calls are nearly all it does.  Here a micro-batch and the last rows of each key before it are one
table with one window over it.  What is held is written again with each micro-batch, so this is for micro-batches that meet a
good part of the keys; ``StreamHub`` writes only what came and left.
"""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from foldspan.operators.spec import AggregateSpec, SpecError, WindowSpec
from foldspan.plans.lower import windowed
from foldspan.streaming.source import run_batches, work_dir

NEW = 2**63 - 1  # the place of rows that come: behind all that are held


def run_windowed(stream: DataFrame, spec: AggregateSpec, window: WindowSpec, ts: str, row_id: str, keep: list[str]) -> DataFrame:
    """Run a stream over all that is there: the columns ``keep``, in_window and the spec's outputs, as ``windowed`` gives them.

    Rows of a key enter by micro-batch, within one in order of (time, id), as with ``StreamHub`` without a delay: a row older than
    what was taken of its key in earlier micro-batches enters no window."""
    if not window.rows:
        raise SpecError("a span on a stream needs StreamHub")
    spark, out = stream.sparkSession, work_dir(stream.sparkSession, "windows")
    columns, order = list(dict.fromkeys([*keep, *window.partition_by, ts, row_id, *spec.columns])), ["place__", ts, row_id]
    w = W.partitionBy(*window.partition_by).orderBy(*order)
    new, plain, paths = F.col("place__") == NEW, replace(window, where=None, warmup="partial"), []

    def take(batch: DataFrame, number: int) -> None:
        rows = (batch.where(window.where) if window.where else batch).select(*columns, F.lit(NEW).alias("place__"))
        if number:
            held = batch.sparkSession.read.parquet(f"{out}/{number - 1}").where("last__").select(*columns, F.col("number__").alias("place__"))
            rows = held.unionByName(rows).withColumn("taken__", F.max(F.when(~new, F.col(ts))).over(w.rowsBetween(W.unboundedPreceding, 0)))
            rows = rows.where(~new | F.coalesce(F.col(ts) >= F.col("taken__"), F.lit(True)))
        rows = rows.withColumns({"number__": F.row_number().over(w).cast("long"), "last__": F.lead(F.lit(1), window.rows).over(w).isNull()})
        done = windowed(rows, spec, plain, order, keep=[*columns, "place__", "number__", "last__"])
        done.where(new | F.col("last__")).write.mode("overwrite").parquet(f"{out}/{number}")
        paths.append(f"{out}/{number}")

    run_batches(stream, take)
    if not paths:
        return windowed(spark.createDataFrame([], stream.schema), spec, window, [ts, row_id], keep=keep)
    # As many rows are held as the window has, so the number of a new row tells whether the window was full before it.
    ready = {"partial": F.lit(True), "silent": F.col("number__") >= window.rows, "literal": F.col("number__") > window.rows}[window.warmup]
    return spark.read.parquet(*paths).where(new & ready).select(*keep, "in_window", *spec.window_result)
