"""Running aggregates over all rows in one order, without one task that holds them all.

Rows fall into blocks by a pure expression that rises with the order (a truncated time, a quotient of an id), so a task
that runs again gives the same blocks.  Blocks are aggregated, a window over the blocks alone (one row each) gives what
came before each, and windows within the blocks do the rest.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

#: Blocks the window over blocks may see in one task; with more, choose coarser blocks.
MOST_BLOCKS = 1_000_000


def running(df: DataFrame, order: list[str], block: Column, sums: dict[str, Column], keys: list[str] | None = None) -> DataFrame:
    """``df`` with, for each of ``sums``, its running sum in ``order`` up to and with the row (within ``keys`` if given).

    What came before a block enters it as one more row in front of its own, so there is no join: the rows of ``df`` move
    once, to the task of their block, beside a partial aggregate for each block.
    """
    keys = list(keys or [])
    parts = {f"p_{i}__": c for i, c in enumerate(sums.values())}
    marked = df.withColumn("block__", block).withColumns(parts).withColumn("own__", F.lit(1))
    by = [*keys, "block__"]
    totals = marked.groupBy(*by).agg(*[F.sum(p).alias(p) for p in parts])
    before = W.partitionBy(*keys).orderBy("block__").rowsBetween(W.unboundedPreceding, -1)
    carried = totals.select(*by, *[F.sum(p).over(before).alias(p) for p in parts], F.lit(0).alias("own__"))
    both = marked.unionByName(carried, allowMissingColumns=True)
    inside = W.partitionBy(*by).orderBy("own__", *order).rowsBetween(W.unboundedPreceding, 0)
    out = {name: F.sum(p).over(inside) for name, p in zip(sums, parts, strict=True)}
    return both.withColumns(out).where("own__ = 1").select(*df.columns, *sums)


def last_before(df: DataFrame, n: str, values: list[str], rows: int, keys: list[str] | None = None, block_rows: int = 100_000) -> DataFrame:
    """``df`` with, for each of ``values``, its value ``rows`` rows earlier (null near the start); ``n`` numbers the rows from 1
    (within ``keys`` if given).

    Rows are dealt to blocks of consecutive numbers, each behind a halo of the last ``rows`` of the block before, so one
    shuffle and a lag within blocks do.
    """
    size = max(block_rows, 4 * rows)
    place, own = (F.col(n) - 1) % size, F.floor((F.col(n) - 1) / size)
    to = F.when(place >= size - rows, F.array(own, own + 1)).otherwise(F.array(own))
    spread = df.withColumn("own__", own).withColumn("at__", F.explode(to))
    w = W.partitionBy(*(keys or []), "at__").orderBy(n)
    back = spread.withColumns({f"{v}_back": F.lag(v, rows).over(w) for v in values})
    return back.where("at__ = own__").drop("at__", "own__")
