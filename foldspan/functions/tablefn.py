"""Table functions: SQL bodies with parameters, and row expanders that plain DataFrame functions make."""

from __future__ import annotations

from collections.abc import Callable
from itertools import combinations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table_function(spark: SparkSession, name: str, params: str, returns: str, body: str) -> str:
    """Register a temporary SQL table function; its body is one query over the parameters.  Returns the name, for use as
    ``SELECT .. FROM t, LATERAL name(t.x)``."""
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({params}) RETURNS TABLE({returns}) RETURN {body}")
    return name


def register_external(spark: SparkSession, name: str, fn: Callable, returns: str, kind: str = "pandas") -> str:
    """A function written in Python under a SQL name, fed with Arrow batches."""
    make = {"pandas": F.pandas_udf, "arrow": F.arrow_udf}[kind]
    spark.udf.register(name, make(fn, returns))
    return name


def to_pairs(df: DataFrame, row_id: list[str], columns: list[str], label: str) -> DataFrame:
    """A training set as column/value pairs: row_id.., label, col, val (text)."""
    return df.select(*row_id, label, *[F.col(c).cast("string").alias(c) for c in columns]).unpivot([*row_id, label], columns, "col", "val")


def words_table(df: DataFrame, keep: list[str], text: str, pattern: str = r"[^A-Za-z0-9]+") -> DataFrame:
    """keep.., pos (from 0), word: a row for each word of a text."""
    parts = F.filter(F.split(F.lower(F.col(text)), pattern), lambda w: w != "")
    return df.select(*keep, F.posexplode(parts).alias("pos", "word"))


def links_table(df: DataFrame, keep: list[str], html: str) -> DataFrame:
    """keep.., link: a row for each href of a page."""
    return df.select(*keep, F.explode(F.regexp_extract_all(F.col(html), F.lit('href="([^"]*)"'), 1)).alias("link"))


def _expanded(df: DataFrame, dims: list[str], kept: list[tuple[str, ...]], aggs: dict[str, tuple[Column, Callable]]) -> DataFrame:
    """Aggregate at the finest level, then turn each group (not each row) into one row for each kept set of dimensions."""
    fine = df.groupBy(*dims).agg(*[part.alias(name) for name, (part, _) in aggs.items()])
    sets = []
    for keep in kept:
        gid = sum(1 << (len(dims) - 1 - i) for i, d in enumerate(dims) if d not in keep)
        sets.append(F.struct(*[(F.col(d) if d in keep else F.lit(None).cast(df.schema[d].dataType)).alias(d) for d in dims], F.lit(gid).alias("gid")))
    wide = fine.select(F.explode(F.array(*sets)).alias("g"), *aggs)
    out = wide.groupBy(*[F.col(f"g.{d}").alias(d) for d in dims], F.col("g.gid").alias("gid"))
    return out.agg(*[merge(F.col(name)).alias(name) for name, (_, merge) in aggs.items()])


def rollup_expand(df: DataFrame, dims: list[str], aggs: dict[str, tuple[Column, Callable]]) -> DataFrame:
    """ROLLUP by expansion.  ``aggs``: name -> (aggregate over rows, function that merges its partial results).  The column
    gid tells a rolled-up dimension from a null in the data."""
    return _expanded(df, dims, [tuple(dims[:k]) for k in range(len(dims), -1, -1)], aggs)


def cube_expand(df: DataFrame, dims: list[str], aggs: dict[str, tuple[Column, Callable]]) -> DataFrame:
    """CUBE by expansion: 2^d rows for each finest group."""
    return _expanded(df, dims, [c for k in range(len(dims) + 1) for c in combinations(dims, k)], aggs)
