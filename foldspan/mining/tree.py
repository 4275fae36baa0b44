"""Multiway decision trees grown level by level from class histograms.

A node is the path of (column, value) choices that leads to it.  One round gives every open node its histogram of
column/value pairs, drops columns that cannot part it (one value, or one class left), takes the column of least impurity
and sends the rows on; so a tree needs at most one pass for each feature, whatever its number of nodes.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from foldspan.functions.tablefn import to_pairs
from foldspan.operators.spec import SpecError
from foldspan.plans.fixpoint import cut

PATH = "array<struct<col:string,val:string>>"
#: Splits of one level that may be broadcast; with more they are joined by hash.
BROADCAST_SPLITS = 200_000


def class_histogram(pairs: DataFrame, keys: list[str], weight: str | None = None) -> DataFrame:
    """Pairs (keys.., col, val, y) -> keys.., col, val, yes, no; ``weight`` counts equal rows held once."""
    n = F.col(weight) if weight else F.lit(1)
    return pairs.groupBy(*keys, "col", "val").agg(F.sum(F.col("y") * n).cast("long").alias("yes"), F.sum((1 - F.col("y")) * n).cast("long").alias("no"))


def half_gini(histogram: DataFrame, keys: list[str]) -> DataFrame:
    """keys.., col, half_gini, rows of the columns that can part their node: the weighted mean of yes*no/(yes+no)^2 over values,
    half of the usual two-class impurity, so in the same order."""
    n = F.col("yes") + F.col("no")
    by = histogram.groupBy(*keys, "col").agg((F.sum(F.col("yes") * F.col("no") / n) / F.sum(n)).alias("half_gini"), F.sum(n).alias("rows"), F.count(F.lit(1)).alias("values"), F.sum("yes").alias("yes"), F.sum("no").alias("no"))
    return by.where("values > 1 and yes > 0 and no > 0").drop("values", "yes", "no")


def best_column(scored: DataFrame, keys: list[str]) -> DataFrame:
    """The column of least impurity of each node; ties (to 12 decimals) go to the first name."""
    pick = F.min(F.struct(F.round("half_gini", 12).alias("g"), F.col("col").alias("c")))
    return scored.groupBy(*keys).agg(pick.alias("b"), F.max("rows").alias("rows")).select(*keys, F.col("b.c").alias("col"), F.col("b.g").alias("half_gini"), "rows")


def grow_tree(df: DataFrame, features: list[str], label: str, strategy: str = "compressed", max_depth: int | None = None, min_rows: int = 2) -> DataFrame:
    """(path, depth, col, half_gini, rows) of every split.  ``label`` is 0 or 1; rows with a null label are left out, null
    features are a value of their own.

    'compressed' first brings rows with equal features to one counted row: exact, as only counts matter.  'levels' keeps
    the rows.  'recursive' calls itself for each node (tiny data; a reference).
    """
    if strategy == "recursive":
        return _recursive(df, features, label)
    if strategy not in ("levels", "compressed"):
        raise SpecError(f"no strategy {strategy!r}")
    rows = df.where(F.col(label).isNotNull()).select(*[F.coalesce(F.col(f).cast("string"), F.lit("(null)")).alias(f) for f in features], F.col(label).cast("long").alias("y"))
    rows = rows.groupBy(*features, "y").agg(F.count(F.lit(1)).alias("w__")) if strategy == "compressed" else rows.withColumn("w__", F.lit(1).cast("long"))
    now = cut(rows.withColumn("path", F.array().cast(PATH)))
    found, depth = None, 0
    while max_depth is None or depth < max_depth:
        pairs = to_pairs(now, ["path", "w__"], features, "y")
        splits = cut(best_column(half_gini(class_histogram(pairs, ["path"], "w__"), ["path"]), ["path"]).where(F.col("rows") >= min_rows).withColumn("depth", F.lit(depth)))
        n = splits.count()
        if not n:
            break
        found = splits if found is None else found.unionByName(splits)
        now = cut(route(now, splits, features, F.broadcast if n <= BROADCAST_SPLITS else (lambda x: x)))
        depth += 1
    if found is None:
        return df.sparkSession.createDataFrame([], f"path {PATH}, depth int, col string, half_gini double, rows long")
    return found.select("path", "depth", "col", "half_gini", "rows")


def route(rows: DataFrame, splits: DataFrame, features: list[str], hint=F.broadcast) -> DataFrame:
    """Rows of split nodes, each with its own value of the split column added to its path; others stay behind."""
    s = splits.select(F.col("path").alias("at__"), F.col("col").alias("c__"))
    return rows.join(hint(s), F.col("path") == F.col("at__")).withColumn("path", F.concat("path", F.array(_step(features)))).drop("at__", "c__")


def _step(features: list[str]) -> Column:
    value = F.coalesce(*[F.when(F.col("c__") == f, F.col(f)) for f in features])
    return F.struct(F.col("c__").alias("col"), value.alias("val"))


def _recursive(df: DataFrame, features: list[str], label: str) -> DataFrame:
    out = []

    def part(rows: DataFrame, path: list[tuple[str, str]]) -> None:
        pairs = to_pairs(rows, ["one__"], features, "y")
        best = best_column(half_gini(class_histogram(pairs, ["one__"]), ["one__"]), ["one__"]).collect()
        if not best:
            return
        col = best[0]["col"]
        out.append(([{"col": c, "val": v} for c, v in path], len(path), col, best[0]["half_gini"], best[0]["rows"]))
        for (value,) in sorted(map(tuple, rows.select(col).distinct().collect())):
            part(rows.where(F.col(col) == value), [*path, (col, value)])

    rows = df.where(F.col(label).isNotNull()).select(*[F.coalesce(F.col(f).cast("string"), F.lit("(null)")).alias(f) for f in features], F.col(label).cast("long").alias("y"), F.lit(1).alias("one__"))
    part(rows, [])
    return df.sparkSession.createDataFrame(out, f"path {PATH}, depth int, col string, half_gini double, rows long")


def node_id(path: Column, codes: Column, max_value: int) -> Column:
    """Positional number of a node: 0 for the root, then id * max_value + code + 1 for each choice, as DECIMAL(38,0).

    ``codes`` maps "col=val" to 0 .. max_value - 1.  Null where 38 digits do not hold it.
    """
    start = F.lit(0).cast("decimal(38,0)")
    step = lambda a, p: F.expr("cast(0 as decimal(38,0))") + (a * F.lit(max_value) + codes[F.concat(p["col"], F.lit("="), p["val"])] + 1).cast("decimal(38,0)")
    return F.aggregate(path, start, lambda a, p: step(a, p).cast("decimal(38,0)"))


def label_leaves(df: DataFrame, splits: DataFrame, features: list[str], label: str) -> DataFrame:
    """(path, label, rows, yes) of every node that is not split: the majority label, 1 on a tie."""
    rows = df.select(*[F.coalesce(F.col(f).cast("string"), F.lit("(null)")).alias(f) for f in features], F.col(label).cast("long").alias("y"))
    counted = rows.where("y is not null").groupBy(*features, "y").agg(F.count(F.lit(1)).alias("n"))
    placed = descend(counted, splits, features)
    return placed.groupBy("path").agg((F.sum(F.col("y") * F.col("n")) * 2 >= F.sum("n")).cast("int").alias("label"), F.sum("n").alias("rows"), F.sum(F.col("y") * F.col("n")).alias("yes"))


def descend(rows: DataFrame, splits: DataFrame, features: list[str]) -> DataFrame:
    """``rows`` with the path of the deepest node each reaches; features must be text without nulls."""
    deepest = splits.agg(F.max("depth")).first()[0]
    out = rows.withColumn("path", F.array().cast(PATH))
    for d in range(0 if deepest is None else deepest + 1):
        s = splits.where(F.col("depth") == d).select(F.col("path").alias("at__"), F.col("col").alias("c__"))
        longer = F.when(F.col("c__").isNotNull(), F.concat("path", F.array(_step(features)))).otherwise(F.col("path"))
        out = out.join(s, F.col("path") == F.col("at__"), "left").withColumn("path", longer).drop("at__", "c__")
    return out


def predict(df: DataFrame, splits: DataFrame, leaves: DataFrame, features: list[str]) -> DataFrame:
    """``df`` with predicted: the label of the leaf, or of the nearest known node above a value never seen."""
    text = {f"f_{f}": F.coalesce(F.col(f).cast("string"), F.lit("(null)")) for f in features}
    # Feature vectors repeat, so the tree is walked once for each different one.
    distinct = df.select(*[v.alias(f) for f, v in zip(features, text.values(), strict=True)]).distinct()
    known = leaves.select("path", "rows", "yes")
    nodes = known.select(F.explode(F.sequence(F.lit(0), F.size("path"))).alias("k"), "path", "rows", "yes").select(F.expr("slice(path, 1, k)").alias("node"), "rows", "yes")
    votes = nodes.groupBy("node").agg((F.sum("yes") * 2 >= F.sum("rows")).cast("int").alias("label"))
    placed = descend(distinct, splits, features)
    up = placed.select(*features, "path", F.explode(F.sequence(F.lit(0), F.size("path"))).alias("k")).withColumn("node", F.expr("slice(path, 1, k)"))
    got = up.join(votes, "node").groupBy(*features).agg(F.max_by("label", "k").alias("predicted"))
    joined = df.withColumns(text).join(got.withColumnsRenamed({f: f"g_{f}" for f in features}), [F.col(f"f_{f}") == F.col(f"g_{f}") for f in features], "left")
    return joined.select(*df.columns, "predicted")


def accuracy(predicted: DataFrame, label: str) -> DataFrame:
    return predicted.where(F.col(label).isNotNull()).agg(F.count(F.lit(1)).alias("n"), F.avg((F.col(label) == F.col("predicted")).cast("double")).alias("accuracy"))
