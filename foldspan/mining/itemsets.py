"""Frequent itemsets level by level, and association rules."""

from __future__ import annotations

from itertools import count

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from foldspan.plans.fixpoint import cut


#: Itemsets of one level that may be broadcast; more are joined by hash.
BROADCAST_SETS = 200_000


def frequent_itemsets(pairs: DataFrame, min_support: float, max_len: int | None = None) -> DataFrame:
    """``pairs`` (basket, item) -> (items, size, support, count) with count >= min_support * baskets; items are sorted.
    Without ``max_len`` the sizes go on until none is frequent.  Null baskets and items are left out, repeated pairs count
    once, no pairs give no itemsets.

    Baskets become arrays of their frequent items, which are no more than there are frequent items, and equal ones are held
    once with their number.  A basket's frequent itemsets grow into its candidates of the next size: the candidates that
    begin with the itemset come by broadcast after a look at their number, and the basket itself says whether it holds the
    new item.  So only counts are shuffled.
    """
    p = cut(pairs.select("basket", F.col("item").cast("string").alias("item")).where("basket is not null and item is not null").distinct())
    total = p.select("basket").distinct().count()
    least = min_support * total
    single = cut(p.groupBy("item").agg(F.count(F.lit(1)).alias("count")).where(F.col("count") >= least))

    def small(sets: DataFrame) -> DataFrame:
        return F.broadcast(sets) if sets.count() <= BROADCAST_SETS else sets

    kept = p.join(small(single.select("item")), "item", "left_semi").groupBy("basket").agg(F.array_sort(F.collect_set("item")).alias("all"))
    baskets = cut(kept.groupBy("all").agg(F.count(F.lit(1)).alias("w")))
    out = single.select(F.array("item").alias("items"), F.lit(1).alias("size"), "count")
    frequent, holds = out.select("items"), baskets.select("all", "w", F.explode("all").alias("i")).select("all", "w", F.array("i").alias("items"))
    for size in count(2) if max_len is None else range(2, max_len + 1):
        # Candidates: two frequent sets equal but for the last item, all of whose subsets are frequent.
        a = frequent.select(F.slice("items", 1, size - 2).alias("head"), F.element_at("items", -1).alias("x"))
        b = frequent.select(F.slice("items", 1, size - 2).alias("head"), F.element_at("items", -1).alias("y"))
        joined = a.join(b, "head").where("x < y").select(F.concat("head", F.array("x", "y")).alias("items"))
        parts = joined.select("items", F.explode(F.transform(F.sequence(F.lit(1), F.lit(size)), lambda i: F.filter("items", lambda v, at: at != i - 1))).alias("part"))
        whole = parts.join(frequent.select(F.col("items").alias("part")), "part", "left_semi").groupBy("items").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") == size).select("items")
        candidates = cut(whole)
        if candidates.isEmpty():
            break
        want = candidates.select("items", F.slice("items", 1, size - 1).alias("head"), F.element_at("items", -1).alias("last"))
        got = holds.withColumnRenamed("items", "head").join(small(want), "head").where(F.array_contains("all", F.col("last"))).select("all", "w", "items")
        counts = cut(got.groupBy("items").agg(F.sum("w").alias("count")).where(F.col("count") >= least))
        if counts.isEmpty():
            break
        out = out.unionByName(counts.select("items", F.lit(size).alias("size"), "count"))
        frequent = counts.select("items")
        holds = cut(got.join(small(frequent), "items", "left_semi"))
    return out.withColumn("support", F.col("count") / F.lit(float(total or 1)))


def rules(itemsets: DataFrame, min_confidence: float, wide: bool = False) -> DataFrame:
    """(antecedent, consequent, support, confidence, lift): one item on the right, or any part of the set if ``wide``, which
    is 2^size - 2 rules of a set before the confidence is looked at."""
    s = itemsets.select("items", "support", "size")
    split = s.where("size > 1")
    if wide:
        parts = split.select("items", "support", F.explode(F.expr("sequence(1L, shiftleft(1L, size) - 2)")).alias("mask"))
        side = "filter(items, (v, i) -> (shiftright(mask, i) & 1) = {})"
        split = parts.select("items", "support", F.expr(side.format(1)).alias("antecedent"), F.expr(side.format(0)).alias("consequent"))
    else:
        split = split.select("items", "support", F.explode("items").alias("right")).withColumn("antecedent", F.array_remove("items", F.col("right"))).withColumn("consequent", F.array("right"))
    left = s.select(F.col("items").alias("antecedent"), F.col("support").alias("sl"))
    right = s.select(F.col("items").alias("consequent"), F.col("support").alias("sr"))
    out = split.join(left, "antecedent").join(right, "consequent")
    confidence = F.col("support") / F.col("sl")
    return out.withColumn("confidence", confidence).where(F.col("confidence") >= min_confidence).select("antecedent", "consequent", "support", "confidence", (F.col("confidence") / F.col("sr")).alias("lift"))
