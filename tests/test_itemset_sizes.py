"""Itemsets and rules of more than three items."""

import pytest

from foldspan.mining.itemsets import frequent_itemsets, rules
from foldspan.workloads import registry

registry.load()


def test_every_size(spark):
    df = spark.createDataFrame([(b, x) for b in range(4) for x in "abcdefg"[: 7 if b < 2 else 2]], "basket long, item string")
    sizes = {r["size"]: r["n"] for r in frequent_itemsets(df, 0.5).groupBy("size").agg({"*": "count"}).withColumnRenamed("count(1)", "n").collect()}
    assert sizes == {1: 7, 2: 21, 3: 35, 4: 35, 5: 21, 6: 7, 7: 1}


def test_rules_of_four_items(spark):
    sf = "/root/testdata/sf0.01"
    every, wide = (set(registry.QUERIES[q](spark, sf).collect()) for q in ("mine_rules_type", "mine_rules_type_wide"))
    assert sum(r["antecedent"].count("|") == 2 for r in every) >= 60
    assert every == {r for r in wide if "|" not in r["consequent"]}


def test_rules_with_several_items_on_the_right(spark):
    df = spark.createDataFrame([(b, x) for b, items in enumerate(["abc", "abc", "abc", "a", "bc"]) for x in items], "basket long, item string")
    found = {("".join(r["antecedent"]), "".join(r["consequent"])): (r["confidence"], r["lift"]) for r in rules(frequent_itemsets(df, 0.4), 0.7, wide=True).collect()}
    assert found[("a", "bc")] == pytest.approx((0.75, 0.75 / 0.8)) == found[("bc", "a")] and ("b", "c") in found
