"""Connected components of a distributed edge list."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from foldspan.llm.common import pin


def least_nodes(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(nodes of the edges, the least node of each one's component)."""
    nodes, at = np.unique(np.concatenate([u, v]), return_inverse=True)
    i, j = at[: len(u)], at[len(u) :]
    label = np.arange(len(nodes))
    while True:
        low, new = np.minimum(label[i], label[j]), label.copy()
        for ends in (i, j, label[i], label[j]):
            np.minimum.at(new, ends, low)
        new = new[new]
        if (new == label).all():
            return nodes, nodes[label]
        label = new


def connected(edges: DataFrame, most_rounds: int = 60, few: int = 0) -> DataFrame:
    """(u, v), longs -> (node, label): each node of an edge with the least node of its component.

    At most ``few`` different edges, two numbers each, are contracted on the driver: rounds of a dozen shuffles each would cost it
    more memory in threads and plans than they do.

    Alternating star contraction: every node hands its larger neighbours to the least node it sees, then its smaller
    ones, until only stars are left.  Minima are partial aggregates and joins may be split by skew, so a node with
    many edges is no hot task.  Each round ends in a reliable checkpoint.
    """
    now = pin(edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where("u > v").distinct())
    if few and now.count() <= few:
        held = now.toArrow()
        nodes, labels = least_nodes(held["u"].to_numpy(), held["v"].to_numpy())
        return edges.sparkSession.createDataFrame(pa.table({"node": nodes, "label": labels}))
    before = None
    for _ in range(most_rounds):
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("w"), F.least("u", "m").alias("m"))
        large = both.where("v > u").join(least, F.col("u") == F.col("w")).select(F.col("v").alias("u"), F.col("m").alias("v")).where("u > v").distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("w"), "m")
        handed = large.join(least, F.col("u") == F.col("w")).select(F.col("v").alias("u"), F.col("m").alias("v"))
        now = pin(handed.unionByName(least.select(F.col("w").alias("u"), F.col("m").alias("v"))).where("u > v").distinct())
        state = now.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if state == before:
            break
        before = state
    else:
        raise RuntimeError(f"components did not settle in {most_rounds} rounds")
    return now.select(F.col("u").alias("node"), F.col("v").alias("label")).unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("label")).distinct())
