"""Bounded samples of labelled rows, for models that are fitted on the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from foldspan.llm.common import id_crc


def training_rows(docs: DataFrame, labels: DataFrame, label: str, modulus: int, held_out: int, most_per_class: int) -> DataFrame:
    """doc_id, text, y of labelled documents outside the held-out fold: at most ``most_per_class`` ids of each class, those
    with the least hashes.  Null labels and ids are left out; an id with two labels counts as 1."""
    known = (
        labels.where(F.col("doc_id").isNotNull() & F.col(label).isNotNull() & (id_crc(F.col("doc_id")) % modulus != held_out))
        .groupBy("doc_id")
        .agg(F.max(F.col(label).cast("int")).alias("y"))
    )
    order = F.xxhash64("doc_id")
    some = [known.where(F.col("y") == c).orderBy(order, "doc_id").limit(most_per_class) for c in (0, 1)]
    picked = some[0].unionByName(some[1]).withColumnRenamed("doc_id", "id__")
    # At most 2 * most_per_class rows of two numbers, so the broadcast is bounded by the parameter.
    return docs.select("doc_id", "text").join(F.broadcast(picked), F.col("doc_id") == F.col("id__")).select("doc_id", "text", "y")
