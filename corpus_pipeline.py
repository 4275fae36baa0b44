"""A corpus pipeline of five of the training-data operators.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; all but the last return the columns of ``docs``.  Null
texts, null ids, repeated rows, empty tables and further columns are treated as the operators' modules say, and as each stage
says here.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from foldspan.llm import mixing, nearcopies, packing, quality, toxicity
from foldspan.llm.common import pin, remove_path, scratch_path, table


def not_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops rows whose toxicity score reaches the threshold.  Repeated rows share a score; null and empty texts have that of no
    evidence; without labels of both classes the share of toxic labels is everyone's score."""
    return toxicity.kept(docs, table(spark, sf_dir, "labels"))


def good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops rows whose quality score is below the threshold.  Repeated rows share a score; null and empty texts are scored as texts
    without words; without labels of both classes the share of good labels is everyone's score."""
    return quality.kept(docs, table(spark, sf_dir, "labels"))


def one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps of each group of near copies the row with the least id (null ids last).  Texts without words, null ones too, are
    copies of each other."""
    return nearcopies.deduplicated(docs)


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeats or leaves out rows until the sources have their shares of words; a row comes at most twice.  A null source is one
    source; texts without words have no mass."""
    return mixing.mixed_documents(docs)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A row for each piece of each text, with its place in a sequence.  A text without ids is one piece, its end mark."""
    return packing.pack(docs)


STAGES = [
    ("toxicity", not_toxic),
    ("quality classifier", good_quality),
    ("SimHash near-dedup", one_of_each),
    ("mixing sources to target weights", mixed),
    ("best-fit packing", packed),
]
#: Fitted models, fingerprints by XXH64 and token ids are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages one after the other, each on what the one before wrote; the files between them are deleted at the end, also if
    a stage fails."""
    docs, paths = table(spark, sf_dir, "documents"), []
    try:
        for i, (_, stage) in enumerate(STAGES):
            docs = stage(spark, docs, sf_dir)
            if i < len(STAGES) - 1:
                paths.append(scratch_path(spark, f"stage{i}"))
                docs.write.parquet(paths[-1])
                docs = spark.read.parquet(paths[-1])
        return pin(docs)
    finally:
        for path in paths:
            remove_path(spark, path)
