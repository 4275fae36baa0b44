"""Helpers shared by the training-data operators."""

from __future__ import annotations

import re
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
#: Most rows that one window task ranks, and blocks at which smaller tables aim; see ``dense_index``.
BLOCK_ROWS, BLOCKS = 1_000_000, 1_000
BATCH_ROWS, BATCH_BYTES = 1_000, 1 << 23
#: Rows of a few numbers and a name that may be broadcast.
MOST_BROADCAST = 100_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: the cluster's ``spark.checkpoint.dir``.  Where that is unset, a temporary
    folder of this machine, but only if all of Spark runs here (tests, a laptop)."""
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    held = spark.sparkContext.getCheckpointDir()
    if not held:
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        spark.sparkContext.setCheckpointDir("file://" + tempfile.mkdtemp(prefix="foldspan-"))
        held = spark.sparkContext.getCheckpointDir()
    return held.rstrip("/")


def pin(df: DataFrame) -> DataFrame:
    """The rows of ``df`` behind a reliable checkpoint: lineage ends here and a lost executor loses nothing."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def small(df: DataFrame, most: int = MOST_BROADCAST) -> DataFrame:
    """``df``, which should be checkpointed, marked for broadcast if it has at most ``most`` rows; else as it is, for a
    shuffled join that adaptive execution may split."""
    return F.broadcast(df) if df.count() <= most else df


def scratch_path(spark: SparkSession, what: str) -> str:
    return f"{shared_dir(spark)}/scratch/{what}-{uuid.uuid4().hex}"


def remove_path(spark: SparkSession, path: str) -> None:
    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(conf).delete(target, True)


def small_batches(spark: SparkSession) -> None:
    """Rows go to Python in batches of at most BATCH_ROWS and about BATCH_BYTES, so that a worker holds a few MB of them and
    not tens.  Settings of the session that may change at any time and change no result; lower ones of the user stay."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(name)) <= BATCH_ROWS:
        spark.conf.set(name, str(BATCH_ROWS))
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    parsed = spark.sparkContext._jvm.org.apache.spark.network.util.JavaUtils.byteStringAsBytes(spark.conf.get(name))
    if not 0 < parsed <= BATCH_BYTES:
        spark.conf.set(name, f"{BATCH_BYTES}b")


@contextmanager
def shuffles_freed(spark: SparkSession) -> Iterator[None]:
    """Frames made within it lose their shuffle files when the query that runs them ends.  Otherwise these stay until the driver
    happens to collect its garbage, so the disk that many short rounds take depends on chance.  Changes no result; a frame
    that is run twice computes its shuffles again."""
    name = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(name, None)
    spark.conf.set(name, "true")
    try:
        yield
    finally:
        if before is None:
            spark.conf.unset(name)
        else:
            spark.conf.set(name, before)


def whole(values) -> pd.array:
    """Integers and nulls for a frame that goes back to Spark, exact for all of 64 bits.  (pandas by itself makes doubles of
    integers beside nulls; for the same reason nullable ids go to Python as text or beside a flag.)"""
    known = [v is not None for v in values]
    filled = pd.array([0 if v is None else v for v in values], dtype="Int64")
    filled[[not k for k in known]] = pd.NA
    return filled


def fresh(df: DataFrame, name: str) -> str:
    """``name``, or a variant of it that no column of ``df`` has in any case."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name = f"_{name}"
    return name


def ascii_lower(text: Column) -> Column:
    """A-Z lower-cased, everything else untouched; null becomes the empty string."""
    return F.translate(F.coalesce(text, F.lit("")), UPPER, UPPER.lower())


def id_crc(doc_id: Column) -> Column:
    """crc32 of the id written as text (null: of the empty text)."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary"))


def dense_index(df: DataFrame, order: list[str], group: str | None = None, out: str = "idx", block_rows: int | None = None) -> DataFrame:
    """Number the rows 0, 1, 2, ... (within each value of the long column ``group``) without a window over everything.

    Rows are hashed into blocks of about ``block_rows`` (a thousandth of the table, BLOCK_ROWS at most); the block counts,
    one row each and one at least for each group, give each block its first number, and a window numbers the rows of a
    block in ``order``.  ``df`` is read twice, so pass a checkpointed frame.  Rows equal in ``order`` are
    interchangeable: each gets one of their numbers.  Empty input gives empty output.
    """
    spark = df.sparkSession
    key = F.col(group) if group else F.lit(0)
    g, b, first = fresh(df, "g__"), fresh(df, "b__"), fresh(df, "first__")
    keyed = df.withColumn(g, F.coalesce(key.cast("long"), F.lit(-1)))
    sizes = {r[0]: r[1] for r in keyed.groupBy(g).count().collect()}
    block_rows = block_rows or max(100, min(BLOCK_ROWS, sum(sizes.values()) // BLOCKS))
    schema = f"`{g}` long, n__ long"
    split = F.broadcast(spark.createDataFrame([(k, -(-v // block_rows)) for k, v in sizes.items()], schema))
    many = any(v > block_rows for v in sizes.values())
    if many:
        keyed = keyed.join(split, g).withColumn(b, F.pmod(F.xxhash64(*order), F.col("n__"))).drop("n__")
    else:
        keyed = keyed.withColumn(b, F.lit(0).cast("long"))
    at, start = [], {}
    for r in sorted(map(tuple, keyed.groupBy(g, b).count().collect())) if many else sorted((k, 0, v) for k, v in sizes.items()):
        at.append((r[0], r[1], start.get(r[0], 0)))
        start[r[0]] = start.get(r[0], 0) + r[2]
    offsets = F.broadcast(spark.createDataFrame(at, f"`{g}` long, `{b}` long, `{first}` long"))
    here = W.partitionBy(g, b).orderBy(*order)
    return (
        keyed.join(offsets, [g, b])
        .withColumn(out, F.col(first) + F.row_number().over(here) - 1)
        .drop(g, b, first)
    )
