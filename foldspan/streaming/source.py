"""Replaying a stored table as a stream, and running a stream to its end."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from foldspan.plans.fixpoint import ensure_checkpoint_dir

ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


def work_dir(spark: SparkSession, what: str) -> str:
    """A new folder under the shared checkpoint folder."""
    ensure_checkpoint_dir(spark)
    return f"{spark.sparkContext.getCheckpointDir()}/{what}-{uuid.uuid4().hex}"


def as_stream_time(df: DataFrame, ts: str) -> DataFrame:
    """Streams need zoned event times; the session zone (UTC in tests) gives the same wall clock."""
    return df.withColumn(ts, F.col(ts).cast("timestamp"))


def replay(df: DataFrame, ts: str, files: int = 4, path: str | None = None, cuts: list | None = None, pieces: int = 1) -> DataFrame:
    """``df`` as a stream of ``files`` files in order of ``ts``, one a trigger.

    A file source takes files by their modification time, so each file is stamped a second after the one before; files
    with equal stamps could arrive out of time order and lose rows to a watermark.

    With ``pieces`` up to so many tasks write and read a trigger's rows, a file each with the same stamp.  Triggers are told apart
    by the number of their files alone, so all have as many: where tasks had no rows, empty files are added.
    """
    spark = df.sparkSession
    path = path or work_dir(spark, "replay")
    timed = as_stream_time(df, ts)
    if cuts is None:
        shares = [i / files for i in range(1, files)]
        cuts = timed.select(F.percentile_approx(F.unix_micros(ts), shares, 10_000)).first()[0] or [] if shares else []
    micros, bounds = F.unix_micros(ts), [None, *sorted(cuts), None]
    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    seen: set[str] = set()
    pieces = max(1, min(pieces, timed.rdd.getNumPartitions())) if pieces > 1 else 1
    empty = None
    for i, (low, high) in enumerate(zip(bounds, bounds[1:], strict=False)):
        part = timed
        if low is not None:
            part = part.where(micros > low)
        if high is not None:
            part = part.where(micros <= high)
        part.coalesce(pieces).write.mode("append").parquet(path)
        folder = jvm.org.apache.hadoop.fs.Path(path)
        fs = folder.getFileSystem(conf)

        def written(folder, fs=fs) -> list:
            return [s.getPath() for s in fs.listStatus(folder) if s.getPath().getName().endswith(".parquet") and s.getPath().toString() not in seen]

        for n in range(pieces - len(written(folder))):
            if empty is None:
                aside = f"{path}-empty"
                timed.limit(0).coalesce(1).write.parquet(aside)
                empty, = written(jvm.org.apache.hadoop.fs.Path(aside))
            jvm.org.apache.hadoop.fs.FileUtil.copy(fs, empty, fs, jvm.org.apache.hadoop.fs.Path(folder, f"empty-{i}-{n}.parquet"), False, conf)
        for at in written(folder):
            seen.add(at.toString())
            fs.setTimes(at, 1_700_000_000_000 + 1000 * i, -1)
    return spark.readStream.schema(timed.schema).option("maxFilesPerTrigger", pieces).parquet(path)


def run_to_table(stream: DataFrame, mode: str = "append", progress: list | None = None) -> DataFrame:
    """Run a stream over all that is there and return what it wrote (append mode)."""
    spark = stream.sparkSession
    out = work_dir(spark, "stream")
    before = spark.conf.get("spark.sql.streaming.stateStore.providerClass")
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", ROCKS)
    try:
        query = stream.writeStream.format("parquet").outputMode(mode).option("checkpointLocation", f"{out}-log").trigger(availableNow=True).start(out)
        query.awaitTermination()
        if progress is not None:
            progress += query.recentProgress
    finally:
        spark.conf.set("spark.sql.streaming.stateStore.providerClass", before)
    return spark.read.schema(stream.schema).parquet(out)


def run_batches(stream: DataFrame, take: Callable[[DataFrame, int], None]) -> None:
    """Run a stream to its end through ``take(batch, number)``."""
    log = work_dir(stream.sparkSession, "batches")
    stream.writeStream.foreachBatch(take).option("checkpointLocation", log).trigger(availableNow=True).start().awaitTermination()


def run_until_stable(stream: DataFrame, order: str, value: str, rel_tol: float = 0.01, patience: int = 2) -> list[tuple]:
    """Run a stream of emissions and stop it as soon as ``patience`` emissions one behind the other moved by at most ``rel_tol``
    of themselves.  Returns the emissions seen, (order, value) in order; only emissions come to the driver."""
    seen: list[tuple] = []

    def steady() -> bool:
        last = [v for _, v in seen[-patience - 1 :]]
        return len(last) > patience and all(abs(b - a) <= rel_tol * abs(b) for a, b in zip(last, last[1:], strict=False))

    def take(batch: DataFrame, number: int) -> None:
        for row in batch.select(order, value).orderBy(order).collect():
            if steady():
                break
            seen.append(tuple(row))

    spark = stream.sparkSession
    before = spark.conf.get("spark.sql.streaming.stateStore.providerClass")
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", ROCKS)
    try:
        query = stream.writeStream.foreachBatch(take).option("checkpointLocation", work_dir(spark, "stable")).trigger(availableNow=True).start()
        while query.isActive and not steady():
            query.awaitTermination(0.2)
        query.stop()
    finally:
        spark.conf.set("spark.sql.streaming.stateStore.providerClass", before)
    return seen
