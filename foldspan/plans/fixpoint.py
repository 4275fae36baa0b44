"""Level-synchronous iteration: what a self-calling aggregate does one call at a time is done for a whole level at once."""

from __future__ import annotations

import re
import tempfile
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession


class NotSettled(RuntimeError):
    """The iteration reached its limit of rounds."""


def ensure_checkpoint_dir(spark: SparkSession) -> None:
    """Checkpoints go to the folder the cluster names in spark.checkpoint.dir.  Where none is set, to one of this machine, but only
    if all of Spark runs here: elsewhere a lost node would take its part of a checkpoint along."""
    if spark.sparkContext.getCheckpointDir() is None:
        named = spark.sparkContext.getConf().get("spark.checkpoint.dir")
        if not named and not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        spark.sparkContext.setCheckpointDir(named or "file://" + tempfile.mkdtemp(prefix="foldspan-"))


def cut(df: DataFrame) -> DataFrame:
    """``df`` behind a reliable checkpoint."""
    ensure_checkpoint_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def fixpoint(seed: DataFrame, step: Callable[[DataFrame, DataFrame], DataFrame], key: list[str], max_rounds: int = 100) -> tuple[DataFrame, int]:
    """Semi-naive closure: ``step(new, known)`` gives candidate rows; those whose ``key`` is not known are the next new rows.

    Returns all rows and the number of rounds.  Each round's new rows are written once, behind a checkpoint, and what is known is
    their union; emptiness is tested, never counted.
    """
    new = cut(seed.dropDuplicates(key))
    known, rounds = new, 0
    while not new.isEmpty():
        if rounds == max_rounds:
            raise NotSettled(f"no end after {max_rounds} rounds")
        candidates = step(new, known).select(*known.columns).dropDuplicates(key)
        new = cut(candidates.join(known.select(*key), key, "left_anti").select(*known.columns))
        known = known.unionByName(new)
        rounds += 1
    return known, rounds
