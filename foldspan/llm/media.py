"""Media columns: FLAC in a binary column, PCM blocks with sample offsets out of it, and features of the samples.

Null payloads count as empty text, that is one padded unit.  Equal payloads give equal streams and features.  A damaged
stream is an error.  An empty column gives an empty result.
"""

from __future__ import annotations

import hashlib
import zlib

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from foldspan.llm import flac
from foldspan.llm.common import small_batches, table

UNIT, FILL = 192, b" "
#: Order of linear predictors in the streams written by the query; frames on which fixed ones do as well take those.
LPC_ORDER = 8


def padded(text: str | None) -> tuple[bytes, int]:
    """UTF-8 filled up to a positive multiple of UNIT, and the size before."""
    raw = (text or "").encode("utf-8", "surrogatepass")
    return raw + FILL * (-len(raw) % UNIT if raw else UNIT), len(raw)


def by_size(values: list, size, most: int = 2 * flac.CHUNK):
    """Slices of ``values`` of about ``most`` bytes, at least one value each."""
    at, held = 0, 0
    for i, v in enumerate(values):
        if i > at and held + size(v) > most:
            yield values[at:i]
            at, held = i, 0
        held += size(v)
    if at < len(values):
        yield values[at:]


def features(pcm: bytes) -> str:
    """Samples, peak, mean of squares, sign changes and the mean step, as whole numbers."""
    x = np.frombuffer(pcm, np.uint8).astype(np.int64) - 128
    step = np.diff(x)
    rising = np.count_nonzero((x[1:] >= 0) != (x[:-1] >= 0))
    power, slope = int((x * x).sum()) * 100 // len(x), int(np.abs(step).sum()) * 100 // max(1, len(step))
    return f"n={len(x)};peak={int(np.abs(x).max())};power={power};crossings={rising};slope={slope}"


def pcm_blocks(streams: DataFrame, column: str = "media") -> DataFrame:
    """A row for each PCM block of each stream: the other columns, block, first_sample, samples (unsigned bytes).  A null
    stream has no blocks."""
    small_batches(streams.sparkSession)
    kept = [c for c in streams.columns if c != column]
    plain = streams.select(*kept).schema.simpleString()[len("struct<") : -1]

    def run(batches):
        for b in batches:
            stored = b.column(column).to_pylist()
            for part in by_size(list(range(len(stored))), lambda i: len(stored[i])):
                rows, block, first, samples = [], [], [], []
                for row, blocks in zip(part, flac.decode_blocks([stored[i] for i in part]), strict=True):
                    for i, (at, data) in enumerate(blocks):
                        for values, value in ((rows, row), (block, i), (first, at), (samples, data)):
                            values.append(value)
                same = b.select(kept).take(pa.array(rows, pa.int64()))  # other columns stay in Arrow, as they are
                made = [pa.array(block, pa.int32()), pa.array(first, pa.int64()), pa.array(samples, pa.binary())]
                yield pa.RecordBatch.from_arrays([*same.columns, *made], [*kept, "block", "first_sample", "samples"])

    return streams.where(F.col(column).isNotNull()).select(*kept, column).mapInArrow(run, f"{plain}, block int, first_sample long, samples binary")


def encoded(docs: DataFrame, lpc_order: int = LPC_ORDER) -> DataFrame:
    """doc_id, n_bytes (of the text), media: the FLAC stream of each text."""

    small_batches(docs.sparkSession)

    def run(texts: pd.Series) -> pd.Series:
        out = []
        for group in by_size([padded(t)[0] for t in texts.tolist()], len):
            out += flac.encode(group, lpc_order=lpc_order)
        return pd.Series(out, dtype=object)

    size = F.octet_length(F.coalesce("text", F.lit(""))).cast("long")
    return docs.select("doc_id", size.alias("n_bytes"), F.pandas_udf(run, "binary")("text").alias("media"))


DESCRIBED = "payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"


def described(streams: pd.Series) -> pd.DataFrame:
    """Read stored streams block by block and describe what they hold."""
    out = []
    sha = lambda b: hashlib.sha256(b).hexdigest()
    for group in by_size([bytes(m) for m in streams.tolist()], len):
        for media, blocks in zip(group, flac.decode_blocks(group), strict=True):
            pcm = b"".join(samples for _, samples in blocks)
            out.append((len(pcm), sha(pcm), zlib.crc32(pcm[-16:]), len(media), sha(media), features(pcm)))
    return pd.DataFrame(out, columns=[c.split()[0] for c in DESCRIBED.split(", ")])


def op8_flac_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    streams = encoded(table(spark, sf_dir, "documents"))
    return streams.select("doc_id", "n_bytes", F.pandas_udf(described, DESCRIBED)("media").alias("d")).select("doc_id", "n_bytes", "d.*")
