"""Token ids of whole texts by a public byte-level BPE, and training-order binary shards.

The ids are those of the ``tokenizers`` file; they are computed with the same vocabulary in rank form, which is several
times faster, except where a text holds the spelling of a special token or a blank on which the two libraries' pattern
engines might differ: such texts go through the ``tokenizers`` file itself.
"""

from __future__ import annotations

import base64
import re
import zlib
from functools import cache

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import IntegralType

from foldspan.llm.common import pin, remove_path, scratch_path, small_batches

EOS = 2
VOCABULARY = "byte_bpe_50k"
SPECIAL = "<|endoftext|>"
#: Blanks for one pattern engine and not for another, or spellings of special tokens: the slower exact way takes these.
DOUBTFUL = re.compile("[\x1c-\x1f\x85\u180e\u200b\ufeff]|" + re.escape(SPECIAL))


@cache
def _exact(vocabulary: str):
    from foldspan import _tokenizer_assets
    from tokenizers import Tokenizer

    return Tokenizer.from_file(_tokenizer_assets.path(f"{vocabulary}.json"))


@cache
def _fast(vocabulary: str):
    from foldspan import _tokenizer_assets
    import tiktoken

    with open(_tokenizer_assets.path(f"{vocabulary}.tiktoken"), "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    return tiktoken.Encoding(vocabulary, pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


def ids_of(text: str | None, vocabulary: str = VOCABULARY) -> list[int]:
    """The ids of one text; null is the empty text."""
    text = text or ""
    if DOUBTFUL.search(text):
        return _exact(vocabulary).encode(text, add_special_tokens=False).ids
    return _fast(vocabulary).encode_ordinary(text)


def encode(text: str | None, vocabulary: str = VOCABULARY) -> np.ndarray:
    return np.array(ids_of(text, vocabulary), dtype="<u4")


def cut(n: int, most: int) -> list[tuple[int, int]]:
    """(start, length) of the pieces of n ids: whole if it fits, else pieces of ``most`` of which only the first may be
    shorter."""
    if n <= most:
        return [(0, n)]
    head = n % most
    starts = ([0] if head else []) + list(range(head, n, most))
    return [(s, e - s) for s, e in zip(starts, starts[1:] + [n], strict=True)]


def pieces(docs: DataFrame, most: int, with_ids: bool = False, vocabulary: str = VOCABULARY, eos: int = EOS) -> DataFrame:
    """doc_id, text -> doc_id, piece, start, length, ids_crc32 and, if asked for, ids (little-endian uint16 bytes).

    Every text ends with the id ``eos``, so an empty or null text is one piece of one id.  Null and repeated ids are
    rows like others.
    """
    small_batches(docs.sparkSession)
    key = docs.schema["doc_id"].dataType
    integral = isinstance(key, IntegralType)
    # Ids go as text unless they are integers; integers go beside a flag for null, and stay exact.
    given = F.coalesce("doc_id", F.lit(0)).cast("long") if integral else F.col("doc_id").cast("string")

    def run(batches):
        for batch in batches:
            at, part, start, length, crc, held = [], [], [], [], [], []
            for row, text in enumerate(batch["text"].tolist()):
                ids = np.append(encode(text, vocabulary), np.uint32(eos)).astype("<u4")
                for i, (s, n) in enumerate(cut(len(ids), most)):
                    one = ids[s : s + n]
                    for column, value in zip((at, part, start, length, crc), (row, i, s, n, zlib.crc32(one.tobytes())), strict=True):
                        column.append(value)
                    if with_ids:
                        held.append(one.astype("<u2").tobytes())
            doc = batch["doc_id"].iloc[at].reset_index(drop=True)
            if integral:
                doc = doc.astype("Int64").mask(batch["missing"].iloc[at].to_numpy())
            yield pd.DataFrame({"doc_id": doc, "piece": part, "start": start, "length": length, "ids_crc32": crc} | ({"ids": held} if with_ids else {}))

    schema = f"doc_id {'long' if integral else 'string'}, piece int, start long, length long, ids_crc32 long" + ", ids binary" * with_ids
    out = docs.select(given.alias("doc_id"), F.col("doc_id").isNull().alias("missing"), "text").mapInPandas(run, schema)
    return out.withColumn("doc_id", F.col("doc_id").cast(key))


# ---------------------------------------------------------------------------------------------- training order

ROUNDS = 6


def _mix(x: np.ndarray, key: int) -> np.ndarray:
    """A 64-bit finaliser used as the round function."""
    with np.errstate(over="ignore"):
        x = (x + np.uint64(key)) * np.uint64(0x9E3779B97F4A7C15)
        x ^= x >> np.uint64(29)
        x *= np.uint64(0xBF58476D1CE4E5B9)
        return x ^ (x >> np.uint64(32))


def feistel(index, n: int, key: int, inverse: bool = False) -> np.ndarray:
    """A keyed permutation of 0 .. n-1.

    A balanced Feistel network permutes the smallest domain of 4^h numbers that holds n; a number that lands outside is
    sent through again (cycle-walking) until it lands inside, which takes under four steps on average.
    """
    half = max(1, (max(n - 1, 1).bit_length() + 1) // 2)
    mask, bits = np.uint64((1 << half) - 1), np.uint64(half)
    keys = [(key * 0x100000001B3 + r * 0x9E3779B1) % (1 << 64) for r in range(ROUNDS)]

    def once(x):
        left, right = x >> bits, x & mask
        for k in reversed(keys) if inverse else keys:
            left, right = (right ^ (_mix(left, k) & mask), left) if inverse else (right, left ^ (_mix(right, k) & mask))
        return left << bits | right

    x = once(np.asarray(index, dtype=np.uint64))
    while (out := x >= np.uint64(n)).any():
        x[out] = once(x[out])
    return x.astype(np.int64)


#: Slot, document id, start (8 bytes each); length, crc32, piece (4 each).  The top bit of piece marks a null id.
HEAD, NO_ID = 36, 1 << 31
MARK = b"\n"
#: Bytes of text for each id, about; only the number of shards depends on it.
BYTES_PER_ID = 2.5
#: Records of a file, and shards at most: beyond, shards grow and are written as several files.
FILE_RECORDS, MOST_SHARDS = 65_536, 100_000


def record_bytes(length: int) -> int:
    """Stride of a shard: the head, the ids as uint16, and the mark that ends every record."""
    return HEAD + 2 * length + len(MARK)


def write_shards(sequences: DataFrame, path: str, length: int, width: int, shards: int) -> None:
    """``sequences`` (slot, doc_id, missing, piece, start, length, ids_crc32, ids) -> files for each range of ``width`` slots,
    in order of slots.

    Every record has the same size, so a reader gets to a slot by seeks alone and can resume anywhere: slot // width is its
    shard, and records are searched by halving.  Spark's own text writer stores the bytes, so any file system Spark knows
    will do.
    """
    columns = ["slot", "doc_id", "start", "length", "ids_crc32", "piece", "missing", "ids"]

    def run(batches):
        for b in batches:
            out = []
            for slot, doc, start, n, crc, piece, missing, ids in zip(*(b[c].tolist() for c in columns), strict=True):
                head = np.array([slot, doc, start], "<i8").tobytes() + np.array([n, crc, piece | NO_ID * missing], "<u4").tobytes()
                out.append(head + bytes(ids).ljust(2 * length, b"\0"))
            yield pd.DataFrame({"shard": b["slot"] // width, "value": out})

    dealt = sequences.repartitionById(shards, F.expr(f"cast(slot div {width} as int)")).sortWithinPartitions("slot")
    rows = dealt.mapInPandas(run, "shard long, value binary").select("shard", F.col("value").cast("string").alias("value"))
    rows.write.partitionBy("shard").option("maxRecordsPerFile", FILE_RECORDS).text(path, lineSep=MARK.decode())


def read_shards(spark: SparkSession, path: str, length: int, first_slot: int = 0) -> DataFrame:
    """A row for each record from ``first_slot`` on: shard, slot, byte_offset in its file, what its head says, crc32 of the ids as
    read, in_order (its slot is above the one before), ids (uint16 bytes).

    Shards before that of ``first_slot`` are not opened, and in its own shard the place is found by halving.
    """
    small_batches(spark)
    stride = record_bytes(length)
    width = spark.read.parquet(f"{path}/_order").first()["width"]
    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.txt").load(path).where(F.col("shard") >= first_slot // width)

    def run(batches):
        for b in batches:
            for shard, content in zip(b["shard"].tolist(), b["content"].tolist(), strict=True):
                data, last = np.frombuffer(content, np.uint8).reshape(-1, stride), -1
                slots = np.ndarray(len(data), "<i8", content, 0, stride)
                for at in range(int(np.searchsorted(slots, first_slot)), len(data), 4096):
                    d = data[at : at + 4096]
                    wide = np.ascontiguousarray(d[:, :24]).view("<i8")
                    head = np.ascontiguousarray(d[:, 24:HEAD]).view("<u4")
                    ids = [d[i, HEAD : HEAD + 2 * int(n)].tobytes() for i, n in enumerate(head[:, 0])]
                    yield pd.DataFrame({
                        "shard": shard, "slot": wide[:, 0], "byte_offset": np.arange(at, at + len(d)) * stride, "in_order": wide[:, 0] > np.r_[last, wide[:-1, 0]],
                        "doc_id": pd.Series(wide[:, 1]).astype("Int64").mask(head[:, 2] >= NO_ID), "start": wide[:, 2],
                        "length": head[:, 0].astype(np.int64), "ids_crc32": head[:, 1].astype(np.int64), "piece": (head[:, 2] & np.uint32(NO_ID - 1)).astype(np.int32),
                        "crc32": [zlib.crc32(np.frombuffer(x, "<u2").astype("<u4").tobytes()) for x in ids], "ids": ids,
                    })
                    last = wide[-1, 0]

    schema = "shard long, slot long, byte_offset long, in_order boolean, doc_id long, start long, length long, ids_crc32 long, piece int, crc32 long, ids binary"
    return files.select(F.col("shard").cast("long").alias("shard"), "content").mapInPandas(run, schema)


def training_order(spark: SparkSession, table_path: str, length: int = 512, key: int = 20240229, per_shard: int = 4096, vocabulary: str = VOCABULARY) -> tuple[str, int]:
    """Cut the texts of a stored table (doc_id, text) into sequences of at most ``length`` ids, put them into a random but
    repeatable order, and write them into shards of about ``per_shard`` records.  Returns their folder and their number.

    A row's number is that of the rows in earlier files and its place in its own file; a sequence's number is
    row * most pieces of a row + piece, unique and known before any text is cut, since a text has no more ids than
    bytes.  The Feistel network permutes these numbers, and the outcome is the sequence's global slot.  Numbers that no piece has
    leave their slots empty: shards are equal ranges of slots, hold nearly as many records each, and are read in order
    of slots.  So texts are cut once, ids move once, and the shard of any slot is known without a look at others.  One
    row for each input file comes to the driver.  Null ids stay null, repeated rows have slots of their own.  Empty input
    writes nothing.
    """
    small_batches(spark)
    docs = spark.read.parquet(table_path).select("doc_id", "text", F.col("_metadata.file_path").alias("file"), F.col("_metadata.row_index").alias("row"))
    if not isinstance(docs.schema["doc_id"].dataType, IntegralType):
        raise TypeError("doc_id must be an integer column")
    size = F.coalesce(F.octet_length("text"), F.lit(0))
    offsets, rows, longest, total = {}, 0, 0, 0
    for file, n, most, all_bytes in sorted(map(tuple, docs.groupBy("file").agg(F.count(F.lit(1)), F.max(size), F.sum(size)).collect())):
        offsets[file] = rows
        rows, longest, total = rows + n, max(longest, most), total + all_bytes
    path = scratch_path(spark, "shards")
    if not rows:
        return path, 0
    pieces_of_row = -(-(longest + 1) // length)
    domain = rows * pieces_of_row
    shards = min(MOST_SHARDS, max(1, round((total / BYTES_PER_ID / length + rows / 2) / per_shard)))
    width = -(-domain // shards)
    held = spark.sparkContext.broadcast(offsets)

    def cut_up(batches):
        for b in batches:
            out = []
            for doc, missing, text, file, row in zip(*(b[c].tolist() for c in ("doc_id", "missing", "text", "file", "row")), strict=True):
                number = (held.value[file] + row) * pieces_of_row
                ids = ids_of(text, vocabulary)
                ids.append(EOS)
                wide, narrow = np.array(ids, "<u4"), np.array(ids, "<u2")
                out += [(number + i, doc, missing, i, s, n, zlib.crc32(wide[s : s + n]), narrow[s : s + n].tobytes()) for i, (s, n) in enumerate(cut(len(ids), length))]
            frame = pd.DataFrame(out, columns=["slot", "doc_id", "missing", "piece", "start", "length", "ids_crc32", "ids"])
            frame["slot"] = feistel(frame["slot"].to_numpy(), domain, key)
            yield frame

    given = docs.select(F.coalesce("doc_id", F.lit(0)).cast("long").alias("doc_id"), F.col("doc_id").isNull().alias("missing"), "text", "file", "row")
    sequences = given.mapInPandas(cut_up, "slot long, doc_id long, missing boolean, piece int, start long, length long, ids_crc32 long, ids binary")
    write_shards(sequences, path, length, width, shards)
    spark.range(1).select(F.lit(width).cast("long").alias("width"), F.lit(shards).alias("shards"), F.lit(domain).cast("long").alias("slots")).coalesce(1).write.parquet(f"{path}/_order")
    sizes = spark.read.format("binaryFile").option("pathGlobFilter", "*.txt").load(path).agg(F.sum("length")).first()[0]
    return path, sizes // record_bytes(length)


def op5_training_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A row for each sequence, as read back from the shards."""
    length = 512
    path, total = training_order(spark, f"{sf_dir}/documents.parquet", length)
    if not total:
        return spark.createDataFrame([], "doc_id long, piece int, start long, length long, ids_crc32 long, slot long, shard long, byte_offset long, intact boolean")
    try:
        intact = F.col("in_order") & (F.col("crc32") == F.col("ids_crc32"))
        read = read_shards(spark, path, length)
        return pin(read.select("doc_id", "piece", "start", "length", "ids_crc32", "slot", "shard", "byte_offset", intact.alias("intact")))
    finally:
        remove_path(spark, path)
