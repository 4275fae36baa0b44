"""Best-fit packing of token pieces into sequences, from a histogram of lengths.

Only lengths matter to a packing, and there are at most ``capacity`` of them.  So the driver packs counts, never rows:
pieces above a third of the capacity are matched greedily, at most two in a bin (the longest takes the longest that
fits), then shorter ones go, longest first, to the bins with the least room that holds them.  The outcome is a short
list of segments (length, ranks from .. to, first bin, how many in a bin, place), and every piece finds its bin from its
rank among the pieces of its length.  The driver's state is bounded by the capacity, whatever the number of rows.
"""

from __future__ import annotations

from bisect import bisect_left, insort

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from foldspan.llm.common import dense_index, fresh, pin, table
from foldspan.llm.tokens import pieces

CAPACITY = 1024


def plan_bins(counts: dict[int, int], capacity: int = CAPACITY) -> tuple[list[tuple[int, int, int, int, int, int]], int]:
    """Lengths with their counts -> (segments, number of bins).

    A segment (length, rank, n, first_bin, each, place) puts the pieces rank .. rank+n-1 of that length, ``each`` to a
    bin, into the bins from ``first_bin`` on, at ``place`` and after.  Lengths of 0 or above the capacity are errors.
    """
    if any(not 0 < k <= capacity for k in counts):
        raise ValueError("a length is not in 1 .. capacity")
    left, rank = {k: v for k, v in counts.items() if v}, dict.fromkeys(counts, 0)
    segments: list[tuple[int, int, int, int, int, int]] = []
    room: dict[int, list[tuple[int, int]]] = {}  # free ids in a bin -> ranges (first bin, bins)
    gaps: list[int] = []  # keys of room, ascending
    bins = 0

    def put(length: int, n: int, first: int, each: int, place: int) -> None:
        segments.append((length, rank[length], n, first, each, place))
        rank[length] += n
        left[length] -= n
        if not left[length]:
            del left[length]

    def leave(gap: int, first: int, n: int) -> None:
        if gap and n:
            if gap not in room:
                room[gap] = []
                insort(gaps, gap)
            room[gap].append((first, n))

    large = sorted(k for k in left if 3 * k > capacity)
    # Matching: the longest takes the longest partner that still fits.
    while large:
        a = large[-1]
        fits = [b for b in large if a + b <= capacity]
        b = fits[-1] if fits else None
        n = left[a] if b is None else left[a] // 2 if a == b else min(left[a], left[b])
        if b is None or n == 0:  # alone, or the last one of a length that can only meet its like
            others = [x for x in fits if x != a]
            if n == 0 and others:
                b, n = others[-1], 1
            else:
                b, n = None, left[a]
        if b is None:
            put(a, n, bins, 1, 0)
            leave(capacity - a, bins, n)
        elif a == b:
            put(a, 2 * n, bins, 2, 0)
            leave(capacity - 2 * a, bins, n)
        else:
            put(a, n, bins, 1, 0)
            put(b, n, bins, 1, a)
            leave(capacity - a - b, bins, n)
        bins += n
        large = [k for k in large if k in left]
    for s in sorted(left, reverse=True):
        while s in left:
            at = bisect_left(gaps, s)
            if at == len(gaps):  # no room: new bins
                each = min(capacity // s, left[s])
                n = left[s] // each
                put(s, n * each, bins, each, 0)
                leave(capacity - each * s, bins, n)
                bins += n
                continue
            gap = gaps[at]
            first, n = room[gap].pop()
            if not room[gap]:
                del room[gap]
                gaps.pop(at)
            each = min(gap // s, left[s])
            use = min(n, left[s] // each)
            put(s, use * each, first, each, capacity - gap)
            leave(gap - each * s, first, use)
            leave(gap, first + use, n - use)
    return segments, bins


def assign(sized: DataFrame, length: str = "length", order: list[str] | None = None, capacity: int = CAPACITY) -> DataFrame:
    """``sized`` and, for each row, sequence_id and offset.  Rows need a long column ``length`` in 1 .. capacity.

    ``sized`` is read several times, so pass a checkpointed frame.
    """
    counts = {r[0]: r[1] for r in sized.groupBy(length).count().collect()}
    segments, _ = plan_bins(counts, capacity)
    segments.sort()
    table_ = np.array(segments or np.zeros((0, 6)), dtype=np.int64).reshape(-1, 6)
    ranked = dense_index(sized, order or sized.columns, group=length, out="rank__")
    held = sized.sparkSession.sparkContext.broadcast(table_)

    def where(n: pd.Series, rank: pd.Series) -> pd.DataFrame:
        t = held.value
        wide = np.int64(1) << np.int64(44)
        k = np.searchsorted(t[:, 0] * wide + t[:, 1], n.to_numpy() * wide + rank.to_numpy(), side="right") - 1
        j = rank.to_numpy() - t[k, 1]
        return pd.DataFrame({"sequence_id": t[k, 3] + j // t[k, 4], "offset": t[k, 5] + j % t[k, 4] * t[k, 0]})

    found = F.pandas_udf(where, "sequence_id long, offset long")
    return ranked.withColumn("at__", found(length, "rank__")).select(*sized.columns, "at__.sequence_id", "at__.offset")


def pack(docs: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """doc_id, text -> doc_id, piece, start, length, ids_crc32, sequence_id, offset: a row for each piece.

    Null and empty texts are one piece of one id.  Only texts longer than a sequence are cut.  Repeated rows are packed
    each.  An empty table gives an empty result; other columns are ignored.
    """
    cut_up = pin(pieces(docs, capacity))
    return assign(cut_up, order=["doc_id", "piece", "ids_crc32", "start"], capacity=capacity)


def op6_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"))
