"""Improbable-feature digests: rare byte windows in chained Bloom filters.

The entropy of every window of some bytes is ranked by how rare that entropy is among the windows of all texts.  In
each run of neighbouring windows the rarest one (the leftmost of equals) gets a point, and windows with enough points
are a text's features.  SCALES lists window, run and points; short texts add the features of finer scales.  Features go in order into Bloom filters of FILTER_BITS bits, each filled with at
most PER_FILTER features before the next begins.  Two digests are compared filter by filter: for each filter of the one
with fewer, the best normalised overlap of bits with any filter of the other, weighted by features.

Texts shorter than the coarsest window and run are filled up with zero bytes.  Null text counts as empty.  Documents are ordered
by falling id (null ids last; of equal ids by the hash of the text); the next of the last is the first.  With one
document the next is itself.  An empty table gives an empty result.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from foldspan.llm.common import small_batches, table, whole

#: Window and run in bytes, points that make a feature, and the size below which a text uses the scale.
SCALES = [(32, 32, 8, 1 << 62), (8, 8, 3, 768), (4, 2, 1, 96), (2, 1, 1, 24)]
LEAST = SCALES[0][0] + SCALES[0][1] - 1
FILTER_BITS, PER_FILTER, HASHES = 2048, 128, 5
LEVELS = 1000
CHUNK = 1 << 19
#: Rows of a block, unless that makes more than MOST_BLOCKS: then blocks grow, which changes no result.
BLOCK_ROWS, MOST_BLOCKS = 5_000, 10_000


def _entropy_steps(window: int) -> np.ndarray:
    """c * log2(c) for c = 0 .. window, in fixed point, so running sums are exact."""
    c = np.arange(window + 1, dtype=np.float64)
    return np.rint(np.where(c > 0, c * np.log2(np.maximum(c, 1)), 0) * (1 << 20)).astype(np.int64)


def levels(data: np.ndarray, window: int) -> np.ndarray:
    """Entropy of each window of ``data``, as a whole number 0 .. LEVELS.

    One pass over the distances within a window finds how often each byte stands in the window before and after it;
    entering and leaving bytes then change the sum of c log c by known steps.
    """
    n = len(data)
    if n < window:
        return np.zeros(0, np.int64)
    before, after = np.zeros(n, np.uint8), np.zeros(n, np.uint8)  # equal bytes among the window-1 before / after
    for d in range(1, window):
        same = (data[d:] == data[:-d]).view(np.uint8)
        before[d:] += same
        after[:-d] += same
    f = _entropy_steps(window)
    rise = f[1:] - f[:-1]
    first = np.bincount(data[:window], minlength=256)
    # The window from i to i+1 loses byte i, which stands 1 + after[i] times in it, and gains byte i+window.
    change = rise[before[window:]] - rise[after[: n - window]]
    total = f[first].sum() + np.r_[0, np.cumsum(change)]
    h = np.log2(window) - total / (float(1 << 20) * window)
    return np.clip(np.rint(h / np.log2(window) * LEVELS), 0, LEVELS).astype(np.int64)


def _rolling(data: np.ndarray, window: int) -> np.ndarray:
    """A 64-bit hash of each window, by doubling."""
    with np.errstate(over="ignore"):
        h = (data.astype(np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
        h ^= h >> np.uint64(31)
        size, base = 1, np.uint64(0xD6E8FEB86659FD93)
        while size < window:
            h = h[: len(h) - size] * base + h[size:]
            base, size = base * base, size * 2
        h ^= h >> np.uint64(29)
        return h * np.uint64(0xBF58476D1CE4E5B9)


def _filled(raw: bytes) -> bytes:
    return raw.ljust(LEAST, b"\0")


def _features(parts: list[bytes], rank: np.ndarray, window: int, run: int, points: int) -> tuple[np.ndarray, np.ndarray]:
    """(text, hash) of the features of one scale, in order."""
    data = np.frombuffer(b"".join(parts), np.uint8)
    size = np.array([len(p) for p in parts], np.int64)
    begin = np.cumsum(size) - size
    n = len(data) - window + 1
    text = np.repeat(np.arange(len(size)), size)
    end = (begin + size)[text]
    place = np.arange(n, dtype=np.int64)
    whole = place + window <= end[:n]
    low = np.where(whole, rank[levels(data, window)], LEVELS + 1) << np.int64(40) | place
    span = 1
    while span < run:  # least key of each run, by doubling
        low = np.minimum(low[: len(low) - span], low[span:])
        span *= 2
    inside = np.arange(len(low)) + run + window - 1 <= end[: len(low)]
    got = np.bincount(low[inside] & np.int64((1 << 40) - 1), minlength=n)
    chosen = got >= points
    # A text of repeats may have no window with enough points: those with any stand in.
    poor = np.bincount(text[:n][chosen], minlength=len(size)) == 0
    chosen |= poor[text[:n]] & (got > 0)
    at = np.flatnonzero(chosen)
    return text[at], _rolling(data, window)[at] + np.uint64(window)


def fingerprints(texts: list[bytes], ranks: list[np.ndarray]) -> list[bytes]:
    """The digest of each text: per filter a count (2 bytes) and its bits."""
    if not texts:
        return []
    size = np.array([len(t) for t in texts], np.int64)
    owners, found = [], []
    for (window, run, points, below), rank in zip(SCALES, ranks, strict=True):
        use = np.flatnonzero(size < below)
        if len(use):
            o, h = _features([_filled(texts[i]) if window + run > size[i] or below > 1 << 60 else texts[i] for i in use], rank, window, run, points)
            owners.append(use[o])
            found.append(h)
    owner, h = np.concatenate(owners), np.concatenate(found)
    order = np.argsort(owner, kind="stable")
    owner, h = owner[order], h[order]
    # Equal features of a text count once, where they first stand.
    by = np.lexsort((np.arange(len(h)), h, owner))
    same = (owner[by][1:] == owner[by][:-1]) & (h[by][1:] == h[by][:-1])
    keep = np.sort(by[np.r_[True, ~same]]) if len(by) else by
    h, owner = h[keep], owner[keep]
    count = np.bincount(owner, minlength=len(size))
    nth = np.arange(len(h)) - np.repeat(np.cumsum(count) - count, count)
    filters = np.maximum(1, -(-count // PER_FILTER))
    slot = (np.cumsum(filters) - filters)[owner] + nth // PER_FILTER
    bits = np.zeros(int(filters.sum()) * FILTER_BITS, np.uint8)
    for k in range(HASHES):
        bits[slot * FILTER_BITS + (h >> np.uint64(11 * k) & np.uint64(FILTER_BITS - 1)).astype(np.int64)] = 1
    packed = np.packbits(bits).reshape(-1, FILTER_BITS // 8)
    held = np.bincount(slot, minlength=len(packed)).astype("<u2")[:, None].view(np.uint8)
    rows = np.concatenate([held, packed], axis=1)
    edge = np.cumsum(filters)
    return [rows[a:b].tobytes() for a, b in zip((edge - filters).tolist(), edge.tolist(), strict=True)]


def likeness(a: bytes, b: bytes) -> float:
    """0 to 1: how far the filters of the digest with fewer features are found in the other."""
    step = 2 + FILTER_BITS // 8
    fa, fb = (np.frombuffer(x, np.uint8).reshape(-1, step) for x in (a, b))
    na, nb = (np.ascontiguousarray(f[:, :2]).view("<u2")[:, 0].astype(np.float64) for f in (fa, fb))
    if na.sum() == 0 or nb.sum() == 0:
        return float(na.sum() == nb.sum())
    if (na.sum(), a) > (nb.sum(), b):
        fa, fb, na, nb = fb, fa, nb, na
    ba, bb = np.unpackbits(fa[:, 2:], axis=1).astype(np.float32), np.unpackbits(fb[:, 2:], axis=1).astype(np.float32)
    both, ca, cb = ba @ bb.T, ba.sum(axis=1)[:, None], bb.sum(axis=1)[None, :]
    chance = ca * cb / FILTER_BITS
    most = np.minimum(ca, cb)
    spread = np.sqrt(np.maximum(chance * (1 - ca / FILTER_BITS) * (1 - cb / FILTER_BITS), 1e-9))
    floor = np.minimum(chance + 2 * spread, most)
    found = np.where(most > floor, np.clip((both - floor) / np.maximum(most - floor, 1e-9), 0, 1), (both >= most).astype(np.float32))
    # What a filter holds may lie in two filters of the other, so the shares of all that exceed chance add up.
    share = np.minimum(1.0, np.where(most >= ca, found, found * cb / ca).max(axis=1))
    return float(np.clip((share * na).sum() / na.sum(), 0, 1))


def edited(text: str, following: str) -> str:
    """The last half of ``text`` replaced by as many first characters of ``following``, or all it has."""
    half = len(text) // 2
    return text[: len(text) - half] + following[:half]


def _chunks(values: list[bytes]):
    at, held = 0, 0
    for i, v in enumerate(values):
        if i > at and held + len(v) > CHUNK:
            yield values[at:i]
            at, held = i, 0
        held += len(v)
    yield values[at:]


def rarity(docs: DataFrame) -> list[np.ndarray]:
    """For each scale the rank of each entropy level by how often it occurs in the windows of all texts: 0 is the rarest.

    At most LEVELS + 1 counts for each scale come to the driver.
    """

    def run(batches):
        total = np.zeros((len(SCALES), LEVELS + 1), np.int64)
        for b in batches:
            for group in _chunks([_filled((t or "").encode("utf-8", "surrogatepass")) for t in b["text"].tolist()]):
                if not group:
                    continue
                data = np.frombuffer(b"".join(group), np.uint8)
                size = np.array([len(g) for g in group])
                end = np.repeat(np.cumsum(size), size)
                for s, (window, *_) in enumerate(SCALES):
                    h = levels(data, window)
                    total[s] += np.bincount(h[np.arange(len(h)) + window <= end[: len(h)]], minlength=LEVELS + 1)
        scale, level = np.nonzero(total)
        yield pd.DataFrame({"scale": scale, "level": level, "n": total[scale, level]})

    got = docs.select("text").mapInPandas(run, "scale int, level int, n long").groupBy("scale", "level").agg(F.sum("n").alias("n")).collect()
    ranks = [np.full(LEVELS + 1, LEVELS, np.int64) for _ in SCALES]
    for s, rank in enumerate(ranks):
        for i, (_, level) in enumerate(sorted((r["n"], r["level"]) for r in got if r["scale"] == s)):
            rank[level] = i
    return ranks


OUT = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def _describe(rows: list[tuple], following: list[str], ranks: list[np.ndarray]) -> pd.DataFrame:
    """``rows``: (doc_id, text) one behind the other, with the text that follows each."""
    out = []
    made = [edited(t, f) for (_, t), f in zip(rows, following, strict=True)]
    utf = lambda s: s.encode("utf-8", "surrogatepass")
    todo = list(dict.fromkeys([t for _, t in rows] + following + made))
    raw = [utf(t) for t in todo]
    done: list[bytes] = []
    for group in _chunks(raw):
        done += fingerprints(group, ranks)
    prints = dict(zip(todo, done, strict=True))
    for (doc_id, t), f, e in zip(rows, following, made, strict=True):
        p, q, r = prints[t], prints[e], prints[f]
        out.append((doc_id, len(t), hashlib.sha256(utf(e)).hexdigest(), p.hex(), q.hex(), likeness(p, q), likeness(p, r)))
    frame = pd.DataFrame([r[1:] for r in out], columns=[c.split()[0] for c in OUT.split(", ")][1:])
    frame.insert(0, "doc_id", whole([r[0] for r in out]))
    return frame


def with_next(docs: DataFrame, block_rows: int = BLOCK_ROWS) -> DataFrame:
    """(block, follower, no, doc_id, h, text): each row in the block of its rank by falling id, and the first row of each
    block also, as follower, in the block before (of the first: in the last).

    Block limits are approximate percentiles of the ids (rows / block_rows of them, MOST_BLOCKS at most), exact in effect:
    every row has one block and blocks are in order.  So a task needs nothing but its own block, and one shuffle of the texts does.
    """
    spark = docs.sparkSession
    ids = docs.select("doc_id", F.xxhash64("text").alias("h"))
    n = ids.count()
    blocks = max(1, min(MOST_BLOCKS, -(-n // block_rows)))
    cuts = []
    if blocks > 1:
        shares = [i / blocks for i in range(1, blocks)]
        cuts = sorted(set(ids.agg(F.percentile_approx("doc_id", shares, 10 * blocks + 1000)).first()[0] or []))
    held = spark.sparkContext.broadcast(np.array(cuts, np.int64))

    def block_of(doc_id: pd.Series) -> pd.Series:
        # Block 0 has the largest ids; null ids come last, in the last block.
        return pd.Series(len(held.value) - np.searchsorted(held.value, doc_id.to_numpy(), side="left"), dtype=np.int32)

    number = F.pandas_udf(block_of, "int")(F.coalesce(F.col("doc_id").cast("long"), F.lit(-(1 << 63))))
    down = F.bitwise_not(F.col("doc_id").cast("long"))  # falls as the id rises, for all of 64 bits
    order = F.struct(F.col("doc_id").isNull().alias("no"), down.alias("down"), F.col("h").alias("h"))
    heads = ids.withColumn("block", number).groupBy("block").agg(F.min(order).alias("head"), F.count(F.lit(1)).alias("n")).orderBy("block").collect()
    used = [r["block"] for r in heads]
    before = {r["block"]: used[i - 1] for i, r in enumerate(heads)}
    marks = [(r["head"]["no"], r["head"]["down"], r["head"]["h"], before[r["block"]]) for r in heads]
    first = F.broadcast(spark.createDataFrame(marks, "no boolean, down long, h long, previous int"))
    full = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"), F.xxhash64("text").alias("h"), F.col("doc_id").isNull().alias("no"), down.alias("down")).withColumn("block", number)
    same = full["h"].eqNullSafe(first["h"]) & full["no"].eqNullSafe(first["no"]) & full["down"].eqNullSafe(first["down"])
    placed = full.join(first, same, "left").select(full["doc_id"], "text", full["h"], full["no"], "block", "previous")
    own = F.struct(F.col("block").alias("block"), F.lit(0).alias("follower"))
    lent = F.struct(F.col("previous").alias("block"), F.lit(1).alias("follower"))
    copies = F.when(F.col("previous").isNull(), F.array(own)).otherwise(F.array(own, lent))
    spread = placed.select("doc_id", "text", "h", "no", F.explode(copies).alias("to")).select("to.block", "to.follower", "no", "doc_id", "h", "text")
    return spread.repartitionById(len(cuts) + 1, F.col("block")).sortWithinPartitions("block", "follower", "no", F.col("doc_id").desc(), "h")


def digests(docs: DataFrame, block_rows: int = BLOCK_ROWS) -> DataFrame:
    """doc_id (integer), text -> the columns of OUT, a row for each row of ``docs``."""
    small_batches(docs.sparkSession)
    rank = rarity(docs)
    held = docs.sparkSession.sparkContext.broadcast(rank)

    def run(batches):
        rows: list[tuple] = []  # rows of the block that wait for what follows them
        size, block, closed = 0, None, True

        def flush(following, last):
            texts = [t for _, t in rows[1:]] + ([following] if last else [])
            use = rows if last else rows[:-1]
            return _describe(use, texts, held.value) if use else None

        for b in batches:
            ids = [None if none else v for none, v in zip(b["no"].tolist(), b["known"].tolist(), strict=True)]
            for at, follower, doc_id, text in zip(b["block"].tolist(), b["follower"].tolist(), ids, b["text"].tolist(), strict=True):
                if at != block:
                    block, closed, rows, size = at, False, [], 0
                if follower:
                    if not closed:
                        out = flush(text, True)
                        if out is not None:
                            yield out
                        closed, rows, size = True, [], 0
                    continue
                rows.append((doc_id, text))
                size += len(text)
                if size > CHUNK and len(rows) > 1:
                    yield flush(None, False)
                    rows, size = rows[-1:], len(rows[-1][1])

    rows = with_next(docs, block_rows).select("block", "follower", "no", F.coalesce(F.col("doc_id").cast("long"), F.lit(0)).alias("known"), "text")
    return rows.mapInPandas(run, OUT)


def op9_rare_feature_digest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(table(spark, sf_dir, "documents"))
