"""SimHash fingerprints, linked by a self-join of their binary trie.

Fingerprints are brought to one row each.  For a budget of b bits the trie is walked in b + 1 bit orders, each led by
another block of 64 // (b + 1) bits: two fingerprints that differ in at most b bits agree in at least one block, so below
the node of that block the walk over node pairs starts with no bit spent.  A pair of nodes goes to its child pairs, children that part spend one bit of
the budget, and a pair beyond the budget is pruned.  Subtries are dealt to tasks by their leading node; a subtrie with
more than ``leaf_rows`` fingerprints is first split in DataFrame steps into pairs of deeper nodes within the budget.
Each task returns a spanning forest of its links, never all pairs.

Null text counts as empty; texts without words have the fingerprint zero and are linked like others.  Null ids are
kept, and take part in the least id of a component only if there is no other.  An empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from foldspan.llm.common import fresh, pin, small_batches, table
from foldspan.llm.components import connected

SHINGLE, SEED, MOST_BITS = 3, 42, 2
LEAF_ROWS, BUCKET_ROWS, SPLIT_BITS = 100_000, 50_000, 4


# ---------------------------------------------------------------------------------------------------- fingerprints


def hashes(text: str | None, words: int = SHINGLE, seed: int = SEED) -> list[int]:
    """XXH64 of every word shingle of one text; fewer words than a shingle are one shingle, none are none."""
    w = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not w:
        return []
    parts = [b" ".join(w)] if len(w) < words else map(b" ".join, zip(*(w[i:] for i in range(words)), strict=False))
    h = xxhash.xxh64_intdigest
    return [h(x, seed) for x in parts]


def fold_bits(h: np.ndarray) -> int:
    """A bit is 1 if it is set in over half of the hashes."""
    votes = np.zeros(64, np.int64)
    for at in range(0, len(h), 1 << 16):
        votes += np.unpackbits(h[at : at + (1 << 16)].astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * votes > len(h)).tobytes(), "big")


def fingerprint(text: str | None, words: int = SHINGLE, seed: int = SEED) -> int:
    h = hashes(text, words, seed)
    return fold_bits(np.array(h, np.uint64)) if h else 0


def _prints(text: pd.Series) -> pd.Series:
    return pd.Series(np.array([fingerprint(t) for t in text.tolist()], np.uint64).view(np.int64))


def simhash64(text):
    """Column of the fingerprint of a text column, as a signed long."""
    return F.pandas_udf(_prints, "long")(text)


# ---------------------------------------------------------------------------------------------------- trie self-join


def _ranges(code: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    lo = np.flatnonzero(np.r_[True, code[1:] != code[:-1]]) if len(code) else np.zeros(0, np.int64)
    return lo, np.r_[lo[1:], len(code)]


def trie_pairs(bits: np.ndarray, start: list[np.ndarray], depth: int, budget: int = MOST_BITS, small: int = 24):
    """Yield (i, j) index arrays of the pairs within ``budget`` differing bits.

    ``bits``: uint64, sorted within every range.  ``start``: arrays alo, ahi, blo, bhi, spent of node pairs whose nodes are
    ranges of ``bits`` that share their first ``depth`` bits within each node; equal ranges are a node with itself.
    """
    frontier = np.array(start, dtype=np.int64)
    while frontier.shape[1]:
        alo, ahi, blo, bhi, _ = frontier
        few = ((ahi - alo) * (bhi - blo) <= small) | (depth >= 64)
        if few.any():
            yield from _compare(bits, frontier[:, few], budget)
            frontier = frontier[:, ~few]
            if not frontier.shape[1]:
                return
        alo, ahi, blo, bhi, spent = frontier
        ones = np.r_[0, np.cumsum((bits >> np.uint64(63 - depth)) & np.uint64(1), dtype=np.int64)]
        am, bm = ahi - (ones[ahi] - ones[alo]), bhi - (ones[bhi] - ones[blo])
        self_pair = alo == blo
        cross = ~self_pair
        kids = [
            (alo, am, blo, bm, spent),
            (am, ahi, bm, bhi, spent),
            (alo, am, bm, bhi, spent + 1),
            (am[cross], ahi[cross], blo[cross], bm[cross], spent[cross] + 1),
        ]
        frontier = np.concatenate([np.array(k) for k in kids], axis=1)
        frontier = frontier[:, (frontier[0] < frontier[1]) & (frontier[2] < frontier[3]) & (frontier[4] <= budget)]
        # A node of one row paired with itself has nothing more to give.
        frontier = frontier[:, ~((frontier[0] == frontier[2]) & (frontier[1] - frontier[0] == 1))]
        depth += 1


def _compare(bits: np.ndarray, frontier: np.ndarray, budget: int):
    for at in range(0, frontier.shape[1], 1 << 15):
        alo, ahi, blo, bhi, _ = frontier[:, at : at + (1 << 15)]
        width = bhi - blo
        n = (ahi - alo) * width
        which = np.repeat(np.arange(len(n)), n)
        k = np.arange(len(which)) - np.repeat(np.cumsum(n) - n, n)
        i, j = alo[which] + k // width[which], blo[which] + k % width[which]
        ok = np.bitwise_count(bits[i] ^ bits[j]) <= budget
        ok &= (i < j) | (alo[which] != blo[which])
        yield i[ok], j[ok]


def _forest(n: int, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Least index of each index's component."""
    label = np.arange(n)
    while True:
        low = np.minimum(label[i], label[j])
        new = label.copy()
        np.minimum.at(new, i, low)
        np.minimum.at(new, j, low)
        np.minimum.at(new, label[i], low)
        np.minimum.at(new, label[j], low)
        new = new[new]
        if (new == label).all():
            return label
        label = new


def link_bucket(f: pd.DataFrame, budget: int = MOST_BITS) -> pd.DataFrame:
    """Rows of whole units (view, a, b, depth, spent, side, bits, fp) -> (u, v): a spanning forest of their links."""
    if not len(f):
        return pd.DataFrame({"u": np.zeros(0, np.int64), "v": np.zeros(0, np.int64)})
    bits = f["bits"].to_numpy().view(np.uint64)
    order = np.lexsort((bits, f["side"], f["b"], f["a"], f["view"], f["depth"]))
    f, bits = f.iloc[order], bits[order]
    fp = f["fp"].to_numpy()
    keys = f[["depth", "view", "a", "b", "side"]].to_numpy()
    change = np.r_[False, (keys[1:] != keys[:-1]).any(axis=1)]
    lo, hi = _ranges(np.cumsum(change))
    depth, side, spent = keys[lo, 0], keys[lo, 4], f["spent"].to_numpy()[lo]
    unit = np.cumsum(np.r_[True, (keys[lo][1:, :4] != keys[lo][:-1, :4]).any(axis=1)])
    found_i, found_j = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    for d in np.unique(depth):
        own = (depth == d) & (side == 0) & (hi - lo > 1)
        a = np.flatnonzero((depth[:-1] == d) & (side[:-1] == 1) & (unit[1:] == unit[:-1]))
        start = [np.r_[lo[own], lo[a]], np.r_[hi[own], hi[a]], np.r_[lo[own], lo[a + 1]], np.r_[hi[own], hi[a + 1]], np.r_[spent[own], spent[a]]]
        for i, j in trie_pairs(bits, start, int(d), budget):
            found_i.append(i)
            found_j.append(j)
    values, at = np.unique(fp, return_inverse=True)
    label = _forest(len(values), at[np.concatenate(found_i)], at[np.concatenate(found_j)])
    moved = np.flatnonzero(label != np.arange(len(values)))
    return pd.DataFrame({"u": values[moved], "v": values[label[moved]]})


def _rotate(fp, n: int):
    return fp if n == 0 else F.shiftleft(fp, n).bitwiseOR(F.shiftrightunsigned(fp, 64 - n))


def links(prints: DataFrame, leaf_rows: int = LEAF_ROWS, bucket_rows: int = BUCKET_ROWS, budget: int = MOST_BITS) -> DataFrame:
    """``prints``: one long column fp, distinct.  -> (u, v), enough links of at most ``budget`` (0 to 15) differing bits to
    connect all that such links connect.  Each bit more shortens the leading blocks, so more is walked."""
    if not 0 <= budget <= 15:
        raise ValueError("the budget is not in 0 .. 15 bits")
    spark = prints.sparkSession
    block = min(48, 64 // (budget + 1))
    views = F.array(*[F.struct(F.lit(i).alias("view"), _rotate(F.col("fp"), block * i).alias("bits")) for i in range(budget + 1)])
    lead = F.shiftrightunsigned("bits", 64 - block)
    start = prints.select("fp", F.explode(views).alias("x")).select("fp", "x.*")
    start = start.select("fp", "view", "bits", lead.alias("a"), lead.alias("b"), F.lit(block).alias("depth"), F.lit(0).alias("spent"), F.lit(0).alias("side"))
    unit = ["view", "a", "b", "depth"]
    # Only units with something to compare go on.
    sizes = pin(start.groupBy(*unit).agg(F.count(F.lit(1)).alias("n"), F.lit(0).alias("sides")).where("n > 1"))
    ready, now, depth = None, start, block  # all units still open have the same depth
    while True:
        marked = now.join(sizes, unit)
        last = depth > 64 - SPLIT_BITS
        fits = (marked if last else marked.where(F.col("n") <= leaf_rows)).drop("n", "sides")
        ready = fits if ready is None else ready.unionByName(fits)
        if last or sizes.where(F.col("n") > leaf_rows).isEmpty():
            break
        big = marked.where(F.col("n") > leaf_rows).drop("n", "sides")
        child = F.shiftrightunsigned("bits", 64 - SPLIT_BITS - depth).bitwiseAND(F.lit((1 << SPLIT_BITS) - 1))
        other = F.explode(F.sequence(F.lit(0), F.lit((1 << SPLIT_BITS) - 1))).alias("o")
        grown = big.withColumn("c", child.cast("int")).select("*", other)
        grown = grown.withColumn("spent", F.col("spent") + F.bit_count(F.col("c").bitwiseXOR(F.col("o")))).where(F.col("spent") <= budget)
        mine = lambda col: F.shiftleft(F.col(col), SPLIT_BITS).bitwiseOR(F.col("c").cast("long"))
        their = lambda col: F.shiftleft(F.col(col), SPLIT_BITS).bitwiseOR(F.col("o").cast("long"))
        low = F.col("c") <= F.col("o")
        now = grown.select(
            "fp", "view", "bits",
            F.when(F.col("side") == 0, F.when(low, mine("a")).otherwise(their("a"))).when(F.col("side") == 1, mine("a")).otherwise(their("a")).alias("a"),
            F.when(F.col("side") == 0, F.when(low, their("b")).otherwise(mine("b"))).when(F.col("side") == 1, their("b")).otherwise(mine("b")).alias("b"),
            (F.col("depth") + SPLIT_BITS).alias("depth"), "spent",
            F.when(F.col("side") == 0, F.when(F.col("c") == F.col("o"), 0).when(low, 1).otherwise(2)).otherwise(F.col("side")).alias("side"),
        )
        now, depth = pin(now), depth + SPLIT_BITS
        counted = now.groupBy(*unit).agg(F.count(F.lit(1)).alias("n"), (F.max("side") - F.min("side")).alias("sides"), F.max("side").alias("top"))
        sizes = pin(counted.where(((F.col("top") == 0) & (F.col("n") > 1)) | (F.col("sides") > 0)).drop("top"))
    ready = pin(ready.select(*unit, "spent", "side", "bits", "fp"))
    n = ready.count()
    if not n:
        return spark.createDataFrame([], "u long, v long")
    bucket = F.pmod(F.xxhash64(*unit), F.lit(max(spark.sparkContext.defaultParallelism, -(-n // bucket_rows))))
    return ready.groupBy(bucket.alias("bucket")).applyInPandas(lambda f: link_bucket(f.drop(columns="bucket", errors="ignore"), budget), "u long, v long")


def classes(docs: DataFrame, budget: int = MOST_BITS, **how) -> DataFrame:
    """doc_id, text -> doc_id, fp (long), class_fp (one of the fingerprints of the class), component_id, one row for each
    row of ``docs``."""
    small_batches(docs.sparkSession)
    marked = pin(docs.select("doc_id", simhash64("text").alias("fp")))
    distinct = pin(marked.groupBy("fp").agg(F.min("doc_id").alias("least_id")))
    labels = connected(pin(links(distinct.select("fp"), budget=budget, **how)))
    labelled = distinct.join(labels.withColumnRenamed("node", "fp"), "fp", "left").withColumn("class_fp", F.coalesce("label", "fp")).drop("label")
    labelled = pin(labelled)
    least = labelled.groupBy("class_fp").agg(F.min("least_id").alias("component_id"))
    known = labelled.select("fp", "class_fp").join(least, "class_fp")
    return marked.join(known, "fp").select("doc_id", "fp", "class_fp", "component_id")


def rank_columns(docs: DataFrame) -> tuple[list, list[str]]:
    """(columns, their names) that rank and name a row: id is null, id, hash of the text."""
    names = [fresh(docs, x) for x in ("no__", "id__", "h__")]
    return [c.alias(n) for c, n in zip((F.col("doc_id").isNull(), F.col("doc_id"), F.xxhash64("text")), names, strict=True)], names


def has_repeats(docs: DataFrame, rank: list) -> bool:
    """Whether some rows agree in id and text; only then must whole rows be brought together to keep one of them."""
    return not docs.select(*rank).groupBy(*docs.select(*rank).columns).agg(F.count(F.lit(1)).alias("c")).where("c > 1").isEmpty()


def rows_named(docs: DataFrame, firsts: DataFrame, names: list[str], repeated: bool = True) -> DataFrame:
    """One row of ``docs`` for each row of ``firsts``, which names it by the columns ``names`` of ``rank_columns``."""
    _, id_, h = names
    nth = fresh(docs, "nth__")
    wanted = firsts.select(F.monotonically_increasing_id().alias(nth), F.col(id_).alias("keep_id"), F.col(h).alias("keep_h"))
    marked = docs.withColumn(h, F.xxhash64("text"))
    same = marked["doc_id"].eqNullSafe(wanted["keep_id"]) & (marked[h] == wanted["keep_h"])
    found = marked.join(wanted, same)
    return (found.dropDuplicates([nth]) if repeated else found).select(*[marked[c] for c in docs.columns])


def deduplicated(docs: DataFrame, budget: int = MOST_BITS) -> DataFrame:
    """The rows of ``docs`` (any columns; doc_id and text are read) that stay: of each class the row with the least id
    (null ids last; of equal ids the one with the least hash of its text, and one of equal rows)."""
    small_batches(docs.sparkSession)
    rank, names = rank_columns(docs)
    firsts = pin(docs.select(F.struct(*rank).alias("rank"), simhash64("text").alias("fp")).groupBy("fp").agg(F.min("rank").alias("first")))
    labels = connected(pin(links(firsts.select("fp"), budget=budget)))
    joined = firsts.join(labels, F.col("fp") == F.col("node"), "left").withColumn("class", F.coalesce("label", "fp"))
    stay = pin(joined.groupBy("class").agg(F.min("first").alias("first")).select("first.*"))
    return rows_named(docs, stay, names, has_repeats(docs, rank))


def op10_simhash_classes(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = classes(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
