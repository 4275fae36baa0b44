"""Near copies by the similarity of their five-word shingles, for the pipeline.

Two rows are linked if the Jaccard similarity of their sets of shingles is at least LEAST_TENTHS tenths; of each component
of links one row stays.  Equal sets are one node.  Links are searched in two steps, and every link is checked on whole sets:

1. The binary trie of the nodes' SimHash fingerprints (over five-word shingles) is joined with itself within TRIE_BITS
   differing bits; a spanning forest comes back, never all pairs, so copies and most near copies meet here.
2. Pairs at 0.8 lie about ten bits apart, beyond what a trie of 64 bits can prune.  So nodes that share one of BANDS keys of
   ROWS least hashes are candidates too (a pair at 0.8 has no key in common with a probability of 5e-5, one at 0.9 of
   less than 1e-9).  The members of a bucket are compared with one of them, then with about STEP, STEP ** 2, ... of them until
   all have been, each time without the pairs that links already connect.  From the second time on the shingles that only
   one member of the open buckets has are counted: they bound the similarity of a member to any other from above, and
   pairs whose bound is below the limit are left out, which loses no link.

So a large group of copies costs a few comparisons a row.  Only rows that stay apart from the rest of a bucket though
nearly all their shingles occur elsewhere are compared with all of it.

Null and empty texts are one node without shingles, and copies of each other.  Null ids come last, of equal ids the row
with the least hash of its text stays, and one of equal rows.  An empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from foldspan.llm import simhash
from foldspan.llm.common import MOST_BROADCAST, pin, shuffles_freed, small_batches
from foldspan.llm.components import connected

WORDS, LEAST_TENTHS, TRIE_BITS = 5, 8, 3
BANDS, ROWS, STEP, FIRST_BANDS = 25, 5, 8, 5
_RNG = np.random.default_rng(42)
_MASK, _FACTOR = (_RNG.integers(0, 1 << 63, (BANDS * ROWS, 1), dtype=np.uint64) for _ in range(2))
_FACTOR = _FACTOR | np.uint64(1)
SPREAD = 1 << 31
DENSE, LEAST_BLOCKS, BLOCK_ITEMS = 8, 8, 250_000


def shingles(text: str | None) -> np.ndarray:
    """The different shingles of a text, sorted hashes."""
    return np.unique(np.array(simhash.hashes(text, WORDS), np.uint64))


def set_key(found: np.ndarray) -> int:
    return int(np.uint64(xxhash.xxh64_intdigest(found.tobytes())).view(np.int64))


def buckets(found: np.ndarray) -> list[int]:
    """One key for each band; a text without words has none."""
    if not len(found):
        return []
    least = np.full(BANDS * ROWS, np.iinfo(np.uint64).max)
    for at in range(0, len(found), 1024):
        np.minimum(least, ((found[at : at + 1024] ^ _MASK) * _FACTOR).min(axis=1), out=least)
    bands = least.reshape(BANDS, ROWS)
    return [int(np.uint64(xxhash.xxh64_intdigest(b.tobytes(), i)).view(np.int64)) for i, b in enumerate(bands)]


def _described(text: pd.Series) -> pd.DataFrame:
    """Fingerprints are those of the sets, so nodes of equal sets agree."""
    sets = [shingles(t) for t in text.tolist()]
    prints = np.array([simhash.fold_bits(s) if len(s) else 0 for s in sets], np.uint64).view(np.int64)
    return pd.DataFrame({"key": [set_key(s) for s in sets], "n": [len(s) for s in sets], "fp": prints, "buckets": [buckets(s) for s in sets]})


def _sets(text: pd.Series) -> pd.Series:
    return pd.Series([shingles(t).view(np.int64) for t in text.tolist()])


def _alike(shared, n, n2):
    """Whether sets of n and n2 shingles, ``shared`` of them in both, are similar enough."""
    return 10 * shared >= LEAST_TENTHS * (n + n2 - shared)


def checked(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """The pairs (u, v) of node keys whose whole sets, (key, items), are similar enough.  ``pairs`` should be checkpointed.

    With a few pairs a key, sets are joined to pairs.  With DENSE or more, that would move a set once for each of its pairs; so
    keys fall into blocks of about BLOCK_ITEMS shingles, a set moves once for each other block it meets, and the pairs of two
    blocks are compared in one task."""
    ends = pairs.select(F.col("u").alias("key")).unionByName(pairs.select(F.col("v").alias("key"))).distinct()
    met = sets.join(ends, "key", "left_semi")
    n = pairs.count()
    if not n:
        return pairs
    keys, items = met.agg(F.count(F.lit(1)), F.sum(F.size("items").cast("long"))).first()
    if not keys or n < DENSE * keys:
        left = pairs.join(sets.select(F.col("key").alias("u"), F.col("items").alias("x")), "u")
        both = left.join(sets.select(F.col("key").alias("v"), F.col("items").alias("y")), "v")
        return both.where(_alike(F.size(F.array_intersect("x", "y")), F.size("x"), F.size("y"))).select("u", "v")
    blocks = max(LEAST_BLOCKS, -(-items // BLOCK_ITEMS))
    block = lambda c: F.pmod(F.xxhash64(F.col(c), F.lit("block")), F.lit(blocks))
    tiled = pairs.select("u", "v", block("u").alias("i"), block("v").alias("j"))
    wanted = tiled.select(F.col("i").alias("a"), F.col("j").alias("b"), F.explode(F.array("u", "v")).alias("key")).distinct()

    def compare(some: pd.DataFrame, held: pd.DataFrame) -> pd.DataFrame:
        of = dict(zip(held["key"].tolist(), held["items"].tolist(), strict=True))
        good = []
        for u, v in zip(some["u"].tolist(), some["v"].tolist(), strict=True):
            x, y = of[u], of[v]
            good.append(_alike(len(np.intersect1d(x, y, assume_unique=True)), len(x), len(y)))
        return some.loc[np.array(good, bool), ["u", "v"]]

    near = tiled.groupBy("i", "j").cogroup(wanted.join(sets, "key").groupBy("a", "b"))
    return near.applyInPandas(compare, "u long, v long")


def trie_candidates(nodes: DataFrame) -> DataFrame:
    """(u, v): nodes of equal fingerprints with one of them, and a forest of fingerprints within TRIE_BITS."""
    known = nodes.where("n > 0").select("key", "fp")
    first = pin(known.groupBy("fp").agg(F.min("key").alias("first")))
    forest = simhash.links(first.select("fp"), budget=TRIE_BITS)
    to = lambda c: first.select(F.col("fp").alias(c), F.col("first").alias(f"{c}_key"))
    near = forest.join(to("u"), "u").join(to("v"), "v").select(F.col("u_key").alias("u"), F.col("v_key").alias("v"))
    equal = known.join(first, "fp").where(F.col("key") != F.col("first")).select(F.col("key").alias("u"), F.col("first").alias("v"))
    return near.unionByName(equal)


def _own_shingles(members: DataFrame, sets: DataFrame) -> DataFrame:
    """(key, own): the number of shingles that no other member has."""
    seen = sets.join(members.select("key").distinct(), "key", "left_semi").select("key", F.explode("items").alias("item"))
    single = seen.groupBy("item").agg(F.count(F.lit(1)).alias("c"), F.min("key").alias("key")).where("c = 1")
    return single.groupBy("key").agg(F.count(F.lit(1)).alias("own"))


def links(members: DataFrame, sets: DataFrame, found: DataFrame | None = None) -> DataFrame | None:
    """members (band, bucket, key, n, buckets), sets (key, items), checked links (u, v) so far -> labels (node, label) of the
    components of checked links, None if there is no link.

    A member's place in the order of comparison follows from its key and the power of STEP above the size of the bucket,
    and a pair is compared in the least bucket that it shares (but for the first time); so no pair is checked again
    and again.
    """
    place = lambda *c: F.pmod(F.xxhash64(*c), F.lit(SPREAD)) / F.lit(float(SPREAD))
    sizes = members.groupBy("bucket").agg(F.count(F.lit(1)).alias("size")).where("size > 1")
    sizes = sizes.withColumn("size", F.pow(F.lit(STEP), F.ceil(F.round(F.log("size") / F.log(F.lit(STEP)), 9))).cast("long"))
    members = pin(members.join(sizes, "bucket").withColumn("own", F.lit(0).cast("long")))
    labels = None if found is None else pin(connected(found, few=MOST_BROADCAST))
    reach = -1  # the buckets of FIRST_BANDS alone, since most copies share all
    while not members.isEmpty():
        now = members.withColumn("comp", F.col("key"))
        if labels is not None:
            now = members.join(labels, F.col("key") == F.col("node"), "left").withColumn("comp", F.coalesce("label", "key")).drop("node", "label")
        still = now.groupBy("bucket").agg(F.min("comp").alias("a"), F.max("comp").alias("b")).where("a < b").select("bucket")
        now = now.join(still, "bucket", "left_semi")
        if reach > 0:
            now = pin(now.drop("own"))
            now = now.join(_own_shingles(now, sets), "key", "left").withColumn("own", F.coalesce("own", F.lit(0).cast("long")))
        now = pin(now)
        members = now.drop("comp")
        about = ["key", "n", "own", "comp", "buckets"]
        if reach <= 0:
            chosen = (now.where(F.col("band") < FIRST_BANDS) if reach else now).groupBy("bucket").agg(F.min_by(F.struct(*about), F.struct(place("bucket", "key"), "key")).alias("r")).select("bucket", "r.*")
        else:
            at = place("key") * F.col("size")
            chosen = now.where((at < reach) & (at >= (reach // STEP if reach > STEP else 0))).select("bucket", *about)
        chosen = chosen.select(*[F.col(c).alias(f"{c}2") for c in ("bucket", *about)])
        most = F.least(F.col("n") - F.col("own"), F.col("n2") - F.col("own2"))
        close = (F.col("comp") != F.col("comp2")) & _alike(most, F.col("n"), F.col("n2"))
        if reach > 0:
            close &= F.col("bucket") == F.array_min(F.array_intersect("buckets", "buckets2"))
            # The earlier of two in the order meets the later one, so a pair comes once in all rounds.
            close &= F.struct(place("key"), F.col("key").alias("k")) > F.struct(place("key2"), F.col("key2").alias("k"))
        pairs = now.join(chosen, (F.col("bucket") == F.col("bucket2")) & close).select(F.greatest("key", "key2").alias("u"), F.least("key", "key2").alias("v"))
        good = pin(checked(pin(pairs.distinct()), sets))
        if not good.isEmpty():
            # Each node's link to its label stands for all links before.
            known = good if labels is None else good.unionByName(labels.select(F.col("node").alias("u"), F.col("label").alias("v")))
            labels = pin(connected(known, few=MOST_BROADCAST))
        members = members.where(F.col("size") > reach)
        reach = 0 if reach < 0 else reach * STEP or STEP
    return labels


def _staying(docs: DataFrame, rank: list, names: list[str], repeated: bool) -> DataFrame:
    """The ranks, by the columns ``names``, of the rows that stay."""
    no, id_, h = names
    described = F.pandas_udf(_described, "key long, n int, fp long, buckets array<long>")
    nodes = docs.select(F.struct(*rank).alias("rank"), described("text").alias("d")).groupBy("d.key").agg(F.min("rank").alias("first"), F.first("d").alias("d"))
    nodes = pin(nodes.select("key", "first", F.col("d.n").alias("n"), F.col("d.fp").alias("fp"), F.col("d.buckets").alias("buckets")))
    near = pin(trie_candidates(nodes))
    # Most buckets have one member; the rest of a node joins only those that are shared, or every set of keys would move once a band.
    rows = nodes.select(F.posexplode("buckets").alias("band", "bucket"), "key")
    shared = pin(rows.groupBy("bucket").agg(F.count(F.lit(1)).alias("c")).where("c > 1").select("bucket"))
    members = pin(rows.join(shared, "bucket").join(nodes.select("key", "n", "buckets"), "key").select("bucket", "band", "key", "n", "buckets"))
    asked = members.select("key").unionByName(near.select(F.col("u").alias("key"))).unionByName(near.select(F.col("v").alias("key"))).distinct()
    wanted = nodes.join(asked, "key", "left_semi").select("key", F.col(f"first.{no}").alias("no"), F.col(f"first.{id_}").alias("id"), F.col(f"first.{h}").alias("h"))
    texts = docs.select(*rank, "text").join(wanted, F.col(id_).eqNullSafe(F.col("id")) & (F.col(h) == F.col("h")))
    sets = pin((texts.dropDuplicates(["key"]) if repeated else texts).select("key", F.pandas_udf(_sets, "array<long>")("text").alias("items")))
    sure = pin(checked(near, sets))
    labels = links(members, sets, None if sure.isEmpty() else sure)
    stay = nodes.select("key", "first")
    if labels is not None:
        stay = stay.join(labels, F.col("key") == F.col("node"), "left").select(F.coalesce("label", "key").alias("key"), "first")
    return pin(stay.groupBy("key").agg(F.min("first").alias("first")).select("first.*"))


def deduplicated(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` (any columns; doc_id and text are read) that stay: of each component the row with the least id
    (null ids last; of equal ids the one with the least hash of its text, and one of equal rows)."""
    spark = docs.sparkSession
    small_batches(spark)
    rank, names = simhash.rank_columns(docs)
    with shuffles_freed(spark):
        repeated = simhash.has_repeats(docs, rank)
        stay = _staying(docs, rank, names, repeated)
    return simhash.rows_named(docs, stay, names, repeated)
