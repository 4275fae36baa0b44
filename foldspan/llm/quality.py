"""Quality classifier: histogram gradient-boosted trees over statistics of the whole text.

Trees are grown on binned columns from gradient histograms and flattened into arrays of equal depth, so a batch of
texts goes through all trees by numpy indexing alone.  Fitting takes at most MOST_PER_CLASS labelled documents of each
class; scoring covers every row.  Null and empty texts get the statistics of a text without words.  With one class or
no labelled row every score is the prior.
"""

from __future__ import annotations

import re
import zlib
from collections import Counter
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from foldspan.llm.common import fresh, id_crc, small_batches, table
from foldspan.llm.labelled import training_rows

MOST_PER_CLASS = 10_000
FOLDS, HELD_OUT, THRESHOLD = 5, 0, 0.3

FEATURES = [
    "chars", "words", "word_mean", "word_max", "distinct", "top_word", "distinct_pairs", "repeat_run", "upper", "capital_words",
    "digits", "blanks", "symbols", "marks_per_word", "doubled_marks", "lines", "line_repeats", "line_mean", "deflated", "entropy",
    "ends_with_mark", "other_ends", "no_letter_words", "beyond_ascii", "pair_repeats_near",
]
CLASS = np.zeros(256, np.int64)  # 0 letters and bytes beyond ASCII, 1 digit, 2 blank, 3 symbol
CLASS[48:58] = 1
CLASS[[9, 10, 11, 12, 13, 32]] = 2
CLASS[[*range(33, 48), *range(58, 65), *range(91, 97), *range(123, 127)]] = 3
DOUBLED = re.compile(r"([^\w\s])\1")


def statistics(text: str | None) -> list[float]:
    """One number for each of FEATURES, from the whole text."""
    text = text or ""
    raw = text.encode("utf-8", "surrogatepass")
    words = text.split()
    n, size = len(words), max(1, len(raw))
    if not n:
        return [float(len(text))] + [0.0] * (len(FEATURES) - 1)
    counts = np.bincount(np.frombuffer(raw, np.uint8), minlength=256)
    by_class = np.bincount(CLASS, weights=counts, minlength=4)
    share = counts[counts > 0] / size
    seen = Counter(words)
    lengths = np.fromiter(map(len, words), np.int64, n)
    pairs = list(zip(words, words[1:], strict=False))
    run = longest = 1
    for a, b in pairs:
        run = run + 1 if a == b else 1
        longest = max(longest, run)
    lines = [x for x in text.split("\n") if x.strip()]
    ends = Counter(w[-1] for w in words)
    marked = sum(v for c, v in ends.items() if not c.isalnum())
    usual = sum(ends[c] for c in ".,;:!?\"')")
    return [
        np.log1p(len(text)), np.log1p(n), lengths.mean(), float(np.log1p(lengths.max())), len(seen) / n, max(seen.values()) / n,
        len(set(pairs)) / max(1, n - 1), np.log(longest), counts[65:91].sum() / size, sum(map(str.isupper, words)) / n,
        by_class[1] / size, by_class[2] / size, by_class[3] / size, by_class[3] / n, len(DOUBLED.findall(text)) / n, np.log1p(len(lines)),
        1 - len(set(lines)) / max(1, len(lines)), np.log1p(len(text) / max(1, len(lines))), len(zlib.compress(raw, 1)) / size, float(-(share * np.log2(share)).sum()),
        marked / n, (marked - usual) / n, sum(not any(map(str.isalpha, w)) for w in seen) / len(seen), counts[128:].sum() / size,
        longest / n,
    ]


@dataclass
class Forest:
    """``depth`` levels of full binary trees: node k of a tree has the children 2k+1 and 2k+2."""

    base: float
    feature: np.ndarray  # trees x inner nodes
    threshold: np.ndarray
    leaf: np.ndarray  # trees x 2^depth
    depth: int

    def margin(self, x: np.ndarray) -> np.ndarray:
        trees = len(self.leaf)
        if not trees:
            return np.full(len(x), self.base)
        node = np.zeros((len(x), trees), np.int64)
        tree, row = np.arange(trees), np.arange(len(x))[:, None]
        for _ in range(self.depth):
            go_right = x[row, self.feature[tree, node]] > self.threshold[tree, node]
            node = 2 * node + 1 + go_right
        return self.base + self.leaf[tree, node - (2**self.depth - 1)].sum(axis=1)

    def probability(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-self.margin(x)))


def fit_forest(x: np.ndarray, y: np.ndarray, trees: int = 120, depth: int = 4, rate: float = 0.12, bins: int = 64, ridge: float = 1.0, least: float = 3.0) -> Forest:
    """Boost logistic loss.  Splits are sought on quantile bins from the histograms of gradients and curvatures."""
    n, width = x.shape
    mean = (y.sum() + 0.5) / (n + 1)
    base = float(np.log(mean / (1 - mean)))
    inner = 2**depth - 1
    empty = Forest(base, np.zeros((0, inner), np.int64), np.zeros((0, inner)), np.zeros((0, inner + 1)), depth)
    if n == 0 or y.min() == y.max():
        return empty
    edges = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, bins + 1)[1:-1])) for j in range(width)]
    binned = np.stack([np.searchsorted(e, x[:, j], side="left") for j, e in enumerate(edges)], axis=1)
    last = np.array([len(e) for e in edges])
    flat = binned + np.arange(width) * bins
    margin = np.full(n, base)
    features, thresholds, leaves = [], [], []
    for _ in range(trees):
        p = 1 / (1 + np.exp(-margin))
        g, h = p - y, np.maximum(p * (1 - p), 1e-6)
        feature, threshold, node = np.zeros(inner, np.int64), np.full(inner, np.inf), np.zeros(n, np.int64)
        for level in range(depth):
            first, count = 2**level - 1, 2**level
            key = ((node - first)[:, None] * (width * bins) + flat).ravel()
            gs, hs = (np.bincount(key, np.repeat(v, width), count * width * bins).reshape(count, width, bins).cumsum(axis=2) for v in (g, h))
            gt, ht = gs[:, :, -1:], hs[:, :, -1:]
            gain = gs**2 / (hs + ridge) + (gt - gs) ** 2 / (ht - hs + ridge) - gt**2 / (ht + ridge)
            gain[(hs < least) | (ht - hs < least) | (np.arange(bins) >= last[:, None])] = 0
            best = gain.reshape(count, -1).argmax(axis=1)
            j, b = best // bins, best % bins
            ok = gain.reshape(count, -1)[np.arange(count), best] > 1e-9
            feature[first : first + count] = np.where(ok, j, 0)
            threshold[first : first + count] = [edges[f][c] if good else np.inf for f, c, good in zip(j, b, ok, strict=True)]
            cut = np.where(ok, b, bins)[node - first]
            node = 2 * node + 1 + (binned[np.arange(n), feature[node]] > cut)
        at = node - inner
        value = -rate * np.bincount(at, g, inner + 1) / (np.bincount(at, h, inner + 1) + ridge)
        margin += value[at]
        features.append(feature)
        thresholds.append(threshold)
        leaves.append(value)
    return Forest(base, np.array(features), np.array(thresholds), np.array(leaves), depth)


def _stats_frame(batches):
    for b in batches:
        x = np.array([statistics(t) for t in b["text"].tolist()], dtype=np.float64).reshape(-1, len(FEATURES))
        yield pd.DataFrame({"y": b["y"], "x": list(x)})


def train(docs: DataFrame, labels: DataFrame, most_per_class: int = MOST_PER_CLASS, **how) -> Forest:
    small_batches(docs.sparkSession)
    rows = training_rows(docs, labels, "quality", FOLDS, HELD_OUT, most_per_class).select("text", "y")
    got = rows.mapInPandas(_stats_frame, "y int, x array<double>").toPandas()
    x = np.stack(got["x"].to_numpy()) if len(got) else np.zeros((0, len(FEATURES)))
    y = got["y"].to_numpy(dtype=np.float64)
    order = np.lexsort((*x.T, y))  # the same model whatever the order of rows
    return fit_forest(x[order], y[order], **how)


def score(spark: SparkSession, forest: Forest, text: Column) -> Column:
    small_batches(spark)
    held = spark.sparkContext.broadcast(forest)

    def run(texts: pd.Series) -> pd.Series:
        x = np.array([statistics(t) for t in texts.tolist()], dtype=np.float64).reshape(-1, len(FEATURES))
        return pd.Series(held.value.probability(x))

    return F.pandas_udf(run, "double")(text)


def kept(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """The rows of ``docs`` whose score reaches the threshold, columns as they are."""
    s = fresh(docs, "score__")
    forest = train(docs, labels)
    return docs.withColumn(s, score(docs.sparkSession, forest, F.col("text"))).where(F.col(s) >= threshold).drop(s)


def op2_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    forest = train(docs, table(spark, sf_dir, "labels"))
    scored = docs.select("doc_id", (id_crc(F.col("doc_id")) % FOLDS == HELD_OUT).alias("held_out"), score(spark, forest, F.col("text")).alias("score"))
    return scored.withColumn("predicted", (F.col("score") >= THRESHOLD).cast("int"))
