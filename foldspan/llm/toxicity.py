"""Toxicity by class-conditional Kneser-Ney models.

A text is read as its words, one space between them, and modelled letter by letter.  Two interpolated Kneser-Ney models, one
of toxic and one of ordinary labelled documents, keep their own counts for the two longest orders; their n-grams run
across words.  Below, both back off to the same continuation counts, taken from all documents, so an expression rare in either
class is smoothed alike and its odds come from what the class models do know.  A text is judged by the difference of its two
log-likelihoods, normalised by length: of the whole text, of what speaks for toxic in it, of its most suspicious words, a few
or a share of all, and of its most suspicious stretches of consecutive words.  A logistic curve fitted on labelled documents
that the models have not seen turns these into a score.  Each class gives at most MOST_PER_CLASS documents to the fit; everything else covers
all rows.

n-grams are 64-bit hashes and tables are sorted arrays.  A worker keeps the odds of n-grams that it has met by the first bits of
their hashes and looks up the others once each; what falls on the same bits is worked out again, so no result depends on it.

Null and empty texts have the score of a text with no evidence.  With one class or no labelled row every score is the
prior of the toxic class.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from foldspan.llm.common import fresh, id_crc, pin, small_batches, table
from foldspan.llm.labelled import training_rows

MOST_PER_CLASS = 5_000
FOLDS, HELD_OUT, THRESHOLD = 4, 2, 0.3
ORDER, OWN = 5, 2  # letters in an n-gram; the longest orders with counts of their own
DISCOUNT = 0.75
START, END = "\x02", "\x03"
WORD = re.compile(r"[^\W\d_]+")
#: Evidence of a text: two means over its words, over its most suspicious FEW words, over the SHARES of them (one in so many),
#: and over its most suspicious STRETCHES of so many consecutive words.
FEW, SHARES, STRETCHES = (1, 3), (50, 20), (4, 16)
WIDTH = 2 + len(FEW) + len(SHARES) + len(STRETCHES)
#: Letters that are worked on at once, n-grams that a task remembers to have sent, and bits of a hash by which n-grams are kept.
CHUNK, MOST_KNOWN, SLOT_BITS = 1 << 18, 1 << 20, 20
LETTERS = bytes(c if chr(c).isalpha() else 32 for c in range(128)) + bytes(128)


def words(text: str | None) -> list[str]:
    return WORD.findall((text or "").lower())


def spaced(text: str | None) -> str:
    """The words of a text, one space between them."""
    if text and text.isascii():
        return b" ".join(text.lower().encode().translate(LETTERS).split()).decode()
    return " ".join(words(text))


# -------------------------------------------------------------------------------------------------------- n-grams


def in_chunks(texts: list):
    """Slices of about CHUNK letters, at least one text each."""
    at, held = 0, 0
    for i, t in enumerate(texts):
        if i > at and held + len(t or "") > CHUNK:
            yield texts[at:i]
            at, held = i, 0
        held += len(t or "")
    if at < len(texts):
        yield texts[at:]


def letters(texts: list) -> tuple[np.ndarray, np.ndarray]:
    """(letters of all texts, sizes): each text is its words with one space between, behind ORDER - 1 starts and before an end;
    a text without words is nothing."""
    found = [spaced(t) for t in texts]
    parts = [START * (ORDER - 1) + t + END if t else "" for t in found]
    return np.frombuffer("".join(parts).encode("utf-32-le", "surrogatepass"), "<u4"), np.array([len(p) for p in parts], np.int64)


def grams(codes: np.ndarray, most: int = ORDER) -> list[np.ndarray]:
    """Entry k: hashes of the k letters up to each place, k = 0 .. most (hashes that reach over the front are of no use)."""
    with np.errstate(over="ignore"):
        m = (codes.astype(np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
        m = (m ^ (m >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
        m ^= m >> np.uint64(29)
        out, weight = [np.zeros(len(m), np.uint64)], np.uint64(1)
        for k in range(1, most + 1):
            h = out[-1].copy()
            h[k - 1 :] += m[: len(m) - k + 1] * weight
            out.append(h)
            weight *= np.uint64(0xBF58476D1CE4E5B9)
    return out


def places(sizes: np.ndarray) -> np.ndarray:
    """Where a letter or an end is predicted: all but the starts."""
    begin = np.cumsum(sizes) - sizes
    inside = np.arange(int(sizes.sum())) - np.repeat(begin, sizes)
    return np.flatnonzero(inside >= ORDER - 1)


def hash_of(gram: str) -> int:
    """The hash of one n-gram."""
    return int(grams(np.frombuffer(gram.encode("utf-32-le"), "<u4"), len(gram))[len(gram)][-1]) if gram else 0


class Met:
    """n-grams that were met, each at the slot of its hash's first bits: the latest that fell there, so some are forgotten."""

    def __init__(self, bits: int | None = None):
        bits = SLOT_BITS if bits is None else bits
        self.shift = np.uint64(64 - bits)
        self.keys = (np.arange(1 << bits, dtype=np.uint64) ^ np.uint64(1)) << self.shift  # hashes of other slots, so none is met

    def find(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(slots of the keys, where in ``keys`` those are that were not met or are forgotten)."""
        slots = (keys >> self.shift).view(np.int64)
        return slots, np.flatnonzero(self.keys[slots] != keys)

    def put(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Sorted, different keys -> (slots that were written, which of the keys stand there)."""
        slots = (keys >> self.shift).view(np.int64)
        last = np.flatnonzero(np.r_[slots[1:] != slots[:-1], True]) if len(slots) else np.zeros(0, np.int64)
        self.keys[slots[last]] = keys[last]
        return slots[last], last


# ---------------------------------------------------------------------------------------------------------- models


class Table:
    """Numbers by 64-bit key, in sorted arrays."""

    def __init__(self, keys: np.ndarray, *values: np.ndarray):
        keys = np.asarray(keys, np.int64).view(np.uint64)
        order = np.argsort(keys, kind="stable")
        self.keys, self.values = keys[order], [np.asarray(v, np.int64)[order].astype(np.float64 if len(values) > 1 else np.int64) for v in values]

    def get(self, keys: np.ndarray) -> list[np.ndarray]:
        """The values of each key, 0 where there are none."""
        if not len(self.keys):
            return [np.zeros(len(keys)) for _ in self.values]
        at = np.minimum(np.searchsorted(self.keys, keys), len(self.keys) - 1)
        hit = self.keys[at] == keys
        return [np.where(hit, v[at], 0) for v in self.values]


@dataclass
class Level:
    """One order: the count of each n-gram; for each context the sum of counts and the number of different n-grams."""

    count: Table
    context: Table

    def mixed(self, gram: np.ndarray, context: np.ndarray, lower: np.ndarray) -> np.ndarray:
        """Interpolated probability of the last letters; an unseen context leaves it to the lower order."""
        (n,), (total, kinds) = self.count.get(gram), self.context.get(context)
        with np.errstate(divide="ignore", invalid="ignore"):
            return np.where(total > 0, (np.maximum(n - DISCOUNT, 0.0) + DISCOUNT * kinds * lower) / total, lower)


@dataclass
class Model:
    own: list  # for each class, Levels of ORDER, ORDER - 1, ...
    shared: list  # Levels of the lower orders, longest first
    letters: int
    weights: np.ndarray | None = None
    met: tuple | None = None  # (Met, the odds of each slot), of this process

    def __getstate__(self) -> dict:
        return self.__dict__ | {"met": None}

    def odds(self, codes: np.ndarray, at: np.ndarray) -> np.ndarray:
        """Log-likelihood ratio, toxic to ordinary, of the letter at each place given those before it."""
        if not len(at):
            return np.zeros(0)
        if self.met is None:
            met = Met()
            self.met = met, np.zeros(len(met.keys))
        met, kept = self.met
        h = grams(codes)
        asked = h[ORDER][at]
        slots, missing = met.find(asked)
        out = kept[slots]
        if len(missing):
            kinds, one, back = np.unique(asked[missing], return_index=True, return_inverse=True)
            found = self._odds(h, at[missing[one]])
            out[missing] = found[back]
            written, which = met.put(kinds)
            kept[written] = found[which]
        return out

    def _odds(self, h: list[np.ndarray], here: np.ndarray) -> np.ndarray:
        p = np.full(len(here), 1.0 / (self.letters + 1))
        for k, level in enumerate(reversed(self.shared), 1):
            p = level.mixed(h[k][here], h[k - 1][here - 1], p)
        logs = []
        for levels in self.own:
            q = p
            for k, level in enumerate(reversed(levels), ORDER - len(levels) + 1):
                q = level.mixed(h[k][here], h[k - 1][here - 1], q)
            logs.append(np.log(q))
        return logs[1] - logs[0]

    def evidence(self, texts: list) -> np.ndarray:
        """WIDTH log-likelihood ratios of each text, each normalised by the number of words it covers."""
        parts = [self._evidence(some) for some in in_chunks(texts)]
        return np.concatenate(parts) if parts else np.zeros((0, WIDTH))

    def _evidence(self, texts: list) -> np.ndarray:
        codes, sizes = letters(texts)
        at = places(sizes)
        out = np.zeros((len(texts), WIDTH))
        if not len(at):
            return out
        odds = self.odds(codes, at)
        # A word's odds are those of its letters and of the space or end behind it.
        last = np.flatnonzero((codes[at] == ord(" ")) | (codes[at] == ord(END)))
        by_word = np.add.reduceat(odds, np.r_[0, last[:-1] + 1])
        ends = np.searchsorted(last, np.cumsum(np.maximum(sizes - (ORDER - 1), 0)))  # words up to the end of each text
        for i, (a, b) in enumerate(zip(np.r_[0, ends[:-1]].tolist(), ends.tolist(), strict=True)):
            if a < b:
                out[i] = summary(by_word[a:b])
        return out

    def probability(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(np.c_[np.ones(len(x)), x] @ self.weights, -30, 30)))


def summary(odds: np.ndarray) -> list[float]:
    """The evidence in the log-likelihood ratios of the words of a text."""
    n = len(odds)
    rising, run = np.sort(odds), np.r_[0.0, np.cumsum(odds)]
    best = np.cumsum(rising[::-1])  # sums of the 1, 2, .. most suspicious words
    speaking = n - int(np.searchsorted(rising, 0.0, "right"))
    few = [best[min(k, n) - 1] / k for k in FEW]
    shares = [best[k - 1] / k for k in (max(1, n // s) for s in SHARES)]
    stretches = [float((run[k:] - run[:-k]).max() if n > k else run[-1]) / k for k in STRETCHES]
    return [run[-1] / n, best[speaking - 1] / n if speaking else 0.0, *few, *shares, *stretches]


# -------------------------------------------------------------------------------------------------------- counting

def _described(h: list[np.ndarray], at: np.ndarray, most: int) -> dict:
    """For n-grams at some places, from order ``most`` down: gramK, the hash of the last K letters, and ctxK, that of its context."""
    return {f"{what}{k}": (h[k][at] if what == "gram" else h[k - 1][at - 1]).view(np.int64) for k in range(most, 0, -1) for what in ("gram", "ctx")}


def _columns(most: int) -> str:
    return ", ".join(f"gram{k} long, ctx{k} long" for k in range(most, 0, -1))


def class_counts(sample: DataFrame) -> DataFrame:
    """(y, text) -> y, the columns of each n-gram of ORDER letters, n."""

    def run(batches):
        for b in batches:
            for y, g in b.groupby("y"):
                for some in in_chunks(g["text"].tolist()):
                    codes, sizes = letters(some)
                    at = places(sizes)
                    if len(at):
                        h = grams(codes)
                        _, one, n = np.unique(h[ORDER][at], return_index=True, return_counts=True)
                        yield pd.DataFrame({"y": int(y), **_described(h, at[one], ORDER), "n": n})

    names = [c.split()[0] for c in _columns(ORDER).split(", ")]
    return sample.select("y", "text").mapInPandas(run, f"y int, {_columns(ORDER)}, n long").groupBy("y", *names).agg(F.sum("n").alias("n"))


def corpus_kinds(docs: DataFrame) -> DataFrame:
    """The different n-grams one letter longer than the shared orders in all documents, one row each."""
    longest = ORDER - OWN + 1

    def run(batches):
        met, known = Met(), np.zeros(0, np.uint64)
        for some in (part for b in batches for part in in_chunks(b["text"].tolist())):
            codes, sizes = letters(some)
            at = places(sizes)
            if not len(at):
                continue
            h = grams(codes, longest)
            asked = h[longest][at]
            _, missing = met.find(asked)
            kinds, one = np.unique(asked[missing], return_index=True)
            met.put(kinds)
            where = np.searchsorted(known, kinds)
            new = np.ones(len(kinds), bool)
            new[where < len(known)] = known[where[where < len(known)]] != kinds[where < len(known)]
            if new.any():
                yield pd.DataFrame(_described(h, at[missing[one[new]]], longest))
                known = np.insert(known, where[new], kinds[new]) if len(known) < MOST_KNOWN else kinds

    return docs.select("text").mapInPandas(run, _columns(longest)).dropDuplicates([f"gram{longest}"])


def _level(counted: DataFrame, k: int, asked: DataFrame | None = None) -> Level:
    """``counted``: (gramK, ctxK, n) one row for each n-gram of K letters."""
    contexts = counted.groupBy(f"ctx{k}").agg(F.sum("n").alias("total"), F.count(F.lit(1)).alias("kinds"))
    if asked is not None:
        contexts = contexts.join(F.broadcast(asked.select(f"ctx{k}").distinct()), f"ctx{k}")
        counted = counted.join(F.broadcast(asked.select(f"gram{k}").distinct()), f"gram{k}")
    g, c = counted.select(f"gram{k}", "n").toPandas(), contexts.select(f"ctx{k}", "total", "kinds").toPandas()
    return Level(Table(g[f"gram{k}"], g["n"]), Table(c[f"ctx{k}"], c["total"], c["kinds"]))


def continuation(kinds: DataFrame, k: int) -> DataFrame:
    """Different n-grams of K + 1 letters -> (gramK, ctxK, n): for each n-gram at their end the number of letters before it, and what
    lower orders need."""
    lower = [f"{w}{j}" for j in range(k, 0, -1) for w in ("gram", "ctx")]
    return kinds.groupBy(*lower).agg(F.count(F.lit(1)).alias("n"))


def fit_curve(x: np.ndarray, y: np.ndarray, steps: int = 60, ridge: float = 1e-2) -> np.ndarray:
    """Logistic regression by Newton steps, on columns brought to one scale."""
    middle, scale = (x.mean(axis=0), x.std(axis=0) + 1e-9) if len(x) else (np.zeros(x.shape[1]), np.ones(x.shape[1]))
    a = np.c_[np.ones(len(x)), (x - middle) / scale]
    w = np.zeros(a.shape[1])
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -30, 30)))
        h = (a * (p * (1 - p) + 1e-9)[:, None]).T @ a + ridge * np.eye(len(w))
        step = np.linalg.solve(h, a.T @ (y - p) - ridge * w)
        w += step
        if np.abs(step).max() < 1e-8:
            break
    slope = w[1:] / scale
    return np.r_[w[0] - slope @ middle, slope]


def train(docs: DataFrame, labels: DataFrame, most_per_class: int = MOST_PER_CLASS) -> Model:
    """What comes to the driver is bounded by the sample: its own n-grams, and of the counts over all documents those of n-grams
    and contexts that the sample holds."""
    small_batches(docs.sparkSession)
    rows = training_rows(docs, labels, "toxic", FOLDS, HELD_OUT, most_per_class)
    # A third of the sample is kept back from the models and fits the curve.
    part = (F.xxhash64("doc_id", F.lit("part")) % 3 == 0).alias("curve")
    sample = pin(rows.select("doc_id", "y", part, "text"))
    counted = pin(class_counts(sample.where(~F.col("curve"))))
    own: list[list[Level]] = []
    for y in (0, 1):
        mine, levels = counted.where(F.col("y") == y).drop("y"), []
        for k in range(ORDER, ORDER - OWN, -1):
            mine = mine if k == ORDER else continuation(mine, k)
            levels.append(_level(mine, k))
        own.append(levels)
    shared, kinds = [], pin(corpus_kinds(docs))
    asked = pin(counted.select(*[f"{w}{k}" for k in range(ORDER - OWN, 0, -1) for w in ("gram", "ctx")]).distinct())
    for k in range(ORDER - OWN, 0, -1):
        kinds = continuation(kinds, k)
        shared.append(_level(kinds, k, asked))
    model = Model(own, shared, max(1, len(shared[-1].count.keys)))
    held = docs.sparkSession.sparkContext.broadcast(model)

    def gather(batches):
        for b in batches:
            yield pd.DataFrame({"y": b["y"], "x": held.value.evidence(b["text"].tolist()).tolist()})

    got = sample.where("curve").select("y", "text").mapInPandas(gather, "y int, x array<double>").toPandas()
    x = np.array(got["x"].tolist(), dtype=np.float64).reshape(-1, WIDTH)
    y = got["y"].to_numpy(dtype=np.float64)
    order = np.lexsort((*x.T, y))
    model.weights = fit_curve(x[order], y[order])
    return model


def score(spark: SparkSession, model: Model, text: Column) -> Column:
    small_batches(spark)
    held = spark.sparkContext.broadcast(model)

    def run(texts: pd.Series) -> pd.Series:
        return pd.Series(held.value.probability(held.value.evidence(texts.tolist())))

    return F.pandas_udf(run, "double")(text)


def kept(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """The rows of ``docs`` whose score stays below the threshold, columns as they are."""
    s = fresh(docs, "score__")
    model = train(docs, labels)
    return docs.withColumn(s, score(docs.sparkSession, model, F.col("text"))).where(F.col(s) < threshold).drop(s)


def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = train(docs, table(spark, sf_dir, "labels"))
    scored = docs.select("doc_id", (id_crc(F.col("doc_id")) % FOLDS == HELD_OUT).alias("held_out"), score(spark, model, F.col("text")).alias("score"))
    return scored.withColumn("predicted", (F.col("score") >= THRESHOLD).cast("int"))
