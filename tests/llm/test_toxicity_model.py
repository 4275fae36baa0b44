"""The toxicity model against the same model in plain Python, on strings."""

import math
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from foldspan.llm import toxicity
from foldspan.llm.toxicity import DISCOUNT, END, ORDER, OWN, START

RNG = np.random.default_rng(5)
PLAIN, BAD = ["ana", "banana", "nab", "été", "bob", "a"], ["vile", "evil", "veil"]


def texts():
    out = []
    for i in range(90):
        some = list(RNG.choice(PLAIN, int(RNG.integers(1, 30))))
        if i % 3 == 0:
            some[:2] = list(RNG.choice(BAD, 2))
        out.append((i, (", ".join(some) + "!").upper() if i % 5 else " \n".join(some)))
    return [*out, (90, None), (91, ""), (92, "123 ?"), (None, "banana evil")]


def spelled(text):
    found = " ".join(toxicity.words(text))
    return START * (ORDER - 1) + found + END if found else ""


def all_grams(text, k):
    s = spelled(text)
    return [s[i - k + 1 : i + 1] for i in range(ORDER - 1, len(s))]


class Brute:
    """Kneser-Ney by dictionaries; ``counts``: for each order, longest first, the n-gram counts of what it is interpolated from."""

    def __init__(self, own, shared, letters):
        self.levels = [[(c, self.contexts(c)) for c in own], shared]
        self.letters = letters

    @staticmethod
    def contexts(counts):
        total, kinds = Counter(), Counter()
        for g, n in counts.items():
            total[g[:-1]] += n
            kinds[g[:-1]] += 1
        return total, kinds

    def p(self, gram):
        p = 1 / (self.letters + 1)
        for counts, (total, kinds) in [*reversed(self.levels[1]), *reversed(self.levels[0])]:
            g = gram[-(len(next(iter(counts)))) :] if counts else gram
            if total.get(g[:-1]):
                p = (max(counts.get(g, 0) - DISCOUNT, 0) + DISCOUNT * kinds[g[:-1]] * p) / total[g[:-1]]
        return p


def brute_models(rows, labelled):
    """(ordinary, toxic): ``labelled`` are the (text, y) that the models learn from."""
    own = []
    for y in (0, 1):
        levels = [Counter(g for t, z in labelled if z == y for g in all_grams(t, ORDER))]
        for _ in range(OWN - 1):
            levels.append(Counter(g[1:] for g in levels[-1]))
        own.append(levels)
    corpus = {g for _, t in rows for g in all_grams(t, ORDER - OWN + 1)}
    sample = {g for t, _ in labelled for g in all_grams(t, ORDER)}
    shared = []
    for k in range(ORDER - OWN, 0, -1):
        counts = Counter(g[1:] for g in corpus)
        total, kinds = Brute.contexts(counts)
        needed = {g[-k:] for g in sample}
        shared.append(({g: n for g, n in counts.items() if g in needed}, (total, kinds)))
        corpus = set(counts)
    return [Brute(levels, shared, len(shared[-1][0])) for levels in own]


def test_model_by_brute_force(spark):
    rows = texts()
    docs = spark.createDataFrame([(i, t, 0) for i, t in rows], "doc_id long, text string, y int")
    labels = spark.createDataFrame([(i, int(i % 3 == 0)) for i, _ in rows if i is not None and i < 80], "doc_id long, toxic int")
    model = toxicity.train(docs, labels)
    known = toxicity.training_rows(docs, labels, "toxic", toxicity.FOLDS, toxicity.HELD_OUT, 10**6)
    learnt = [(r["text"], r["y"]) for r in known.where(F.xxhash64("doc_id", F.lit("part")) % 3 != 0).collect()]
    assert {y for _, y in learnt} == {0, 1}
    ordinary, toxic = brute_models(rows, learnt)
    odds = lambda g: math.log(toxic.p(g)) - math.log(ordinary.p(g))
    asked = [t for _, t in rows] + ["unseen Größe letters", "evil evil evil " * 40, "ana\t\tbob"]
    got = model.evidence(asked)
    for t, mine in zip(asked, got, strict=True):
        if not spelled(t):
            assert not mine.any()
            continue
        by_word, grams = [], all_grams(t, ORDER)
        for g in grams:
            if not by_word or by_word[-1][1]:
                by_word.append([0.0, False])
            by_word[-1][0] += odds(g)
            by_word[-1][1] = g[-1] in (" ", END)
        assert len(by_word) == len(toxicity.words(t))
        assert mine == pytest.approx(brute_summary([o for o, _ in by_word]), abs=1e-9)
        assert mine[0] * len(by_word) == pytest.approx(sum(map(odds, grams)), abs=1e-9)  # the two log-likelihoods


def brute_summary(odds):
    n, falling = len(odds), sorted(odds, reverse=True)
    speaking = [o for o in falling if o > 0]
    out = [sum(odds) / n, sum(speaking) / n]
    out += [sum(falling[:k]) / k for k in toxicity.FEW]
    out += [sum(falling[:k]) / k for k in (max(1, n // s) for s in toxicity.SHARES)]
    for k in toxicity.STRETCHES:
        out.append((max(sum(odds[i : i + k]) for i in range(n - k + 1)) if n > k else sum(odds)) / k)
    return out


def test_probabilities_sum_to_one():
    rows = [(i, t) for i, t in texts()]
    labelled = [(t, int(i % 3 == 0)) for i, t in rows if i is not None]
    for model in brute_models(rows, labelled):
        letters = model.levels[1][-1][0]  # all letters there are, the end included
        for context in {g[:-1] for g in list(model.levels[0][0][0])[:50]}:
            total = sum(model.p(context + x) for x in letters)
            assert 0.9 < total <= 1 + 1e-9  # the rest is kept for a letter never seen


def test_neighbours_count():
    together, apart = np.full(44, -0.5), np.full(44, -0.5)
    together[:4], apart[[4, 14, 24, 34]] = 1.0, 1.0
    a, b = toxicity.summary(together), toxicity.summary(apart)
    assert len(a) == len(b) == toxicity.WIDTH
    assert a[: -len(toxicity.STRETCHES)] == pytest.approx(b[: -len(toxicity.STRETCHES)]) and a != pytest.approx(b)


def test_sample_bound():
    assert toxicity.MOST_PER_CLASS == 5_000


def test_tables():
    keys = RNG.integers(-(2**63), 2**63 - 1, 500)
    held = toxicity.Table(keys, np.arange(500))
    assert held.get(keys.view(np.uint64))[0].tolist() == list(range(500))
    assert held.get(np.array([1, 2], np.uint64))[0].tolist() == [0, 0]
    assert toxicity.Table([], []).get(np.array([1], np.uint64))[0].tolist() == [0]


def test_rolling_hashes():
    codes = np.frombuffer("abcabcabx".encode("utf-32-le"), "<u4")
    h = toxicity.grams(codes)
    assert h[3][2] == h[3][5] == toxicity.hash_of("abc") != h[3][8] and h[2][1] == toxicity.hash_of("ab")
    assert len({int(x) for k in range(1, 6) for x in h[k][k - 1 :]}) == len({"abcabcabx"[i : i + k] for k in range(1, 6) for i in range(10 - k)})


def small_model(learnt):
    """A model of made-up counts."""
    codes, sizes = toxicity.letters(learnt)
    at = toxicity.places(sizes)
    h = toxicity.grams(codes)

    def level(k, n):
        kinds, one = np.unique(h[k][at], return_index=True)
        contexts = np.unique(h[k - 1][at[one] - 1])
        return toxicity.Level(toxicity.Table(kinds.view(np.int64), np.full(len(kinds), n)), toxicity.Table(contexts.view(np.int64), np.full(len(contexts), 40 + n), np.full(len(contexts), 3)))

    return toxicity.Model([[level(5, 2), level(4, 3)], [level(5, 7), level(4, 1)]], [level(k, 4) for k in (3, 2, 1)], 30)


def test_known_grams_are_not_looked_up_again(monkeypatch):
    learnt = [t for _, t in texts()]
    model, asked = small_model(learnt), [*learnt, "unseen Größe letters"]
    first = model.evidence(asked)
    assert np.abs(first).max() > 0
    monkeypatch.setattr(toxicity.Table, "get", lambda *_: pytest.fail("looked up again"))
    assert (model.evidence(asked[::-1]) == first[::-1]).all()


def test_forgotten_grams_are_worked_out_again(monkeypatch):
    learnt = [t for _, t in texts()]
    asked = [*learnt, "unseen Größe letters"]
    want = small_model(learnt).evidence(asked)
    for bits in (1, 4):
        monkeypatch.setattr(toxicity, "SLOT_BITS", bits)
        model = small_model(learnt)
        assert (model.evidence(asked) == want).all() and (model.evidence(asked[::-1]) == want[::-1]).all()
    assert model.met and model.__getstate__()["met"] is None


def test_nothing_is_met_at_first():
    met = toxicity.Met(3)
    keys = np.sort(np.r_[met.keys, RNG.integers(0, 2**63, 50).astype(np.uint64) * np.uint64(2), np.uint64(0)])
    keys = np.setdiff1d(keys, met.keys)
    assert len(met.find(keys)[1]) == len(keys)
    slots, which = met.put(keys)
    assert len(set(slots.tolist())) == len(slots) and set(met.keys[slots].tolist()) == set(keys[which].tolist())
    assert len(met.find(keys)[1]) == len(keys) - len(which)
    assert len(toxicity.Met(3).find(np.zeros(1, np.uint64))[1]) == 1


def test_ascii_words():
    every = "".join(map(chr, range(128)))
    for t in [every, " ".join(every), every[::-1] + "ab_C9d", "", None, "  ", "İı ǅ x", "a\x1cb"]:
        assert toxicity.spaced(t) == " ".join(toxicity.words(t))
