"""What queries without SQL compute, against plain Python; and the columns that SQL can say, against DuckDB."""

import math
import re
import zlib
from collections import Counter

import duckdb
import numpy as np
import pytest

from foldspan.llm import digest, media, mixing, quality
from foldspan.llm.digest import FILTER_BITS, HASHES, LEAST, LEVELS, PER_FILTER, SCALES

SF = "/root/testdata/sf0.001"
RNG = np.random.default_rng(12)
TEXTS = [" ".join("".join(RNG.choice(list("abcdeé "), int(RNG.integers(2, 9)))) for _ in range(int(n))) for n in RNG.integers(1, 260, 40)]
TEXTS += ["", None, "a" * 400, "ab" * 300, "x", "é" * 70, "The End.\n\nThe End.\nGo!! Go!! 12 3,4 ++", "UPPER lower Title\n" * 30]


# -------------------------------------------------------------------------------------------------------- op9


def level(window):
    counts = Counter(window)
    steps = digest._entropy_steps(len(window))
    h = math.log2(len(window)) - sum(int(steps[c]) for c in counts.values()) / ((1 << 20) * len(window))
    return min(max(int(np.rint(h / math.log2(len(window)) * LEVELS)), 0), LEVELS)


def window_hash(window):
    mask = (1 << 64) - 1
    h = []
    for b in window:
        x = (b + 1) * 0x9E3779B97F4A7C15 & mask
        h.append(x ^ x >> 31)
    base = 0xD6E8FEB86659FD93
    while len(h) > 1:
        h = [(h[i] * base + h[i + 1]) & mask for i in range(0, len(h), 2)]
        base = base * base & mask
    x = h[0]
    return ((x ^ x >> 29) * 0xBF58476D1CE4E5B9 + len(window)) & mask


def brute_features(raw, ranks):
    """Hashes of the features of a text, in order, each once."""
    out = []
    for (w, run, points, below), rank in zip(SCALES, ranks, strict=True):
        if len(raw) >= below:
            continue
        data = raw.ljust(LEAST, b"\0") if w + run > len(raw) or below > 1 << 60 else raw
        order = [rank[level(data[i : i + w])] for i in range(len(data) - w + 1)]
        got = Counter()
        for i in range(len(order) - run + 1):
            got[min(range(i, i + run), key=lambda j: (order[j], j))] += 1
        chosen = [i for i in range(len(order)) if got[i] >= points] or sorted(got)
        out += [window_hash(data[i : i + w]) for i in chosen]
    return list(dict.fromkeys(out))


def brute_filters(features):
    filters = [features[i : i + PER_FILTER] for i in range(0, len(features), PER_FILTER)] or [[]]
    return [(len(f), {h >> 11 * k & FILTER_BITS - 1 for h in f for k in range(HASHES)}) for f in filters]


def brute_digest(filters):
    out = b""
    for n, bits in filters:
        packed = bytearray(FILTER_BITS // 8)
        for b in bits:
            packed[b // 8] |= 128 >> b % 8
        out += n.to_bytes(2, "little") + bytes(packed)
    return out


def brute_likeness(a, b):
    na, nb = sum(n for n, _ in a), sum(n for n, _ in b)
    if not na or not nb:
        return float(na == nb)
    if (na, brute_digest(a)) > (nb, brute_digest(b)):
        a, b = b, a
    total = 0.0
    for n, bits in a:
        best = 0.0
        for _, other in b:
            ca, cb, both = len(bits), len(other), len(bits & other)
            chance, most = ca * cb / FILTER_BITS, min(ca, cb)
            floor = min(chance + 2 * math.sqrt(max(chance * (1 - ca / FILTER_BITS) * (1 - cb / FILTER_BITS), 1e-9)), most)
            found = min(max((both - floor) / max(most - floor, 1e-9), 0.0), 1.0) if most > floor else float(both >= most)
            best = max(best, found if most >= ca else found * cb / ca)
        total += n * min(1.0, best)
    return min(max(total / sum(n for n, _ in a), 0.0), 1.0)


def test_digests_by_brute_force(spark):
    rows = list(enumerate(TEXTS))
    raws = [(t or "").encode() for t in TEXTS]
    counts = [Counter(level(d[i : i + w]) for d in (r.ljust(LEAST, b"\0") for r in raws) for i in range(len(d) - w + 1)) for w, *_ in SCALES]
    ranks = []
    for c in counts:
        place = {lev: i for i, (_, lev) in enumerate(sorted((n, lev) for lev, n in c.items()))}
        ranks.append([place.get(lev, LEVELS) for lev in range(LEVELS + 1)])
    prints = {t: brute_filters(brute_features((t or "").encode(), ranks)) for t in TEXTS}
    got = {r["doc_id"]: r for r in digest.digests(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    for i, t in rows:
        text, following = t or "", TEXTS[i - 1] or ""  # falling ids; the last is followed by the first
        made = text[: len(text) - len(text) // 2] + following[: len(text) // 2]
        edited = brute_filters(brute_features(made.encode(), ranks))
        assert got[i]["fingerprint"] == brute_digest(prints[t]).hex() and got[i]["edited_fingerprint"] == brute_digest(edited).hex()
        assert got[i]["near_edited"] == pytest.approx(brute_likeness(prints[t], edited), abs=1e-5)
        assert got[i]["near_next"] == pytest.approx(brute_likeness(prints[t], prints[TEXTS[i - 1]]), abs=1e-5)


# -------------------------------------------------------------------------------------------------------- op2


def brute_statistics(text):
    """Each statistic by its own plain definition."""
    text = text or ""
    raw, words = text.encode(), text.split()
    if not words:
        return {"chars": len(text)}
    n, size, lines = len(words), len(raw), [x for x in text.split("\n") if x.strip()]
    kinds = Counter("digit" if chr(b).isdigit() else "blank" if b in (9, 10, 11, 12, 13, 32) else "symbol" if 33 <= b < 127 and not chr(b).isalnum() else "other" if b < 128 else "high" for b in raw)
    run = longest = 1
    for a, b in zip(words, words[1:], strict=False):
        run = run + 1 if a == b else 1
        longest = max(longest, run)
    ends = [w[-1] for w in words if not w[-1].isalnum()]
    freq = Counter(raw)
    return {
        "chars": math.log1p(len(text)), "words": math.log1p(n), "word_mean": sum(map(len, words)) / n, "word_max": math.log1p(max(map(len, words))), "distinct": len(set(words)) / n,
        "top_word": max(Counter(words).values()) / n, "distinct_pairs": len(set(zip(words, words[1:], strict=False))) / max(1, n - 1), "repeat_run": math.log(longest),
        "upper": sum(65 <= b <= 90 for b in raw) / size, "capital_words": sum(w.isupper() for w in words) / n, "digits": kinds["digit"] / size, "blanks": kinds["blank"] / size, "symbols": kinds["symbol"] / size,
        "marks_per_word": kinds["symbol"] / n, "doubled_marks": len(re.findall(r"([^\w\s])\1", text)) / n, "lines": math.log1p(len(lines)), "line_repeats": 1 - len(set(lines)) / len(lines),
        "line_mean": math.log1p(len(text) / len(lines)), "deflated": len(zlib.compress(raw, 1)) / size, "entropy": -sum(c / size * math.log2(c / size) for c in freq.values()), "ends_with_mark": len(ends) / n,
        "other_ends": sum(e not in ".,;:!?\"')" for e in ends) / n, "no_letter_words": sum(not any(c.isalpha() for c in w) for w in set(words)) / len(set(words)), "beyond_ascii": kinds["high"] / size, "pair_repeats_near": longest / n,
    }


def test_statistics_by_brute_force():
    for t in TEXTS:
        got = dict(zip(quality.FEATURES, quality.statistics(t), strict=True))
        want = {f: 0.0 for f in quality.FEATURES} | brute_statistics(t)
        assert got == pytest.approx(want, abs=1e-9), t


# -------------------------------------------------------------------------------------------- columns SQL can say


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    c.execute(f"create view documents as select * from '{SF}/documents.parquet'")
    return c


def test_sizes_and_targets_by_sql(spark, con):
    got = sorted((r["doc_id"], r["size"], r["source_size"], r["target"]) for r in mixing.op4_source_mix(spark, SF).collect())
    sizes = con.execute(r"""SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS size FROM documents""").fetchall()
    total: dict = {}
    for _, s, n in sizes:
        total[s] = total.get(s, 0) + n
    order = sorted((s for s in total if s is not None), key=lambda s: s.encode()) + [None] * (None in total)
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(order)}
    left, open_, target = 1.5 * sum(total.values()), set(order), dict.fromkeys(order, 0.0)
    while open_ and left > 1e-6:
        share, spent = {s: left * weight[s] / sum(weight[o] for o in open_) for s in open_}, 0.0
        for s in list(open_):
            add = min(share[s], 2 * total[s] - target[s])
            target[s] += add
            spent += add
            if target[s] >= 2 * total[s] - 1e-9:
                open_.remove(s)
        left -= spent
    assert [g[:3] for g in got] == sorted((i, n, total[s]) for i, s, n in sizes)
    assert [g[3] for g in got] == pytest.approx([target[s] for _, s, _ in sorted(sizes)], abs=0.01)


def test_payloads_by_sql(spark, con):
    want = con.execute("""SELECT doc_id, n, CAST(length(p) AS BIGINT), sha256(p) FROM (SELECT doc_id, strlen(t) AS n, t || repeat(' ', CAST(CASE WHEN strlen(t) = 0 THEN 192 ELSE (192 - strlen(t) % 192) % 192 END AS BIGINT)) AS p
        FROM (SELECT doc_id, coalesce(text, '') AS t FROM documents)) ORDER BY doc_id""").fetchall()
    got = media.op8_flac_media(spark, SF).select("doc_id", "n_bytes", "payload_bytes", "payload_sha256").orderBy("doc_id").collect()
    assert [(r[0], r[1], r[3]) for r in got] == [(r[0], r[1], r[3]) for r in want]
    assert all(r["payload_bytes"] % 192 == 0 and 0 <= r["payload_bytes"] - max(r["n_bytes"], 1) < 192 for r in got)


def test_edited_texts_by_sql(spark, con):
    want = con.execute("""SELECT doc_id, length(t) AS n, sha256(left(t, CAST(length(t) - length(t) // 2 AS BIGINT)) || left(f, CAST(length(t) // 2 AS BIGINT))) FROM (SELECT doc_id, coalesce(text, '') AS t,
        coalesce(lead(coalesce(text, '')) OVER (ORDER BY doc_id DESC), first_value(coalesce(text, '')) OVER (ORDER BY doc_id DESC)) AS f FROM documents) ORDER BY doc_id""").fetchall()
    got = digest.op9_rare_feature_digest(spark, SF).select("doc_id", "n_chars", "edited_sha256").orderBy("doc_id").collect()
    assert [tuple(r) for r in got] == want
