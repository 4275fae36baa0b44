"""The pipeline's near-copy stage against all pairs of five-word shingle sets."""

import os
import time

import numpy as np
import pytest

import corpus_pipeline
from foldspan.llm import components, nearcopies, simhash

SCHEMA = "doc_id long, text string"


def brute(rows):
    sets = [frozenset(simhash.hashes(t, 5)) for _, t in rows]
    label = list(range(len(rows)))
    for i, a in enumerate(sets):
        for j, b in enumerate(sets[:i]):
            if (a == b or 10 * len(a & b) >= 8 * len(a | b)) and label[i] != label[j]:
                x, y = label[i], label[j]
                label = [min(x, y) if v in (x, y) else v for v in label]
    return {min(rows[i][0] for i in range(len(rows)) if label[i] == c) for c in set(label)}


def edited_copies():
    rng = np.random.default_rng(3)
    vocabulary = [f"w{i}" for i in range(4000)]
    base = [list(rng.choice(vocabulary, 400)) for _ in range(6)]
    texts = []
    for b in base[:3]:  # groups of copies with 1 to 14 edited words each
        for k in range(40):
            c = list(b)
            for at in rng.integers(0, len(c), 1 + k % 14):
                c[at] = f"x{rng.integers(10**6)}"
            texts.append(" ".join(c))
    texts += [" ".join(b) for b in base] + [" ".join(base[4][:200] + base[5][:200]), "", None, "two words", "Two  words"]
    return [(int(i), texts[n]) for n, i in enumerate(rng.permutation(len(texts)))]


@pytest.mark.parametrize("few", [100_000, 0])
def test_edited_copies_go(spark, monkeypatch, few):
    """Links contracted on the driver, and in rounds."""
    monkeypatch.setattr(nearcopies, "MOST_BROADCAST", few)
    rows = edited_copies()
    got = [r["doc_id"] for r in corpus_pipeline.one_of_each(spark, spark.createDataFrame(rows, SCHEMA), "").collect()]
    assert sorted(got) == sorted(brute(rows))


def test_few_shuffles(spark):
    """Spark's driver keeps a thread a minute for each shuffle and each query, so many of them take its memory; 197 when all was done in rounds."""
    made = spark.sparkContext._jsc.sc().newShuffleId
    rows, before = spark.createDataFrame(edited_copies(), SCHEMA), made()
    nearcopies.deduplicated(rows).collect()
    assert made() - before < 150


def test_components_on_the_driver(spark):
    rng = np.random.default_rng(5)
    ids = rng.integers(-(2**63), 2**63 - 1, 300)
    edges = [(int(ids[i]), int(ids[j])) for i, j in rng.integers(0, 300, (200, 2))] + [(int(ids[k]), int(ids[k + 1])) for k in range(250, 290)]
    frame = spark.createDataFrame([*edges, *edges[:9]], "u long, v long")
    got = [sorted(map(tuple, components.connected(frame, few=few).collect())) for few in (10**6, 10, 0)]
    assert got[0] == got[1] == got[2] and len(got[0]) > 200
    assert components.connected(frame.limit(0), few=9).count() == 0


def test_a_pair_comes_once(spark, monkeypatch):
    """A bucket whose members stay apart: all pairs are compared, none in two rounds."""
    rng = np.random.default_rng(6)
    sets = spark.createDataFrame([(k, rng.choice(60, 30, replace=False).tolist()) for k in range(70)], "key long, items array<long>")
    members = sets.selectExpr("0 as band", "7L as bucket", "key", "30 as n", "array(7L) as buckets")
    rounds, checked = [], nearcopies.checked
    monkeypatch.setattr(nearcopies, "checked", lambda pairs, sets: rounds.append(list(map(tuple, pairs.collect()))) or checked(pairs, sets))
    assert nearcopies.links(members, sets) is None
    assert sorted(sum(rounds[2:], [])) == [(i, j) for i in range(70) for j in range(i)]


def test_given_documents(spark):
    d = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = [(r["doc_id"], r["text"]) for r in d.select("doc_id", "text").collect()]
    assert {r["doc_id"] for r in nearcopies.deduplicated(d).select("doc_id").collect()} == brute(rows)


def test_checked_pairs_both_ways(spark, monkeypatch):
    rng = np.random.default_rng(4)
    base = rng.integers(-(2**62), 2**62, 60)
    sets = {k: sorted(set(rng.choice(base, int(rng.integers(40, 60)), replace=False).tolist())) for k in range(40)}
    frame = spark.createDataFrame([(k, v) for k, v in sets.items()], "key long, items array<long>")
    pairs = [(i, j) for i in sets for j in range(i)]
    want = {(i, j) for i, j in pairs if 10 * len(set(sets[i]) & set(sets[j])) >= 8 * len(set(sets[i]) | set(sets[j]))}
    assert 0 < len(want) < len(pairs)
    given = spark.createDataFrame(pairs, "u long, v long")
    for dense in (10**9, 1):
        monkeypatch.setattr(nearcopies, "DENSE", dense)
        assert {tuple(r) for r in nearcopies.checked(given, frame).collect()} == want
    assert nearcopies.checked(given.limit(0), frame).count() == 0


def shuffle_files(spark):
    """Names of the shuffle files on this machine's disk."""
    dirs = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().localDirs()
    return {f for top in dirs for _, _, names in os.walk(top.getPath()) for f in names if f.startswith("shuffle_")}


def test_shuffle_files_go_with_their_query(spark):
    name = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    texts = [" ".join(f"w{(7 * i + k) % 50}" for k in range(60 + i % 3)) for i in range(40)]
    rows = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], SCHEMA)
    setting, before = spark.conf.get(name, None), shuffle_files(spark)
    stay = nearcopies.deduplicated(rows)
    for _ in range(40):  # files are removed in the background
        left = shuffle_files(spark) - before
        if not left:
            break
        time.sleep(0.5)
    assert not left and spark.conf.get(name, None) == setting
    assert {r["doc_id"] for r in stay.collect()} == brute(list(enumerate(texts)))
