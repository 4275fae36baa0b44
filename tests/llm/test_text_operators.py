"""Licence scan, classifiers, mixing, SimHash classes and packing against brute force."""

import glob
import os
import zlib

import duckdb
import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from foldspan.llm import labelled, licenses, mixing, packing, quality, simhash, tokens, toxicity
from foldspan.llm.common import dense_index, pin
from foldspan.llm.registry import ORACLE_SQL, QUERIES

SF = "/root/testdata/sf0.01"
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, score double, fingerprint string, piece int, copies int"


def docs_of(spark, texts, sources=None):
    rows = [(i, t, "en", (sources or ["s"] * len(texts))[n], 0, 0.5, "x", 1, 1) for n, (i, t) in enumerate(texts)]
    return spark.createDataFrame(rows, SCHEMA)


ODD = [(1, None), (2, ""), (3, "   \n\t "), (4, "one"), (4, "one"), (None, "two words"), (5, "é" * 50_000 + " end"), (6, "a b c d e f " * 300), (7, "A B C D E F " * 300)]


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for f in glob.glob(f"{SF}/*.parquet"):
        c.execute(f"create view {os.path.basename(f)[:-8]} as select * from '{f}'")
    return c


@pytest.mark.parametrize("name", sorted(ORACLE_SQL))
def test_sql(spark, con, name):
    got, want = QUERIES[name](spark, SF).toPandas(), con.execute(ORACLE_SQL[name]).df()
    assert len(got) == len(want) and sorted(got.columns) == sorted(want.columns)
    assert _equal(got, want)


def _equal(a, b):
    a, b = (f[sorted(f.columns)].sort_values([c for c in f.columns if c.endswith("_id")][0]).reset_index(drop=True) for f in (a, b))
    for c in a.columns:
        x, y = a[c], b[c]
        if x.dtype.kind in "fi" or y.dtype.kind in "fi":
            assert np.allclose(x.astype("Float64").to_numpy(float, na_value=-1), y.astype("Float64").to_numpy(float, na_value=-1)), c
        else:
            assert x.tolist() == y.tolist(), c
    return True


# ----------------------------------------------------------------------------------------------------- licences


def test_licence_phrases_and_notices(spark):
    mit = licenses.NOTICES[0][0]
    texts = [(1, "Under the MIT-License, the mit license!"), (2, "GNU General Public"), (3, mit.replace("software", "really new software").upper()), (4, " ".join(mit.split()[:9])), (5, "cc by nc 4.0 / CC_BY")]
    got = {r["doc_id"]: r for r in licenses.scan(docs_of(spark, texts)).collect()}
    label = lambda i: sorted({s["label"] for s in got[i]["spans"]})
    assert label(1) == ["mit"] and [s["first_word"] for s in got[1]["spans"]] == [2, 5]
    assert label(2) == [] and 0 < got[2]["best"] < 1
    assert label(3) == ["mit"] and got[3]["best"] < 1  # words put in between: two diagonals merged
    assert label(4) == [] and label(5) == ["cc-by", "cc-by-nc"]
    assert got[2]["n_words"] == 3


def test_licence_odd_rows(spark):
    got = licenses.scan(docs_of(spark, ODD)).collect()
    assert len(got) == len(ODD) and sum(r["doc_id"] is None for r in got) == 1
    assert licenses.scan(docs_of(spark, ODD).limit(0)).count() == 0


# -------------------------------------------------------------------------------------------------- classifiers


def held_out_auc(df, labels, column):
    m = df.merge(labels, on="doc_id")
    m = m[m["held_out"]]
    y, r = m[column].to_numpy(), m["score"].rank().to_numpy()
    n1 = y.sum()
    return (r[y == 1].sum() - n1 * (n1 + 1) / 2) / (n1 * (len(y) - n1))


@pytest.mark.parametrize("name,column,folds,out,least", [("op2_quality", "quality", 5, 0, 0.97), ("op7_toxicity", "toxic", 4, 2, 0.9)])
def test_held_out(spark, name, column, folds, out, least):
    sf = "/root/testdata/sf0.1"
    got = QUERIES[name](spark, sf).toPandas()
    assert len(got) == 10_000 and got["score"].between(0, 1).all()
    assert (got["held_out"] == [zlib.crc32(str(i).encode()) % folds == out for i in got["doc_id"]]).all()
    assert (got["predicted"] == (got["score"] >= 0.3)).all()
    assert held_out_auc(got, spark.read.parquet(f"{sf}/labels.parquet").toPandas(), column) > least


def test_training_rows(spark):
    d = docs_of(spark, [(i, f"text {i}") for i in range(40)] + [(None, "x")])
    lab = spark.createDataFrame([(i, i % 2, 0) for i in range(40)] + [(3, None, 0), (None, 1, 1), (0, 1, 0)], "doc_id long, quality int, toxic int")
    got = labelled.training_rows(d, lab, "quality", 5, 0, 6).collect()
    assert all(zlib.crc32(str(r["doc_id"]).encode()) % 5 for r in got)
    assert max(sum(r["y"] == c for r in got) for c in (0, 1)) == 6
    assert quality.train(d, lab.limit(0)).probability(np.zeros((2, len(quality.FEATURES)))).tolist() == [0.5, 0.5]


def test_classifiers_take_odd_rows(spark):
    d = docs_of(spark, ODD)
    lab = spark.createDataFrame([(1, 0, 1), (4, 1, 0)], "doc_id long, quality int, toxic int")
    for kept in (quality.kept, toxicity.kept):
        out = kept(d, lab)
        assert out.columns == d.columns and out.count() <= len(ODD)
        assert kept(d.limit(0), lab).count() == 0


def test_trees_by_brute_force():
    rng = np.random.default_rng(2)
    x = rng.normal(size=(600, 3))
    y = ((x[:, 0] > 0.2) ^ (x[:, 1] > 0)).astype(float)
    f = quality.fit_forest(x, y, trees=40, depth=3)

    def walk(row):
        total = f.base
        for t in range(len(f.leaf)):
            node = 0
            for _ in range(f.depth):
                node = 2 * node + 1 + int(row[f.feature[t, node]] > f.threshold[t, node])
            total += f.leaf[t, node - (2**f.depth - 1)]
        return total

    assert np.allclose(f.margin(x[:50]), [walk(r) for r in x[:50]])
    assert ((f.probability(x) > 0.5) == y).mean() > 0.97


# ------------------------------------------------------------------------------------------------------- mixing


def test_mix_by_brute_force(spark):
    rng = np.random.default_rng(4)
    names = ["b", "a", None, "é", "Z"]
    rows = [(i, names[int(rng.choice(5, p=[0.4, 0.3, 0.1, 0.1, 0.1]))], int(rng.integers(0, 200))) for i in range(900)]
    df = spark.createDataFrame(rows + rows[:5], "doc_id long, source string, size long")
    got = mixing.mix(df, fan=16).toPandas()
    order = sorted((n for n in names if n is not None), key=lambda s: s.encode()) + [None]
    weight = {s: mixing.WEIGHTS[i % 3] for i, s in enumerate(order)}
    size = {s: sum(z for _, t, z in rows + rows[:5] if t == s) for s in order}
    left, open_, target = 1.5 * sum(size.values()), set(order), dict.fromkeys(order, 0.0)
    while open_ and left > 1e-6:
        share, spent = {s: left * weight[s] / sum(weight[o] for o in open_) for s in open_}, 0.0
        for s, v in share.items():
            add = min(v, 2 * size[s] - target[s])
            target[s] += add
            spent += add
        open_ = {s for s in open_ if target[s] < 2 * size[s] - 1e-9}
        left -= spent
    for s in order:
        part = got[got["source"].isna()] if s is None else got[got["source"] == s]
        assert abs(part["target"].iloc[0] - target[s]) < 1e-6
        taken = (part["size"] * part["rows"] * part["copies"]).sum()
        assert abs(taken - target[s]) <= 30
    assert got["copies"].max() <= 2 and got["rows"].sum() == 905
    again = mixing.mix(df.repartition(7), fan=16).toPandas()
    assert sorted(map(str, got[["doc_id", "copies"]].values.tolist())) == sorted(map(str, again[["doc_id", "copies"]].values.tolist()))


def test_mixed_documents_odd_rows(spark):
    d = docs_of(spark, ODD, ["a", "b", None, "a", "a", "b", "a", None, "b"])
    out = mixing.mixed_documents(d)
    assert out.columns == d.columns
    assert mixing.mixed_documents(d.limit(0)).count() == 0
    assert mixing.mix(spark.createDataFrame([(1, "a", 0)], "doc_id long, source string, size long")).first()["copies"] == 0


# ------------------------------------------------------------------------------------------------------ SimHash


def brute_prints(texts):
    out = []
    for t in texts:
        w = (t or "").encode().lower().split()
        sh = [b" ".join(w[i : i + 3]) for i in range(len(w) - 2)] if len(w) >= 3 else [b" ".join(w)] if w else []
        h = [xxhash.xxh64_intdigest(x, seed=42) for x in sh]
        out.append(sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h)))
    return out


def brute_classes(prints, budget=2):
    label = list(range(len(prints)))
    for i in range(len(prints)):
        for j in range(i):
            if (prints[i] ^ prints[j]).bit_count() <= budget and label[i] != label[j]:
                a, b = label[i], label[j]
                label = [min(a, b) if x in (a, b) else x for x in label]
    return label


def test_fingerprints(spark):
    got = docs_of(spark, ODD).select(simhash.simhash64("text").alias("f")).collect()
    assert [r["f"] % (1 << 64) for r in got] == brute_prints([t for _, t in ODD])


@pytest.mark.parametrize("leaf_rows,budget", [(3, 2), (10**6, 2), (3, 3), (10**6, 5), (10**6, 0)])
def test_classes_by_brute_force(spark, leaf_rows, budget):
    rng = np.random.default_rng(9)
    base = [int(x) for x in rng.integers(0, 1 << 63, 12)]
    prints = {0}
    for b in base:  # chains and clusters of close fingerprints
        x = b
        for _ in range(12):
            x ^= 1 << int(rng.integers(64))
            prints.add(x)
            prints.add(b ^ (1 << int(rng.integers(64))) ^ (1 << int(rng.integers(64))))
    values = sorted(prints)
    signed = [v - (1 << 64) if v >> 63 else v for v in values]
    from foldspan.llm.components import connected

    edges = pin(simhash.links(spark.createDataFrame([(v,) for v in signed], "fp long"), leaf_rows=leaf_rows, bucket_rows=50, budget=budget))
    got = {r["node"]: r["label"] for r in connected(edges).collect()}
    want = brute_classes(values, budget)
    mine = [got.get(v, v) for v in signed]
    assert len(set(zip(mine, want, strict=True))) == len(set(mine)) == len(set(want))


def test_deduplication(spark):
    d = docs_of(spark, ODD)
    out = simhash.deduplicated(d)
    assert out.columns == d.columns
    # Texts without words are one class, equal rows are one class, letter case does not count.
    assert sorted((r["doc_id"] is None, r["doc_id"] or 0) for r in out.collect()) == [(False, 1), (False, 4), (False, 5), (False, 6), (True, 0)]
    assert simhash.deduplicated(d.limit(0)).count() == 0
    c = {(r["doc_id"], r["component_id"]) for r in simhash.classes(d).collect()}
    assert {(2, 1), (3, 1), (4, 4), (7, 6)} <= c and (None, None) in c


# ------------------------------------------------------------------------------------------------------ packing


def test_ids_are_those_of_the_tokenizers_file():
    exact = tokens._exact(tokens.VOCABULARY)
    for t in ["", "a  b c d", "x <|endoftext|> y", "it's 12 345½ ǘ", "\x1c\x85​", "日本語 テスト", "a" * 3000, " \n\n \t", "👍🏽 ok"]:
        assert tokens.encode(t).tolist() == exact.encode(t, add_special_tokens=False).ids


@pytest.mark.parametrize("n,want", [(1, [(0, 1)]), (1024, [(0, 1024)]), (1025, [(0, 1), (1, 1024)]), (2048, [(0, 1024), (1024, 1024)]), (2500, [(0, 452), (452, 1024), (1476, 1024)])])
def test_cut(n, want):
    assert tokens.cut(n, 1024) == want


@pytest.mark.parametrize("seed", range(6))
def test_plan_is_a_packing(seed):
    rng = np.random.default_rng(seed)
    sizes = [rng.integers(1, 1025, 700), rng.integers(300, 700, 500), rng.integers(1, 60, 900), np.full(333, 343), np.array([1024] * 5 + [1] * 3), np.array([], int)][seed]
    counts = {int(k): int((sizes == k).sum()) for k in set(sizes.tolist())}
    segments, bins = packing.plan_bins(counts)
    fill: dict = {}
    for length, _, n, first, each, place in segments:
        for j in range(n):
            fill.setdefault(first + j // each, []).append((place + j % each * length, length))
    assert sum(len(v) for v in fill.values()) == len(sizes) and len(fill) == bins
    for items in fill.values():
        at = 0
        for place, length in sorted(items):
            assert place == at
            at += length
        assert at <= 1024
        assert sum(3 * length > 1024 for _, length in items) <= 2
    lower = max(-(-int(sizes.sum()) // 1024), int((sizes > 512).sum()))
    assert bins <= max(lower * 1.05 + 1, len(sizes) / 2 + 1 if len(sizes) and sizes.min() > 341 else 0)


def test_pack_odd_rows(spark):
    d = docs_of(spark, ODD)
    got = packing.pack(d).toPandas()
    assert got["sequence_id"].notna().all()
    by = got.sort_values(["sequence_id", "offset"]).groupby("sequence_id")
    assert (by["length"].cumsum() - got["length"]).sort_index().equals(got["offset"].sort_index()) and by["length"].sum().max() <= 1024
    ids = np.append(tokens.encode("one"), 2).astype("<u4")
    assert (got[got["doc_id"] == 4]["ids_crc32"] == zlib.crc32(ids.tobytes())).all() and (got["doc_id"] == 4).sum() == 2
    assert packing.pack(d.limit(0)).count() == 0


def test_dense_index(spark):
    df = pin(spark.range(1000).select(F.col("id"), (F.col("id") % 3).alias("g")))
    got = dense_index(df, ["id"], "g", block_rows=40).toPandas()
    for _, part in got.groupby("g"):
        assert sorted(part["idx"]) == list(range(len(part)))
    assert sorted(dense_index(df, ["id"], block_rows=64).toPandas()["idx"]) == list(range(1000))
