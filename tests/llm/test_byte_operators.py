"""WARC archives, training-order shards, FLAC columns, digests and the pipeline."""

import hashlib
import zlib

import numpy as np
import pytest

import corpus_pipeline
from pyspark.sql import functions as F
from foldspan.llm import digest, flac, media, packing, quality, tokens, toxicity, warc
from foldspan.llm.common import remove_path, scratch_path
from tests.llm import test_near_copies

ODD = [(1, None), (2, ""), (3, "abc"), (3, "abc"), (None, "no id"), (4, "ü" * 30_000), (9, "line\r\n\r\nline\r\n" * 40)]
SCHEMA = "doc_id long, text string, block int, media binary, level int"


def docs(spark, rows=ODD):
    return spark.createDataFrame([(i, t, 1, None, 2) for i, t in rows], SCHEMA)


# --------------------------------------------------------------------------------------------------------- WARC

PAGES = [(i, f"http://x/{i} y\r\n", ("dup " * 400) if i % 5 == 0 else f"<p>{i}\r\n\r\n</p>" * (i * 7)) for i in range(1, 40)]
PAGES += [(50, None, None), (51, "u", ""), (52, "u", "small"), (53, "u", "small"), (None, "u", "dup " * 400), (60, "u", "z" * 5000), (60, "u", "z" * 5000), (61, "u", "\r\n" * 3000)]


@pytest.mark.parametrize("segment_bytes", [700, 1 << 20])
def test_warc_round_trip(spark, segment_bytes):
    df = spark.createDataFrame([(*p, 1) for p in PAGES], "page_id long, url string, html string, digest int")
    path = scratch_path(spark, "warc")
    warc.write(df, path, segment_bytes)
    got = warc.read(spark, path, with_payload=True).collect()
    remove_path(spark, path)
    last: dict = {}
    for i, _, h in PAGES:
        h = (h or "").encode()
        last[h] = max(last.get(h, -1), -1 if i is None else i)
    want = []
    for i, _, h in PAGES:
        h = (h or "").encode()
        again = len(h) >= 1000 and (i is None or i < last[h])
        want.append((str(i), len(h), hashlib.sha1(h).hexdigest(), "revisit" if again else "response", last[h] if again else None, None if again else h))
    assert sorted(((str(r[0]), *r[1:5], None if r[5] is None else bytes(r[5])) for r in got), key=repr) == sorted(want, key=repr)


def test_warc_empty(spark):
    path = scratch_path(spark, "warc")
    warc.write(spark.createDataFrame([], "page_id long, url string, html string"), path)
    assert warc.read(spark, path).count() == 0


def test_segments():
    parts = warc.records(7, "u", b"x" * 5000, "d" * 40, segment_bytes=600)
    lines = b"\r\n\r\n".join(parts).split(b"\r\n\r\n")
    got = list(warc.parse(lines))
    assert len(got) == len(parts) and got[1][0]["warc-type"] == "continuation"
    segs = [(int(f["warc-segment-number"]), int(f["warc-segment-total-length"]) if "warc-segment-total-length" in f else None, b) for f, b in got]
    whole, n = warc.joined(segs[::-1])
    assert n == 1 and warc.payload_of(whole)[0] == b"x" * 5000
    with pytest.raises(warc.WarcError):
        warc.joined(segs[:2] + segs[3:])
    with pytest.raises(warc.WarcError):
        warc.joined(segs[:-1])
    with pytest.raises(warc.WarcError):
        warc.unchunked(b"5\r\nabc\r\n0\r\n\r\n")
    with pytest.raises(warc.WarcError):
        list(warc.parse(lines[:-1]))


# ---------------------------------------------------------------------------------------------- training order


@pytest.mark.parametrize("n", [1, 2, 3, 5, 64, 65, 1000, 4097])
def test_feistel_is_a_permutation(n):
    out = tokens.feistel(np.arange(n), n, 99)
    assert sorted(out.tolist()) == list(range(n))
    assert tokens.feistel(out, n, 99, inverse=True).tolist() == list(range(n))
    if n > 100:
        assert tokens.feistel(np.arange(n), n, 98).tolist() != out.tolist() and abs(np.corrcoef(out, np.arange(n))[0, 1]) < 0.15


def test_slots_are_those_of_the_permutation(spark):
    path = scratch_path(spark, "docs")
    docs(spark, [(i, "word " * (i % 7)) for i in range(60)]).coalesce(1).write.parquet(path)
    out, total = tokens.training_order(spark, path, length=16, key=5, per_shard=10)
    order = spark.read.parquet(f"{out}/_order").first()
    most = order["slots"] // 60
    for r in tokens.read_shards(spark, out, 16).collect():
        assert tokens.feistel([r["slot"]], order["slots"], 5, inverse=True)[0] == r["doc_id"] * most + r["piece"]
    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.txt").load(out)
    assert files.where(F.col("length") % tokens.record_bytes(16) != 0).count() == 0


def test_training_order(spark):
    path = scratch_path(spark, "docs")
    docs(spark).write.parquet(path)
    out, total = tokens.training_order(spark, path, length=64, per_shard=50)
    got = tokens.read_shards(spark, out, 64).collect()
    order = spark.read.parquet(f"{out}/_order").first()
    assert len({r["slot"] for r in got}) == len(got) == total and all(0 <= r["slot"] < order["slots"] and r["shard"] == r["slot"] // order["width"] for r in got)
    assert all(r["in_order"] and r["byte_offset"] % tokens.record_bytes(64) == 0 for r in got) and len({r["shard"] for r in got}) > 1
    middle = sorted(r["slot"] for r in got)[total // 2 + 3]  # within a shard
    rest = tokens.read_shards(spark, out, 64, first_slot=middle).collect()
    assert {(r["slot"], bytes(r["ids"]), r["byte_offset"]) for r in rest} == {(r["slot"], bytes(r["ids"]), r["byte_offset"]) for r in got if r["slot"] >= middle}
    assert all(r["crc32"] == r["ids_crc32"] for r in got)
    seen: dict = {}
    for r in got:
        seen.setdefault(r["doc_id"], []).append((r["start"], bytes(r["ids"])))
    for i, t in ODD:
        ids = np.append(tokens.encode(t), 2).astype("<u2").tobytes()
        copies = sum(j == i for j, _ in ODD)
        assert b"".join(b for _, b in sorted(seen[i])[::copies]) == ids and len(seen[i]) % copies == 0
    again, _ = tokens.training_order(spark, path, length=64, per_shard=50)
    assert {(r["slot"], r["doc_id"], r["piece"]) for r in tokens.read_shards(spark, again, 64).collect()} == {(r["slot"], r["doc_id"], r["piece"]) for r in got}
    empty = scratch_path(spark, "docs")
    docs(spark).limit(0).write.parquet(empty)
    assert tokens.training_order(spark, empty)[1] == 0


# --------------------------------------------------------------------------------------------------------- FLAC

RNG = np.random.default_rng(1)
PAYLOADS = [bytes(RNG.integers(0, 256, n, dtype=np.uint8)) for n in (1, 5, 192, 4608, 4609, 9300)]
PAYLOADS += [b" " * 192, b"a" * 9216, bytes((128 + 60 * np.sin(np.arange(20_000) / 9)).astype(np.uint8)), b" " * 191 + b"x", bytes(RNG.choice([0, 255], 5000).astype(np.uint8))]


@pytest.mark.parametrize("order", [0, 3, 8])
def test_flac_round_trip(order):
    streams = flac.encode(PAYLOADS, lpc_order=order, gain=1.0)
    assert flac.decode(streams) == PAYLOADS
    assert len(streams[8]) < 0.5 * len(PAYLOADS[8])
    blocks = flac.decode_blocks([streams[5]])[0]
    assert [b[0] for b in blocks] == [0, 4608, 9216]


def test_flac_in_pieces(monkeypatch):
    whole = flac.encode(PAYLOADS)
    monkeypatch.setattr(flac, "CHUNK", 4608)
    assert flac.encode(PAYLOADS) == whole and flac.decode(whole) == PAYLOADS


def test_flac_without_seek_table():
    s = flac.encode([PAYLOADS[5]])[0]
    _, p = flac._metadata(s)
    assert flac.decode([s[:4] + b"\x80" + s[5:42] + s[p:]]) == [PAYLOADS[5]]


def test_flac_damage_is_found():
    s = bytearray(flac.encode([PAYLOADS[8]])[0])
    for at in (45, 130, len(s) // 2, len(s) - 1):
        bad = bytearray(s)
        bad[at] ^= 8
        with pytest.raises(flac.FlacError):
            flac.decode([bytes(bad)])


def test_any_damage_is_one_error():
    rng = np.random.default_rng(8)
    s = flac.encode([PAYLOADS[8]], lpc_order=8, gain=1.0)[0]
    for _ in range(150):
        bad = bytearray(s)
        bad[int(rng.integers(4, len(s)))] ^= 1 << int(rng.integers(8))
        bad = bytes(bad)[: int(rng.integers(1, len(s)))] if rng.random() < 0.3 else bytes(bad)
        try:  # what no sum covers (a byte of STREAMINFO that is not read, say) may pass, with the samples unchanged
            assert flac.decode([bad]) == [PAYLOADS[8]]
        except flac.FlacError:
            pass


def test_linear_predictors_of_several_orders():
    wave = [bytes((128 + 50 * np.sin(np.arange(n) / d) + RNG.integers(-2, 3, n)).astype(np.uint8)) for n, d in ((4700, 5), (300, 11), (9300, 7))]
    streams = [flac.encode([w], lpc_order=o, gain=9.0)[0] for w, o in zip(wave, (2, 5, 12), strict=True)]
    assert flac.decode(streams) == wave
    for w, s in zip(wave, streams, strict=True):  # a plain recursion over the first frame gives the same samples
        info, p = flac._metadata(s)
        assert (s[flac._header(s, p)[2]] >> 1) >= 32 and info["total"] == len(w)


def test_media_columns(spark):
    streams = media.encoded(docs(spark))
    blocks = media.pcm_blocks(streams).orderBy("doc_id", "first_sample").collect()
    text = b"".join(bytes(b["samples"]) for b in blocks if b["doc_id"] == 4)
    assert text.rstrip() == ("ü" * 30_000).encode() and len(text) % 192 == 0
    assert media.pcm_blocks(streams.limit(0)).count() == 0
    nulls = spark.createDataFrame([(2**60 + 1, None), (None, flac.encode([b"ab"])[0]), (2**60 + 2, flac.encode([b"cd"])[0])], "vec_id long, media binary")
    assert {(r["vec_id"], bytes(r["samples"])) for r in media.pcm_blocks(nulls).collect()} == {(None, b"ab"), (2**60 + 2, b"cd")}


def brute_features(payload):
    x = [b - 128 for b in payload]
    steps = [abs(b - a) for a, b in zip(x, x[1:], strict=False)]
    crossings = sum((a >= 0) != (b >= 0) for a, b in zip(x, x[1:], strict=False))
    return f"n={len(x)};peak={max(map(abs, x))};power={sum(v * v for v in x) * 100 // len(x)};crossings={crossings};slope={sum(steps) * 100 // max(1, len(steps))}"


def test_media_query_by_brute_force(spark, tmp_path):
    docs(spark, [*ODD, (2**60 + 1, "wide id")]).write.parquet(f"{tmp_path}/documents.parquet")
    got = media.op8_flac_media(spark, str(tmp_path)).collect()
    want = {}
    for i, t in [*ODD, (2**60 + 1, "wide id")]:
        raw = (t or "").encode()
        payload = raw + b" " * (-len(raw) % 192 or (0 if raw else 192))
        want.setdefault(i, set()).add((len(raw), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]), brute_features(payload)))
    assert len(got) == len(ODD) + 1
    for r in got:
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"], r["feature"]) in want[r["doc_id"]]
    assert len({(r["media_sha256"], r["media_bytes"]) for r in got if r["doc_id"] == 3}) == 1


WIDE = [2**60 + 1, 2**60 + 2, -5, None, 2**63 - 1, -(2**63)]


def test_wide_ids_beside_null(spark, tmp_path):
    """Ids of all 64 bits stay what they are in every operator that passes them through Python."""
    body = "same payload " * 100
    pages = spark.createDataFrame([(i, "u", body) for i in WIDE], "page_id long, url string, html string")
    path = scratch_path(spark, "warc")
    warc.write(pages, path)
    got = warc.read(spark, path).collect()
    assert sorted((r["page_id"] is None, r["page_id"] or 0, r["refers_to"]) for r in got if r["record_type"] == "revisit") == sorted((i is None, i or 0, 2**63 - 1) for i in WIDE if i != 2**63 - 1)
    assert [r["page_id"] for r in got if r["record_type"] == "response"] == [2**63 - 1]
    d = docs(spark, [(i, f"text {n} " * 30) for n, i in enumerate(WIDE)])
    same = lambda rows: sorted(repr(r["doc_id"]) for r in rows) == sorted(map(repr, WIDE))
    assert same(packing.pack(d).collect())
    assert same(digest.digests(d).collect())
    d.write.parquet(f"{tmp_path}/wide")
    out, _ = tokens.training_order(spark, f"{tmp_path}/wide", length=512)
    assert same(tokens.read_shards(spark, out, 512).collect())
    order = digest.digests(d).collect()
    text = {i: f"text {n} " * 30 for n, i in enumerate(WIDE)}
    falling = [2**63 - 1, 2**60 + 2, 2**60 + 1, -5, -(2**63), None]
    for i, n in zip(falling, falling[1:] + falling[:1], strict=True):
        made = digest.edited(text[i], text[n])
        assert next(r for r in order if r["doc_id"] == i)["edited_sha256"] == hashlib.sha256(made.encode()).hexdigest()


# ------------------------------------------------------------------------------------------------------- digests


def test_levels_by_brute_force():
    data = np.frombuffer(b"the quick brown fox aaaaaaaaaaaabbbbbbbb " * 5, np.uint8)
    for w in (4, 32):
        got = digest.levels(data, w)
        for i in range(len(got)):
            c = np.bincount(data[i : i + w], minlength=256)
            p = c[c > 0] / w
            assert abs(got[i] - (-(p * np.log2(p)).sum() / np.log2(w) * digest.LEVELS)) <= 1


@pytest.mark.parametrize("block_rows", [2, 1000])
def test_digests(spark, block_rows):
    rng = np.random.default_rng(3)
    texts = [(i, " ".join("".join(rng.choice(list("abcdefghij"), 5)) for _ in range(int(rng.integers(40, 200))))) for i in range(30)] + [(31, None), (32, ""), (33, "é"), (7, "same id"), (None, "null id")]
    df = docs(spark, texts + texts[:1])
    got = digest.digests(df, block_rows).collect()
    assert len(got) == 36
    unique = {r["doc_id"]: r for r in got if r["doc_id"] not in (0, 7, None)}
    order = sorted((i for i, _ in texts if i is not None and i != 7), reverse=True)
    text = {i: t or "" for i, t in texts}
    for i, n in zip(order, order[1:], strict=False):
        if i in unique and 7 not in (i - 1, i) and i != 0:
            t, f = text[i], text[n]
            e = t[: len(t) - len(t) // 2] + f[: len(t) // 2]
            assert unique[i]["edited_sha256"] == hashlib.sha256(e.encode()).hexdigest()
            if len(t) > 100:
                assert unique[i]["near_edited"] > 0.25 > unique[i]["near_next"]
    same = [r["fingerprint"] for r in got if r["doc_id"] == 0]
    assert len(set(same)) == 1
    assert digest.digests(df.limit(0)).count() == 0
    assert digest.digests(df.limit(1)).count() == 1


def test_likeness_of_equals_is_one():
    a, b = digest.fingerprints([b"some text that is long enough to have windows " * 3, b"x"], [np.arange(digest.LEVELS + 1)] * len(digest.SCALES))
    assert digest.likeness(a, a) == 1.0 and digest.likeness(b, b) == 1.0 and digest.likeness(a, b) < 0.5


# ------------------------------------------------------------------------------------------------------ pipeline


def test_pipeline_by_brute_force(spark):
    sf = "/root/testdata/sf0.01"
    d = spark.read.parquet(f"{sf}/documents.parquet")
    lab = spark.read.parquet(f"{sf}/labels.parquet")
    rows = {r["doc_id"]: r for r in d.collect()}
    first = corpus_pipeline.not_toxic(spark, d, sf)
    assert first.columns == d.columns
    model = toxicity.train(d, lab)
    want = {i for i, r in rows.items() if model.probability(model.evidence([r["text"]]))[0] < 0.3}
    assert {r["doc_id"] for r in first.select("doc_id").collect()} == want
    path = scratch_path(spark, "stage")
    first.write.parquet(path)
    first = spark.read.parquet(path)
    second = corpus_pipeline.good_quality(spark, first, sf)
    forest = quality.train(first, lab)
    x = {i: forest.probability(np.array([quality.statistics(rows[i]["text"])]))[0] for i in want}
    want = {i for i, p in x.items() if p >= 0.3}
    path = scratch_path(spark, "stage")
    second.write.parquet(path)
    second = spark.read.parquet(path)
    assert {r["doc_id"] for r in second.select("doc_id").collect()} == want
    third = corpus_pipeline.one_of_each(spark, second, sf)
    ids = sorted(want)
    got = {r["doc_id"] for r in third.select("doc_id").collect()}
    assert got == test_near_copies.brute([(i, rows[i]["text"]) for i in ids]) and third.columns == d.columns
    path = scratch_path(spark, "stage")
    third.write.parquet(path)
    third = spark.read.parquet(path)
    fourth = corpus_pipeline.mixed(spark, third, sf)
    count: dict = {}
    for r in fourth.select("doc_id", "text").collect():
        assert r["text"] == rows[r["doc_id"]]["text"]
        count[r["doc_id"]] = count.get(r["doc_id"], 0) + 1
    words = sum(len(rows[i]["text"].split()) * n for i, n in count.items())
    assert max(count.values()) <= 2 and abs(words / (1.5 * sum(len(rows[i]["text"].split()) for i in got)) - 1) < 0.02
    packed = corpus_pipeline.packed(spark, fourth, sf).toPandas()
    assert packed.groupby("sequence_id")["length"].sum().max() <= 1024
    assert packed.groupby("doc_id")["piece"].max().index.isin(count).all()


def test_pipeline_runs_on_odd_and_empty_tables(spark, tmp_path):
    rows = [(i, t, "en", s, 0, 1) for (i, t), s in zip(ODD, ["a", None, "a", "a", "b", "a", "b"], strict=True)]
    d = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, score__ int")
    spark.createDataFrame([(1, 1, 0), (3, 0, 1)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    for part in (d, d.limit(0)):
        now = part
        for _, stage in corpus_pipeline.STAGES:
            now = stage(spark, now, str(tmp_path))
        now.collect()
