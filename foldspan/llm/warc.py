"""WARC archives: written from pages, read back with segments put together again.

A record holds an HTTP response whose body is framed in chunks; a block above the segment limit goes on in continuation
records that name the first as their origin.  Archives are written by Spark's text writer, whose line end is the
CRLF CRLF that ends a WARC record, so they are plain WARC files under Hadoop gzip in any file system, and no task holds
more than a segment.  The reader streams them by the same line end, restores the bytes, and takes records by their
Content-Length.  Continuations are grouped by origin, ordered by segment number and checked for gaps, total length
and digest; then the chunks are decoded.

Null html counts as empty and null URLs are left out of the record.  Of pages with equal payloads of at least LEAST
bytes the one with the largest id is the response, the others are revisits; null ids are below all others, and rows
equal in id and payload share the kind of record.  An empty table writes nothing and gives an empty result.
"""

from __future__ import annotations

import hashlib
import re

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from foldspan.llm.common import pin, remove_path, scratch_path, small_batches, table, whole

LEAST = 1000
SEGMENT_BYTES, CHUNK_BYTES, RECORDS_PER_FILE = 32 * 1024, 8 * 1024, 20_000
CRLF, GAP = b"\r\n", b"\r\n\r\n"
UNSAFE = re.compile(r"[\x00-\x20\x7f]")


class WarcError(ValueError):
    pass


# --------------------------------------------------------------------------------------------------------- writing


def chunked(body: bytes, size: int = CHUNK_BYTES) -> bytes:
    """HTTP chunked transfer framing."""
    parts = [b"%x\r\n%b\r\n" % (len(c), c) for c in (body[i : i + size] for i in range(0, len(body), size))]
    return b"".join(parts) + b"0\r\n\r\n"


def _record(fields: list[tuple[str, str]], block: bytes) -> bytes:
    """A record without the gap that ends it."""
    lines = ["WARC/1.1", *(f"{k}: {v}" for k, v in fields), f"Content-Length: {len(block)}"]
    return "\r\n".join(lines).encode() + GAP + block


def urn(page_id, digest: str) -> str:
    return f"<urn:page:{'null' if page_id is None else page_id}:{digest[:16]}>"


def records(page_id, url: str | None, payload: bytes | None, digest: str, refers_to=None, segment_bytes: int = SEGMENT_BYTES, size: int | None = None) -> list[bytes]:
    """The records of one page.  A revisit (``refers_to`` is not None) holds the ``size`` of its payload only."""
    own = urn(page_id, digest)
    about = [("WARC-Record-ID", own), ("WARC-Date", "1970-01-01T00:00:00Z")]
    about += [("WARC-Target-URI", UNSAFE.sub(lambda m: f"%{ord(m[0]):02X}", url))] if url else []
    about += [("WARC-Payload-Digest", f"sha1:{digest}"), ("Content-Type", "application/http; msgtype=response")]
    head = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n"
    if refers_to is not None:
        more = [("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"), ("WARC-Refers-To", urn(refers_to, digest))]
        return [_record([("WARC-Type", "revisit"), *about, *more], head + b"Content-Length: %d" % (len(payload) if size is None else size) + GAP)]
    block = head + b"Transfer-Encoding: chunked" + GAP + chunked(payload)
    if len(block) <= segment_bytes:
        return [_record([("WARC-Type", "response"), *about], block)]
    parts = [block[i : i + segment_bytes] for i in range(0, len(block), segment_bytes)]
    out = [_record([("WARC-Type", "response"), *about, ("WARC-Segment-Number", "1")], parts[0])]
    for i, part in enumerate(parts[1:], 2):
        fields = [("WARC-Type", "continuation"), ("WARC-Record-ID", f"{own[:-1]}:{i}>"), about[1], ("WARC-Segment-Origin-ID", own), ("WARC-Segment-Number", str(i))]
        fields += [("WARC-Segment-Total-Length", str(len(block)))] if i == len(parts) else []
        out.append(_record(fields, part))
    return out


def write(pages: DataFrame, path: str, segment_bytes: int = SEGMENT_BYTES, least: int = LEAST) -> None:
    """``pages`` (page_id, url, html) into archives under ``path``."""
    small_batches(pages.sparkSession)
    body = F.coalesce("html", F.lit("")).cast("binary")
    marked = pages.select("page_id", "url", body.alias("payload"), F.sha1(body).alias("digest"))
    # Copies are found from digests alone; payloads move once, to meet what is known of their digest.
    copies = (
        marked.where(F.length("payload") >= least).groupBy("digest").agg(F.max("page_id").alias("last_id"), F.count(F.lit(1)).alias("n"))
        .where((F.col("n") > 1) & F.col("last_id").isNotNull()).select(F.col("digest").alias("d"), "last_id")
    )
    known = marked.join(copies, F.col("digest") == F.col("d"), "left").drop("d")
    other = F.col("page_id").isNull() | (F.col("page_id") < F.col("last_id"))
    known = known.withColumn("refers_to", F.when(other, F.col("last_id")))
    # A revisit needs the length of its payload, not the payload.  Ids go as text: pandas would make doubles of them beside nulls.
    rows = known.select(
        F.col("page_id").cast("string").alias("page_id"), "url", F.when(F.col("refers_to").isNull(), F.col("payload")).alias("payload"),
        F.length("payload").alias("size"), "digest", F.col("refers_to").cast("string").alias("refers_to"),
    )

    def run(batches):
        for b in batches:
            out = []
            for page_id, url, payload, size, digest, ref in zip(*(b[c].tolist() for c in ("page_id", "url", "payload", "size", "digest", "refers_to")), strict=True):
                out += records(page_id, url, None if payload is None else bytes(payload), digest, ref, segment_bytes, size)
            yield pd.DataFrame({"value": out})

    lines = rows.mapInPandas(run, "value binary").select(F.col("value").cast("string").alias("value"))
    lines.write.option("maxRecordsPerFile", RECORDS_PER_FILE).text(path, lineSep=GAP.decode(), compression="gzip")


# --------------------------------------------------------------------------------------------------------- reading


def parse(lines):
    """Byte strings, each the stretch before a gap, in file order -> (fields by lower-case name, block)."""
    buffer, need, fields = bytearray(), None, {}
    for line in lines:
        buffer += line
        buffer += GAP
        while True:
            if need is None:
                at = 0
                while buffer[at : at + 2] == CRLF:  # what a block that ended in CRLF leaves at the end of a file
                    at += 2
                end = buffer.find(GAP, at)
                if end < 0:
                    break
                head = bytes(buffer[at:end]).decode("utf-8", "replace").split("\r\n")
                if not head[0].startswith("WARC/"):
                    raise WarcError(f"no record begins here: {head[0][:40]!r}")
                fields = {k.strip().lower(): v.strip() for k, _, v in (h.partition(":") for h in head[1:])}
                need = int(fields["content-length"]) + len(GAP)
                del buffer[: end + len(GAP)]
            if len(buffer) < need:
                break
            block = bytes(buffer[: need - len(GAP)])
            if buffer[need - len(GAP) : need] != GAP:
                raise WarcError("a record is longer than its Content-Length")
            del buffer[:need]
            need = None
            yield fields, block
    if need is not None or bytes(buffer).strip(CRLF):
        raise WarcError("an archive ends within a record")


def unchunked(body: bytes) -> bytes:
    """Undo chunked framing; extensions and trailers are read over."""
    out, at = [], 0
    while True:
        end = body.index(CRLF, at)
        size = int(body[at:end].split(b";")[0], 16)
        at = end + 2
        if not size:
            return b"".join(out)
        out.append(body[at : at + size])
        if len(out[-1]) != size or body[at + size : at + size + 2] != CRLF:
            raise WarcError("a chunk is cut short")
        at += size + 2


def payload_of(block: bytes) -> tuple[bytes, int]:
    """Body of an HTTP message, and the length its header states (that of the body where none is stated)."""
    head, _, body = block.partition(GAP)
    fields = {k.strip().lower(): v.strip() for k, _, v in (h.partition(b":") for h in head.split(CRLF)[1:])}
    if fields.get(b"transfer-encoding", b"").lower() == b"chunked":
        body = unchunked(body)
    return body, int(fields.get(b"content-length", len(body)))


def joined(segments: list[tuple[int, int | None, bytes]]) -> tuple[bytes, int]:
    """(number, total length or None, block) of one origin in any order -> (whole block, how many records it stands for).

    Equal origins hold equal blocks, so each number must occur equally often.
    """
    by: dict[int, bytes] = {}
    seen: dict[int, int] = {}
    total = None
    for number, stated, block in segments:
        by[number] = block
        seen[number] = seen.get(number, 0) + 1
        total = stated if stated is not None else total
    if sorted(by) != list(range(1, len(by) + 1)) or len(set(seen.values())) != 1:
        raise WarcError("a segment is missing")
    whole = b"".join(by[i] for i in range(1, len(by) + 1))
    if total != len(whole):
        raise WarcError(f"segments hold {len(whole)} bytes, the last one states {total}")
    return whole, seen[1]


RESULT = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long"


def _id(text: str | None):
    part = text.split(":")[2] if text else "null"
    return None if part == "null" else int(part)


def _finish(fields: dict, block: bytes, with_payload: bool) -> tuple:
    body, stated = payload_of(block)
    digest, revisit = fields["digest"], fields["type"] == "revisit"
    if not revisit and hashlib.sha1(body, usedforsecurity=False).hexdigest() != digest:
        raise WarcError("a payload differs from its digest")
    out = (_id(fields["id"]), stated if revisit else len(body), digest, fields["type"], _id(fields["refers"]) if revisit else None)
    return (*out, None if revisit else body) if with_payload else out


def read(spark: SparkSession, path: str, with_payload: bool = False) -> DataFrame:
    """A row for each response and revisit: the columns of RESULT, and payload (null of revisits) if asked for.

    Records that are whole are finished where they are read.  Only segments move, to the task of their origin; a group
    is one record, however many pages there are.
    """
    small_batches(spark)
    names = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", *["payload"] * with_payload]
    result = RESULT + ", payload binary" * with_payload
    schema = result + ", origin string, digest string, type string, number int, total long, block binary"
    columns = [*names, "origin", "digest", "type", "number", "total", "block"]

    def frame(out, cols):
        numbers = {"page_id", "payload_bytes", "refers_to", "number", "total"}
        columns_ = list(zip(*out, strict=True)) if out else [[]] * len(cols)
        return pd.DataFrame({c: whole(v) if c in numbers else pd.Series(list(v), dtype=object) for c, v in zip(cols, columns_, strict=True)})

    def take(batches):
        out, held = [], 0
        for f, block in parse(bytes(v) for b in batches for v in b["value"].tolist()):
            kind, number = f["warc-type"], f.get("warc-segment-number")
            if kind not in ("response", "revisit", "continuation"):
                continue
            about = {"id": f["warc-record-id"], "type": kind, "digest": f.get("warc-payload-digest", ":").split(":")[1], "refers": f.get("warc-refers-to")}
            if number is None:
                row = (*_finish(about, block, with_payload), None, None, None, None, None, None)
            else:
                total = f.get("warc-segment-total-length")
                origin = f.get("warc-segment-origin-id", about["id"])
                row = (*[None] * len(names), origin, about["digest"], kind, int(number), int(total) if total else None, block)
            out.append(row)
            held += len(block) if number or with_payload else 200
            if held > 1 << 23:
                yield frame(out, columns)
                out, held = [], 0
        yield frame(out, columns)

    rows = spark.read.text(path, lineSep=GAP.decode()).select(F.col("value").cast("binary").alias("value")).mapInPandas(take, schema)
    # One pass over the archives: whole records and segments go the same way and part by whether an origin is set.
    key = F.coalesce("origin", F.concat(F.lit("row "), F.col("page_id").cast("string"), F.col("payload_digest")), F.lit("row"))
    part = F.struct("number", "total", "block", "digest", "type")
    one = F.struct(*[F.col(n) for n in names])
    grouped = rows.withColumn("key", key).groupBy("key", F.xxhash64(*names[:5]).alias("h")).agg(
        F.first(one).alias("one"), F.count(F.lit(1)).alias("n"), F.collect_list(F.when(F.col("origin").isNotNull(), part)).alias("parts"), F.first("origin", ignorenulls=True).alias("origin"),
    )

    def put_together(batches):
        for b in batches:
            out = []
            for origin, parts in zip(b["origin"].tolist(), b["parts"].tolist(), strict=True):
                digest = next(p["digest"] for p in parts if p["type"] == "response")
                whole, copies = joined([(p["number"], p["total"], bytes(p["block"])) for p in parts])
                out += [_finish({"id": origin, "type": "response", "digest": digest, "refers": None}, whole, with_payload)] * copies
            yield frame(out, names)

    grouped = pin(grouped)
    short = grouped.where(F.col("origin").isNull()).select(F.explode(F.array_repeat("one", F.col("n").cast("int"))).alias("o")).select("o.*")
    long = grouped.where(F.col("origin").isNotNull()).select("origin", "parts").mapInPandas(put_together, result)
    return short.unionByName(long)


def op3_warc_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = scratch_path(spark, "warc")
    try:
        write(table(spark, sf_dir, "pages"), path)
        return pin(read(spark, path))
    finally:
        remove_path(spark, path)


ORACLE_SQL = f"""SELECT page_id, n AS payload_bytes, digest AS payload_digest, CASE WHEN n >= {LEAST} AND page_id < last THEN 'revisit' ELSE 'response' END AS record_type,
    CASE WHEN n >= {LEAST} AND page_id < last THEN last END AS refers_to
    FROM (SELECT *, max(page_id) OVER (PARTITION BY digest) AS last FROM (SELECT page_id, CAST(strlen(coalesce(html, '')) AS BIGINT) AS n, sha1(coalesce(html, '')) AS digest FROM pages))"""
