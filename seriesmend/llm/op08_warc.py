"""WARC archives with a two-level capture index.

Pages are written as gzip members, one record each, to archives of the shared folder. Of records whose
payloads are equal and have at least `least` bytes, the page of smallest id is a response and the others
are revisits that name it; their payload isn't stored again, but its digest and length stand in the record.
The index has a line for each capture, sorted by reversed-host URL key and cut into compressed blocks; a
sparse directory holds each block's first key and place. A lookup searches the directory, reads one block,
searches it, and reads one range of an archive.

Null payloads are empty and null URLs are written as empty; null ids are never referred to; rows of equal
id and payload are all responses where the id is the smallest; payloads of any length are written whole; an
empty table gives no records; extra columns are ignored.
"""

from __future__ import annotations

import hashlib
import json
import re
import uuid
import zlib
from bisect import bisect_right
from urllib.parse import quote, urlsplit

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, functions as F

from seriesmend.llm.common import join_facts, materialise, shared_folder, slices, spread, table
from seriesmend.llm.storage import create, opened

CRLF = "\r\n"
CAPTURES = "surt string, page_id long, archive string, start long, length long"


def surt(url: str) -> str:
    """host labels from the last to the first, then port, path and query"""
    parts = urlsplit(url if "://" in url else f"//{url}")
    try:
        host, port = parts.hostname or "", parts.port
    except ValueError:
        host, port = parts.netloc, None
    labels = ",".join(reversed(host.split(".")))
    tail = (parts.path or "/") + (f"?{parts.query}" if parts.query else "")
    return f"{labels}{f':{port}' if port and port not in (80, 443) else ''}){tail}".lower()


def record(page_id: int | None, url: str, payload: bytes, digest: str, refers_to: int | None, revisit: bool, date: str) -> bytes:
    http = f"HTTP/1.1 200 OK{CRLF}Content-Type: text/html; charset=utf-8{CRLF}Content-Length: {len(payload)}{CRLF}{CRLF}".encode()
    body = http if revisit else http + payload
    lines = ["WARC/1.1", f"WARC-Type: {'revisit' if revisit else 'response'}", f"WARC-Record-ID: <urn:page:{'' if page_id is None else page_id}>", f"WARC-Date: {date}", f"WARC-Target-URI: {quote(url, safe=':/?#[]@!$&()*+,;=%~.-_')}", f"WARC-Payload-Digest: sha256:{digest}", "Content-Type: application/http; msgtype=response", f"Content-Length: {len(body)}"]
    if revisit:
        lines += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:page:{refers_to}>"]
    return (CRLF.join(lines) + CRLF * 2).encode() + body + (CRLF * 2).encode()


def parse_record(raw: bytes) -> dict:
    head, _, rest = raw.partition(b"\r\n\r\n")
    fields = dict(x.split(": ", 1) for x in head.decode().split(CRLF)[1:])
    http, _, payload = rest[: int(fields["Content-Length"])].partition(b"\r\n\r\n")
    stated = int(re.search(rb"Content-Length: (\d+)", http)[1])
    number = lambda name: int(m[1]) if (m := re.search(r"urn:page:(-?\d+)", fields.get(name, ""))) else None
    revisit = fields["WARC-Type"] == "revisit"
    digest = fields["WARC-Payload-Digest"].removeprefix("sha256:") if revisit else hashlib.sha256(payload).hexdigest()
    return {"page_id": number("WARC-Record-ID"), "payload_bytes": stated if revisit else len(payload), "payload_digest": digest, "record_type": fields["WARC-Type"], "refers_to": number("WARC-Refers-To"), "url": fields["WARC-Target-URI"], "payload": payload}


def revisits(pages: DataFrame, least: int) -> DataFrame:
    """page_id, digest, refers_to of each record that repeats an earlier payload. pages: page_id, html."""
    seen = pages.select("page_id", F.sha2("html", 256).alias("digest")).where(F.octet_length("html") >= least)
    first = seen.groupBy("digest").agg(F.min("page_id").alias("refers_to"), F.count("*").alias("n")).where("n > 1 and refers_to is not null")
    return join_facts(seen, first, "digest", "n", pages.count()).where("page_id != refers_to").select("page_id", "digest", "refers_to").distinct()


def write_archives(pages: DataFrame, folder: str | None = None, least: int = 100, roll: int = 256 << 20, date: str = "2024-01-01T00:00:00Z", id_col: str = "page_id", url_col: str = "url", payload_col: str = "html") -> DataFrame:
    """Writes the archives and returns their captures (CAPTURES), kept as a table."""
    folder = folder or shared_folder(pages.sparkSession)
    pages = pages.select(F.col(id_col).cast("long").alias("page_id"), F.coalesce(F.col(url_col).cast("string"), F.lit("")).alias("url"), F.coalesce(F.col(payload_col).cast("string"), F.lit("")).alias("html"))
    again = revisits(pages, least).withColumnRenamed("page_id", "again_id")
    marked = pages.withColumn("own", F.sha2("html", 256)).join(again, (F.col("page_id") == F.col("again_id")) & (F.col("own") == F.col("digest")), "left").select("page_id", "url", "html", F.col("own").alias("digest"), "refers_to")

    def write(batches):
        name = f"{folder}/{TaskContext.get().partitionId():06d}-{uuid.uuid4().hex}"
        made, out, at, uri = 0, None, 0, ""
        for batch in batches:
            for part in slices(batch, "html", 4 << 20):
                rows = []
                for page, url, html, digest, refers in zip(*(part[c].to_pylist() for c in ("page_id", "url", "html", "digest", "refers_to"))):
                    if out is None or at >= roll:
                        if out:
                            out.close()
                        uri, at, made = f"{name}-{made}.warc.gz", 0, made + 1
                        out = create(uri)
                    squeezed = zlib.compressobj(4, zlib.DEFLATED, 31)
                    member = squeezed.compress(record(page, url, html.encode(), digest, refers, refers is not None, date)) + squeezed.flush()
                    out.write(member)
                    rows.append((surt(url), page, uri, at, len(member)))
                    at += len(member)
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), (pa.string(), pa.int64(), pa.string(), pa.int64(), pa.int64()))], ["surt", "page_id", "archive", "start", "length"])
        if out:
            out.close()

    return materialise(marked.mapInArrow(write, CAPTURES))


def write_index(captures: DataFrame, folder: str | None = None, lines: int = 3000) -> DataFrame:
    """Sorts captures by key into compressed blocks and returns the directory, kept as a table: first_key,
    last_key, block_uri, start, length, n. A key that ends one block may begin the next."""
    folder = folder or shared_folder(captures.sparkSession)

    def write(batches):
        uri, out, at, held, directory = f"{folder}/{TaskContext.get().partitionId():06d}-{uuid.uuid4().hex}.cdx.z", None, 0, [], []

        def flush():
            nonlocal out, at, held
            out = out or create(uri)
            block = zlib.compress("".join(f"{k}\t{json.dumps(v)}\n" for k, *v in held).encode(), 6)
            out.write(block)
            directory.append((held[0][0], held[-1][0], uri, at, len(block), len(held)))
            at, held = at + len(block), []

        for batch in batches:
            for row in zip(*(batch[c].to_pylist() for c in ("surt", "page_id", "archive", "start", "length"))):
                held.append(row)
                if len(held) == lines:
                    flush()
        if held:
            flush()
        if out:
            out.close()
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*directory)], ["first_key", "last_key", "block_uri", "start", "length", "n"])

    ordered = captures.select(F.regexp_replace("surt", r"[\t\r\n]", " ").alias("surt"), "page_id", "archive", "start", "length")
    dealt = ordered.repartitionByRange(spread(captures, 32 << 20), "surt", "page_id").sortWithinPartitions("surt", "page_id")
    return materialise(dealt.mapInArrow(write, "first_key string, last_key string, block_uri string, start long, length long, n long"))


def _range(uri: str, start: int, length: int) -> bytes:
    with opened(uri) as f:
        return f.read_at(length, start)


def read_block(uri: str, start: int, length: int) -> list[tuple[str, list]]:
    return [(k, json.loads(v)) for k, v in (x.split("\t", 1) for x in zlib.decompress(_range(uri, start, length)).decode().split("\n") if x)]


def lookup(directory: DataFrame, url: str) -> list[dict]:
    """Records of one URL: directory rows that can hold its key, one range of the index each, then of archives."""
    key, found = surt(url), []
    for d in directory.where((F.col("first_key") <= key) & (F.col("last_key") >= key)).orderBy("first_key", "block_uri", "start").collect():
        block = read_block(d["block_uri"], d["start"], d["length"])
        keys = [k for k, _ in block]
        for i in range(bisect_right(keys, key) - 1, -1, -1):
            if keys[i] != key:
                break
            _, archive, start, length = block[i][1]
            found.append(parse_record(zlib.decompress(_range(archive, start, length), 31)))
    return sorted(found, key=lambda r: (r["page_id"] is None, r["page_id"] or 0))


def read_archives(directory: DataFrame) -> DataFrame:
    """Every record, by way of the index: a task takes blocks, and of each block's captures reads the ranges,
    archive by archive in the order they lie there."""

    def run(batches):
        for batch in batches:
            for uri, start, length in zip(*(batch[c].to_pylist() for c in ("block_uri", "start", "length"))):
                captures, out, name, archive = sorted(v[1:] for _, v in read_block(uri, start, length)), [], None, None
                for where, at, size in captures:
                    if where != name:
                        if archive:
                            archive.close()
                        name, archive = where, opened(where)
                    r = parse_record(zlib.decompress(archive.read_at(size, at), 31))
                    out.append([r[c] for c in ("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")])
                if archive:
                    archive.close()
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64()))], ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"])

    blocks = directory.select("block_uri", "start", "length")
    blocks = blocks.repartition(max(1, min(directory.count(), 100_000)), "block_uri", "start")
    return blocks.mapInArrow(run, "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long")


def op8_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_archives(write_index(write_archives(table(spark, sf_dir, "pages"))))


SQL = """
WITH p AS (SELECT page_id, coalesce(html, '') AS h, sha256(coalesce(html, '')) AS d FROM pages),
f AS (SELECT d, min(page_id) AS first FROM p WHERE octet_length(encode(h)) >= 100 GROUP BY d)
SELECT page_id, CAST(octet_length(encode(h)) AS BIGINT) AS payload_bytes, d AS payload_digest,
  CASE WHEN first <> page_id THEN 'revisit' ELSE 'response' END AS record_type,
  CAST(CASE WHEN first <> page_id THEN first END AS BIGINT) AS refers_to
FROM p LEFT JOIN f USING (d)
"""
