"""WARC archives: writer with revisit records, sequential reader.

Every record is a gzip member of its own. The reader goes through a file once with
incremental zlib decompression: it feeds chunks until a member ends, cuts the
record by its header block and Content-Length, and checks both digests; it needs
neither an index nor the file in memory. Of pages with equal payload (of at least
``least_bytes``) the one with the smallest id is a response, the others are revisits
that name it; their HTTP header still gives the full payload's length.

Defined results: a null payload is empty; a null url is written as an empty one; rows
with null id sort behind all others and refer to none of their kind (a group with
only null ids is all responses); rows that repeat the smallest id with the same
payload are responses, too; an empty table gives no file; other columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import re
import uuid
import zlib

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import dealt, new_dir, open_fs, put_file, text_or_empty, written

DATE = "2020-01-01T00:00:00Z"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
CHUNK = 1 << 20


def digest32(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def record_id(page_id: int | None, digest: str) -> str:
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'page:{page_id}:{digest}')}>"


def record(page_id: int | None, url: str, payload: bytes, refers_to: int | None) -> bytes:
    """One gzip member with one record."""
    digest, length = digest32(payload), len(payload)
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {length}\r\n\r\n".encode()
    block = http if refers_to is not None else http + payload
    head = [
        ("WARC-Type", "response" if refers_to is None else "revisit"), ("WARC-Record-ID", record_id(page_id, digest)), ("WARC-Date", DATE),
        ("WARC-Target-URI", re.sub(r"[\x00-\x20\x7f]", lambda m: f"%{ord(m[0]):02X}", url)), ("Content-Type", "application/http; msgtype=response"),
        ("WARC-Payload-Digest", f"sha1:{digest}"), ("WARC-Block-Digest", f"sha1:{digest32(block)}"),
    ]
    if page_id is not None:
        head.append(("X-Page-Id", page_id))
    if refers_to is not None:
        head += [("WARC-Profile", PROFILE), ("WARC-Refers-To", record_id(refers_to, digest)), ("X-Refers-To-Page-Id", refers_to)]
    head.append(("Content-Length", len(block)))
    z = zlib.compressobj(6, zlib.DEFLATED, 31)
    return z.compress("WARC/1.1\r\n".encode() + "".join(f"{k}: {v}\r\n" for k, v in head).encode() + b"\r\n" + block + b"\r\n\r\n") + z.flush()


def members(f, chunk: int = CHUNK):
    """The decompressed gzip members of a binary stream, one after the other."""
    data = f.read(chunk)
    while data:
        z, out = zlib.decompressobj(31), []
        while not z.eof:
            if not data and not (data := f.read(chunk)):
                raise ValueError("the archive ends within a record")
            out.append(z.decompress(data))
            data = z.unused_data
        yield b"".join(out)
        data = data or f.read(chunk)


def parse(raw: bytes, check: bool = True) -> tuple[dict[str, str], bytes, bytes]:
    """(WARC fields, lower case; HTTP header; payload) of a record."""
    cut = raw.index(b"\r\n\r\n")
    lines = raw[:cut].decode().split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError("not a WARC record")
    fields = {k.lower(): v.strip() for k, v in (x.split(":", 1) for x in lines[1:])}
    n = int(fields["content-length"])
    block = raw[cut + 4 : cut + 4 + n]
    if len(block) < n or raw[cut + 4 + n :] != b"\r\n\r\n":
        raise ValueError("a record's length differs from its Content-Length")
    http, _, payload = block.partition(b"\r\n\r\n")
    if check and fields.get("warc-block-digest", "sha1:" + digest32(block)) != "sha1:" + digest32(block):
        raise ValueError("a block differs from its digest")
    if check and fields["warc-type"] == "response" and fields["warc-payload-digest"] != "sha1:" + digest32(payload):
        raise ValueError("a payload differs from its digest")
    return fields, http, payload


def write_archives(pages: DataFrame, id_column: str = "page_id", url_column: str = "url", payload_column: str = "html", least_bytes: int = 0) -> DataFrame:
    """Write the archives; returns the manifest (path, n_records)."""
    root = new_dir(pages.sparkSession, "warc")
    rows = pages.select(F.col(id_column).cast("long").alias("k"), text_or_empty(url_column).alias("u"), text_or_empty(payload_column).alias("p")).withColumn("d", F.sha1(F.encode("p", "UTF-8"))).withColumn("h", F.xxhash64("k", "d"))
    # who revisits whom is found from ids and digests alone; payloads never meet by digest, so a hot one is spread by id
    keys = written(rows.where(F.octet_length("p") >= least_bytes).select("k", "d"), "warc-digests")
    shared = written(keys.groupBy("d").agg(F.min("k").alias("first"), F.count(F.lit(1)).alias("n")).where("n > 1 AND first IS NOT NULL").select("d", "first"), "warc-shared")
    revisits = written(keys.join(shared, "d").where("k IS NULL OR k <> first").select(F.xxhash64("k", "d").alias("h"), "k", "d", "first").distinct(), "warc-revisits")
    same = (rows["h"] == revisits["h"]) & rows["k"].eqNullSafe(revisits["k"]) & (rows["d"] == revisits["d"])
    marked = rows.join(revisits, same, "left").select(rows["k"], "u", "p", F.col("first").alias("r"))

    def write(batches):
        n = 0

        def pieces():
            nonlocal n
            for batch in batches:
                for k, u, p, r in zip(*(c.to_pylist() for c in batch.columns)):
                    n += 1
                    yield record(k, u, p.encode(), r)

        name = f"{root}/pages-{uuid.uuid4().hex}.warc.gz"
        put_file(name, pieces())
        if n:
            yield pa.RecordBatch.from_pydict({"path": [name], "n_records": pa.array([n], pa.int64())})

    return written(marked.mapInArrow(write, "path string, n_records long"), "warc-manifest")


def read_archives(manifest: DataFrame, id_column: str = "page_id", payload: bool = False) -> DataFrame:
    """One row a record, in file order within a file; with the payload itself if asked for."""

    def read(batches):
        for batch in batches:
            for path in batch.column(0).to_pylist():
                store, name = open_fs(path)
                with store.open_input_stream(name) as f:
                    held = []
                    for raw in members(f):
                        fields, http, body = parse(raw)
                        length = int(re.search(rb"(?i)\ncontent-length:\s*(\d+)", http)[1])
                        if fields["warc-type"] == "response" and length != len(body):
                            raise ValueError("a payload's length differs from its HTTP header")
                        k, r = fields.get("x-page-id"), fields.get("x-refers-to-page-id")
                        held.append((k and int(k), length, fields["warc-payload-digest"].removeprefix("sha1:"), fields["warc-type"], r and int(r), fields.get("warc-target-uri"), body if payload else None))
                        if len(held) == 500 or payload and sum(len(x[6]) for x in held) > 8 << 20:
                            yield batch_of(held)
                            held = []
                    if held:
                        yield batch_of(held)

    def batch_of(held):
        k, n, d, t, r, u, p = zip(*held)
        own = {id_column: pa.array(k, pa.int64()), "payload_bytes": pa.array(n, pa.int64()), "payload_digest": d, "record_type": t, "refers_to": pa.array(r, pa.int64()), "url": pa.array(u, pa.string())}
        return pa.RecordBatch.from_pydict(own | ({"payload": pa.array(p, pa.binary())} if payload else {}))

    schema = f"{id_column} long, payload_bytes long, payload_digest string, record_type string, refers_to long, url string" + ", payload binary" * payload
    return dealt(manifest.select("path"), manifest.count()).mapInArrow(read, schema)
