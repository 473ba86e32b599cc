"""Derivative records of web archives: a metadata and a plain-text conversion record for each response, linked to it.

A response is (record_id, target_uri, date, http_headers, payload).  Both derivatives carry WARC-Refers-To with the response's record id, its
target URI and its date; the metadata record keeps the source's headers and payload digest, the conversion record holds the visible text.
Record ids are name-based, so a rerun writes the same records.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import html
import io
import uuid
import zlib
from collections.abc import Iterator
from urllib.parse import urljoin

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .html_blocks import plain_text
from .html_scan import Tag, attribute, tags
from .text import written

SPACE = uuid.uuid5(uuid.NAMESPACE_URL, "urn:meshlake:derivatives")
FIELDS = "WARC-Type WARC-Record-ID WARC-Date WARC-Target-URI WARC-Refers-To WARC-Refers-To-Date WARC-Block-Digest WARC-Payload-Digest Content-Type Content-Length".split()

def digest(data: bytes) -> str:
    return "sha1:" + base64.b32encode(hashlib.sha1(data).digest()).decode()


def record_id(kind: str, *names: str) -> str:
    return f"<urn:uuid:{uuid.uuid5(SPACE, chr(10).join((kind, *names)))}>"


def metadata_block(uri: str, headers: str, payload: bytes, found: list[Tag]) -> bytes:
    """application/warc-fields: digest, length, source headers, then what the page says of itself and its links in page order."""
    one = lambda text: " ".join(html.unescape(text or "").split())
    lines = [("payload-digest", digest(payload)), ("payload-length", str(len(payload)))]
    status, *rest = [x for x in headers.splitlines() if x.strip()] or [""]
    lines += [("http-status-line", status)] * bool(status) + [("http-header-" + k.strip().lower(), v.strip()) for k, colon, v in (x.partition(":") for x in rest) if colon]
    said, links = {}, []
    for t in found:
        if t.closing:
            continue
        if t.name == "title":
            said.setdefault("title", one(t.content))
        elif t.name == "html":
            said.setdefault("language", one(attribute(t.attributes, "lang")))
        elif t.name == "meta":
            if (charset := attribute(t.attributes, "charset")) is not None:
                said.setdefault("charset", one(charset))
        elif t.name == "a" and (to := attribute(t.attributes, "href")) is not None:
            links.append(one(to))
    lines += [(k, said[k]) for k in ("title", "language", "charset") if said.get(k)]
    for to in links:
        try:
            lines.append(("outlink", urljoin(uri, to)))
        except ValueError:
            lines.append(("outlink", to))
    return "".join(f"{k}: {v}\r\n" for k, v in lines).encode()


def derived(rid: str, uri: str, date: str, headers: str, payload: bytes) -> Iterator[dict]:
    """The two records of one response, as header fields and block."""
    source = payload.decode("utf-8", "replace")
    found = list(tags(source))
    for kind, content, block in (("metadata", "application/warc-fields", metadata_block(uri, headers, payload, found)), ("conversion", "text/plain", plain_text(source, found).encode())):
        yield {
            "WARC-Type": kind, "WARC-Record-ID": record_id(kind, rid, digest(payload)), "WARC-Date": date, "WARC-Target-URI": uri, "WARC-Refers-To": rid, "WARC-Refers-To-Date": date,
            "WARC-Block-Digest": digest(block), "WARC-Payload-Digest": digest(payload), "Content-Type": content, "Content-Length": str(len(block)), "block": block,
        }


def serialised(record: dict) -> bytes:
    """One record in WARC/1.1 bytes; a field value's line breaks become spaces."""
    head = "".join(f"{k}: {' '.join(record[k].split())}\r\n" for k in FIELDS if record.get(k))
    return f"WARC/1.1\r\n{head}\r\n".encode() + record["block"] + b"\r\n\r\n"


def parsed(data: bytes) -> Iterator[dict]:
    """The records of WARC bytes, plain or gzipped member by member."""
    if data[:2] == b"\x1f\x8b":
        data = gzip.decompress(data)
    at = 0
    while at < len(data):
        end = data.index(b"\r\n\r\n", at)
        version, *head = data[at:end].decode().split("\r\n")
        if not version.startswith("WARC/"):
            raise ValueError(f"no record at byte {at}")
        out = dict(x.split(": ", 1) if ": " in x else (x.rstrip(":"), "") for x in head)
        n = int(out["Content-Length"])
        out["block"] = data[end + 4 : end + 4 + n]
        if data[end + 4 + n : end + 8 + n] != b"\r\n\r\n":
            raise ValueError(f"the record at byte {at} does not end where its length says")
        at = end + 8 + n
        yield out


def stream_records(raw) -> Iterator[dict]:
    """The records of an open WARC file, plain or gzipped, one at a time: no more than one record is held."""
    file = raw if raw.peek(2)[:2] != b"\x1f\x8b" else gzip.GzipFile(fileobj=raw)
    while line := file.readline():
        if not line.strip():
            continue
        if not line.startswith(b"WARC/"):
            raise ValueError(f"no record where one should begin: {line[:40]!r}")
        out = {}
        while (line := file.readline()).strip():
            name, _, value = line.decode("utf-8", "replace").partition(":")
            out[name.strip()] = value.strip()
        out["block"] = file.read(int(out["Content-Length"]))
        if len(out["block"]) != int(out["Content-Length"]):
            raise ValueError("a record is shorter than its length says")
        yield out


def http_parts(block: bytes) -> tuple[str, bytes]:
    """(status line and header lines, payload) of a response record's block; chunks are joined and compressed payloads unpacked, where they are whole."""
    head, _, body = block.partition(b"\r\n\r\n")
    headers = head.decode("utf-8", "replace")
    said = {k.strip().lower(): v.strip().lower() for k, _, v in (x.partition(":") for x in headers.split("\r\n")[1:])}
    if said.get("transfer-encoding") == "chunked":
        rest, parts = body, []
        while (end := rest.find(b"\r\n")) > 0:
            try:
                size = int(rest[:end].split(b";")[0], 16)
            except ValueError:
                break
            parts.append(rest[end + 2 : end + 2 + size])
            rest = rest[end + 4 + size :]
        body = b"".join(parts) if parts else body
    if said.get("content-encoding") in ("gzip", "x-gzip", "deflate"):
        try:
            body = zlib.decompress(body, 47)
        except zlib.error:
            pass
    return headers + "\r\n", body


def read_responses(spark: SparkSession, paths: list[str], batch_bytes: int = 1 << 23) -> DataFrame:
    """(source_id, record_id, target_uri, date, http_headers, payload) of the response records of WARC files (URIs of any store that Arrow's filesystems reach): a task a file, a
    record at a time.  source_id is the record's id.  Records of other types are passed over; an empty list gives an empty result."""
    names = ["source_id", "record_id", "target_uri", "date", "http_headers", "payload"]

    def batches(it):
        from pyarrow import fs

        for batch in it:
            for path in batch.column(0).to_pylist():
                store, name = fs.FileSystem.from_uri(path)
                held, size = [], 0
                with store.open_input_stream(name, compression=None) as stream:
                    for r in stream_records(io.BufferedReader(stream)):
                        if r.get("WARC-Type") == "response":
                            headers, payload = http_parts(r["block"])
                            held.append((r["WARC-Record-ID"], r["WARC-Record-ID"], r.get("WARC-Target-URI", ""), r.get("WARC-Date", ""), headers, payload))
                            size += len(payload)
                        if size >= batch_bytes:
                            yield pa.RecordBatch.from_arrays([pa.array(c, pa.binary() if k == 5 else pa.string()) for k, c in enumerate(zip(*held, strict=True))], names)
                            held, size = [], 0
                if held:
                    yield pa.RecordBatch.from_arrays([pa.array(c, pa.binary() if k == 5 else pa.string()) for k, c in enumerate(zip(*held, strict=True))], names)

    files = spark.createDataFrame([(i, p) for i, p in enumerate(paths)], "n int, path string")
    dealt = files.repartitionById(max(1, len(paths)), F.col("n")).select("path")
    return dealt.mapInArrow(batches, "source_id string, record_id string, target_uri string, date string, http_headers string, payload binary")


def responses(pages: DataFrame, url_col: str = "url", html_col: str = "html", id_col: str = "page_id", date: str = "2024-01-01T00:00:00Z") -> DataFrame:
    """Response records for a table of raw pages (which keeps no headers and dates of its own): (source_id, record_id, target_uri, date, http_headers, payload)."""
    payload = F.encode(F.coalesce(F.col(html_col).cast("string"), F.lit("")), "utf-8")
    uri = F.coalesce(F.col(url_col).cast("string"), F.lit(""))
    name = F.md5(F.concat_ws("\n", F.coalesce(F.col(id_col).cast("string"), F.lit("")), uri, F.md5(payload)))
    cut = [F.substring(name, a, n) for a, n in ((1, 8), (9, 4), (13, 4), (17, 4), (21, 12))]
    headers = F.concat(F.lit("HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: "), F.octet_length(payload).cast("string"), F.lit("\r\n"))
    return pages.select(F.col(id_col).alias("source_id"), F.concat(F.lit("<urn:uuid:"), F.concat_ws("-", *cut), F.lit(">")).alias("record_id"), uri.alias("target_uri"), F.lit(date).alias("date"), headers.alias("http_headers"), payload.alias("payload"))


def derivatives(rows: DataFrame) -> DataFrame:
    """Two rows for each response: (source_id, record_type, record_id, refers_to, target_uri, date, content_type, content_length, block_digest, payload_digest, block, record).

    Nulls count as empty strings and payloads, which give a metadata record of the digest of nothing and an empty conversion.  Rows with equal record ids and
    payloads give equal records.  Extra columns are ignored; an empty table gives an empty result.  ``record`` is the record in WARC/1.1 bytes.
    """
    source = rows.schema["source_id"].dataType.simpleString()
    names = ["WARC-Type", "WARC-Record-ID", "WARC-Refers-To", "WARC-Target-URI", "WARC-Date", "Content-Type", "Content-Length", "WARC-Block-Digest", "WARC-Payload-Digest", "block"]
    columns = ["source_id", "record_type", "record_id", "refers_to", "target_uri", "date", "content_type", "content_length", "block_digest", "payload_digest", "block", "record"]

    def batches(it):
        for batch in it:
            for at in range(0, batch.num_rows, 128):
                part = batch.slice(at, 128)
                made, take = [], []
                for i, (rid, uri, date, headers, payload) in enumerate(zip(*(c.to_pylist() for c in part.columns[1:]), strict=True)):
                    for r in derived(rid or "", uri or "", date or "", headers or "", payload or b""):
                        made.append([r[k] for k in names] + [serialised(r)])
                        take.append(i)
                cols = [*zip(*made, strict=True)] if made else [[]] * (len(names) + 1)
                kinds = [pa.string()] * 6 + [pa.int64()] + [pa.string()] * 2 + [pa.binary()] * 2
                yield pa.RecordBatch.from_arrays([part.column(0).take(pa.array(take, pa.int64())), *(pa.array(map(int, c) if k == 6 else c, t) for k, (c, t) in enumerate(zip(cols, kinds, strict=True)))], columns)

    schema = f"source_id {source}, record_type string, record_id string, refers_to string, target_uri string, date string, content_type string, content_length long, block_digest string, payload_digest string, block binary, record binary"
    return rows.select("source_id", "record_id", "target_uri", "date", "http_headers", "payload").mapInArrow(batches, schema)


def write_files(records: DataFrame, path: str, bytes_per_file: int = 1 << 30) -> DataFrame:
    """Writes gzipped WARC files, one member a record, below ``path`` (any store that Arrow's filesystems reach), and returns their manifest (file, records, bytes).

    The records are made once and written to the shared folder first; the files are written when this is called, not again with each use of the manifest.  Records are dealt by hash
    of the response's id; a task writes one file under a name of its own and then renames it, so a retry leaves no half file.
    """
    records = written(records.select("refers_to", "record_type", "record_id", "record"), "records")
    total = records.agg(F.sum(F.length("record"))).first()[0] or 0
    files = max(1, -(-total // bytes_per_file))

    def batches(it):
        from pyarrow import fs

        from pyspark import TaskContext

        store, base = fs.FileSystem.from_uri(path)
        context = TaskContext.get()
        name, n, size = f"{base}/derivatives-{context.partitionId():05d}.warc.gz", 0, 0
        part = f"{name}.{context.taskAttemptId()}.part"
        store.create_dir(base, recursive=True)
        with store.open_output_stream(part, compression=None) as out:
            for batch in it:
                for r in batch.column(0).to_pylist():
                    member = gzip.compress(r, mtime=0)
                    out.write(member)
                    n, size = n + 1, size + len(member)
        store.move(part, name)
        yield pa.RecordBatch.from_arrays([pa.array([name]), pa.array([n], pa.int64()), pa.array([size], pa.int64())], ["file", "records", "bytes"])

    dealt = records.repartition(files, "refers_to").sortWithinPartitions("refers_to", "record_type", "record_id").select("record")
    return written(dealt.mapInArrow(batches, "file string, records long, bytes long"), "manifest")
