"""WARC archives: writing with segmented records and revisits, and reassembly on reading.

A response's HTTP message (headers, then the payload in chunked transfer
framing) is cut into segments of bounded size: the first is the response record,
the others are continuation records that name it as their origin.  The reader
groups records by origin, orders them by segment number, checks that none is
missing and that the length is the stated total, and takes the chunk framing off.
"""

from __future__ import annotations

import gzip
import hashlib
import io
import shutil
import tempfile
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from refweft.llm.store import materialise, new_dir, open_shared, publish

_SPACE = uuid.UUID("6f5d6c6e-2f0a-4f53-9a36-6a1f0f7f3b11")
_END = b"\r\n\r\n"


def chunked(payload: bytes, size: int = 8192) -> bytes:
    """The payload in chunked transfer framing."""
    parts = [b"%x\r\n%b\r\n" % (len(x), x) for i in range(0, len(payload), size) if (x := payload[i : i + size])]
    return b"".join([*parts, b"0\r\n\r\n"])


def dechunk(body: bytes) -> bytes:
    """Take chunked transfer framing off; raises ValueError if it is broken or ends early."""
    at, out = 0, []
    while True:
        end = body.find(b"\r\n", at)
        if end < 0:
            raise ValueError("chunk size is missing")
        n = int(body[at:end].split(b";")[0], 16)
        at = end + 2
        if n == 0:
            return b"".join(out)
        if body[at + n : at + n + 2] != b"\r\n":
            raise ValueError("chunk ends early")
        out.append(body[at : at + n])
        at += n + 2


def record(headers: list[tuple[str, object]], block: bytes) -> bytes:
    """One WARC/1.1 record, gzipped on its own; headers that are None are left out."""
    lines = ["WARC/1.1", *(f"{k}: {v}" for k, v in headers if v is not None), f"Content-Length: {len(block)}"]
    return gzip.compress("\r\n".join(lines).encode() + _END + block + _END, compresslevel=4, mtime=0)


def records(source, piece: int = 1 << 16) -> Iterator[tuple[dict[str, str], bytes]]:
    """Headers (names in lower case) and block of each record of an archive of gzip members.

    ``source`` is a binary file, or bytes; it is read in pieces, so memory is one
    member and one piece, and time is in proportion to its size.
    """
    source = io.BytesIO(source) if isinstance(source, bytes) else source
    data = source.read(piece)
    while data:
        member, parts = zlib.decompressobj(31), []
        while not member.eof:
            if not data:
                raise ValueError("archive ends inside a record")
            parts.append(member.decompress(data))
            data = member.unused_data if member.eof else source.read(piece)
        yield from _in_member(b"".join(parts))
        data = data or source.read(piece)


def _in_member(raw: bytes) -> Iterator[tuple[dict[str, str], bytes]]:
    at = 0
    while at < len(raw):
        split = raw.index(_END, at)
        lines = raw[at:split].decode("utf-8").split("\r\n")
        if not lines[0].startswith("WARC/"):
            raise ValueError("not a WARC record")
        headers = {k.lower(): v for k, v in (x.split(": ", 1) for x in lines[1:])}
        at = split + 4 + int(headers["content-length"])
        yield headers, raw[split + 4 : at]
        at += len(_END)


def _clean(value: str | None) -> str | None:
    return None if value is None else "".join(c if c.isprintable() else "?" for c in value)


def page_records(name: str, page_id: int | None, url: str | None, payload: bytes, digest: str, refers_to: int | None, segment: int) -> Iterator[bytes]:
    """The records of one page: a response with its continuations, or a revisit."""
    own = f"<urn:uuid:{uuid.uuid5(_SPACE, name)}>"
    common = [("WARC-Target-URI", _clean(url)), ("WARC-Date", "2000-01-01T00:00:00Z"), ("WARC-Payload-Digest", f"sha1:{digest}"), ("X-Page-Id", page_id)]
    if refers_to is not None:
        http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
        profile = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
        yield record([("WARC-Type", "revisit"), ("WARC-Record-ID", own), *common, ("WARC-Profile", profile), ("X-Refers-To-Page", refers_to), ("Content-Type", "application/http; msgtype=response")], http)
        return
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nTransfer-Encoding: chunked\r\n\r\n" + chunked(payload)
    n = max(1, -(-len(http) // segment))
    for i in range(n):
        block, last = http[i * segment : (i + 1) * segment], i == n - 1
        which = [("WARC-Segment-Number", i + 1 if n > 1 else None), ("WARC-Segment-Total-Length", len(http) if last and n > 1 else None)]
        if i == 0:
            yield record([("WARC-Type", "response"), ("WARC-Record-ID", own), *common, *which, ("Content-Type", "application/http; msgtype=response")], block)
        else:
            yield record([("WARC-Type", "continuation"), ("WARC-Record-ID", f"<urn:uuid:{uuid.uuid5(_SPACE, f'{name}/{i}')}>"), ("WARC-Segment-Origin-ID", own), *common[:2], *which], block)


def _write(folder: str, segment: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, n = TaskContext.get().partitionId(), 0
        path = f"{folder}/pages-{part:06d}.warc.gz"
        with tempfile.TemporaryFile() as spool:
            for batch in batches:
                for i in range(0, batch.num_rows, 64):
                    ids, urls, texts, digests, refers = (c.to_pylist() for c in batch.slice(i, 64).columns)
                    for j in range(len(ids)):
                        for x in page_records(f"{part}/{n}", ids[j], urls[j], (texts[j] or "").encode(), digests[j], refers[j], segment):
                            spool.write(x)
                        n += 1
            if not n:
                return
            spool.seek(0)
            publish(path, lambda out: shutil.copyfileobj(spool, out, 1 << 20))
        yield pa.RecordBatch.from_arrays([pa.array([path]), pa.array([n], pa.int64())], names=["path", "n"])

    return run


def write_archives(pages: DataFrame, folder: str | None = None, min_revisit_bytes: int = 1000, segment: int = 16_384) -> DataFrame:
    """Write ``pages`` (page_id, url, html) as archives, one a task; returns (path, n) of each.

    Of pages with equal payloads of at least ``min_revisit_bytes`` bytes, the one
    with the largest page_id is a response and the others revisit it; all others
    are responses.  Null html is the empty payload; pages with a null page_id
    are responses; rows that repeat a page_id each get a record; an empty table
    writes nothing.
    """
    folder = folder or new_dir(pages.sparkSession, "warc")
    rows = pages.select("page_id", "url", "html", F.sha1(F.coalesce(F.col("html"), F.lit("")).cast("binary")).alias("digest"))
    # octet_length of the decoded column; the digest decides equality together with the length
    long = pages.select("page_id", F.coalesce(F.octet_length("html"), F.lit(0)).alias("bytes"), F.sha1(F.col("html").cast("binary")).alias("digest")).where(F.col("bytes") >= min_revisit_bytes)
    first = long.groupBy("digest").agg(F.max("page_id").alias("first"), F.count("*").alias("n")).where("n > 1 and first is not null").select("digest", "first")
    first = materialise(first, "firsts")
    refers = F.when(F.col("page_id") != F.col("first"), F.col("first"))
    rows = rows.join(first, "digest", "left").select("page_id", "url", "html", "digest", refers.alias("refers_to"))
    return materialise(rows.mapInArrow(_write(folder, segment), "path string, n long"), "archives")


_SEGMENT = "origin string, number int, total long, kind string, page_id long, url string, digest string, refers_to long, block binary"


def _read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    schema = pa.schema([("origin", pa.string()), ("number", pa.int32()), ("total", pa.int64()), ("kind", pa.string()), ("page_id", pa.int64()), ("url", pa.string()), ("digest", pa.string()), ("refers_to", pa.int64()), ("block", pa.binary())])

    def number(h, name):
        return int(h[name]) if name in h else None

    for batch in batches:
        for path in batch.column(0).to_pylist():
            rows, size = [], 0
            with open_shared(path) as f:
                for h, block in records(f):
                    digest = h.get("warc-payload-digest", "").removeprefix("sha1:") or None
                    rows.append((h.get("warc-segment-origin-id", h["warc-record-id"]), number(h, "warc-segment-number") or 1, number(h, "warc-segment-total-length"), h["warc-type"], number(h, "x-page-id"), h.get("warc-target-uri"), digest, number(h, "x-refers-to-page"), block))
                    size += len(block)
                    if size > 1 << 22:
                        yield pa.RecordBatch.from_pylist([dict(zip(schema.names, r, strict=True)) for r in rows], schema)
                        rows, size = [], 0
            if rows:
                yield pa.RecordBatch.from_pylist([dict(zip(schema.names, r, strict=True)) for r in rows], schema)


class _Message:
    """The records of one origin, in segment order."""

    def __init__(self, origin: str):
        self.origin, self.head, self.blocks, self.total = origin, None, [], None

    def add(self, row: dict) -> None:
        if row["number"] != len(self.blocks) + 1:
            raise ValueError(f"{self.origin}: segment {len(self.blocks) + 1} is missing or repeated")
        self.blocks.append(row.pop("block"))
        self.total = row["total"] if row["total"] is not None else self.total
        self.head = self.head or row

    def page(self) -> dict:
        whole = b"".join(self.blocks)
        if self.head["number"] != 1 or (self.total is None) != (len(self.blocks) == 1) or self.total not in (None, len(whole)):
            raise ValueError(f"{self.origin}: {len(whole)} bytes, total length {self.total}")
        head, _, body = whole.partition(_END)
        fields = dict(x.lower().split(b": ", 1) for x in head.split(b"\r\n")[1:])
        out = {"page_id": self.head["page_id"], "url": self.head["url"], "record_type": self.head["kind"], "refers_to": self.head["refers_to"], "payload_digest": self.head["digest"]}
        if out["record_type"] == "revisit":
            return out | {"payload_bytes": int(fields[b"content-length"]), "payload": None}
        payload = dechunk(body) if fields.get(b"transfer-encoding") == b"chunked" else body
        if hashlib.sha1(payload).hexdigest() != out["payload_digest"]:
            raise ValueError(f"{self.origin}: payload digest differs")
        return out | {"payload_bytes": len(payload), "payload": payload}


def _assemble(keep_payload: bool):
    schema = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("record_type", pa.string()), ("refers_to", pa.int64()), ("payload_digest", pa.string()), ("payload_bytes", pa.int64()), *([("payload", pa.binary())] if keep_payload else [])])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        message = None
        for batch in batches:
            for i in range(0, batch.num_rows, 256):
                done = []
                for row in batch.slice(i, 256).to_pylist():
                    if message is None or message.origin != row["origin"]:
                        if message:
                            done.append(message.page())
                        message = _Message(row["origin"])
                    message.add(row)
                yield pa.RecordBatch.from_pylist([{k: r[k] for k in schema.names} for r in done], schema)
        if message:
            yield pa.RecordBatch.from_pylist([{k: (r := message.page())[k] for k in schema.names}], schema)

    return run


def read_archives(archives: DataFrame, keep_payload: bool = True) -> DataFrame:
    """One row per page in archives (path): page_id, url, record_type, refers_to, payload_digest, payload_bytes, payload.

    Records of one origin meet by a shuffle, wherever their segments lie, and
    stream past in segment order; one page's segments are in memory at a time.
    Null and repeated page_ids come back as written, an archive table without
    rows gives none.
    Raises ValueError on a missing segment, a wrong total length, broken chunk
    framing or a payload that differs from its digest.
    """
    n = max(1, archives.count())
    rows = archives.select("path").repartitionByRange(n, "path").mapInArrow(_read, _SEGMENT)
    rows = rows.repartition("origin").sortWithinPartitions("origin", "number")
    kinds = "page_id long, url string, record_type string, refers_to long, payload_digest string, payload_bytes long" + (", payload binary" if keep_payload else "")
    return rows.mapInArrow(_assemble(keep_payload), kinds)
