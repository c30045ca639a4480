"""WARC archives: a writer with payload deduplication and a reader that salvages.

Archives are rows ``(archive, content)``: each content is a whole file of gzip members, one
record a member, of bounded size.  ``spark.read.format("binaryFile")`` gives the same shape
for files from elsewhere (``path``, ``content``).  Rows live in any store Spark can write.

The reader checks each member (gzip CRC and length), version line, header, Content-Length and
digests.  A member may hold any number of records.  Where a record fails, the reader looks for the
next version line in the member's text and goes on from there.  Where a member fails (CRC, deflate
data, cut end), what can be decoded of it is read in the same way, and the reader then looks for
the next gzip magic or version line in the file.  After a CRC or deflate error only records that a
digest confirms are taken, as any byte may be wrong; ``reason`` of a record from a failed member
names the failure, as digests do not cover headers.

What is passed over is reported as a gap with the reason.  ``start`` and ``end`` are offsets in the
file; ``inner_start`` and ``inner_end`` are offsets in the member's text, null for plain text and
for gaps that are not part of a member whose records are read, and ``inner_end`` is null where a
failed member's text is lost to its end.

Nulls: a null payload is empty, a null url is left out, a null page_id gives a record
without one.  Payloads shorter than ``least_bytes`` are never revisits.  Of rows that repeat
the response's page_id and payload each is a response; ties between equal payloads go to the largest page_id.
Very long payloads are written and read whole: a record, and an archive, must fit one row (2 GB).
Reading takes time in proportion to the archive.  Other columns are ignored, whatever their names.  Empty table: no archives, no rows.
"""

from __future__ import annotations

import base64
import hashlib
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkit as tk
from .scratch import Scratch

VERSION = b"WARC/1.1"
_HTTP = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n"
_DATE = "2024-01-01T00:00:00Z"
_MAGIC = b"\x1f\x8b\x08"
_URN = "urn:page:"
_CUT = "gzip: the member does not end"
#: Bytes of a record's header; what is longer is no header.
MOST_HEADER = 1 << 20


def _b32(hex_digest: str) -> str:
    return "sha1:" + base64.b32encode(bytes.fromhex(hex_digest)).decode()


def _hex(named: str | None) -> str | None:
    if not named or not named.startswith("sha1:"):
        return None
    try:
        return base64.b32decode(named[5:]).hex()
    except ValueError:
        return None


def record_bytes(page_id: int | None, url: str | None, payload: bytes, digest: str, length: int, refers_to: int | None) -> bytes:
    """One record, not compressed; a revisit (``refers_to`` given) has no payload."""
    revisit = refers_to is not None
    block = _HTTP if revisit else _HTTP + payload
    head = [
        f"WARC-Type: {'revisit' if revisit else 'response'}",
        f"WARC-Record-ID: <{_URN}{'' if page_id is None else page_id}>",
        f"WARC-Date: {_DATE}",
        *([f"WARC-Target-URI: {' '.join(url.split())}"] if url else []),
        f"WARC-Payload-Digest: {_b32(digest)}",
        f"WARC-Block-Digest: {_b32(hashlib.sha1(block).hexdigest())}",
        f"X-Payload-Length: {length}",
        *(["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <{_URN}{refers_to}>"] if revisit else []),
        "Content-Type: application/http; msgtype=response",
        f"Content-Length: {len(block)}",
    ]
    return VERSION + b"\r\n" + "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def gzip_member(raw: bytes, level: int = 1) -> bytes:
    z = zlib.compressobj(level, zlib.DEFLATED, 31)
    return z.compress(raw) + z.flush()


def with_revisits(pages: DataFrame, *, id_col: str, url_col: str, html_col: str, least_bytes: int) -> DataFrame:
    """page_id, url, payload, digest, n, response_id: the page whose record holds an equal payload."""
    rows = pages.select(
        F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("url"), F.encode(F.coalesce(F.col(html_col).cast("string"), F.lit("")), "UTF-8").alias("payload")
    ).select("page_id", "url", "payload", F.sha1("payload").alias("digest"), F.octet_length("payload").cast("long").alias("n"))
    shared = rows.where(F.col("n") >= least_bytes).groupBy("digest").agg(F.max("page_id").alias("response_id"), F.count("*").alias("copies")).where("copies > 1").select("digest", "response_id")
    return rows.join(shared, "digest", "left").select("page_id", "url", "payload", "digest", "n", F.when(F.col("page_id").isNull() | (F.col("page_id") == F.col("response_id")) | (F.col("n") < least_bytes), None).otherwise(F.col("response_id")).alias("refers_to"))


def _archiver(level: int, size: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import uuid

        tag, held, total, k = uuid.uuid4().hex, [], 0, 0
        for batch in batches:
            for i in range(batch.num_rows):
                page, url, payload, digest, n, refers = (batch.column(c)[i].as_py() for c in range(6))
                member = gzip_member(record_bytes(page, url, payload, digest, n, refers), level)
                held.append(member)
                total += len(member)
                if total >= size:
                    yield pa.record_batch([[f"{tag}-{k:05d}.warc.gz"], [b"".join(held)]], names=["archive", "content"])
                    held, total, k = [], 0, k + 1
        if held:
            yield pa.record_batch([[f"{tag}-{k:05d}.warc.gz"], [b"".join(held)]], names=["archive", "content"])

    return run


def archives(pages: DataFrame, *, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", least_bytes: int = 1000, level: int = 1, archive_bytes: int = 4_000_000) -> DataFrame:
    """Rows (archive, content); no archive is longer than ``archive_bytes`` and one record."""
    rows = with_revisits(pages, id_col=id_col, url_col=url_col, html_col=html_col, least_bytes=least_bytes)
    return rows.mapInArrow(tk.lean(_archiver(level, archive_bytes)), "archive string, content binary")


class _Bad(Exception):
    pass


def _member(data: bytes, at: int) -> tuple[bytes, int, str]:
    """What can be decoded of the gzip member at ``at``, where that ends, and what is wrong; zlib checks CRC and length.

    The decoder is fed growing pieces, since it copies what it was given beyond the member's end.
    """
    view, start, parts, step = memoryview(data), at, [], 4096
    z = zlib.decompressobj(31)
    try:
        while at < len(data):
            parts.append(z.decompress(view[at : at + step]))
            at = min(at + step, len(data))
            if z.eof:
                return b"".join(parts), at - len(z.unused_data), ""
            step = min(2 * step, 1 << 20)
        return b"".join(parts), at, _CUT
    except zlib.error as e:
        why = f"gzip: {e}"
    # zlib gives nothing of a call that fails: shorter and shorter steps up to the byte that does
    z, parts, step, at = zlib.decompressobj(31), [], 1 << 16, start
    while True:
        held = z.copy()
        try:
            parts.append(z.decompress(view[at : at + step]))
            at += step
        except zlib.error:
            if step == 1:
                return b"".join(parts), at, why
            z, step = held, step // 16 or 1


def _record(raw: bytes, at: int) -> tuple[dict, int]:
    """The record of plain text at ``at`` and where it ends."""
    if raw[at : at + 5] != b"WARC/":
        raise _Bad("no version line")
    cut = raw.find(b"\r\n\r\n", at, at + MOST_HEADER)
    if cut < 0:
        raise _Bad("the header does not end")
    lines = raw[at:cut].decode("utf-8", "replace").split("\r\n")
    head = {}
    for line in lines[1:]:
        name, colon, value = line.partition(":")
        if not colon:
            raise _Bad("a header line without a colon")
        head[name.strip().lower()] = value.strip()
    length = head.get("content-length", "")
    if not length.isdigit():
        raise _Bad("no Content-Length")
    start, end = cut + 4, cut + 4 + int(length)
    if end + 4 > len(raw) or raw[end : end + 4] != b"\r\n\r\n":
        raise _Bad("Content-Length does not lead to the end of the record")
    block = raw[start:end]
    named = _hex(head.get("warc-block-digest"))
    sure = bool(named)
    if named and hashlib.sha1(block).hexdigest() != named:
        raise _Bad("block digest differs")
    split = block.find(b"\r\n\r\n")
    payload = block[split + 4 :] if split >= 0 else block
    named = _hex(head.get("warc-payload-digest"))
    if named and head.get("warc-type") == "response" and hashlib.sha1(payload).hexdigest() != named:
        raise _Bad("payload digest differs")
    sure = sure or bool(named and head.get("warc-type") == "response")
    return {"head": head, "payload": payload, "sure": sure, "note": None}, end + 4


def _records(raw: bytes, why: str) -> list[tuple[int, int | None, object]]:
    """(start, end, record or reason of a gap) of a member's text in order; ``why`` tells what is wrong with the member."""
    out, at, gap, reason = [], 0, None, ""
    while at < len(raw):
        try:
            rec, end = _record(raw, at)
            # a cut leaves the text before it as it was, other damage may have changed any of it
            if why and why != _CUT and not rec["sure"]:
                raise _Bad("no digest confirms this record of a failed member")
        except _Bad as e:
            if gap is None:
                gap, reason = at, str(e)
            at = raw.find(b"WARC/", at + 1)
            at = len(raw) if at < 0 else at
            continue
        if gap is not None:
            out.append((gap, at, reason))
            gap = None
        out.append((at, end, rec | {"note": why or None}))
        at = end
    if why:
        out.append((len(raw) if gap is None else gap, None, f"{why}; {reason}" if gap is not None else why))
    elif gap is not None:
        out.append((gap, at, reason))
    return out


def _shown(parts: list, start: int, end: int) -> Iterator[tuple]:
    for a, b, x in parts:
        yield "record" if isinstance(x, dict) else "gap", start, end, x, a, b


def _told(data: bytes, lost: list[tuple[int, int, str, list]], end: int) -> Iterator[tuple]:
    """What failed before ``end``: each entry goes up to the next one."""
    for (start, decoded, reason, parts), stop in zip(lost, [*(x[0] for x in lost[1:]), end], strict=False):
        if parts and decoded > stop:  # what follows a cut was decoded as if it were part of the member
            raw, _, why = _member(memoryview(data)[:stop], start)
            parts = _records(raw, why or reason)
        yield from _shown(parts or [(None, None, reason)], start, stop)


def read_archive(data: bytes) -> Iterator[tuple[str, int, int, object, int | None, int | None]]:
    """``("record", start, end, record, inner_start, inner_end)`` and ``("gap", start, end, reason, inner_start, inner_end)`` in order."""
    at, lost = 0, []  # start, end, reason and readable parts of what has failed since the last success
    decoded, known = 0, []  # how far the last failed member was decoded, and its records
    ahead = dict.fromkeys((_MAGIC, b"WARC/"), -1)  # the next place of each, looked for once however many members fail
    while at < len(data):
        parts, why, end = [], "", at
        try:
            if data[at : at + 3] == _MAGIC:
                raw, end, why = _member(data, at)
                parts = _records(raw, why)
                if not any(isinstance(x, dict) for *_, x in parts):
                    raise _Bad(why or (parts[0][2] if parts else "an empty member"))
            elif data[at : at + 5] == b"WARC/":
                rec, end = _record(data, at)
                parts = [(None, None, rec)]
            else:
                raise _Bad("neither a gzip member nor a version line")
            if at < decoded and any(data[at:end] in text for text in known):  # a member that stores instead of compressing
                why = ""
                raise _Bad("read before")
        except _Bad as e:
            if not lost:
                lost.append((at, end, str(e), []))
            if end > at and not why:
                at = end
                continue
        else:
            if not why:
                yield from _told(data, lost, at)
                yield from _shown(parts, at, end)
                at, lost, decoded = end, [], 0
                continue
            lost.append((at, end, why, parts))
            decoded, known = end, [raw[a:b] for a, b, x in parts if isinstance(x, dict)]
        for mark, place in ahead.items():
            if place <= at:
                found = data.find(mark, at + 1)
                ahead[mark] = len(data) if found < 0 else found
        at = min(ahead.values())
    yield from _told(data, lost, at)


_SCHEMA = pa.schema(
    [("archive", pa.string()), ("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64()), ("reason", pa.string()), ("page_id", pa.int64()), ("url", pa.string())]
    + [("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("record_type", pa.string()), ("refers_to", pa.int64()), ("payload", pa.binary()), ("inner_start", pa.int64()), ("inner_end", pa.int64())]
)
_DDL = "archive string, kind string, start bigint, `end` bigint, reason string, page_id bigint, url string, payload_bytes bigint, payload_digest string, record_type string, refers_to bigint, payload binary, inner_start bigint, inner_end bigint"


def _page(urn: str | None) -> int | None:
    number = (urn or "").strip("<>").removeprefix(_URN)
    return int(number) if number.lstrip("-").isdigit() else None


def _reader(with_payload: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                name, rows, size = batch.column(0)[i].as_py(), [], 0
                for kind, start, end, got, *inner in read_archive(batch.column(1)[i].as_py() or b""):
                    if kind == "gap":
                        rows.append((name, kind, start, end, got, *[None] * 7, *inner))
                    else:
                        head, payload = got["head"], got["payload"]
                        revisit = head.get("warc-type") == "revisit"
                        length = int(head["x-payload-length"]) if revisit and head.get("x-payload-length", "").isdigit() else len(payload)
                        digest = _hex(head.get("warc-payload-digest")) if revisit else hashlib.sha1(payload).hexdigest()
                        rows.append((name, kind, start, end, got["note"], _page(head.get("warc-record-id")), head.get("warc-target-uri"), length, digest, head.get("warc-type"), _page(head.get("warc-refers-to")), payload if with_payload and not revisit else None, *inner))
                        size += len(payload) if with_payload else 0
                    if len(rows) >= 5000 or size >= 4_000_000:
                        yield pa.record_batch([pa.array(x, f.type) for x, f in zip(zip(*rows, strict=True), _SCHEMA, strict=True)], schema=_SCHEMA)
                        rows, size = [], 0
                if rows:
                    yield pa.record_batch([pa.array(x, f.type) for x, f in zip(zip(*rows, strict=True), _SCHEMA, strict=True)], schema=_SCHEMA)

    return run


def read_archives(files: DataFrame, *, with_payload: bool = True) -> DataFrame:
    """Records and quarantined gaps of rows (archive or path, content)."""
    name = "archive" if "archive" in files.columns else "path"
    return files.select(F.col(name).alias("archive"), "content").mapInArrow(tk.lean(_reader(with_payload)), _DDL)


def round_trip(pages: DataFrame, *, scratch: Scratch | None = None, with_payload: bool = False, **named) -> DataFrame:
    """Write the archives to the shared folder and read them back."""
    scratch = scratch or Scratch(pages.sparkSession, "warc")
    return read_archives(scratch.keep(archives(pages, **named), "archives"), with_payload=with_payload)
