"""WARC archives: writer with identical-payload revisits, and sequential reader.

Writing: of pages with equal payloads of at least ``min_bytes`` bytes, the one
with the largest page_id is written as a response and the others as revisits
that refer to it.  Only digests and ids take part in that decision; payloads
travel once, to be joined with it by page_id.  Every record is a gzip member
of its own.  A task rolls over to a new archive at ``archive_bytes`` and names
its files by task attempt, so an attempt that is lost leaves files behind that
no manifest names.

Reading: every archive is a task's, read from front to back in chunks.  Each
member is inflated as its bytes arrive, a bounded step at a time; header lines
are framed by the blank line, the block by Content-Length, and both must end
with the member.  Memory is bounded by the largest record.  Block and payload
digests are recomputed and compared; a difference or a torn archive is an
error, never a skipped record.

Defined cases: a null payload is empty; a null URL leaves the header out; a
null page_id is written as ``none`` and read back as null, and such a page is
always a response; rows that repeat the largest page_id are responses too;
other columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import zlib
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..cluster import ship
from . import kernel
from .files import committed, stream
from .store import materialise

VERSION = b"WARC/1.1"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
#: Most bytes that are read, or inflated, at once; and those that are fed to the inflater.
_CHUNK, _STEP = 1 << 20, 1 << 14


def _sha1(data: bytes) -> str:
    return "sha1:" + base64.b32encode(hashlib.sha1(data).digest()).decode()


def _record_id(page_id: int | None) -> str:
    return f"<urn:x-page:{'none' if page_id is None else page_id}>"


def _page_id(record_id: str) -> int | None:
    text = record_id.removeprefix("<urn:x-page:").removesuffix(">")
    return None if text == "none" else int(text)


def record(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None, date: str) -> bytes:
    """One uncompressed record."""
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http if refers_to is not None else http + payload
    headers = {"WARC-Type": "response" if refers_to is None else "revisit", "WARC-Record-ID": _record_id(page_id), "WARC-Date": date}
    if url is not None:
        headers["WARC-Target-URI"] = "".join(c if c.isprintable() else "".join(f"%{b:02X}" for b in c.encode()) for c in url)
    if refers_to is not None:
        headers |= {"WARC-Profile": PROFILE, "WARC-Refers-To": _record_id(refers_to)}
    headers |= {
        "WARC-Payload-Digest": _sha1(payload), "WARC-Block-Digest": _sha1(block), "X-Payload-Length": str(len(payload)),
        "Content-Type": "application/http; msgtype=response", "Content-Length": str(len(block)),
    }
    head = b"".join(f"{k}: {v}\r\n".encode() for k, v in headers.items())
    return VERSION + b"\r\n" + head + b"\r\n" + block + b"\r\n\r\n"


def _gzip(data: bytes, level: int) -> bytes:
    packer = zlib.compressobj(level, zlib.DEFLATED, 31)
    return packer.compress(data) + packer.flush()


def _inflated(chunks: Iterable[bytes]) -> Iterator[tuple[bytes, bool]]:
    """Inflated bytes of gzip members, a megabyte at most at a time, and whether a member ends behind them.

    Input goes in by small steps, since what a member leaves of a step is copied.
    """
    inflater = None
    for chunk in chunks:
        at, view = 0, memoryview(chunk)
        while at < len(view):
            inflater = inflater or zlib.decompressobj(31)
            step = view[at : at + _STEP]
            data = inflater.decompress(step, _CHUNK)
            while len(data) == _CHUNK or inflater.unconsumed_tail and not inflater.eof:
                yield data, False
                data = inflater.decompress(inflater.unconsumed_tail, _CHUNK)
            yield data, inflater.eof
            at += len(step)
            if inflater.eof:
                at -= len(inflater.unused_data)
                inflater = None
    if inflater is not None:
        raise ValueError("the archive ends inside a member")


def _headers(head: bytes) -> dict[str, str]:
    """Header lines by name, in lower case."""
    version, *lines = head.split(b"\r\n")
    if not version.startswith(b"WARC/1."):
        raise ValueError("not a WARC record")
    headers = {}
    for line in lines:
        name, colon, value = line.decode("utf-8").partition(":")
        if not colon:
            raise ValueError("a header line without a colon")
        headers[name.strip().lower()] = value.strip()
    return headers


def framed(inflated: Iterable[tuple[bytes, bool]]) -> Iterator[tuple[dict[str, str], bytes]]:
    """Headers and block of each record, one to a member, framed as the bytes arrive.

    A record that outgrows its frame is refused before the rest is inflated.
    """
    held, headers, upto = bytearray(), None, 0
    for data, ends in inflated:
        held += data
        if headers is None:
            at = held.find(b"\r\n\r\n")
            if at >= 0:
                headers = _headers(bytes(held[:at]))
                del held[: at + 4]
                upto = int(headers["content-length"])
            elif ends or len(held) > _CHUNK:
                raise ValueError("not a WARC record")
        if headers is not None and len(held) > upto + 4:
            raise ValueError("the block does not end where Content-Length says")
        if ends:
            if held[upto:] != b"\r\n\r\n":
                raise ValueError("the block does not end where Content-Length says")
            block = bytes(held[:upto])
            if headers.get("warc-block-digest", _sha1(block)) != _sha1(block):
                raise ValueError("the block differs from its digest")
            yield headers, block
            held, headers = bytearray(), None


def read_records(uri: str) -> Iterator[tuple[dict[str, str], bytes]]:
    """Headers and payload of each record of an archive; payload of a revisit is empty."""
    with stream(uri) as f:
        for headers, block in framed(_inflated(iter(lambda: f.read(_CHUNK), b""))):
            payload = block.partition(b"\r\n\r\n")[2]
            if headers["warc-type"] == "response" and headers.get("warc-payload-digest", _sha1(payload)) != _sha1(payload):
                raise ValueError("the payload differs from its digest")
            yield headers, payload


def _writer(folder: str, archive_bytes: int, level: int, date: str):
    def run(batches):
        rows = (r for part in kernel.slices(batches, "html") for r in zip(*(part.column(c).to_pylist() for c in ("page_id", "url", "html", "refers_to"))))
        task, made, row = TaskContext.get(), [], next(rows, None)
        while row is not None:
            path = f"{folder}/part-{task.partitionId():06d}-{task.taskAttemptId()}-{len(made):04d}.warc.gz"
            size = count = 0
            with committed(path) as out:
                while row is not None and size < archive_bytes:
                    page_id, url, html, refers_to = row
                    data = _gzip(record(page_id, url, (html or "").encode(), refers_to, date), level)
                    out.write(data)
                    size, count, row = size + len(data), count + 1, next(rows, None)
            made.append({"path": path, "records": count, "bytes": size})
        yield pa.RecordBatch.from_pylist(made, schema=pa.schema([("path", pa.string()), ("records", pa.int64()), ("bytes", pa.int64())]))

    return run


def write_archives(pages: DataFrame, folder: str, min_bytes: int = 1000, archive_bytes: int = 64 << 20, level: int = 6, date: str = "2024-01-01T00:00:00Z") -> DataFrame:
    """Write one record per page; (path, records, bytes) of each archive."""
    ship(pages.sparkSession)
    own = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.coalesce(F.col("html").cast("string"), F.lit("")).alias("html"))
    marks = own.where("page_id is not null").select("page_id", F.octet_length("html").alias("bytes"), F.sha1(F.encode("html", "UTF-8")).alias("digest")).where(F.col("bytes") >= min_bytes)
    marks = materialise(marks.select("page_id", "digest"), "payload-digests")
    largest = marks.groupBy("digest").agg(F.max("page_id").alias("refers_to"), F.count("*").alias("n")).where("n > 1")
    largest = materialise(largest.select("digest", "refers_to"), "payload-owners")
    again = marks.join(largest, "digest").where("page_id <> refers_to").select("page_id", F.col("digest").alias("again"), "refers_to").distinct()
    again = materialise(again, "revisits")
    joined = own.withColumn("again", F.when(F.octet_length("html") >= min_bytes, F.sha1(F.encode("html", "UTF-8")))).join(again, ["page_id", "again"], "left")
    return materialise(joined.select("page_id", "url", "html", "refers_to").mapInArrow(_writer(folder, archive_bytes, level, date), "path string, records long, bytes long"), "archives")


_READ = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, url string"


def _reader(batches):
    names = [x.split()[0] for x in _READ.split(", ")]
    for batch in batches:
        for path in batch.column("path").to_pylist():
            rows = []
            for headers, payload in read_records(path):
                response = headers["warc-type"] == "response"
                digest = base64.b32decode(headers["warc-payload-digest"].removeprefix("sha1:")).hex()
                rows.append((
                    _page_id(headers["warc-record-id"]), len(payload) if response else int(headers["x-payload-length"]), digest,
                    headers["warc-type"], None if response else _page_id(headers["warc-refers-to"]), headers.get("warc-target-uri"),
                ))
                if len(rows) == 4096:
                    yield _batch(rows, names)
                    rows = []
            yield _batch(rows, names)


def _batch(rows: list[tuple], names: list[str]) -> pa.RecordBatch:
    kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string()]
    return pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], kind) for k, kind in enumerate(kinds)], names=names)


def read_archives(archives: DataFrame) -> DataFrame:
    """One row per record of the archives that ``archives`` lists by ``path``."""
    ship(archives.sparkSession)
    # a task for each archive: a manifest is too small for its size to tell
    return archives.select("path").repartitionByRange(max(1, archives.count()), "path").mapInArrow(_reader, _READ)


ORACLE = """
with p as (select page_id, coalesce(html, '') as html, octet_length(encode(coalesce(html, ''))) as n, sha1(coalesce(html, '')) as digest, url from pages),
owners as (select digest, max(page_id) as owner from p where n >= 1000 group by digest)
select page_id, cast(n as bigint) as payload_bytes, digest as payload_digest,
  case when n >= 1000 and page_id <> owner then 'revisit' else 'response' end as record_type,
  case when n >= 1000 and page_id <> owner then owner end as refers_to, url
from p left join owners using (digest)
"""
