"""WARC archives: a writer of gzip members, and a sequential reader that frames, checks and yields one record at a time."""

from __future__ import annotations

import base64
import hashlib
import uuid
import zlib
from collections.abc import Iterator
from typing import NamedTuple

import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from narrowjoin.llm.common import mapped, shared_dir, stage, utf8

#: Compressed bytes after which a writer starts the next archive.
ARCHIVE_BYTES = 64 << 20
_CHUNK = 1 << 20
_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"


class Damaged(ValueError):
    """An archive that ends inside a record, breaks the framing or fails a digest."""


class Record(NamedTuple):
    headers: dict[str, str]
    block: bytes


def base32_sha1(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data, usedforsecurity=False).digest()).decode()


def record_id(page_id: int | None) -> str:
    """A page's record id: its number in the low 64 bits; null gets an id of its own above them."""
    return f"<urn:uuid:{uuid.UUID(int=1 << 64 if page_id is None else page_id & (1 << 64) - 1)}>"


def page_of(rid: str) -> int | None:
    n = uuid.UUID(rid.strip("<>").removeprefix("urn:uuid:")).int
    return None if n >> 64 else n - ((n >> 63) << 64)


def member(headers: dict[str, str], block: bytes, level: int = 1) -> bytes:
    """One record as one gzip member."""
    head = "WARC/1.1\r\n" + "".join(f"{k}: {v}\r\n" for k, v in headers.items()) + f"Content-Length: {len(block)}\r\n\r\n"
    c = zlib.compressobj(level, wbits=31)
    return c.compress(head.encode()) + c.compress(block) + c.compress(b"\r\n\r\n") + c.flush()


def page_record(page_id: int | None, url: str | None, payload: bytes, digest: str, refers: int | None, is_revisit: bool) -> bytes:
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http if is_revisit else http + payload
    headers = {"WARC-Type": "revisit" if is_revisit else "response", "WARC-Record-ID": record_id(page_id)}
    if url is not None and url.strip():
        headers["WARC-Target-URI"] = "".join(c for c in url if c >= " ").strip()
    headers |= {"WARC-Date": "1970-01-01T00:00:00Z", "Content-Type": "application/http; msgtype=response", "WARC-Payload-Digest": f"sha1:{digest}", "WARC-Block-Digest": f"sha1:{base32_sha1(block)}"}
    if is_revisit:
        headers |= {"WARC-Profile": _PROFILE, "WARC-Refers-To": record_id(refers)}
    return member(headers, block)


def members(chunks: Iterator[bytes]) -> Iterator[bytes]:
    """The content of each gzip member. Input is inflated chunk by chunk; one member at a time is in memory."""
    inflate, parts, begun = zlib.decompressobj(wbits=31), [], False
    for data in chunks:
        while data:
            begun = True
            try:
                parts.append(inflate.decompress(data))
            except zlib.error as e:
                raise Damaged(str(e)) from e
            data = b""
            if inflate.eof:
                yield b"".join(parts)
                data, inflate, parts, begun = inflate.unused_data, zlib.decompressobj(wbits=31), [], False
    if begun:
        raise Damaged("the archive ends inside a member")


def parse(raw: bytes) -> Record:
    """Framing by Content-Length, then the digests that the headers promise."""
    head, gap, rest = raw.partition(b"\r\n\r\n")
    lines = head.decode().split("\r\n")
    if not gap or not lines[0].startswith("WARC/"):
        raise Damaged("no record header")
    headers = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
    try:
        n = int(headers["content-length"])
    except (KeyError, ValueError) as e:
        raise Damaged("no content length") from e
    block = rest[:n]
    if len(block) != n or rest[n:] != b"\r\n\r\n":
        raise Damaged("the block does not end where its length says")
    if "warc-block-digest" in headers and headers["warc-block-digest"] != f"sha1:{base32_sha1(block)}":
        raise Damaged("block digest")
    if headers.get("warc-type") == "response" and "warc-payload-digest" in headers and headers["warc-payload-digest"] != f"sha1:{base32_sha1(payload(block))}":
        raise Damaged("payload digest")
    return Record(headers, block)


def payload(block: bytes) -> bytes:
    return block.partition(b"\r\n\r\n")[2]


def full_length(block: bytes) -> int:
    """The payload's length as its HTTP header gives it; a revisit has that header without the payload."""
    for line in block.partition(b"\r\n\r\n")[0].split(b"\r\n"):
        k, _, v = line.partition(b":")
        if k.strip().lower() == b"content-length":
            return int(v)
    return len(payload(block))


def read_archive(path: str) -> Iterator[Record]:
    system, at = fs.FileSystem.from_uri(path)
    with system.open_input_stream(at, compression=None) as f:
        yield from map(parse, members(iter(lambda: f.read(_CHUNK), b"")))


def write_archives(pages: DataFrame, least_bytes: int = 0) -> DataFrame:
    """Write one record for each row of ``pages`` (page_id, url, html) to the shared folder; path, n_records of each archive.

    Of equal payloads of at least ``least_bytes`` bytes the smallest page_id is the response and the others revisit it;
    null html counts as empty. A null page_id sorts last. Rows that repeat a page_id with the same html share their type.
    A task writes to names of its own attempt, and only the names that a finished task reports are in the returned table,
    so a task that runs twice leaves no double record.
    """
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.coalesce(F.col("html").cast("string"), F.lit("")).alias("html"))
    keyed = rows.withColumn("sha", F.sha1(F.col("html").cast("binary")))
    first = keyed.where(F.octet_length("html") >= least_bytes).groupBy("sha").agg(F.min("page_id").alias("refers"), F.count(F.lit(1)).alias("n")).where("n > 1").drop("n")
    joined = keyed.join(first.withColumnRenamed("sha", "s"), F.col("sha") == F.col("s"), "left").select(
        "page_id", "url", "html", "refers", (F.col("refers").isNotNull() & ~F.col("refers").eqNullSafe(F.col("page_id"))).alias("again"))
    root = f"{shared_dir(pages.sparkSession)}/warc-{uuid.uuid4().hex}"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        system, folder = fs.FileSystem.from_uri(root)
        system.create_dir(folder, recursive=True)
        me, k, out, size, n = uuid.uuid4().hex, 0, None, 0, 0
        done: list[tuple[str, int]] = []

        def close() -> None:
            nonlocal out, k, size, n
            if out:
                out.close()
                done.append((f"{root}/{me}-{k}.warc.gz", n))
                out, k, size, n = None, k + 1, 0, 0

        for b in batches:
            ids, urls, refers, again = (b.column(c).to_pylist() for c in (0, 1, 3, 4))
            for page, url, body, ref, rev in zip(ids, urls, utf8(b.column(2)), refers, again, strict=True):
                if out is None:
                    out = system.open_output_stream(f"{folder}/{me}-{k}.warc.gz", compression=None)
                data = page_record(page, url, body, base32_sha1(body), ref, rev)
                out.write(data)
                size, n = size + len(data), n + 1
                if size >= ARCHIVE_BYTES:
                    close()
        close()
        yield pa.RecordBatch.from_arrays([pa.array([d[0] for d in done], pa.string()), pa.array([d[1] for d in done], pa.int64())], names=["path", "n_records"])

    return stage(joined.transform(mapped, run, "path string, n_records long", text=2), "warc-manifest")


def read_archives(manifest: DataFrame, with_payload: bool = True) -> DataFrame:
    """page_id, url, payload_bytes, payload_digest, record_type, refers_to (and payload) of each record of the archives.

    Archives are read in parallel, each from its start to its end. A damaged archive fails the job.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for path in b.column(0).to_pylist():
                rows: list[tuple] = []
                held = 0
                for r in read_archive(path):
                    h, kind = r.headers, r.headers["warc-type"]
                    refers = page_of(h["warc-refers-to"]) if kind == "revisit" else None
                    body = payload(r.block) if with_payload and kind == "response" else None
                    rows.append((page_of(h["warc-record-id"]), h.get("warc-target-uri"), full_length(r.block), h["warc-payload-digest"].removeprefix("sha1:"), kind, refers, body))
                    held += len(body or b"") + 200
                    if held > 8 << 20:
                        yield _batch(rows, with_payload)
                        rows, held = [], 0
                yield _batch(rows, with_payload)

    schema = "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long" + ", payload binary" * with_payload
    n = manifest.count()  # archives, not records
    return manifest.select("path").repartition(max(1, min(n, 4096)), "path").transform(mapped, run, schema, text=None)


def _batch(rows: list[tuple], with_payload: bool) -> pa.RecordBatch:
    cols = list(zip(*rows, strict=True)) or [()] * 7
    types = (pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.binary())
    names = ["page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to", "payload"]
    k = 7 if with_payload else 6
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols[:k], types[:k], strict=True)], names=names[:k])
