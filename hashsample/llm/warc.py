"""WARC archives with revisit resolution.

Pages become response records in gzip-per-record archives, one a task. The
archives are read back, and only headers (digest, id, place) are shuffled: per
payload digest the largest record id is the original, and the others, joined to
it, become revisits. New archives are then written, with fresh headers: a
response keeps its payload, a revisit names the original record and carries
none.

Archives are files in a folder that all workers share; each is written under a
name of its attempt and renamed when whole, so a task that runs twice leaves
one. Payloads move from file to file and never through a shuffle.

Results are defined for every input: a null payload is empty, and empty
payloads are equal to each other; a null url is written as an empty target; rows
that share an id are all kept, and of equal ids with equal payloads one is the
original; a row with a null id is archived without a number and is an original
only if no numbered record has its payload; other columns are not read.
"""

from __future__ import annotations

import base64
import hashlib
import io
import os
import shutil
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hashsample.session import shared_folder, shuffle_width

VERSION = b"WARC/1.1"
DATE = "2024-01-01T00:00:00Z"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
LEVEL = 1
_NAMES = uuid.UUID("6ba7b811-9dad-11d1-80b4-00c04fd430c8")  # the public namespace of URLs


def digest(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def record_name(kind: str, key: str) -> str:
    return f"<urn:uuid:{uuid.uuid5(_NAMES, f'{kind}/{key}')}>"


def _fresh_name(file: str, at: int) -> str:
    """Of the record in a deduplicated archive, from its place in the first one."""
    return record_name("fresh", f"{os.path.basename(file)}/{at}")


def one_line(text: str) -> str:
    return "".join(c if c.isprintable() else f"%{ord(c):02X}" for c in text)


def record(headers: list[tuple[str, str]], block: bytes) -> bytes:
    """One gzip member."""
    head = VERSION + b"\r\n" + b"".join(f"{k}: {one_line(v)}\r\n".encode() for k, v in headers) + f"Content-Length: {len(block)}\r\n\r\n".encode()
    z = zlib.compressobj(LEVEL, zlib.DEFLATED, 31)
    return z.compress(head + block + b"\r\n\r\n") + z.flush()


def http_block(payload: bytes) -> bytes:
    return f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode() + payload


def members(raw: io.BufferedIOBase, chunk: int = 1 << 20) -> Iterator[tuple[int, int, bytes]]:
    """(offset, length, content) of each gzip member of an archive."""
    at, rest = 0, b""
    while True:
        if not rest:
            rest = raw.read(chunk)
            if not rest:
                return
        z, parts, used = zlib.decompressobj(31), [], 0
        while True:
            parts.append(z.decompress(rest))
            used += len(rest) - len(z.unused_data)
            rest = z.unused_data
            if z.eof:
                break
            rest = raw.read(chunk)
            if not rest:
                raise ValueError("archive ends inside a record")
        yield at, used, b"".join(parts)
        at += used


def parse(content: bytes) -> tuple[dict[str, str], bytes]:
    """Headers (names in lower case) and block of a record; its stated length must fit."""
    head, _, block = content.partition(b"\r\n\r\n")
    first, *lines = head.split(b"\r\n")
    if not first.startswith(b"WARC/"):
        raise ValueError("not a WARC record")
    headers = {}
    for line in lines:
        name, _, value = line.partition(b":")
        headers[name.strip().lower().decode()] = value.strip().decode()
    n = int(headers["content-length"])
    if block[n:] != b"\r\n\r\n":
        raise ValueError("a record's block has another length than stated")
    return headers, block[:n]


def payload_of(headers: dict[str, str], block: bytes) -> bytes:
    return block.partition(b"\r\n\r\n")[2] if headers.get("content-type", "").startswith("application/http") else block


def local_path(folder: str) -> str:
    """A path that workers can open; a shared folder under another scheme must be mounted."""
    for prefix in ("file://", "file:"):
        if folder.startswith(prefix):
            return folder[len(prefix) :]
    if "://" in folder:
        raise ValueError(f"archives need a shared folder that is mounted as a path, not {folder}")
    return folder


class Archive:
    """An archive in the making; appears under its name when closed."""

    def __init__(self, folder: str, name: str):
        os.makedirs(folder, exist_ok=True)
        self.final = os.path.join(folder, name)
        self.own = f"{self.final}.{uuid.uuid4().hex}.part"
        self.file, self.at = open(self.own, "wb"), 0
        self.add(record([("WARC-Type", "warcinfo"), ("WARC-Record-ID", record_name("info", name)), ("WARC-Date", DATE), ("WARC-Filename", name), ("Content-Type", "application/warc-fields")], b"format: WARC File Format 1.1\r\n"))

    def add(self, raw: bytes) -> tuple[int, int]:
        at = self.at
        self.file.write(raw)
        self.at += len(raw)
        return at, len(raw)

    def close(self) -> str:
        self.file.close()
        os.replace(self.own, self.final)
        return self.final


WRITTEN = "file string, records long"
_WRITTEN = pa.schema([("file", pa.string()), ("records", pa.int64())])


def _task() -> int:
    from pyspark import TaskContext

    return TaskContext.get().partitionId()


def _archived(folder: str):
    def run(batches):
        out, n = None, 0
        for b in batches:
            for page, url, html in zip(*(b.column(k).to_pylist() for k in range(3))):
                if out is None:
                    out = Archive(folder, f"pages-{_task():06d}.warc.gz")
                payload = (html or "").encode("utf-8", "surrogatepass")
                key = "" if page is None else str(page)
                out.add(record([("WARC-Type", "response"), ("WARC-Record-ID", record_name("page", f"{key}/{_task()}/{n}")), ("X-Page-ID", key), ("WARC-Date", DATE), ("WARC-Target-URI", url or ""), ("WARC-Payload-Digest", f"sha1:{digest(payload)}"), ("Content-Type", "application/http; msgtype=response")], http_block(payload)))
                n += 1
        if out is not None:
            yield pa.record_batch([pa.array([out.close()]), pa.array([n], pa.int64())], schema=_WRITTEN)

    return run


HEADERS = "file string, at long, length long, page_id long, kind string, payload_bytes long, payload_digest string, refers_to long, refers_to_record string, record_id string, uri string"
_HEADERS = pa.schema([("file", pa.string()), ("at", pa.int64()), ("length", pa.int64()), ("page_id", pa.int64()), ("kind", pa.string()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("refers_to", pa.int64()), ("refers_to_record", pa.string()), ("record_id", pa.string()), ("uri", pa.string())])


def _read(batches):
    """Headers of every record of the named archives; digests are checked against payloads."""
    for b in batches:
        for file in b.column(0).to_pylist():
            rows = []
            with open(file, "rb") as raw:
                for at, length, content in members(raw):
                    h, block = parse(content)
                    kind = h["warc-type"]
                    if kind not in ("response", "revisit"):
                        continue
                    stated = h["warc-payload-digest"].partition(":")[2]
                    size = int(h.get("x-payload-length", "0"))
                    if kind == "response":
                        payload = payload_of(h, block)
                        size = len(payload)
                        if digest(payload) != stated:
                            raise ValueError(f"{file}: a payload at {at} has another digest than stated")
                    number = lambda k: int(h[k]) if h.get(k) else None
                    rows.append((file, at, length, number("x-page-id"), kind, size, stated, number("x-refers-to-page-id"), h.get("warc-refers-to"), h["warc-record-id"], h.get("warc-target-uri", "")))
                    if len(rows) == 4096:
                        yield pa.record_batch([pa.array(c, t.type) for c, t in zip(zip(*rows), _HEADERS)], schema=_HEADERS)
                        rows = []
            if rows:
                yield pa.record_batch([pa.array(c, t.type) for c, t in zip(zip(*rows), _HEADERS)], schema=_HEADERS)


def _rewritten(folder: str):
    """Rows come sorted by (file, at); each source archive gives one new archive."""

    def run(batches):
        raw = out = None
        file, n, done = None, 0, []
        for b in batches:
            for source, at, length, page, size, sha, url, kind, original, original_at, refers in zip(*(b.column(k).to_pylist() for k in range(11))):
                if source != file:
                    if out is not None:
                        raw.close()
                        done.append((out.close(), n))
                    file, n = source, 0
                    raw, out = open(source, "rb"), Archive(folder, os.path.basename(source))
                key = "" if page is None else str(page)
                common = [("WARC-Record-ID", _fresh_name(source, at)), ("X-Page-ID", key), ("WARC-Date", DATE), ("WARC-Target-URI", url), ("WARC-Payload-Digest", f"sha1:{sha}")]
                if kind == "response":
                    raw.seek(at)
                    _, block = parse(zlib.decompress(raw.read(length), 31))
                    out.add(record([("WARC-Type", "response"), *common, ("Content-Type", "application/http; msgtype=response")], block))
                else:
                    more = [("WARC-Profile", PROFILE), ("WARC-Refers-To", _fresh_name(original, original_at)), ("X-Payload-Length", str(size))]
                    if refers is not None:
                        more.append(("X-Refers-To-Page-ID", str(refers)))
                    out.add(record([("WARC-Type", "revisit"), *common, *more, ("Content-Type", "message/http")], b"HTTP/1.1 200 OK\r\n\r\n"))
                n += 1
        if out is not None:
            raw.close()
            done.append((out.close(), n))
        if done:
            yield pa.record_batch([pa.array(c, t.type) for c, t in zip(zip(*done), _WRITTEN)], schema=_WRITTEN)

    return run


def write_archives(pages: DataFrame, folder: str) -> DataFrame:
    """(file, records) of archives with one response a page."""
    return pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html")).mapInArrow(_archived(local_path(folder)), WRITTEN).checkpoint()


def read_archives(files: DataFrame) -> DataFrame:
    """Headers of all responses and revisits, one task an archive where there are enough."""
    return files.select("file").repartition(shuffle_width(files.sparkSession), "file").mapInArrow(_read, HEADERS)


def resolve_revisits(headers: DataFrame, least_bytes: int = 0) -> DataFrame:
    """Adds kind, original and original_page: of records with equal payloads of at least ``least_bytes``, all but the one of the largest page_id revisit it."""
    order = F.struct(F.col("page_id").isNotNull().alias("numbered"), F.col("page_id"), F.col("file"), F.col("at"))
    best = headers.where(F.col("payload_bytes") >= least_bytes).groupBy("payload_digest", "payload_bytes").agg(F.max(order).alias("best"))
    joined = headers.drop("kind", "refers_to").join(best, ["payload_digest", "payload_bytes"], "left")
    is_original = F.col("best").isNull() | ((F.col("best.file") == F.col("file")) & (F.col("best.at") == F.col("at")))
    return joined.withColumn("kind", F.when(is_original, "response").otherwise("revisit")).withColumn("original_file", F.col("best.file")).withColumn("original_at", F.col("best.at")).withColumn("original_page", F.when(~is_original, F.col("best.page_id")))


def deduplicated_archives(pages: DataFrame, folder: str | None = None, least_bytes: int = 0) -> DataFrame:
    """Headers, as read back, of the deduplicated archives, in ``folder`` (by default a new one in the shared folder)."""
    spark = pages.sparkSession
    folder = folder or f"{local_path(shared_folder(spark))}/archives-{uuid.uuid4().hex}"
    first = write_archives(pages, f"{folder}/first")
    headers = read_archives(first).checkpoint()
    found = resolve_revisits(headers, least_bytes)
    plan = found.select("file", "at", "length", "page_id", "payload_bytes", "payload_digest", "uri", "kind", "original_file", "original_at", "original_page")
    second = plan.repartition(shuffle_width(spark), "file").sortWithinPartitions("file", "at").mapInArrow(_rewritten(f"{local_path(folder)}/deduplicated"), WRITTEN).checkpoint()
    shutil.rmtree(f"{local_path(folder)}/first", ignore_errors=True)
    return read_archives(second)
