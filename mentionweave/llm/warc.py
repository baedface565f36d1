"""WARC archives: writing with payload revisits, and a sequential verifying reader.

Each record is one gzip member, so that a reader can start at any of them.  The reader inflates a stream
chunk by chunk, frames records by Content-Length and checks block and payload digests.

Files are written by Spark's text writer, into any store that Spark reaches and under its commit protocol: a task gathers
members up to ``FILE_BYTES`` and gives them as one row, which is one file.  The writer ends a row with its separator, which is an
empty gzip member: one at the end of each file, as a mark that it is whole.

Files of up to ``WHOLE_BYTES`` are read as Spark's binary files, a task holding the file it is at, and cut in chunks; larger ones, as foreign archives
often are, are streamed by pyarrow's file systems, a task holding one chunk and one record.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
import zlib
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import shared_dir, ship_package

CHUNK = 1 << 16
#: Bytes of a file from which a new one is begun.
FILE_BYTES = 32 << 20
#: Bytes of the largest file that is read in one piece.
WHOLE_BYTES = 256 << 20
#: An empty gzip member without a time.
EMPTY_MEMBER = bytes.fromhex("1f8b08000000000000ff0300000000000000 0000")
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
SCHEMA = "page_id bigint, url string, record_type string, refers_to bigint, payload_bytes bigint, payload_digest string, payload binary, verified boolean"


def sha1_base32(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def _record_id(page_id: int | None) -> str:
    return f"<{uuid.uuid5(uuid.NAMESPACE_OID, f'page {page_id}').urn}>"


def _line(value: str) -> str:
    return value.replace("%", "%25").replace("\r", "%0D").replace("\n", "%0A")


def _unline(value: str) -> str:
    return value.replace("%0A", "\n").replace("%0D", "\r").replace("%25", "%")


def record(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None, date: str) -> bytes:
    """A response, or a revisit of the record of ``refers_to``: then the block ends with the HTTP head."""
    head = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = head if refers_to is not None else head + payload
    fields = [
        ("WARC-Type", "response" if refers_to is None else "revisit"), ("WARC-Record-ID", _record_id(page_id)), ("WARC-Date", date),
        ("WARC-Target-URI", None if url is None else _line(url)), ("X-Page-ID", page_id),
        ("WARC-Refers-To", None if refers_to is None else _record_id(refers_to)), ("X-Refers-To-Page", refers_to), ("WARC-Profile", None if refers_to is None else PROFILE),
        ("WARC-Payload-Digest", "sha1:" + sha1_base32(payload)), ("WARC-Block-Digest", "sha1:" + sha1_base32(block)),
        ("Content-Type", "application/http; msgtype=response"), ("Content-Length", len(block)),
    ]
    text = "".join(f"{k}: {v}\r\n" for k, v in fields if v is not None)
    packer = zlib.compressobj(6, zlib.DEFLATED, 31)
    return packer.compress(f"WARC/1.1\r\n{text}\r\n".encode() + block + b"\r\n\r\n") + packer.flush()


def inflate(chunks: Iterable[bytes]) -> Iterator[bytes]:
    """The bytes of a chain of gzip members, piece by piece."""
    member = zlib.decompressobj(31)
    used = False
    for chunk in chunks:
        while chunk:
            if out := member.decompress(chunk, CHUNK * 4):
                yield out
            used = True
            chunk = member.unconsumed_tail
            if member.eof:
                chunk, member, used = member.unused_data, zlib.decompressobj(31), False
    while used and not member.eof:
        out = member.decompress(member.unconsumed_tail, CHUNK * 4)
        if not out:
            raise ValueError("the archive ends inside a gzip member")
        yield out


def read_records(chunks: Iterable[bytes]) -> Iterator[tuple[dict[str, str], bytes]]:
    """(header, block) of each record; header names in lower case."""
    pieces = inflate(chunks)
    held = bytearray()

    def fill() -> bool:
        piece = next(pieces, None)
        if piece is None:
            return False
        held.extend(piece)
        return True

    while True:
        while (end := held.find(b"\r\n\r\n")) < 0:
            if not fill():
                if held:
                    raise ValueError("the archive ends inside a record's header")
                return
        lines = bytes(held[:end]).decode().split("\r\n")
        if not lines[0].startswith("WARC/"):
            raise ValueError(f"not a WARC record: {lines[0][:40]!r}")
        header = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
        length = int(header["content-length"])
        while len(held) < end + 8 + length:
            if not fill():
                raise ValueError("the archive ends inside a record's block")
        block = bytes(held[end + 4 : end + 4 + length])
        if held[end + 4 + length : end + 8 + length] != b"\r\n\r\n":
            raise ValueError("Content-Length doesn't end at a record's end")
        del held[: end + 8 + length]
        yield header, block


def parse(header: dict[str, str], block: bytes) -> tuple:
    """A row of ``SCHEMA``; a revisit's payload is null, its length that of the HTTP head."""
    head, _, payload = block.partition(b"\r\n\r\n")
    length = next((int(x.split(b":")[1]) for x in head.split(b"\r\n") if x.lower().startswith(b"content-length:")), len(payload))
    kind = header["warc-type"]
    digest = header["warc-payload-digest"].removeprefix("sha1:")
    verified = header["warc-block-digest"] == "sha1:" + sha1_base32(block) and (kind == "revisit" or (digest == sha1_base32(payload) and length == len(payload)))
    number = lambda x: None if x is None else int(x)
    url = header.get("warc-target-uri")
    return number(header.get("x-page-id")), None if url is None else _unline(url), kind, number(header.get("x-refers-to-page")), length, digest, payload if kind == "response" else None, verified


def with_revisits(pages: DataFrame, min_bytes: int = 0) -> DataFrame:
    """``pages`` (page_id, url, html) with refers_to.

    Of equal payloads of at least ``min_bytes`` bytes, the smallest page_id is the
    response; rows of that id and payload are all responses.  Payloads are equal if their SHA-256 is.  Only ids and digests are
    grouped; counts are summed before the shuffle, so a payload of a third of all rows
    is one row of each task.
    """
    base = pages.select(F.col("page_id").cast("bigint"), "url", F.coalesce("html", F.lit("")).alias("html"))
    keyed = base.withColumn("sha", F.sha2("html", 256))
    keys = keyed.where(F.octet_length("html") >= min_bytes).select("page_id", "sha")
    first = keys.groupBy("sha").agg(F.min("page_id").alias("first"), F.count("*").alias("n")).where("n > 1").select("sha", "first")
    back = keys.join(first, "sha").where("page_id != first OR page_id IS NULL").select("page_id", "sha", F.col("first").alias("refers_to")).distinct()
    near = keyed.alias("p").join(back.alias("b"), F.col("p.page_id").eqNullSafe(F.col("b.page_id")) & (F.col("p.sha") == F.col("b.sha")), "left")
    return near.select("p.page_id", "p.url", "p.html", "b.refers_to")


def write_archives(pages: DataFrame, path: str, min_bytes: int = 0, date: str = "2024-01-01T00:00:00Z", file_bytes: int = FILE_BYTES) -> None:
    """One record per row of ``pages``, in files of about ``file_bytes`` under ``path``; null html is an empty payload."""
    ship_package(pages.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out: list[bytes] = []
        size = 0
        file = lambda: pa.RecordBatch.from_arrays([pa.array([b"".join(out)], pa.binary())], names=["members"])
        for batch in batches:
            for page_id, url, html, refers_to in zip(*(batch.column(i) for i in range(4)), strict=True):
                out.append(record(page_id.as_py(), url.as_py(), (html.as_py() or "").encode("utf-8", "surrogatepass"), refers_to.as_py(), date))
                size += len(out[-1])
                if size >= file_bytes:
                    yield file()
                    out, size = [], 0
        if out:
            yield file()

    files = with_revisits(pages, min_bytes).mapInArrow(run, "members binary")
    files.select(F.col("members").cast("string").alias("value")).write.option("encoding", "ISO-8859-1").option("lineSep", EMPTY_MEMBER.decode("latin-1")).option("maxRecordsPerFile", 1).text(path)


def streamed(uri: str, step: int = 1 << 20) -> Iterator[bytes]:
    """A file in chunks, from any store that pyarrow reaches."""
    from pyarrow import fs

    store, path = fs.FileSystem.from_uri(uri.replace("file:///", "/", 1) if uri.startswith("file:///") else uri.removeprefix("file:"))
    with store.open_input_stream(path, compression=None) as f:
        while chunk := f.read(step):
            yield chunk


def read_archives(spark: SparkSession, path: str, payloads: bool = True, whole_bytes: int = WHOLE_BYTES) -> DataFrame:
    """All records under ``path`` with the columns of ``SCHEMA``; without ``payloads`` they are checked but not returned.

    An archive that ends inside a record or whose framing doesn't hold is an error; a record whose digests don't match has verified false.
    """
    ship_package(spark)
    names = ["page_id", "url", "record_type", "refers_to", "payload_bytes", "payload_digest", "payload", "verified"]
    types = [pa.int64(), pa.string(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.binary(), pa.bool_()]

    def rows_of(chunks: Iterable[bytes]) -> Iterator[pa.RecordBatch]:
        packed = lambda: pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate(types)], names=names)
        rows, size = [], 0
        for header, block in read_records(chunks):
            row = parse(header, block)
            rows.append(row if payloads else (*row[:6], None, row[7]))
            size += len(block) if payloads else 64
            if size > 8_000_000:
                yield packed()
                rows, size = [], 0
        if rows:
            yield packed()

    def whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for file in batch.column(0):
                view = memoryview(file.as_buffer())
                yield from rows_of(bytes(view[i : i + CHUNK]) for i in range(0, len(view), CHUNK))

    def large(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for uri in batch.column(0).to_pylist():
                yield from rows_of(streamed(uri))

    files = spark.read.format("binaryFile").load(path)
    small = files.where(F.col("length") <= whole_bytes).select("content").mapInArrow(whole, SCHEMA)
    return small.unionByName(files.where(F.col("length") > whole_bytes).select("path").mapInArrow(large, SCHEMA))


def archived(pages: DataFrame, min_bytes: int = 0) -> DataFrame:
    """Write ``pages`` as archives in the shared folder and read them back: page_id, payload_bytes, payload_digest, record_type, refers_to.

    One row per row of ``pages``.  A record that fails its digests is an error.  Null html and
    empty html are equal payloads.  Of an empty table nothing is read back.
    """
    spark = pages.sparkSession
    path = f"{shared_dir(spark)}/warc-{uuid.uuid4().hex}"
    write_archives(pages, path, min_bytes)
    rows = read_archives(spark, path, payloads=False)
    sound = F.when(~F.col("verified"), F.raise_error(F.lit("a record's digest doesn't match"))).otherwise(F.col("record_type"))
    return rows.select("page_id", "payload_bytes", "payload_digest", sound.cast("string").alias("record_type"), "refers_to")
