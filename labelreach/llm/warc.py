"""Zstandard web archives: one frame for each record, the dictionary in a leading skippable frame.

An archive begins with a skippable frame that holds the compression dictionary, followed by one zstd frame for each
WARC record. The writer rolls to a new archive at ``ARCHIVE_BYTES``, so an archive fits a task's memory. Archives are
rows (archive, content binary) of a Parquet table, which any store that Spark writes to can hold; read_archives takes
such rows, or files listed by spark.read.format("binaryFile").

Payloads that occur more than once are written once: of equal payloads the one with the largest page_id is a response
record, the others are revisit records that refer to it. Equality is by SHA-1: ids and digests are shuffled and the
groups pre-aggregated, which gives a written table of the revisits. Every page is first compressed to its response
frame, in scan order; then the revisits are joined to the frames. The planner broadcasts their table where its files are
below its limit, and nothing else moves; beyond that limit the compressed frames are shuffled, never the bodies.

Defined cases: a null or empty payload is an empty one, equal to the other empty ones; a null page_id is always a
response and takes no part in the choice; repeated rows get a record each, of the same type; a null url is written as
the page's own urn; an empty table gives no archives and no rows; other columns don't travel. The reader raises on a
damaged frame, header, length or digest when strict, else it gives the fault in column ``error``.
"""

from __future__ import annotations

import base64
import hashlib
import struct

import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from .common import settle

# Magic numbers of the skippable frame that holds the dictionary, and of a zstd frame.
SKIPPABLE, FRAME = 0x184D2A5D, 0xFD2FB528
ARCHIVE_BYTES = 8 << 20
#: The dictionary is trained on so many pages at most, chosen by hash, of so many bytes each at most.
SAMPLE_PAGES, SAMPLE_BYTES, DICTIONARY_BYTES = 400, 16 << 10, 64 << 10
#: A payload of more than one page in so many is joined by broadcast: there are no more such payloads than this.
HOT_PART = 10_000
WHEN = "2000-01-01T00:00:00Z"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
HTTP = "HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {}\r\n\r\n"


def train_dictionary(pages: DataFrame, html: str = "html") -> bytes:
    """A dictionary from a bounded sample; empty where there is too little to train on."""
    order = F.xxhash64("page_id")
    last = pages.select(order.alias("h")).orderBy("h").limit(SAMPLE_PAGES).agg(F.max("h")).first()[0]
    rows = pages.filter(order <= F.lit(last)).select(F.substring(html, 1, SAMPLE_BYTES).alias("t")).filter(F.length("t") > 0).limit(SAMPLE_PAGES).collect() if last is not None else []
    try:
        return zstandard.train_dictionary(DICTIONARY_BYTES, [r["t"].encode() for r in rows]).as_bytes()
    except zstandard.ZstdError:
        return b""


def digest(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def urn(page_id: int | None) -> str:
    return f"<urn:page:{'none' if page_id is None else page_id}>"


def _record(kind: str, page_id: int | None, url: str | None, sha: str, block: bytes, more: list[str]) -> bytes:
    target = "".join(c if c.isprintable() and c != " " else "".join(f"%{b:02X}" for b in c.encode()) for c in url) if url else urn(page_id)[1:-1]
    head = ["WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: {urn(page_id)}", f"WARC-Date: {WHEN}", f"WARC-Target-URI: {target}", f"WARC-Payload-Digest: sha1:{sha}", f"WARC-Block-Digest: sha1:{digest(block)}", "Content-Type: application/http;msgtype=response", f"Content-Length: {len(block)}", *more]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def response(page_id: int | None, url: str | None, payload: bytes) -> bytes:
    return _record("response", page_id, url, digest(payload), HTTP.format(len(payload)).encode() + payload, [])


def revisit(page_id: int, url: str | None, size: int, sha: str, refers_to: int) -> bytes:
    """A record without the payload, of which the size and the SHA-1 in hex are told."""
    return _record("revisit", page_id, url, base64.b32encode(bytes.fromhex(sha)).decode(), HTTP.format(size).encode(), [f"WARC-Profile: {PROFILE}", f"WARC-Refers-To: {urn(refers_to)}"])


def archive_head(dictionary: bytes) -> bytes:
    return struct.pack("<II", SKIPPABLE, len(dictionary)) + dictionary if dictionary else b""


def parse_record(raw: bytes) -> dict:
    """Fields of a record; ValueError on any fault."""
    head, mark, rest = raw.partition(b"\r\n\r\n")
    lines = head.decode("utf-8").split("\r\n")
    if not mark or not lines[0].startswith("WARC/1."):
        raise ValueError("no WARC header")
    fields = {}
    for line in lines[1:]:
        name, colon, value = line.partition(":")
        if not colon or not name.strip():
            raise ValueError(f"header line without a name: {line[:60]!r}")
        fields[name.strip().lower()] = value.strip()
    for name in ("warc-type", "warc-record-id", "warc-date", "content-length"):
        if name not in fields:
            raise ValueError(f"{name} is missing")
    if not fields["content-length"].isdigit() or len(rest) != int(fields["content-length"]) + 4 or rest[-4:] != b"\r\n\r\n":
        raise ValueError("the block's length is not the one stated")
    block = rest[:-4]
    if "warc-block-digest" in fields and fields["warc-block-digest"] != f"sha1:{digest(block)}":
        raise ValueError("the block's digest is not the one stated")
    http, _, payload = block.partition(b"\r\n\r\n")
    stated = [int(x.split(b":")[1]) for x in http.split(b"\r\n") if x.lower().startswith(b"content-length:")]
    if fields["warc-type"] == "response" and (stated != [len(payload)] or fields.get("warc-payload-digest") != f"sha1:{digest(payload)}"):
        raise ValueError("the payload is not the one stated")
    fields["payload"], fields["payload_bytes"] = (payload if fields["warc-type"] == "response" else None), stated[0] if stated else None
    return fields


def frames(content: bytes):
    """Decoded frames of an archive, one after the other; the dictionary is loaded from the leading skippable frame."""
    view, at, plain = memoryview(content), 0, zstandard.ZstdDecompressor()
    while at < len(view):
        if len(view) - at < 8:
            raise ValueError("the archive ends inside a frame")
        magic, size = struct.unpack_from("<II", view, at)
        if 0x184D2A50 <= magic <= 0x184D2A5F:
            body = bytes(view[at + 8 : at + 8 + size])
            if len(body) < size:
                raise ValueError("the archive ends inside a skippable frame")
            if magic == SKIPPABLE and at == 0:
                if body[:4] == struct.pack("<I", FRAME):  # the dictionary itself may be compressed
                    body = zstandard.ZstdDecompressor().decompressobj().decompress(body)
                plain = zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(body))
            at += 8 + size
            continue
        if magic != FRAME:
            raise ValueError("neither a zstd frame nor a skippable one")
        reader, parts = plain.decompressobj(), []
        while not reader.eof:
            if at >= len(view):
                raise ValueError("the archive ends inside a frame")
            piece = view[at : at + 16384]
            try:
                parts.append(reader.decompress(piece))
            except zstandard.ZstdError as e:
                raise ValueError(f"damaged frame: {e}") from e
            at += len(piece)
        at -= len(reader.unused_data)
        yield b"".join(parts)


def revisits(pages: DataFrame) -> DataFrame:
    """(page_id, sha, refers_to): pages whose payload the response record of another page holds."""
    slim = settle(pages.filter("page_id IS NOT NULL").select("page_id", F.sha1(F.coalesce(F.col("html").cast("string"), F.lit(""))).alias("sha")), "digests")
    kept = settle(slim.groupBy("sha").agg(F.max("page_id").alias("refers_to"), F.count("*").alias("n")).filter("n > 1"), "repeated")
    # Payloads of more than one page in HOT_PART: fewer than HOT_PART of them, whatever the table's size.
    hot = F.broadcast(kept.filter(F.col("n") > slim.count() // HOT_PART).select("sha", "refers_to"))
    often = slim.join(hot, "sha")
    others = slim.join(hot, "sha", "left_anti").join(kept.select("sha", "refers_to").hint("merge"), "sha")
    return often.unionByName(others).filter("page_id < refers_to").select("page_id", "sha", "refers_to").distinct()


FRAMES = "page_id long, url string, bytes long, sha string, frame binary"


def response_frames(pages: DataFrame, dictionary: bytes) -> DataFrame:
    """(page_id, url, bytes, sha, frame): every page as a response record, compressed, in scan order."""
    schema = StructType.fromDDL(FRAMES)
    names, types = schema.fieldNames(), to_arrow_schema(schema).types

    def work(batches):
        press = compressor(dictionary)
        for b in batches:
            rows, held = [], 0
            for page_id, url, html in zip(*[c.to_pylist() for c in b.columns], strict=True):
                payload = (html or "").encode()
                rows.append((page_id, url, len(payload), hashlib.sha1(payload).hexdigest(), press.compress(response(page_id, url, payload))))
                held += len(rows[-1][-1])
                if held > 4 << 20:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=names)
                    rows, held = [], 0
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=names)

    return pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html")).mapInArrow(work, schema)


def compressor(dictionary: bytes) -> zstandard.ZstdCompressor:
    return zstandard.ZstdCompressor(level=3, dict_data=zstandard.ZstdCompressionDict(dictionary) if dictionary else None)


def write_archives(pages: DataFrame, dictionary: bytes, archive_bytes: int = ARCHIVE_BYTES) -> DataFrame:
    """(archive string, content binary) from page_id, url, html: a revisit record for each page whose payload another
    page's response holds, a response record for each other one."""
    chosen = response_frames(pages, dictionary).join(settle(revisits(pages), "revisits"), ["page_id", "sha"], "left")

    def work(batches):
        task, number = TaskContext.get().partitionId(), 0
        press = compressor(dictionary)
        parts, held = [archive_head(dictionary)], 0

        def row():
            return pa.RecordBatch.from_arrays([pa.array([f"pages-{task:06d}-{number:06d}.warc.zst"]), pa.array([b"".join(parts)], pa.binary())], names=["archive", "content"])

        for b in batches:
            for page_id, url, size, sha, frame, refers_to in zip(*[c.to_pylist() for c in b.columns], strict=True):
                parts.append(frame if refers_to is None else press.compress(revisit(page_id, url, size, sha, refers_to)))
                held += len(parts[-1])
                if held >= archive_bytes:
                    yield row()
                    number, parts, held = number + 1, [archive_head(dictionary)], 0
        if held:
            yield row()

    return chosen.select("page_id", "url", "bytes", "sha", F.when(F.col("refers_to").isNull(), F.col("frame")).alias("frame"), "refers_to").mapInArrow(work, "archive string, content binary")


RECORD = "archive string, page_id long, url string, payload binary, payload_bytes long, payload_digest string, record_type string, refers_to long, error string"


def read_archives(archives: DataFrame, strict: bool = True, with_payload: bool = True) -> DataFrame:
    """A row for each record of archives given as (archive, content)."""
    page = lambda x: int(x[len("<urn:page:") : -1]) if x and x.startswith("<urn:page:") and x[10:-1].lstrip("-").isdigit() else None

    schema = StructType.fromDDL(RECORD)
    names, types = schema.fieldNames(), to_arrow_schema(schema).types

    def work(batches):
        for b in batches:
            for archive, content in zip(*[c.to_pylist() for c in b.columns], strict=True):
                rows, held = [], 0
                try:
                    for raw in frames(content or b""):
                        try:
                            f = parse_record(raw)
                            rows.append((archive, page(f["warc-record-id"]), f.get("warc-target-uri"), f["payload"] if with_payload else None, f["payload_bytes"], f.get("warc-payload-digest", "").removeprefix("sha1:"), f["warc-type"], page(f.get("warc-refers-to")), None))
                        except ValueError as e:
                            if strict:
                                raise
                            rows.append((archive, *[None] * 7, str(e)))
                        held += len(raw) if with_payload else 200
                        if held > 4 << 20:
                            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=names)
                            rows, held = [], 0
                except ValueError as e:
                    if strict:
                        raise ValueError(f"{archive}: {e}") from e
                    rows.append((archive, *[None] * 7, str(e)))
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=names)

    return archives.select("archive", "content").mapInArrow(work, schema)


def archive_and_read(pages: DataFrame, with_payload: bool = True) -> DataFrame:
    """Writes all pages to archives in the shared folder and reads them back."""
    archives = settle(write_archives(pages.select("page_id", "url", "html"), train_dictionary(pages)), "archives")
    return read_archives(archives, with_payload=with_payload)


def oracle() -> str:
    """DuckDB SQL of the query's columns; base32 is made of five bits at a time."""
    letters = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
    five = f"substr('{letters}', ((('0x' || substr(h, 5 * (i // 4) + 1, 5))::INT >> (15 - 5 * (i % 4))::INT) & 31) + 1, 1)"
    return f"""
WITH p AS (SELECT page_id, coalesce(html, '') AS t, sha1(coalesce(html, '')) AS h FROM pages),
k AS (SELECT *, max(page_id) OVER (PARTITION BY h) AS keep FROM p)
SELECT page_id, octet_length(encode(t))::BIGINT AS payload_bytes, array_to_string(list_transform(range(32), lambda i: {five}), '') AS payload_digest,
  CASE WHEN page_id < keep THEN 'revisit' ELSE 'response' END AS record_type, CASE WHEN page_id < keep THEN keep END AS refers_to FROM k"""
