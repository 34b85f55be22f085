"""WARC archives in Zstandard: a dictionary in the leading skippable frame and one frame per record."""

from __future__ import annotations

import hashlib
import re
import struct
from collections.abc import Iterator

import pandas as pd
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sitejoin.llm.common import by_value, table

by_value(__name__)

# Fixed values of the formats.
DICTIONARY_FRAME, FRAME, DICTIONARY = 0x184D2A5D, b"\x28\xb5\x2f\xfd", b"\x37\xa4\x30\xec"
VERSION, END = b"WARC/1.1\r\n", b"\r\n\r\n"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"

LEVEL, LEAST_REVISIT, ARCHIVE_BYTES = 3, 100, 4 << 20
#: A dictionary of this size is trained on the first records of an archive, at most so many.
DICTIONARY_BYTES, DICTIONARY_RECORDS = 16 << 10, 256


def record(kind: str, page_id: int | None, url: str | None, payload: bytes, digest: str, refers_to: int | None) -> bytes:
    """One record. A revisit's block has the HTTP head only; its Content-Length there is that of the whole payload."""
    head = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = head if kind == "revisit" else head + payload
    lines = [f"WARC-Type: {kind}", "WARC-Date: 1970-01-01T00:00:00Z", "Content-Type: application/http; msgtype=response"]
    if url is not None:
        lines.append("WARC-Target-URI: " + re.sub(r"[\x00-\x20\x7f]", lambda m: f"%{ord(m[0]):02X}", url))
    if page_id is not None:
        lines.append(f"WARC-Record-ID: <urn:page:{page_id}>")
    if kind == "revisit":
        lines += [f"WARC-Profile: {PROFILE}", f"WARC-Refers-To: <urn:page:{refers_to}>"]
    lines += [f"WARC-Payload-Digest: sha256:{digest}", f"Content-Length: {len(block)}"]
    return VERSION + "\r\n".join(lines).encode() + END + block + END


def archive(records: list[bytes]) -> bytes:
    """An archive: the dictionary, itself compressed, in a skippable frame; then a frame for each record."""
    out, known = [], None
    sample = records[:DICTIONARY_RECORDS]
    if len(sample) >= 16:
        try:
            known = zstandard.train_dictionary(DICTIONARY_BYTES, [r[:65536] for r in sample])
        except zstandard.ZstdError:  # too little to learn from
            known = None
    if known is not None:
        packed = zstandard.ZstdCompressor(level=LEVEL).compress(known.as_bytes())
        out.append(struct.pack("<II", DICTIONARY_FRAME, len(packed)) + packed)
        known.precompute_compress(level=LEVEL)
    pack = zstandard.ZstdCompressor(level=LEVEL, dict_data=known, write_content_size=True, write_checksum=True)
    out += [pack.compress(r) for r in records]
    return b"".join(out)


def frames(data: bytes) -> Iterator[tuple[int, bytes]]:
    """(offset, record) of each frame, decoded with the leading frame's dictionary."""
    at, known, view = 0, None, memoryview(data)
    if len(data) >= 8 and struct.unpack_from("<I", data)[0] == DICTIONARY_FRAME:
        size = struct.unpack_from("<I", data, 4)[0]
        raw = data[8 : 8 + size]
        if len(raw) != size:
            raise ValueError("the dictionary's frame is cut short")
        if raw[:4] == FRAME:
            raw = zstandard.ZstdDecompressor().decompress(raw, max_output_size=1 << 27)
        if raw[:4] != DICTIONARY:
            raise ValueError("the leading frame holds no dictionary")
        known, at = zstandard.ZstdCompressionDict(raw), 8 + size
    unpack = zstandard.ZstdDecompressor(dict_data=known)
    while at < len(data):
        one, parts, to = unpack.decompressobj(), [], at
        while not one.eof:
            if to >= len(data):
                raise ValueError(f"the frame at {at} is cut short")
            step = view[to : to + 16384]
            parts.append(one.decompress(step))
            to += len(step)
        to -= len(one.unused_data)
        yield at, b"".join(parts)
        at = to


def parse(raw: bytes) -> dict:
    """A record's headers and payload; raises ValueError where a header, length or digest is wrong."""
    head, sep, rest = raw.partition(END)
    if not raw.startswith(VERSION) or not sep:
        raise ValueError("no WARC head")
    names: dict[str, str] = {}
    for line in head[len(VERSION) :].decode().split("\r\n"):
        name, colon, value = line.partition(":")
        if not colon or name.strip().lower() in names:
            raise ValueError(f"a malformed or repeated header: {line[:80]}")
        names[name.strip().lower()] = value.strip()
    for need in ("warc-type", "warc-date", "content-length", "warc-payload-digest"):
        if need not in names:
            raise ValueError(f"no {need}")
    size = int(names["content-length"])
    if len(rest) != size + len(END) or rest[size:] != END:
        raise ValueError(f"the block has not the {size} bytes of its header")
    http, sep, payload = rest[:size].partition(END)
    length = re.search(rb"(?im)^content-length:\s*(\d+)", http)
    if not sep or not length:
        raise ValueError("no HTTP head")
    n, digest = int(length[1]), names["warc-payload-digest"].removeprefix("sha256:")
    page = lambda k: int(m[1]) if (m := re.fullmatch(r"<urn:page:(-?\d+)>", names.get(k, ""))) else None
    if names["warc-type"] == "revisit":
        if payload or page("warc-refers-to") is None:
            raise ValueError("a revisit with a payload or without a target")
    elif len(payload) != n or hashlib.sha256(payload).hexdigest() != digest:
        raise ValueError("the payload has not the length or digest of its headers")
    return {
        "page_id": page("warc-record-id"), "url": names.get("warc-target-uri"), "record_type": names["warc-type"], "payload_bytes": n,
        "payload_digest": digest, "refers_to": page("warc-refers-to"), "payload": None if names["warc-type"] == "revisit" else payload,
    }


def write(pages: DataFrame) -> DataFrame:
    """(path, content) archives of all pages, written as a table in the shared folder.

    Of pages with equal payloads of 100 bytes or more, that of the smallest page_id is a response and the others
    revisit it; pages of null id can revisit, but are never revisited. Repeated rows of the smallest id are each a
    response. Null html is an empty payload, a null url has no target header; a record of a null id has no record id.
    A path is made of the number of its task and that of the archive within it, so no two archives share one.
    """
    p = pages.select(F.col("page_id").cast("bigint"), "url", F.coalesce("html", F.lit("")).alias("html"))
    p = p.withColumn("digest", F.sha2(F.encode("html", "UTF-8"), 256))
    low = p.where(F.octet_length("html") >= LEAST_REVISIT).groupBy("digest")
    low = low.agg(F.count("*").alias("copies"), F.min("page_id").alias("first")).where("copies > 1 and first is not null")
    p = p.join(low.select("digest", "first"), "digest", "left")
    p = p.withColumn("refers_to", F.expr("case when page_id <=> first then null else first end")).drop("first")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        part, size, k, task = [], 0, 0, TaskContext.get().partitionId()
        path = lambda: f"{task:06d}-{k:05d}.warc.zst"
        for b in batches:
            for i, url, html, digest, to in zip(b["page_id"], b["url"], b["html"], b["digest"], b["refers_to"]):
                i, to = (None if pd.isna(x) else int(x) for x in (i, to))
                part.append(record("response" if to is None else "revisit", i, url, html.encode(), digest, to))
                size += len(part[-1])
                if size >= 2 * ARCHIVE_BYTES:
                    yield pd.DataFrame({"path": [path()], "content": [archive(part)]})
                    part, size, k = [], 0, k + 1
        if part:
            yield pd.DataFrame({"path": [path()], "content": [archive(part)]})

    p = p.select("page_id", "url", "html", "digest", "refers_to")
    return table(p.mapInPandas(run, "path string, content binary"), "archives")


def read(archives: DataFrame) -> DataFrame:
    """A row for each record of archives given as (path, content), such as Spark's binaryFile source reads.

    A malformed archive raises an error that names it; an empty one has no rows.
    """

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for path, content in zip(b["path"], b["content"]):
                rows = []
                for at, raw in frames(content):
                    try:
                        rows.append(parse(raw))
                    except ValueError as e:
                        raise ValueError(f"{path}, frame at byte {at}: {e}") from e
                out = pd.DataFrame(rows, columns=["page_id", "url", "record_type", "payload_bytes", "payload_digest", "refers_to", "payload"])
                yield out.astype({"page_id": "Int64", "refers_to": "Int64"})

    kinds = "page_id long, url string, record_type string, payload_bytes long, payload_digest string, refers_to long, payload binary"
    return archives.select("path", "content").mapInPandas(run, kinds)
