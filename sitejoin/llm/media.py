"""MPEG transport streams: texts as elementary streams of one program, muxed and demuxed byte for byte."""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sitejoin.llm.common import Scratch, by_value, table

by_value(__name__)

# Fixed values of the format.
PACKET, BODY, SYNC = 188, 184, 0x47
PAT_PID, PMT_PID, DATA_PID, PROGRAM = 0, 0x1000, 0x100, 1
PRIVATE_PES, PRIVATE_STREAM = 0x06, 0xBD
CRC_POLYNOMIAL = 0x04C11DB7

PAD, UNIT, TICKS, GROUP = 192, 192 * 64, 3600, 8


def crc32_mpeg(data: bytes) -> int:
    """The sections' checksum: most significant bit first, all ones at the start, no final inversion."""
    crc = 0xFFFFFFFF
    for byte in data:
        crc ^= byte << 24
        for _ in range(8):
            crc = ((crc << 1) ^ (CRC_POLYNOMIAL if crc & 0x80000000 else 0)) & 0xFFFFFFFF
    return crc


def _section(table: int, number: int, body: bytes) -> bytes:
    """A long-form section with pointer field and checksum."""
    head = bytes([table]) + (0xB000 | len(body) + 9).to_bytes(2, "big") + number.to_bytes(2, "big") + bytes([0xC1, 0, 0])
    return b"\0" + head + body + crc32_mpeg(head + body).to_bytes(4, "big")


PAT = _section(0, 1, PROGRAM.to_bytes(2, "big") + (0xE000 | PMT_PID).to_bytes(2, "big"))
PMT = _section(
    2, PROGRAM, (0xE000 | DATA_PID).to_bytes(2, "big") + b"\xf0\0" + bytes([PRIVATE_PES]) + (0xE000 | DATA_PID).to_bytes(2, "big") + b"\xf0\0"
)


def _head(pid: int, start: bool, control: int, counter: int) -> bytes:
    return bytes([SYNC, start << 6 | pid >> 8, pid & 255, control << 4 | counter & 15])


def _stamp(pts: int) -> bytes:
    """A 33-bit presentation time in five bytes with marker bits."""
    return bytes([0x21 | pts >> 29 & 14, pts >> 22 & 255, pts >> 14 & 254 | 1, pts >> 7 & 255, pts << 1 & 254 | 1])


def _clock(pts: int) -> bytes:
    """Program clock reference: 33 bits at 90 kHz, six reserved, nine of extension."""
    return ((pts & 0x1FFFFFFFF) << 15 | 0x7E00).to_bytes(6, "big")


def mux(payload: bytes, unit: int = UNIT, group: int = GROUP) -> bytes:
    """Packets of the payload cut into access units; every ``group``-th is a random-access point with tables and clock."""
    out: list[bytes] = []
    counter, tables = 0, 0
    for k, at in enumerate(range(0, len(payload), unit)):
        chunk, pts = payload[at : at + unit], k * TICKS
        first = b""
        if k % group == 0:
            for pid, section in ((PAT_PID, PAT), (PMT_PID, PMT)):
                out.append((_head(pid, True, 1, tables) + section).ljust(PACKET, b"\xff"))
            tables += 1
            first = b"\x07\x50" + _clock(pts)
        pes = b"\0\0\1" + bytes([PRIVATE_STREAM]) + (len(chunk) + 8).to_bytes(2, "big") + b"\x84\x80\5" + _stamp(pts) + chunk
        begin = BODY - len(first)
        if len(pes) < begin:  # one packet holds it all
            stuff = _stuffing(begin - len(pes), first)
            out.append(_head(DATA_PID, True, 3, counter) + stuff + pes)
            counter += 1
            continue
        out.append(_head(DATA_PID, True, 3 if first else 1, counter) + first + pes[:begin])
        counter += 1
        full, tail = divmod(len(pes) - begin, BODY)
        if full:
            rows = np.empty((full, PACKET), np.uint8)
            rows[:, :3] = (SYNC, DATA_PID >> 8, DATA_PID & 255)
            rows[:, 3] = 0x10 | (counter + np.arange(full)) & 15
            rows[:, 4:] = np.frombuffer(pes, np.uint8, full * BODY, begin).reshape(full, BODY)
            out.append(rows.tobytes())
            counter += full
        if tail:
            out.append(_head(DATA_PID, False, 3, counter) + _stuffing(BODY - tail, b"") + pes[-tail:])
            counter += 1
    return b"".join(out)


def _stuffing(size: int, field_: bytes) -> bytes:
    """An adaptation field, grown by ``size`` bytes."""
    if field_:
        return bytes([field_[0] + size]) + field_[1:] + b"\xff" * size
    return bytes([size - 1]) + (b"\0" + b"\xff" * (size - 2) if size > 1 else b"")


@dataclass
class Stream:
    """What a transport stream holds: program, elementary stream and access units."""

    program: int = 0
    pid: int = 0
    kind: int = 0
    packets: int = 0
    units: list[bytes] = field(default_factory=list)
    stamps: list[int] = field(default_factory=list)
    random_access: list[int] = field(default_factory=list)  # numbers of units

    def payload(self) -> bytes:
        return b"".join(self.units)

    def feature(self) -> str:
        ends = f"{self.stamps[0]}-{self.stamps[-1]}" if self.stamps else "-"
        points = ",".join(map(str, self.random_access))
        return f"program={self.program};pid={self.pid};type={self.kind};packets={self.packets};units={len(self.units)};pts={ends};random_access={points}"


def _table(packet: bytes) -> bytes:
    """A section's bytes after its header, checksum verified."""
    at = 4 if packet[3] >> 4 & 3 == 1 else 5 + packet[4]
    at += 1 + packet[at]
    size = int.from_bytes(packet[at + 1 : at + 3], "big") & 0xFFF
    section = packet[at : at + 3 + size]
    if crc32_mpeg(section):
        raise ValueError("a program table's checksum is wrong")
    return section[8:-4]


def _first(packets: np.ndarray, pid: np.ndarray, wanted: int) -> bytes:
    """The first program table of a stream of packets."""
    if not len(at := np.flatnonzero(pid == wanted)):
        raise ValueError(f"no program table in stream {wanted}")
    return _table(packets[at[0]].tobytes())


def demux(media: bytes) -> Stream:
    """Parse program tables, check continuity counters and reassemble the elementary stream's packets."""
    if len(media) % PACKET:
        raise ValueError("not a whole number of packets")
    p = np.frombuffer(media, np.uint8).reshape(-1, PACKET)
    if (p[:, 0] != SYNC).any() or (p[:, 1] & 0x80).any():
        raise ValueError("a packet has no sync byte or is marked as damaged")
    pid = (p[:, 1].astype(np.int32) & 31) << 8 | p[:, 2]
    s = Stream(packets=len(p))
    if not len(p):
        return s
    pat = _first(p, pid, PAT_PID)
    s.program, tables = int.from_bytes(pat[:2], "big"), int.from_bytes(pat[2:4], "big") & 0x1FFF
    pmt = _first(p, pid, tables)
    at = 4 + (int.from_bytes(pmt[2:4], "big") & 0xFFF)
    s.kind, s.pid = pmt[at], int.from_bytes(pmt[at + 1 : at + 3], "big") & 0x1FFF
    for k in (PAT_PID, tables, s.pid):
        own = p[pid == k, 3] & 15
        if ((own[1:] - own[:-1]) & 15 != 1).any():
            raise ValueError(f"a packet of stream {k} is missing: its continuity counter jumps")
    q = p[pid == s.pid]
    starts = np.flatnonzero(q[:, 1] & 0x40)
    adapted = q[:, 3] & 0x20 != 0
    offset = np.where(adapted, 5 + q[:, 4].astype(np.int32), 4)
    for a, b in zip(starts, [*starts[1:], len(q)]):
        parts, at = [], a
        for k in [*(a + np.flatnonzero(adapted[a:b])), b]:
            if k > at:
                parts.append(q[at:k, 4:].tobytes())
            if k < b:
                parts.append(q[k, offset[k] :].tobytes())
            at = k + 1
        pes = b"".join(parts)
        if pes[:3] != b"\0\0\1" or int.from_bytes(pes[4:6], "big") != len(pes) - 6:
            raise ValueError("an elementary packet's start code or length is wrong")
        t = pes[9:14]
        s.stamps.append((t[0] >> 1 & 7) << 30 | t[1] << 22 | (t[2] >> 1) << 15 | t[3] << 7 | t[4] >> 1)
        if adapted[a] and q[a, 4] and q[a, 5] & 0x40:
            s.random_access.append(len(s.units))
        s.units.append(pes[9 + pes[8] :])
    return s


def padded(text: str | None) -> tuple[int, bytes]:
    raw = (text or "").encode()
    return len(raw), raw.ljust(max(1, -(-len(raw) // PAD)) * PAD)


def pack(docs: DataFrame) -> DataFrame:
    """(doc_id, n_bytes, media): each text, padded with blanks to a positive multiple of 192 bytes, as a stream."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            got = [padded(t) for t in b["text"]]
            yield pd.DataFrame({"doc_id": b["doc_id"], "n_bytes": [n for n, _ in got], "media": [mux(x) for _, x in got]})

    return docs.select(F.col("doc_id").cast("bigint"), "text").mapInPandas(run, "doc_id long, n_bytes long, media binary")


UNITS = "array<struct<pts:long,random_access:boolean,n_bytes:int>>"


def unpack(media: DataFrame) -> DataFrame:
    """The rows of ``pack`` with the payload read back, its access units' times and random-access points."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            got = [demux(m) for m in b["media"]]
            units = [
                [{"pts": t, "random_access": k in set(s.random_access), "n_bytes": len(u)} for k, (t, u) in enumerate(zip(s.stamps, s.units))]
                for s in got
            ]
            yield b.assign(payload=[s.payload() for s in got], feature=[s.feature() for s in got], units=units)

    return media.mapInPandas(run, f"doc_id long, n_bytes long, media binary, payload binary, feature string, units {UNITS}")


def digests(docs: DataFrame) -> DataFrame:
    """(doc_id, n_bytes, payload_bytes, payload_sha256, tail_crc32, media_bytes, media_sha256, feature) of stored streams.

    The streams are written as a media column in the shared folder and read back from there, then deleted. Null texts
    are empty: one unit of 192 blanks. Texts are whole; rows are handled one by one, so repeated rows repeat and equal
    texts give equal values; an empty table gives no rows. A stream takes some 1.03 times the text and two packets of
    tables for each eight units, before the column's compression.
    """
    scratch = Scratch(docs.sparkSession)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        names = ["payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"]
        for b in batches:
            rows = []
            for media in b["media"]:
                s = demux(media)
                back = s.payload()
                rows.append((len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-16:]), len(media), hashlib.sha256(media).hexdigest(), s.feature()))
            yield pd.DataFrame(rows, columns=names).assign(doc_id=b["doc_id"].values, n_bytes=b["n_bytes"].values)

    kinds = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"
    found = table(scratch.table(pack(docs), "media").mapInPandas(run, kinds), "media_digests")
    scratch.drop()
    return found
