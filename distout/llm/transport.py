"""Media columns holding MPEG transport streams (ISO/IEC 13818-1).

``mux`` stores a payload as a single-programme stream: program tables (repeated at each random
access point), then elementary packets (PES) of ``UNIT_BYTES`` payload bytes with a timestamp
each, cut into 188-byte transport packets with continuity counters; every ``RAP_EVERY``-th unit
is a random access point and carries a clock reference. ``demux`` parses the tables (CRC checked),
checks the continuity counters, reassembles the elementary packets and lists timestamps and
random-access points with the byte offset at which a reader may start.

Edges: a null text has the payload of an empty one (one block of padding); equal payloads give
equal streams; long texts become more units of the same size; an empty table gives an empty table;
damaged streams raise in ``demux(strict=True)`` and are reported by counters otherwise.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import per_batch

PACKET, BODY = 188, 184
PAYLOAD_BLOCK = 192
UNIT_BYTES = 6144
RAP_EVERY = 8
#: 90 kHz ticks between units.
TICKS = 3003
PMT_PID, ES_PID, PROGRAM, STREAM_TYPE, STREAM_ID = 0x1000, 0x0100, 1, 0x06, 0xBD


def _crc_table() -> list[int]:
    out = []
    for i in range(256):
        c = i << 24
        for _ in range(8):
            c = (c << 1) ^ 0x04C11DB7 if c & 0x80000000 else c << 1
        out.append(c & 0xFFFFFFFF)
    return out


_CRC = _crc_table()


def section_crc(data: bytes) -> int:
    c = 0xFFFFFFFF
    for b in data:
        c = ((c << 8) & 0xFFFFFFFF) ^ _CRC[(c >> 24) ^ b]
    return c


def _section(table_id: int, number: int, body: bytes) -> bytes:
    head = struct.pack(">BHHBBB", table_id, 0xB000 | (len(body) + 9), number, 0xC1, 0, 0)
    return head + body + struct.pack(">I", section_crc(head + body))


def _table_packet(pid: int, section: bytes) -> bytes:
    body = b"\0" + section
    return struct.pack(">BHB", 0x47, 0x4000 | pid, 0x10) + body + b"\xff" * (BODY - len(body))


PAT = _table_packet(0, _section(0, 1, struct.pack(">HH", PROGRAM, 0xE000 | PMT_PID)))
PMT = _table_packet(PMT_PID, _section(2, PROGRAM, struct.pack(">HHBHH", 0xE000 | ES_PID, 0xF000, STREAM_TYPE, 0xE000 | ES_PID, 0xF000)))


def _tables(k: int) -> bytes:
    """Program tables with continuity counter ``k``."""
    c = bytes([0x10 | k & 15])
    return PAT[:3] + c + PAT[4:] + PMT[:3] + c + PMT[4:]


def _pts(t: int) -> bytes:
    return bytes([0x21 | (t >> 29) & 14, t >> 22 & 255, t >> 14 & 254 | 1, t >> 7 & 255, t << 1 & 254 | 1])


def mux(payload: bytes, unit_bytes: int = UNIT_BYTES, rap_every: int = RAP_EVERY) -> bytes:
    out: list[bytes] = []
    counter = 0
    for u, at in enumerate(range(0, len(payload), unit_bytes)):
        data = payload[at : at + unit_bytes]
        pts = u * TICKS & 0x1FFFFFFFF
        pes = b"\0\0\1" + struct.pack(">BHBBB", STREAM_ID, len(data) + 8, 0x84, 0x80, 5) + _pts(pts) + data
        rap = u % rap_every == 0
        if rap:
            out.append(_tables(u // rap_every))
            field_ = bytes([0x50]) + struct.pack(">IH", pts >> 1, (pts & 1) << 15 | 0x7E00)
            room = BODY - 1 - len(field_)
            take, pes = pes[:room], pes[room:]
            field_ += b"\xff" * (room - len(take))
            out.append(struct.pack(">BHBB", 0x47, 0x4000 | ES_PID, 0x30 | counter, len(field_)) + field_ + take)
            counter = counter + 1 & 15
        full = len(pes) // BODY
        if full:
            block = np.empty((full, PACKET), np.uint8)
            block[:, 0], block[:, 1], block[:, 2] = 0x47, ES_PID >> 8, ES_PID & 255
            block[:, 3] = 0x10 | (np.arange(counter, counter + full) & 15)
            block[:, 4:] = np.frombuffer(pes, np.uint8, full * BODY).reshape(full, BODY)
            if not rap:
                block[0, 1] |= 0x40
            out.append(block.tobytes())
            counter = counter + full & 15
        rest = pes[full * BODY :]
        if rest:
            start = 0x4000 if not rap and not full else 0
            gap = BODY - len(rest) - 1
            stuffing = bytes([gap]) + (b"\0" + b"\xff" * (gap - 1) if gap else b"")
            out.append(struct.pack(">BHB", 0x47, start | ES_PID, 0x30 | counter) + stuffing + rest)
            counter = counter + 1 & 15
    return b"".join(out)


@dataclass
class Stream:
    payload: bytes = b""
    units: int = 0
    timestamps: list[int] = field(default_factory=list)
    #: (timestamp, byte offset of its transport packet)
    access_points: list[tuple[int, int]] = field(default_factory=list)
    continuity_errors: int = 0
    table_errors: int = 0
    program: int = 0
    stream_type: int = 0

    def feature(self) -> str:
        raps = ",".join(f"{t}@{o}" for t, o in self.access_points)
        last = self.timestamps[-1] if self.timestamps else 0
        return f"program={self.program};type={self.stream_type};units={self.units};last_pts={last};cc_errors={self.continuity_errors};rap={raps}"


def _read_section(packets: np.ndarray, starts: np.ndarray) -> tuple[bytes, int]:
    """The section of the first good table packet, and the number of bad ones. All repeats are checked."""
    good, bad, known = b"", 0, set()
    for row, at in zip(packets, starts):
        raw = row[at:].tobytes()
        if raw in known:
            continue
        body = raw[1 + raw[0] :]
        length = 3 + (struct.unpack(">H", body[1:3])[0] & 0xFFF) if len(body) > 3 else 0
        if not length or length > len(body) or section_crc(body[:length]):
            bad += 1
            continue
        known.add(raw)
        good = good or body[: length - 4]
    return good, bad


def demux(media: bytes, strict: bool = True) -> Stream:
    out = Stream()
    if len(media) % PACKET:
        raise ValueError("the stream is no whole number of packets")
    p = np.frombuffer(media, np.uint8).reshape(-1, PACKET)
    if not len(p):
        return out
    if (p[:, 0] != 0x47).any():
        raise ValueError("sync byte lost")
    pid = (p[:, 1].astype(np.int32) & 31) << 8 | p[:, 2]
    starts = np.where(p[:, 3] & 0x20, 5 + p[:, 4].astype(np.int32), 4)
    tables = pid == 0
    pat, bad = _read_section(p[tables], starts[tables])
    out.table_errors += bad
    if len(pat) < 12:
        raise ValueError("no program association table")
    out.program, pmt_pid = struct.unpack(">HH", pat[8:12])
    tables = pid == pmt_pid & 0x1FFF
    pmt, bad = _read_section(p[tables], starts[tables])
    out.table_errors += bad
    if len(pmt) < 17:
        raise ValueError("no program map table")
    skip = 12 + (struct.unpack(">H", pmt[10:12])[0] & 0xFFF)
    out.stream_type = pmt[skip]
    es = struct.unpack(">H", pmt[skip + 1 : skip + 3])[0] & 0x1FFF
    at = np.flatnonzero(pid == es)
    rows, first = p[at], starts[at]
    has_payload = (rows[:, 3] & 0x10) != 0
    cc = rows[has_payload, 3].astype(np.int16) & 15
    out.continuity_errors = int((((cc[1:] - cc[:-1]) & 15) != 1).sum())
    first = np.where(has_payload, first, PACKET)
    data = rows[np.arange(PACKET) >= first[:, None]].tobytes()
    ends = np.cumsum(PACKET - first)
    begins = np.flatnonzero(rows[:, 1] & 0x40)
    random_access = ((rows[:, 3] & 0x20) != 0) & (rows[:, 4] > 0) & ((rows[:, 5] & 0x40) != 0)
    cuts = [int(ends[b - 1]) if b else 0 for b in begins] + [len(data)]
    pieces = []
    for k, b in enumerate(begins):
        unit = data[cuts[k] : cuts[k + 1]]
        if unit[:3] != b"\0\0\1":
            out.continuity_errors += 1
            continue
        length = struct.unpack(">H", unit[4:6])[0]
        head = 9 + unit[8]
        t = unit[9:14]
        pts = (t[0] & 14) << 29 | t[1] << 22 | (t[2] & 254) << 14 | t[3] << 7 | t[4] >> 1
        if len(unit) != 6 + length:
            out.continuity_errors += 1
        pieces.append(unit[head : 6 + length])
        out.timestamps.append(pts)
        if random_access[b]:
            out.access_points.append((pts, int(at[b]) * PACKET))
    out.units = len(pieces)
    out.payload = b"".join(pieces)
    if strict and (out.continuity_errors or out.table_errors):
        raise ValueError(f"{out.continuity_errors} continuity and {out.table_errors} table errors")
    return out


def pad(raw: bytes, block: int = PAYLOAD_BLOCK) -> bytes:
    """Spaces up to a positive multiple of ``block`` bytes."""
    return raw.ljust(max(1, -(-len(raw) // block)) * block, b" ")


def store_texts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id_col, n_bytes, media`` : every whole text as a transport stream in a binary column."""

    def run(texts):
        raw = [t.encode() for t in texts]
        return [[len(r) for r in raw], [mux(pad(r)) for r in raw]]

    return per_batch(docs, text_col, [id_col], "n_bytes bigint, media binary", run)


def probe_media(stored: DataFrame, keep: list[str], media_col: str = "media", strict: bool = True) -> DataFrame:
    """Reads the stored bytes back: payload digests, stream digests and the feature string."""

    def run(media):
        got = [demux(m or b"", strict) for m in media]
        return [
            [len(s.payload) for s in got],
            [hashlib.sha256(s.payload).hexdigest() for s in got],
            [zlib.crc32(s.payload[-16:]) for s in got],
            [len(m or b"") for m in media],
            [hashlib.sha256(m or b"").hexdigest() for m in media],
            [s.feature() for s in got],
        ]

    schema = "payload_bytes bigint, payload_sha256 string, tail_crc32 bigint, media_bytes bigint, media_sha256 string, feature string"
    return per_batch(stored, media_col, keep, schema, run)


def access_points(stored: DataFrame, id_col: str = "doc_id", media_col: str = "media") -> DataFrame:
    """One row per random-access point: ``id_col, pts, byte_offset``."""

    def run(media):
        return [[[{"pts": t, "byte_offset": o} for t, o in demux(m or b"", False).access_points] for m in media]]

    listed = per_batch(stored, media_col, [id_col], "points array<struct<pts:bigint,byte_offset:bigint>>", run)
    return listed.select(id_col, F.inline("points"))
