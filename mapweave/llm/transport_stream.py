"""Bytes as MPEG transport streams, and back.

Writing: the payload is cut into access units, each one PES packet with a presentation time stamp; the packets carry
continuity counters, stuffing in adaptation fields, a clock reference and the random-access flag at key units, and
the program tables come before every key unit. Reading: program tables are parsed to find the elementary stream,
continuity counters are checked, PES packets are reassembled, and time stamps are kept with the random-access points.

Damaged streams give what is left of them: packets without a sync byte and repeats are skipped, counter gaps, broken
tables and fields that pass their packet's end are counted. Null and empty texts give one block of padding. Texts are
stored whole; equal texts give equal streams, and repeated rows are stored each. An empty table gives an empty table;
null media give an empty payload. Other columns are not read."""

from __future__ import annotations

import functools
import hashlib
import zlib
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from mapweave.llm.common import append_columns

BLOCK = 576
UNIT_BLOCKS, KEY_UNITS, TICKS = 64, 4, 3003
PACKET, SYNC = 188, 0x47
PMT_PID, DATA_PID, PROGRAM, STREAM_TYPE, STREAM_ID = 0x100, 0x101, 1, 0x06, 0xBD


def padded(text: str | None) -> tuple[bytes, int]:
    """UTF-8 bytes filled with 255 to a positive multiple of the block, and their number before."""
    data = (text or "").encode("utf-8", "surrogatepass")
    return data + b"\xff" * (BLOCK if not data else -len(data) % BLOCK), len(data)


@functools.lru_cache(1024)
def crc_mpeg(data: bytes) -> int:
    """CRC-32 of program tables (few, and they repeat): polynomial 0x04C11DB7, most significant bit first, no final inversion."""
    value = 0xFFFFFFFF
    for byte in data:
        value ^= byte << 24
        for _ in range(8):
            value = (value << 1 ^ 0x04C11DB7 if value >> 31 else value << 1) & 0xFFFFFFFF
    return value


def _section(table_id: int, ident: int, body: bytes) -> bytes:
    head = bytes([table_id, 0xB0 | (len(body) + 9) >> 8, (len(body) + 9) & 0xFF]) + ident.to_bytes(2, "big") + b"\xc1\x00\x00"
    return (s := head + body) + crc_mpeg(s).to_bytes(4, "big")


_PAT = _section(0x00, 1, PROGRAM.to_bytes(2, "big") + (0xE000 | PMT_PID).to_bytes(2, "big"))
_PMT = _section(0x02, PROGRAM, (0xE000 | DATA_PID).to_bytes(2, "big") + b"\xf0\x00" + bytes([STREAM_TYPE]) + (0xE000 | DATA_PID).to_bytes(2, "big") + b"\xf0\x00")


def _time_stamp(ticks: int) -> bytes:
    return bytes([0x21 | ticks >> 29 & 0x0E, ticks >> 22 & 0xFF, 0x01 | ticks >> 14 & 0xFE, ticks >> 7 & 0xFF, 0x01 | ticks << 1 & 0xFE])


def write_stream(payload: bytes) -> bytes:
    """The payload as one program with one elementary stream."""
    out: list[bytes] = []
    counters = {0: 0, PMT_PID: 0, DATA_PID: 0}

    def step(pid: int, by: int = 1) -> int:
        now = counters[pid]
        counters[pid] = (now + by) & 15
        return now

    size = BLOCK * UNIT_BLOCKS
    for unit, at in enumerate(range(0, len(payload), size)):
        key = unit % KEY_UNITS == 0
        if key:
            for pid, section in ((0, _PAT), (PMT_PID, _PMT)):
                out.append((bytes([SYNC, 0x40 | pid >> 8, pid & 0xFF, 0x10 | step(pid), 0]) + section).ljust(PACKET, b"\xff"))
        stamp = unit * TICKS & (1 << 33) - 1
        chunk = payload[at : at + size]
        pes = b"\x00\x00\x01" + bytes([STREAM_ID]) + (len(chunk) + 8).to_bytes(2, "big") + b"\x84\x80\x05" + _time_stamp(stamp) + chunk
        clock = bytes([*((stamp >> s) & 0xFF for s in (25, 17, 9, 1)), (stamp & 1) << 7 | 0x7E, 0])
        first = bytes([0x10 | key << 6]) + clock
        room = PACKET - 5 - len(first)
        take = min(room, len(pes))
        adaptation = first + b"\xff" * (room - take)
        out.append(bytes([SYNC, 0x40 | DATA_PID >> 8, DATA_PID & 0xFF, 0x30 | step(DATA_PID), len(adaptation)]) + adaptation + pes[:take])
        body = pes[take:]
        full = len(body) // (PACKET - 4)
        if full:
            table = np.empty((full, PACKET), np.uint8)
            table[:, 0], table[:, 1], table[:, 2] = SYNC, DATA_PID >> 8, DATA_PID & 0xFF
            table[:, 3] = 0x10 | (step(DATA_PID, full) + np.arange(full)) & 15
            table[:, 4:] = np.frombuffer(body, np.uint8, full * (PACKET - 4)).reshape(full, -1)
            out.append(table.tobytes())
        rest = body[full * (PACKET - 4) :]
        if rest:
            fill = PACKET - 4 - len(rest)
            adaptation = b"\x00" if fill == 1 else bytes([fill - 1, 0]) + b"\xff" * (fill - 2)
            out.append(bytes([SYNC, DATA_PID >> 8, DATA_PID & 0xFF, 0x30 | step(DATA_PID)]) + adaptation + rest)
    return b"".join(out)


@dataclass
class Stream:
    """What a reader found: the payload of the first program's first stream and what is known about it."""

    payload: bytes = b""
    programs: int = 0
    streams: int = 0
    packets: int = 0
    counter_errors: int = 0
    table_errors: int = 0
    field_errors: int = 0
    stamps: list[int] = field(default_factory=list)
    random_access: list[int] = field(default_factory=list)  # stamps of units that start a random-access point

    def feature(self) -> str:
        stamps = f"{self.stamps[0]}-{self.stamps[-1]}" if self.stamps else "-"
        return f"ts;programs={self.programs};streams={self.streams};packets={self.packets};units={len(self.stamps)};pts={stamps};rap={len(self.random_access)};cc_errors={self.counter_errors};crc_errors={self.table_errors}"


def read_stream(data: bytes) -> Stream:
    """Parses a transport stream. Packets without a sync byte, with the error flag, and repeats of a packet are
    skipped; a gap in a counter is counted and ends the unit it falls in."""
    found = Stream()
    tables: dict[int, int] = {}  # pid of a program map -> program
    elementary: list[int] = []
    last: dict[int, int] = {}
    parts: list[bytes] = []
    units: list[bytes] = []
    whole, key = False, False

    def close() -> None:
        nonlocal whole
        pes = b"".join(parts)
        parts.clear()
        if whole and pes[:3] == b"\x00\x00\x01" and len(pes) >= 9:
            length, head = int.from_bytes(pes[4:6], "big"), 9 + pes[8]
            stamp = -1
            if pes[7] & 0x80 and pes[8] >= 5 and len(pes) >= 14:
                p = pes[9:14]
                stamp = (p[0] >> 1 & 7) << 30 | p[1] << 22 | p[2] >> 1 << 15 | p[3] << 7 | p[4] >> 1
            found.stamps.append(stamp)
            if key:
                found.random_access.append(stamp)
            units.append(pes[head : 6 + length] if length else pes[head:])
        whole = False

    for at in range(0, len(data) - PACKET + 1, PACKET):
        if data[at] != SYNC or data[at + 1] & 0x80:
            continue
        found.packets += 1
        flags, control = data[at + 1], data[at + 3]
        pid = (flags & 0x1F) << 8 | data[at + 2]
        start, access, jump = at + 4, False, False
        if control & 0x20:
            size = data[start]
            if size > PACKET - 5:  # a field that passes the packet's end
                found.field_errors += 1
                continue
            if size:
                access, jump = bool(data[start + 1] & 0x40), bool(data[start + 1] & 0x80)
            start += 1 + size
        if not control & 0x10:
            continue
        counter = control & 15
        before = last.get(pid)
        if before is not None and not jump:
            if counter == before:
                continue  # a repeat
            if counter != before + 1 & 15:
                found.counter_errors += 1
                if pid in elementary[:1]:
                    parts.clear()
                    whole = False
        last[pid] = counter
        begins = flags & 0x40
        if elementary and pid == elementary[0]:
            if begins:
                close()
                whole, key = True, access
            if whole:
                parts.append(data[start : at + PACKET])
        elif begins and (pid == 0 or pid in tables):
            begin = start + 1 + data[start] if start < at + PACKET else at + PACKET
            if begin + 3 > at + PACKET:  # no room for a section's head
                found.field_errors += 1
                continue
            size = (data[begin + 1] & 0x0F) << 8 | data[begin + 2]
            section = data[begin : min(begin + 3 + size, at + PACKET)]
            if len(section) < 12 or crc_mpeg(section):
                found.table_errors += 1
            elif pid == 0:
                for i in range(8, len(section) - 4, 4):
                    if program := int.from_bytes(section[i : i + 2], "big"):
                        tables[int.from_bytes(section[i + 2 : i + 4], "big") & 0x1FFF] = program
                found.programs = len(tables)
            else:
                i = 12 + (int.from_bytes(section[10:12], "big") & 0x0FFF)
                while i < len(section) - 4:
                    if (es := int.from_bytes(section[i + 1 : i + 3], "big") & 0x1FFF) not in elementary:
                        elementary.append(es)
                    i += 5 + (int.from_bytes(section[i + 3 : i + 5], "big") & 0x0FFF)
                found.streams = len(elementary)
    close()
    found.payload = b"".join(units)
    return found


OUTPUTS = {
    "media": ("binary", pa.binary()),
    "payload": ("binary", pa.binary()),
    "n_bytes": ("bigint", pa.int64()),
    "payload_bytes": ("bigint", pa.int64()),
    "payload_sha256": ("string", pa.string()),
    "tail_crc32": ("bigint", pa.int64()),
    "media_bytes": ("bigint", pa.int64()),
    "media_sha256": ("string", pa.string()),
    "feature": ("string", pa.string()),
    "stamps": ("array<bigint>", pa.list_(pa.int64())),
    "random_access": ("array<bigint>", pa.list_(pa.int64())),
}


def to_media(df: DataFrame, outputs: tuple[str, ...] = ("media",), id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: the id and the chosen ``outputs``; all but the media and n_bytes are read back from it."""

    def factory():
        def work(texts):
            columns = {name: [] for name in outputs}
            for text in texts:
                payload, n = padded(text)
                media = write_stream(payload)
                back = read_stream(media)
                values = {
                    "media": lambda: media,  # noqa: B023
                    "payload": lambda: back.payload,  # noqa: B023
                    "n_bytes": lambda: n,  # noqa: B023
                    "payload_bytes": lambda: len(back.payload),  # noqa: B023
                    "payload_sha256": lambda: hashlib.sha256(back.payload).hexdigest(),  # noqa: B023
                    "tail_crc32": lambda: zlib.crc32(back.payload[-32:]),  # noqa: B023
                    "media_bytes": lambda: len(media),  # noqa: B023
                    "media_sha256": lambda: hashlib.sha256(media).hexdigest(),  # noqa: B023
                    "feature": lambda: back.feature(),  # noqa: B023
                    "stamps": lambda: back.stamps,  # noqa: B023
                    "random_access": lambda: back.random_access,  # noqa: B023
                }
                for name, column in columns.items():
                    column.append(values[name]())
            return list(columns.values())

        return work

    return append_columns(df, [id_col], [text_col], [(n, *OUTPUTS[n]) for n in outputs], factory)


def from_media(df: DataFrame, id_col: str = "doc_id", media_col: str = "media") -> DataFrame:
    """Payload, feature, stamps and random-access points of stored streams; null media give an empty payload."""

    def factory():
        def work(blobs):
            found = [read_stream(b or b"") for b in blobs]
            return [[f.payload for f in found], [f.feature() for f in found], [f.stamps for f in found], [f.random_access for f in found]]

        return work

    return append_columns(df, [id_col], [media_col], [(n, *OUTPUTS[n]) for n in ("payload", "feature", "stamps", "random_access")], factory)
