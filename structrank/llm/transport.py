"""Media columns of MPEG transport streams: write bytes as one program's packets, and read any stream's tables, timestamps and random-access points.

The multiplexer is the container's lossless writer for 8-bit data (a private stream); the reader takes any 188-byte packet
stream: it follows PAT and PMT (with their CRC), checks continuity counters, reassembles elementary packets and keeps
each one's presentation time, place, and whether it is a random-access point.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# Fixed values of the transport stream format.
PACKET, SYNC, PAT_PID, PRIVATE_TYPE, PRIVATE_ID = 188, 0x47, 0x0000, 0x06, 0xBD
POLYNOMIAL, CLOCK = 0x04C11DB7, 90_000
#: Places of the program that is written, bytes of a unit, units between random-access points, and units a second.
PMT_PID, DATA_PID, PROGRAM = 0x0100, 0x0101, 1
UNIT, RAP_EVERY, RATE = 4096, 8, 25
ALIGN = 64


def _crc_table() -> list[int]:
    out = []
    for i in range(256):
        c = i << 24
        for _ in range(8):
            c = ((c << 1) ^ POLYNOMIAL if c & 0x80000000 else c << 1) & 0xFFFFFFFF
        out.append(c)
    return out


_CRC = _crc_table()


def crc32_mpeg(data: bytes) -> int:
    c = 0xFFFFFFFF
    for b in data:
        c = ((c << 8) & 0xFFFFFFFF) ^ _CRC[(c >> 24) ^ b]
    return c


def _section(table: int, ident: int, body: bytes) -> bytes:
    rest = ident.to_bytes(2, "big") + b"\xc1\x00\x00" + body
    head = bytes([table]) + (0xB000 | (len(rest) + 4)).to_bytes(2, "big") + rest
    return head + crc32_mpeg(head).to_bytes(4, "big")


def _table_packet(pid: int, section: bytes, cc: int = 0) -> bytes:
    body = b"\x00" + section
    return bytes([SYNC, 0x40 | pid >> 8, pid & 0xFF, 0x10 | cc]) + body + b"\xff" * (PACKET - 4 - len(body))


_HEAD = _table_packet(PAT_PID, _section(0x00, 1, PROGRAM.to_bytes(2, "big") + (0xE000 | PMT_PID).to_bytes(2, "big"))) + _table_packet(
    PMT_PID, _section(0x02, PROGRAM, (0xE000 | DATA_PID).to_bytes(2, "big") + b"\xf0\x00" + bytes([PRIVATE_TYPE]) + (0xE000 | DATA_PID).to_bytes(2, "big") + b"\xf0\x00")
)


def _stamp(pts: int) -> bytes:
    return bytes([0x21 | (pts >> 29) & 0x0E, pts >> 22 & 0xFF, 0x01 | (pts >> 14) & 0xFE, pts >> 7 & 0xFF, 0x01 | (pts << 1) & 0xFE])


def write(payload: bytes) -> bytes:
    """The payload as a stream of one program: PAT, PMT, then units of ``UNIT`` bytes, each an elementary packet with its time."""
    out, cc = [_HEAD], 0
    hi, lo = bytes([SYNC, 0x40 | DATA_PID >> 8, DATA_PID & 0xFF]), bytes([SYNC, DATA_PID >> 8, DATA_PID & 0xFF])
    for i, at in enumerate(range(0, len(payload), UNIT)):
        unit = payload[at : at + UNIT]
        pts = i * (CLOCK // RATE) % (1 << 33)
        pes = b"\x00\x00\x01" + bytes([PRIVATE_ID]) + (len(unit) + 8).to_bytes(2, "big") + b"\x84\x80\x05" + _stamp(pts) + unit
        first = b""
        if i % RAP_EVERY == 0:  # random access, with the clock reference
            first = b"\x50" + (pts << 15 | 0x7E00).to_bytes(6, "big")
        p, n = 0, len(pes)
        while p < n:
            field_ = first if p == 0 else b""
            room = PACKET - 4 - (len(field_) + 1 if field_ else 0)
            take = min(room, n - p)
            head = (lo if p else hi)
            if take < room or field_:
                stuff = room - take
                if field_:
                    body = bytes([len(field_) + stuff]) + field_ + b"\xff" * stuff
                elif stuff == 1:
                    body = b"\x00"
                else:
                    body = bytes([stuff - 1]) + b"\x00" + b"\xff" * (stuff - 2)
                out.append(head + bytes([0x30 | cc]) + body + pes[p : p + take])
            else:
                out.append(head + bytes([0x10 | cc]) + pes[p : p + take])
            cc = (cc + 1) & 15
            p += take
    return b"".join(out)


@dataclass
class Stream:
    """What a stream holds: programs (number to PMT place), kinds (place to stream type), and by place the bytes and units.

    units: (pts or None, random access, offset, length) in the place's bytes. Damage is counted, never raised:
    cc_errors (a counter that does not follow), crc_errors (tables), bad_packets (no sync byte, or cut short).
    """

    programs: dict[int, int] = field(default_factory=dict)
    kinds: dict[int, int] = field(default_factory=dict)
    data: dict[int, bytes] = field(default_factory=dict)
    units: dict[int, list[tuple[int | None, bool, int, int]]] = field(default_factory=dict)
    packets: int = 0
    cc_errors: int = 0
    crc_errors: int = 0
    bad_packets: int = 0


def _read_section(s: Stream, pid: int, payload: bytes) -> None:
    skip = 1 + payload[0] if payload else 0
    head = payload[skip : skip + 3]
    if len(head) < 3 or head[0] == 0xFF:
        return
    n = ((head[1] & 0x0F) << 8 | head[2]) + 3
    sec = payload[skip : skip + n]
    if len(sec) < n or n < 12 or crc32_mpeg(sec):
        s.crc_errors += 1
        return
    if pid == PAT_PID and sec[0] == 0x00:
        for k in range(8, n - 4, 4):
            number, place = int.from_bytes(sec[k : k + 2], "big"), int.from_bytes(sec[k + 2 : k + 4], "big") & 0x1FFF
            if number:
                s.programs[number] = place
    elif sec[0] == 0x02:
        k = 12 + (int.from_bytes(sec[10:12], "big") & 0x0FFF)
        while k + 5 <= n - 4:
            s.kinds[int.from_bytes(sec[k + 1 : k + 3], "big") & 0x1FFF] = sec[k]
            k += 5 + (int.from_bytes(sec[k + 3 : k + 5], "big") & 0x0FFF)


def read(raw: bytes) -> Stream:
    s = Stream()
    tables, last, sections = {PAT_PID}, {}, {}
    open_: dict[int, tuple[list[bytes], bool]] = {}
    held: dict[int, list[bytes]] = {}

    def close(pid: int) -> None:
        chunks, rap = open_.pop(pid)
        pes = b"".join(chunks)
        if pes[:3] != b"\x00\x00\x01" or len(pes) < 9:
            s.bad_packets += 1
            return
        said, skip, pts = int.from_bytes(pes[4:6], "big"), 9 + pes[8], None
        if pes[7] & 0x80 and len(pes) >= 14:
            a = pes[9:14]
            pts = (a[0] & 0x0E) << 29 | a[1] << 22 | (a[2] & 0xFE) << 14 | a[3] << 7 | a[4] >> 1
        body = pes[skip : 6 + said] if said else pes[skip:]
        rows = s.units.setdefault(pid, [])
        rows.append((pts, rap, rows[-1][2] + rows[-1][3] if rows else 0, len(body)))
        held.setdefault(pid, []).append(body)

    for at in range(0, len(raw), PACKET):
        p = raw[at : at + PACKET]
        if len(p) < PACKET or p[0] != SYNC:
            s.bad_packets += 1
            continue
        s.packets += 1
        b1, b3 = p[1], p[3]
        pid = (b1 & 0x1F) << 8 | p[2]
        if pid == 0x1FFF or b1 & 0x80:
            s.bad_packets += b1 >> 7
            continue
        body, rap, jump = 4, False, False
        if b3 & 0x20:
            body = 5 + p[4]
            if p[4]:
                rap, jump = bool(p[5] & 0x40), bool(p[5] & 0x80)
        if not b3 & 0x10:
            continue
        cc, before = b3 & 15, last.get(pid)
        if before is not None and not jump:
            if cc == before:  # a repeated packet
                continue
            if cc != (before + 1) & 15:
                s.cc_errors += 1
        last[pid] = cc
        payload = p[body:]
        if pid in tables:
            if b1 & 0x40:
                sections[pid] = payload
            elif pid in sections:
                sections[pid] += payload
            else:
                continue
            whole = sections[pid]
            at_ = 1 + whole[0] if whole else 0
            if len(whole) >= at_ + 3 and len(whole) >= at_ + 3 + ((whole[at_ + 1] & 0x0F) << 8 | whole[at_ + 2]):
                _read_section(s, pid, sections.pop(pid))
                tables |= set(s.programs.values())
            continue
        if b1 & 0x40:
            if pid in open_:
                close(pid)
            open_[pid] = ([payload], rap)
        elif pid in open_:
            open_[pid][0].append(payload)
    for pid in list(open_):
        close(pid)
    s.data = {pid: b"".join(x) for pid, x in held.items()}
    return s


def padded(text: bytes) -> bytes:
    """The bytes followed by zeros up to a positive multiple of ``ALIGN``."""
    return text + b"\0" * (max(ALIGN, -(-len(text) // ALIGN) * ALIGN) - len(text))


def feature(s: Stream, pid: int) -> str:
    u = s.units.get(pid, [])
    times = [x[0] for x in u if x[0] is not None]
    return (
        f"ts programs={len(s.programs)} pid={pid} type={s.kinds.get(pid, 0)} packets={s.packets} units={len(u)} access={sum(x[1] for x in u)} "
        f"pts={min(times, default=0)}-{max(times, default=0)} cc_errors={s.cc_errors} crc_errors={s.crc_errors}"
    )


REPORT = "n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"
UNITS = "pid int, unit int, pts long, random_access boolean, at long, n long"


def report(docs: DataFrame) -> DataFrame:
    """One row per document: its text stored as a transport stream, read back, with features. Null and empty texts store one block of zeros."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows: list[tuple] = []
            for t in b.column("t"):
                text = (t.as_py() or "").encode("utf-8", "surrogatepass")
                media = write(padded(text))
                s = read(media)
                pid = next((k for k, kind in s.kinds.items() if kind == PRIVATE_TYPE), DATA_PID)
                back = s.data[pid]
                rows.append((len(text), len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-ALIGN:]), len(media), hashlib.sha256(media).hexdigest(), feature(s, pid)))
            cols = list(zip(*rows, strict=True)) if rows else [()] * 7
            kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
            names = ["n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), *[pa.array(c, k) for c, k in zip(cols, kinds, strict=True)]], names=["doc_id", *names])

    return docs.select("doc_id", F.col("text").alias("t")).mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, {REPORT}")


def store(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` with ``media``: the text column's bytes as a transport stream."""

    @F.arrow_udf("binary")
    def make(col: pa.Array) -> pa.Array:
        return pa.array([write(padded((x or "").encode())) for x in col.to_pylist()], pa.binary())

    return docs.withColumn("media", make(F.col(text)))


def units(media: DataFrame, key: str, column: str = "media") -> DataFrame:
    """A row for each elementary packet of each stream: key, place, number, presentation time, random access, place of its bytes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for k, raw in zip(b.column(0), b.column(1).to_pylist(), strict=True):
                s = read(raw or b"")
                rows = [(k.as_py(), pid, i, *u) for pid, us in sorted(s.units.items()) for i, u in enumerate(us)]
                if rows:
                    cols = list(zip(*rows, strict=True))
                    kinds = [k.type, pa.int32(), pa.int32(), pa.int64(), pa.bool_(), pa.int64(), pa.int64()]
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], names=["key", "pid", "unit", "pts", "random_access", "at", "n"])

    return media.select(F.col(key), F.col(column)).mapInArrow(run, f"key {media.schema[key].dataType.simpleString()}, {UNITS}")
