"""MPEG transport streams: multiplex payloads, parse program tables, check continuity
counters, reassemble elementary packets, and list timestamps with random-access points.

Rules for special input: null and empty payloads are padded to one frame; equal payloads
give equal streams; bytes that are no transport stream parse to a report with errors, not
to an exception; rows are never dropped; only the columns asked for leave an operator.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame

# Fixed values of ISO/IEC 13818-1.
PACKET = 188
SYNC = 0x47
PAT_PID = 0x0000
NULL_PID = 0x1FFF
PRIVATE_STREAM = 0xBD
PRIVATE_TYPE = 0x06
CRC_POLYNOMIAL = 0x04C11DB7
CLOCK = 90_000

# Choices of this module.
FRAME = 576
FRAMES_PER_UNIT = 16
UNITS_PER_ACCESS = 8
TICKS_PER_UNIT = CLOCK // 25
PMT_PID, DATA_PID, PROGRAM = 0x1000, 0x0100, 1


def _crc_table() -> list[int]:
    table = []
    for byte in range(256):
        value = byte << 24
        for _ in range(8):
            value = ((value << 1) ^ (CRC_POLYNOMIAL if value & 0x80000000 else 0)) & 0xFFFFFFFF
        table.append(value)
    return table


_CRC = _crc_table()


def section_crc(data: bytes) -> int:
    value = 0xFFFFFFFF
    for byte in data:
        value = ((value << 8) & 0xFFFFFFFF) ^ _CRC[(value >> 24) ^ byte]
    return value


def _section(table_id: int, extension: int, body: bytes) -> bytes:
    head = bytes([table_id]) + (0xB000 | (len(body) + 9)).to_bytes(2, "big") + extension.to_bytes(2, "big") + b"\xc1\x00\x00"
    return head + body + section_crc(head + body).to_bytes(4, "big")


def _section_packet(pid: int, section: bytes) -> bytes:
    head = bytes([SYNC, 0x40 | pid >> 8, pid & 0xFF, 0x10, 0])
    return head + section + b"\xff" * (PACKET - len(head) - len(section))


TABLES = _section_packet(PAT_PID, _section(0, 1, PROGRAM.to_bytes(2, "big") + (0xE000 | PMT_PID).to_bytes(2, "big"))) + _section_packet(
    PMT_PID, _section(2, PROGRAM, (0xE000 | DATA_PID).to_bytes(2, "big") + b"\xf0\x00" + bytes([PRIVATE_TYPE]) + (0xE000 | DATA_PID).to_bytes(2, "big") + b"\xf0\x00")
)


def pack_timestamp(pts: int) -> bytes:
    return bytes([0x21 | (pts >> 29) & 0x0E, (pts >> 22) & 0xFF, 0x01 | (pts >> 14) & 0xFE, (pts >> 7) & 0xFF, 0x01 | (pts << 1) & 0xFE])


def unpack_timestamp(b: bytes) -> int:
    return (b[0] & 0x0E) << 29 | b[1] << 22 | (b[2] & 0xFE) << 14 | b[3] << 7 | b[4] >> 1


def pad_payload(text: bytes, frame: int = FRAME) -> bytes:
    """Append bytes 255 up to a positive multiple of ``frame``."""
    return text + b"\xff" * (frame - len(text) if len(text) < frame else -len(text) % frame)


def mux(payload: bytes) -> bytes:
    """A single-program stream; each access unit carries up to 16 frames in one elementary packet."""
    out, counter = [TABLES], 0
    unit_bytes = FRAME * FRAMES_PER_UNIT
    heads = [(bytes([SYNC, DATA_PID >> 8, DATA_PID & 0xFF, 0x10 | c]), bytes([SYNC, DATA_PID >> 8, DATA_PID & 0xFF, 0x30 | c])) for c in range(16)]
    for unit, at in enumerate(range(0, len(payload), unit_bytes)):
        body = payload[at : at + unit_bytes]
        pes = b"\x00\x00\x01" + bytes([PRIVATE_STREAM]) + (len(body) + 8).to_bytes(2, "big") + b"\x84\x80\x05" + pack_timestamp(unit * TICKS_PER_UNIT % (1 << 33)) + body
        first = bytes([SYNC, 0x40 | DATA_PID >> 8, DATA_PID & 0xFF, 0x30 | counter])
        flags = b"\x40" if unit % UNITS_PER_ACCESS == 0 else b"\x00"
        room = PACKET - 6
        take = min(room, len(pes))
        out.append(first + bytes([1 + room - take]) + flags + b"\xff" * (room - take) + pes[:take])
        counter = (counter + 1) & 15
        while take < len(pes):
            left = len(pes) - take
            if left >= 184:
                out.append(heads[counter][0] + pes[take : take + 184])
                take += 184
            else:
                stuffing = 183 - left
                out.append(heads[counter][1] + bytes([stuffing]) + (b"\x00" + b"\xff" * (stuffing - 1) if stuffing else b"") + pes[take:])
                take = len(pes)
            counter = (counter + 1) & 15
    return b"".join(out)


@dataclass
class Unit:
    """One elementary packet: its stream, timestamp, whether decoding can start here, its bytes."""

    pid: int
    pts: int | None
    random_access: bool
    data: bytes


@dataclass
class Report:
    programs: dict[int, int] = field(default_factory=dict)
    streams: dict[int, int] = field(default_factory=dict)
    units: list[Unit] = field(default_factory=list)
    packets: int = 0
    sync_errors: int = 0
    continuity_errors: int = 0
    duplicates: int = 0
    table_errors: int = 0
    packet_errors: int = 0


def _read_section(report: Report, pid: int, body: bytes) -> None:
    at = 1 + body[0] if body else 0
    if len(body) < at + 12:
        report.table_errors += 1
        return
    size = ((body[at + 1] & 0x0F) << 8 | body[at + 2]) + 3
    section = body[at : at + size]
    if size < 12 or len(section) < size or section_crc(section) != 0:
        report.table_errors += 1
        return
    if pid == PAT_PID and section[0] == 0:
        for i in range(8, size - 4, 4):
            number = section[i] << 8 | section[i + 1]
            if number:
                report.programs[number] = (section[i + 2] & 0x1F) << 8 | section[i + 3]
    elif section[0] == 2:
        i = 12 + ((section[10] & 0x0F) << 8 | section[11])
        while i + 5 <= size - 4:
            report.streams[(section[i + 1] & 0x1F) << 8 | section[i + 2]] = section[i]
            i += 5 + ((section[i + 3] & 0x0F) << 8 | section[i + 4])


def _finish(report: Report, pid: int, access: bool, parts: list[bytes]) -> None:
    pes = b"".join(parts)
    if len(pes) < 9 or pes[:3] != b"\x00\x00\x01":
        report.packet_errors += 1
        return
    said = pes[4] << 8 | pes[5]
    start = 9 + pes[8]
    stop = 6 + said if said else len(pes)
    if stop > len(pes) or start > stop:
        report.packet_errors += 1
        stop = len(pes)
    pts = unpack_timestamp(pes[9:14]) if pes[7] & 0x80 and pes[8] >= 5 and len(pes) >= 14 else None
    report.units.append(Unit(pid, pts, access, pes[start:stop]))


def demux(stream: bytes) -> Report:
    """Parse a whole stream. A lost packet spoils only the elementary packet it belongs to."""
    report, last, partial = Report(), {}, {}
    tables = {PAT_PID}
    at, end = 0, len(stream)
    while at + PACKET <= end:
        if stream[at] != SYNC:
            report.sync_errors += 1
            at = stream.find(SYNC, at + 1)
            if at < 0:
                break
            continue
        b1, b2, b3 = stream[at + 1], stream[at + 2], stream[at + 3]
        report.packets += 1
        pid, begins = (b1 & 0x1F) << 8 | b2, b1 & 0x40
        here, at = at, at + PACKET
        if pid == NULL_PID:
            continue
        if b1 & 0x80:
            report.packet_errors += 1
            continue
        start, access, jump = here + 4, False, False
        if b3 & 0x20:
            size = stream[here + 4]
            if size:
                access, jump = bool(stream[here + 5] & 0x40), bool(stream[here + 5] & 0x80)
            start += 1 + size
        if not b3 & 0x10:
            continue
        counter = b3 & 15
        known = last.get(pid)
        if known is not None and not jump and counter != (known + 1) & 15:
            if counter == known:
                report.duplicates += 1
                continue
            report.continuity_errors += 1
            partial.pop(pid, None)
        last[pid] = counter
        if pid in tables:
            if begins:
                _read_section(report, pid, stream[start:at])
                tables |= set(report.programs.values())
        elif pid in report.streams:
            if begins:
                if pid in partial:
                    _finish(report, pid, *partial[pid])
                partial[pid] = (access, [stream[start:at]])
            elif pid in partial:
                partial[pid][1].append(stream[start:at])
    for pid in sorted(partial):
        _finish(report, pid, *partial[pid])
    return report


def access_points(report: Report) -> list[tuple[int, int | None]]:
    """Ordinal and timestamp of the units at which decoding can start."""
    return [(k, u.pts) for k, u in enumerate(report.units) if u.random_access]


def _mux_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        n = batch.num_rows
        for at in range(0, n, 256):
            part = batch.slice(at, 256)
            texts = part.column(1).cast(pa.binary()).to_pylist()
            texts = [t or b"" for t in texts]
            yield pa.RecordBatch.from_arrays(
                [part.column(0), pa.array(map(len, texts), pa.int64()), pa.array([mux(pad_payload(t)) for t in texts], pa.binary())], names=["doc_id", "n_bytes", "media"]
            )


def store_media(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """A binary transport-stream column from texts: (doc_id, n_bytes, media). Null texts count as empty."""
    return docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text_col].cast("string").alias("text")).mapInArrow(_mux_batches, "doc_id long, n_bytes long, media binary")


FEATURE_SCHEMA = (
    "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, "
    "n_packets int, n_units int, continuity_errors int, first_pts long, last_pts long, access_units array<int>, access_pts array<long>"
)


def _feature(payload: bytes, report: Report) -> str:
    """Stream shape and a 16-bin histogram of the payload's high nibbles."""
    counts = [0] * 16
    for byte, n in enumerate(_byte_counts(payload)):
        counts[byte >> 4] += n
    marks = len(access_points(report))
    return f"p{report.packets}u{len(report.units)}a{marks}c{report.continuity_errors}h" + ".".join(map(str, counts))


def _byte_counts(payload: bytes) -> list[int]:
    import numpy as np

    return np.bincount(np.frombuffer(payload, np.uint8), minlength=256).tolist()


def _parse_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    schema = pa.schema(
        [("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("payload_bytes", pa.int64()), ("payload_sha256", pa.string()), ("tail_crc32", pa.int64()), ("media_bytes", pa.int64()), ("media_sha256", pa.string()), ("feature", pa.string())]
        + [("n_packets", pa.int32()), ("n_units", pa.int32()), ("continuity_errors", pa.int32()), ("first_pts", pa.int64()), ("last_pts", pa.int64()), ("access_units", pa.list_(pa.int32())), ("access_pts", pa.list_(pa.int64()))]
    )
    for batch in batches:
        rows = []
        for doc_id, n_bytes, media in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            report = demux(media)
            payload = b"".join(u.data for u in report.units)
            marks = access_points(report)
            stamps = [u.pts for u in report.units if u.pts is not None]
            rows.append(
                (doc_id, n_bytes, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]), len(media), hashlib.sha256(media).hexdigest(), _feature(payload, report))
                + (report.packets, len(report.units), report.continuity_errors, stamps[0] if stamps else None, stamps[-1] if stamps else None, [m[0] for m in marks], [m[1] for m in marks])
            )
        columns = list(zip(*rows, strict=True)) if rows else [[] for _ in schema]
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, schema.types, strict=True)], schema=schema)


def media_features(stored: DataFrame) -> DataFrame:
    """Read the stored streams back: payload digests, stream features, timestamps, random-access points."""
    return stored.select("doc_id", "n_bytes", "media").mapInArrow(_parse_batches, FEATURE_SCHEMA)
