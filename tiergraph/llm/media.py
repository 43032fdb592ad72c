"""Media columns as MPEG transport streams: bytes carried losslessly in 188-byte packets with program tables,
continuity counters, timestamps and random-access points."""

from __future__ import annotations

import struct
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .arrow_text import raw, slices, whole
from .shared import kept, mapped

# Fixed values of the format: packet size, sync byte, stream type and stream id of private data, clock ticks a second.
PACKET, SYNC, PRIVATE_TYPE, PRIVATE_STREAM, CLOCK = 188, 0x47, 0x06, 0xBD, 90_000
#: Our choices: identifiers, payload bytes of one access unit, ticks between units, units from one random-access point to the next.
PROGRAM, TABLE_PID, MEDIA_PID, LENGTH_TAG = 1, 0x1000, 0x0100, 0xA0
UNIT, TICKS, REFRESH = 16_384, 3_600, 8


def _crc_rows() -> list[int]:
    rows = []
    for k in range(256):
        c = k << 24
        for _ in range(8):
            c = ((c << 1) ^ 0x04C11DB7 if c & 0x80000000 else c << 1) & 0xFFFFFFFF
        rows.append(c)
    return rows


_CRC = _crc_rows()


def section_crc(data: bytes) -> int:
    """CRC-32 of program tables: most significant bit first, all ones to begin with, not inverted."""
    c = 0xFFFFFFFF
    for b in data:
        c = ((c << 8) & 0xFFFFFFFF) ^ _CRC[(c >> 24) ^ b]
    return c


def _section(table: int, number: int, body: bytes) -> bytes:
    head = struct.pack(">BHHBBB", table, 0xB000 | (len(body) + 9), number, 0xC1, 0, 0)
    return head + body + struct.pack(">I", section_crc(head + body))


def _table_packet(pid: int, section: bytes) -> bytes:
    return (struct.pack(">BHBB", SYNC, 0x4000 | pid, 0x10, 0) + section).ljust(PACKET, b"\xff")


_ASSOCIATION = _table_packet(0, _section(0x00, 1, struct.pack(">HH", PROGRAM, 0xE000 | TABLE_PID)))


def _stamp(lead: int, t: int) -> bytes:
    """33 bits of a timestamp in five bytes with marker bits."""
    return bytes([lead << 4 | (t >> 29 & 0x0E) | 1, t >> 22 & 0xFF, (t >> 14 & 0xFE) | 1, t >> 7 & 0xFF, (t << 1 & 0xFE) | 1])


def _stamp_value(b: bytes) -> int:
    return (b[0] >> 1 & 7) << 30 | b[1] << 22 | (b[2] >> 1) << 15 | b[3] << 7 | b[4] >> 1


def mux(payload: bytes, length: int) -> bytes:
    """A transport stream of the payload; `length`, the bytes before padding, goes into a private descriptor."""
    note = struct.pack(">BBQ", LENGTH_TAG, 8, length)
    pmt = struct.pack(">HH", 0xE000 | MEDIA_PID, 0xF000 | len(note)) + note + struct.pack(">BHH", PRIVATE_TYPE, 0xE000 | MEDIA_PID, 0xF000)
    out, counter = [_ASSOCIATION, _table_packet(TABLE_PID, _section(0x02, PROGRAM, pmt))], 0
    for k, at in enumerate(range(0, len(payload), UNIT)):
        unit, pts = payload[at : at + UNIT], k * TICKS
        data = struct.pack(">IHBBB", 0x100 | PRIVATE_STREAM, len(unit) + 8, 0x84, 0x80, 5) + _stamp(2, pts) + unit
        random = k % REFRESH == 0
        field = bytes([7, 0x50]) + struct.pack(">IH", pts >> 1 & 0xFFFFFFFF, (pts & 1) << 15 | 0x7E00) if random else b""
        first = PACKET - 4 - len(field)
        full, rest = divmod(max(0, len(data) - first), PACKET - 4)
        n = 1 + full + bool(rest)
        rows = np.empty((n, PACKET), np.uint8)
        rows[:, 0], rows[:, 1], rows[:, 2] = SYNC, MEDIA_PID >> 8, MEDIA_PID & 0xFF
        rows[:, 3] = 0x10 | (counter + np.arange(n)) & 0x0F
        rows[0, 1] |= 0x40
        body = np.frombuffer(data, np.uint8)
        head = min(first, len(body))
        if field or head < first:  # the first packet has a field: random access, or stuffing
            own = (field or bytes([0])) if head == first else bytearray((field or b"\x00\x00").ljust(first - head + len(field), b"\xff"))
            if head < first:
                own[0] = len(own) - 1
                own = bytes(own) if len(own) > 1 else b"\x00"
            rows[0, 3] |= 0x20
            rows[0, 4 : 4 + len(own)] = np.frombuffer(bytes(own), np.uint8)
        rows[0, PACKET - head :] = body[:head]
        if full:
            rows[1 : 1 + full, 4:] = body[head : head + full * 184].reshape(full, 184)
        if rest:
            room = PACKET - 4 - rest
            rows[-1, 3] |= 0x20
            rows[-1, 4 : 4 + room] = 0xFF
            rows[-1, 4] = room - 1
            if room > 1:
                rows[-1, 5] = 0
            rows[-1, PACKET - rest :] = body[len(body) - rest :]
        counter = (counter + n) & 0x0F
        out.append(rows.tobytes())
    return b"".join(out)


def _read_section(packet: np.ndarray, table: int) -> bytes:
    b = packet.tobytes()
    start = 5 + b[4] + (1 + b[4] if b[3] & 0x20 else 0)
    size = 3 + (struct.unpack_from(">H", b, start + 1)[0] & 0x0FFF)
    section = b[start : start + size]
    if section[0] != table or section_crc(section):
        raise ValueError("damaged program table")
    return section[8:-4]


def demux(media: bytes) -> dict:
    """What a transport stream holds: payload, length before padding, timestamps, random-access points as indices of
    units, packets, continuity errors, program, pid and stream type. Damaged packets or tables raise ValueError."""
    rows = np.frombuffer(media, np.uint8).reshape(-1, PACKET)
    if (rows[:, 0] != SYNC).any():
        raise ValueError("lost sync")
    pid = (rows[:, 1].astype(np.int32) & 0x1F) << 8 | rows[:, 2]
    program, table = struct.unpack_from(">HH", _read_section(rows[np.argmax(pid == 0)], 0x00))
    pmt = _read_section(rows[np.argmax(pid == (table & 0x1FFF))], 0x02)
    info = struct.unpack_from(">H", pmt, 2)[0] & 0x0FFF
    length, at = -1, 4
    while at < 4 + info:
        tag, size = pmt[at], pmt[at + 1]
        if tag == LENGTH_TAG:
            length = struct.unpack_from(">Q", pmt, at + 2)[0]
        at += 2 + size
    kind, stream = struct.unpack_from(">BH", pmt, 4 + info)
    own = rows[pid == (stream & 0x1FFF)]
    has_field = (own[:, 3] & 0x20) > 0
    start = 4 + np.where(has_field, 1 + own[:, 4].astype(np.int32), 0)
    counters = own[:, 3].astype(np.int32) & 0x0F
    errors = int(((np.diff(counters) & 0x0F) != 1).sum())
    random = has_field & (own[:, 4] > 0) & ((own[:, 5] & 0x40) > 0)
    begins = np.flatnonzero(own[:, 1] & 0x40)
    data = own[np.arange(PACKET) >= start[:, None]].tobytes()
    edges = np.concatenate([[0], np.cumsum(PACKET - start)])[np.append(begins, len(own))].tolist()
    units, stamps = [], []
    for s, e in zip(edges, edges[1:], strict=False):
        code, size, _, flags, more = struct.unpack_from(">IHBBB", data, s)
        if code != 0x100 | PRIVATE_STREAM or size + 6 != e - s:
            raise ValueError("damaged elementary packet")
        stamps.append(_stamp_value(data[s + 9 : s + 14]) if flags & 0x80 else -1)
        units.append(data[s + 9 + more : e])
    return {"payload": b"".join(units), "length": length, "pts": stamps, "rap": np.flatnonzero(random[begins]).tolist(), "packets": len(rows), "errors": errors, "program": program, "pid": stream & 0x1FFF, "type": kind}


def pad(data: bytes, to: int = 64) -> bytes:
    """Zero bytes up to a positive multiple of `to`."""
    return data.ljust(max(to, -(-len(data) // to) * to), b"\0")


def to_media(docs: DataFrame, text: str = "text") -> DataFrame:
    """doc_id and `media`, the transport stream of each whole text's bytes, padded to a positive multiple of 64.

    A null text counts as empty; equal texts have equal streams; repeated rows stay; an empty table gives none.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, "text"):
            body, edges = raw(whole(b.column("text")))
            data = [body[s:e].tobytes() for s, e in zip(edges, edges[1:], strict=False)]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array([mux(pad(x), len(x)) for x in data], pa.binary())], ["doc_id", "media"])

    return mapped(docs.select("doc_id", docs[text].alias("text")), run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, media binary")


def from_media(media: DataFrame) -> DataFrame:
    """What the streams hold: doc_id, media, payload, n_bytes, pts, rap, packets, cc_errors, feature."""
    kind = f"doc_id {media.schema['doc_id'].dataType.simpleString()}, media binary, payload binary, n_bytes long, pts array<long>, rap array<int>, packets int, cc_errors int, feature string"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, "media"):
            got = [demux(x) for x in b.column("media").to_pylist()]
            feature = [f"program={g['program']};pid={g['pid']};type={g['type']};packets={g['packets']};units={len(g['pts'])};rap={','.join(map(str, g['rap']))};pts={g['pts'][0]}-{g['pts'][-1]};cc_errors={g['errors']}" for g in got]
            col = lambda k, t: pa.array([g[k] for g in got], t)
            yield pa.RecordBatch.from_arrays(
                [b.column("doc_id"), b.column("media"), col("payload", pa.binary()), col("length", pa.int64()), col("pts", pa.list_(pa.int64())), col("rap", pa.list_(pa.int32())), col("packets", pa.int32()), col("errors", pa.int32()), pa.array(feature, pa.string())],
                ["doc_id", "media", "payload", "n_bytes", "pts", "rap", "packets", "cc_errors", "feature"],
            )

    return mapped(media.select("doc_id", "media"), run, kind)


def media_digests(docs: DataFrame) -> DataFrame:
    """Stores each text as a stream in a media table, reads the table back and describes what it holds."""
    got = from_media(kept(to_media(docs), "media"))
    return got.select(
        "doc_id",
        "n_bytes",
        F.octet_length("payload").cast("long").alias("payload_bytes"),
        F.sha2("payload", 256).alias("payload_sha256"),
        F.crc32(F.expr("substring(payload, -64, 64)")).alias("tail_crc32"),
        F.octet_length("media").cast("long").alias("media_bytes"),
        F.sha2("media", 256).alias("media_sha256"),
        "feature",
    )
