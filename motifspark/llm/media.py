"""Media columns: MPEG transport streams.

write() wraps a payload in a transport stream of 188-byte packets: a program association table, a program map table and
one private data stream, whose elementary packets hold up to 16 units of 576 bytes each, with a presentation timestamp;
every fourth begins a random-access point. read() takes any such stream apart: it finds the programs by the tables
(sections with checksum, in as many packets as they need), checks the continuity counters of tables and streams, except
where a packet announces a jump, reassembles the elementary packets and lists their timestamps and random-access points.
The stream depends on the payload alone.
"""

from __future__ import annotations

import hashlib
import struct
import uuid
import zlib
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import shared_dir
from .tokenids import batches

# Fixed values of the format.
PACKET, SYNC, PAT_PID, NULL_PID = 188, 0x47, 0, 0x1FFF
PRIVATE_STREAM_1, PRIVATE_DATA = 0xBD, 0x06
CLOCK = 90_000

UNIT, UNITS, ACCESS_EVERY, RATE = 576, 16, 4, 48_000
PROGRAM, PMT_PID, DATA_PID = 1, 0x100, 0x101


def _crc_table() -> list[int]:
    out = []
    for n in range(256):
        c = n << 24
        for _ in range(8):
            c = (c << 1 ^ 0x04C11DB7 if c & 0x80000000 else c << 1) & 0xFFFFFFFF
        out.append(c)
    return out


_TABLE = _crc_table()


def crc32_mpeg(data: bytes) -> int:
    c = 0xFFFFFFFF
    for b in data:
        c = (c << 8 ^ _TABLE[c >> 24 ^ b]) & 0xFFFFFFFF
    return c


def _section(table_id: int, number: int, body: bytes) -> bytes:
    head = struct.pack(">BHHBBB", table_id, 0xB000 | (len(body) + 9), number, 0xC1, 0, 0) + body
    return head + struct.pack(">I", crc32_mpeg(head))


def _table_packet(pid: int, section: bytes) -> bytes:
    return (struct.pack(">BHB", SYNC, 0x4000 | pid, 0x10) + b"\0" + section).ljust(PACKET, b"\xff")


def _stamp(pts: int) -> bytes:
    return bytes((0x21 | pts >> 29 & 0x0E, pts >> 22 & 0xFF, pts >> 14 & 0xFE | 1, pts >> 7 & 0xFF, pts << 1 & 0xFE | 1))


_PAT = _table_packet(PAT_PID, _section(0, 1, struct.pack(">HH", PROGRAM, 0xE000 | PMT_PID)))
_PMT = _table_packet(PMT_PID, _section(2, PROGRAM, struct.pack(">HHBHH", 0xE000 | DATA_PID, 0xF000, PRIVATE_DATA, 0xE000 | DATA_PID, 0xF000)))


def write(payload: bytes) -> bytes:
    """The transport stream of a payload of whole units."""
    if len(payload) % UNIT:
        raise ValueError(f"the payload is no multiple of {UNIT} bytes")
    out, counter, step = [_PAT, _PMT], 0, UNIT * UNITS
    for k, lo in enumerate(range(0, len(payload), step)):
        part = payload[lo : lo + step]
        pts = lo // UNIT * UNIT * CLOCK // RATE & (1 << 33) - 1
        pes = b"\0\0\1" + struct.pack(">BHBBB", PRIVATE_STREAM_1, len(part) + 8, 0x84, 0x80, 5) + _stamp(pts) + part
        access = k % ACCESS_EVERY == 0
        at, end = 0, len(pes)
        while at < end:
            start = at == 0
            field_ = b"\x01\x40" if start and access else b""  # length, random access
            room = 184 - len(field_)
            if end - at < room:  # the field is filled up so that the packet is full
                short = 184 - (end - at)
                field_ = (bytes((short - 1, field_[1] if field_ else 0)) + b"\xff" * (short - 2)) if short > 1 else b"\0"
                room = end - at
            out.append(struct.pack(">BHB", SYNC, (0x4000 if start else 0) | DATA_PID, (0x30 if field_ else 0x10) | counter) + field_ + pes[at : at + room])
            counter = counter + 1 & 15
            at += room
    return b"".join(out)


@dataclass
class Stream:
    kind: int
    packets: list[bytes] = field(default_factory=list)
    stamps: list[int | None] = field(default_factory=list)
    access: list[int] = field(default_factory=list)  # which packets begin a random-access point
    gaps: int = 0

    @property
    def payload(self) -> bytes:
        return b"".join(self.packets)


def read(data: bytes) -> dict[int, Stream]:
    """The elementary streams by packet id, as the tables name them. A packet without sync byte raises ValueError."""
    if len(data) % PACKET:
        raise ValueError("not a whole number of packets")
    programs: set[int] = set()
    streams: dict[int, Stream] = {}
    last: dict[int, int] = {}
    open_: dict[int, list] = {}

    tables: dict[int, bytes] = {}  # sections begun

    def gather(pid: int, start: bool, body: bytes) -> None:
        """Takes a table packet's bytes; a section is read when all of it is there."""
        if start:
            before, body = body[1 : 1 + body[0]], body[1 + body[0] :]
            if pid in tables:
                gather(pid, False, before)
            tables[pid] = b""
        elif pid not in tables:
            return
        held = tables[pid] + body
        while len(held) >= 3 and held[0] != 0xFF:
            size = 3 + (struct.unpack(">H", held[1:3])[0] & 0xFFF)
            if len(held) < size:
                break
            section(held[:size])
            held = held[size:]
        if held[:1] == b"\xff":  # stuffing up to the packet's end
            tables.pop(pid)
        else:
            tables[pid] = held

    def section(body: bytes) -> None:
        if crc32_mpeg(body):
            raise ValueError("a table's checksum is wrong")
        if body[0] == 0:
            programs.update(pid & 0x1FFF for n, pid in struct.iter_unpack(">HH", body[8:-4]) if n)
        elif body[0] == 2:
            at = 12 + (struct.unpack(">H", body[10:12])[0] & 0xFFF)
            while at < len(body) - 4:
                kind, pid, more = struct.unpack(">BHH", body[at : at + 5])
                streams.setdefault(pid & 0x1FFF, Stream(kind))
                at += 5 + (more & 0xFFF)

    def close(pid: int) -> None:
        if not (parts := open_.pop(pid, None)):
            return
        pes, s = b"".join(parts[1:]), streams[pid]
        if pes[:3] != b"\0\0\1":
            raise ValueError("an elementary packet has no start code")
        size, flags, head = struct.unpack(">H", pes[4:6])[0], pes[7], pes[8]
        stamp = None
        if flags & 0x80:
            a, b, c, d, e = pes[9:14]
            stamp = (a >> 1 & 7) << 30 | b << 22 | c >> 1 << 15 | d << 7 | e >> 1
        if parts[0]:
            s.access.append(len(s.packets))
        s.packets.append(pes[9 + head : 6 + size if size else None])
        s.stamps.append(stamp)

    for at in range(0, len(data), PACKET):
        if data[at] != SYNC:
            raise ValueError("a packet has no sync byte")
        top, flags = data[at + 1], data[at + 3]
        pid = (top & 0x1F) << 8 | data[at + 2]
        if pid == NULL_PID:
            continue
        begin, access = at + 4, False
        if flags & 0x20:
            n = data[begin]
            access = bool(n and data[begin + 1] & 0x40)
            if n and data[begin + 1] & 0x80:
                last.pop(pid, None)  # the counter starts anew
            begin += 1 + n
        is_table = pid == PAT_PID or pid in programs
        if not flags & 0x10 or not (is_table or pid in streams):
            continue
        counter = flags & 15
        if pid in last:
            if counter == last[pid]:
                continue  # sent twice
            if counter != last[pid] + 1 & 15:
                if is_table:
                    tables.pop(pid, None)  # a section with a hole can't be read
                else:
                    streams[pid].gaps += 1
        last[pid] = counter
        if is_table:
            gather(pid, bool(top & 0x40), data[begin : at + PACKET])
            continue
        if top & 0x40:
            close(pid)
            open_[pid] = [access]
        if pid in open_:
            open_[pid].append(data[begin : at + PACKET])
    for pid in [*open_]:
        close(pid)
    return streams


def padded(raw: bytes) -> bytes:
    return raw.ljust(max(1, -(-len(raw) // UNIT)) * UNIT, b"\xff")


STREAMS = "doc_id long, n_bytes long, media binary"
PARTS = f"{STREAMS}, packets array<binary>, stamps array<long>, access array<int>, gaps int"
COLUMNS = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, stamps array<long>, access array<int>"


def write_streams(docs: DataFrame, out: str) -> None:
    """Writes doc_id, n_bytes (of the text) and media (its transport stream) of every row of docs under out."""

    def run(source):
        for b in batches(source, 500):
            raw = [(t or "").encode() for t in b.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(map(len, raw), pa.int64()), pa.array([write(padded(x)) for x in raw], pa.binary())], names=["doc_id", "n_bytes", "media"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, STREAMS)
    rows.write.option("compression", "zstd").parquet(out)


def read_streams(spark: SparkSession, out: str) -> DataFrame:
    """What write_streams() wrote, taken apart: its columns, and the elementary packets, their timestamps, the numbers of
    the packets that begin a random-access point, and the gaps of the counter."""

    def run(source):
        for b in batches(source, 500):
            found = [s for m in b.column("media").to_pylist() for s in read(m).values()]
            parts = [pa.array([s.packets for s in found], pa.list_(pa.binary())), pa.array([s.stamps for s in found], pa.list_(pa.int64())), pa.array([s.access for s in found], pa.list_(pa.int32())), pa.array([s.gaps for s in found], pa.int32())]
            yield pa.RecordBatch.from_arrays([*b.columns, *parts], names=[*b.schema.names, "packets", "stamps", "access", "gaps"])

    return spark.read.schema(STREAMS).parquet(out).mapInArrow(run, PARTS)


def media_features(docs: DataFrame) -> DataFrame:
    """Stores every text in a transport stream, in files, and describes what is read back; equal texts give equal values.

    stamps and access: the packets' timestamps, and the numbers of those that begin a random-access point.
    feature: elementary packets, random-access points, first and last timestamp, counter gaps, and mean and mean
    absolute step of the payload's samples. Null texts are empty (their payload is one unit of padding); repeated rows
    are kept; an empty table gives no rows; other columns are ignored.
    """
    spark = docs.sparkSession
    out = f"{shared_dir(spark)}/streams-{uuid.uuid4().hex}"
    write_streams(docs, out)

    def run(source):
        import numpy as np

        for b in batches(source, 500):
            rows = []
            for r in b.to_pylist():
                back, media, stamps = b"".join(r["packets"]), r["media"], r["stamps"]
                x = np.frombuffer(back, np.uint8)
                step = np.abs(np.diff(x.astype(np.int16))).mean()
                feature = f"pes={len(r['packets'])};access={len(r['access'])};pts={stamps[0]}-{stamps[-1]};gaps={r['gaps']};mean={x.mean():.4f};step={step:.4f}"
                rows.append((r["doc_id"], r["n_bytes"], len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-32:]), len(media), hashlib.sha256(media).hexdigest(), feature))
            names = [c.split()[0] for c in COLUMNS.split(", ")]
            cols = [pa.array(c, pa.string() if isinstance(c[0], str) else pa.int64()) for c in zip(*rows, strict=True)]
            yield pa.RecordBatch.from_arrays([*cols, b.column("stamps"), b.column("access")], names=names)

    return read_streams(spark, out).mapInArrow(run, COLUMNS)
