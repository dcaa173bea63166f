"""MPEG transport streams as a media column.

``mux`` stores a payload losslessly as one elementary stream of private data: program association
and program map tables, then packetised units with presentation time stamps; the first transport
packet of each carries a clock reference and the random-access flag. ``demux`` parses any
transport stream: it finds packet sync, reads the tables (with their checksums), follows each
stream's continuity counter, reassembles the packets of every stream and keeps time stamps and
random-access points. Both work on whole arrays of packets.

Cases: a null text or payload is empty and is stored as one unit of fill bytes; bytes before or
between packets are skipped and counted; repeated packets (equal counter and bytes) are dropped; a
counter gap is counted and cuts the unit it falls into, unless the discontinuity flag announces it;
a table may span packets; a stream without tables has no streams; rows with equal ids are stored each
on their own; extra columns are not read; an empty table gives an empty one.
"""

from __future__ import annotations

import hashlib
import zlib
from dataclasses import dataclass, field

import numpy as np

from sparkmatch.llm.workers import small_batches, trimmed

# Fixed values of the format
PACKET, SYNC, FILL = 188, 0x47, 0xFF
PAT_PID, PMT_PID, DATA_PID, PROGRAM = 0x0000, 0x1000, 0x0100, 1
PRIVATE_TYPE, PRIVATE_STREAM = 0x06, 0xBD
CLOCK = 90_000

UNIT, UNITS_PER_PES, UNIT_TICKS = 576, 8, 6480  # 576 samples at 8 kHz last 6480 ticks


def _crc_table() -> list[int]:
    out = []
    for i in range(256):
        c = i << 24
        for _ in range(8):
            c = (c << 1 ^ 0x04C11DB7 if c & 0x80000000 else c << 1) & 0xFFFFFFFF
        out.append(c)
    return out


_CRC = _crc_table()


def section_crc(data: bytes) -> int:
    c = 0xFFFFFFFF
    for b in data:
        c = (c << 8 ^ _CRC[c >> 24 ^ b]) & 0xFFFFFFFF
    return c


def _table_packet(pid: int, table_id: int, number: int, body: bytes) -> bytes:
    section = bytes([table_id]) + (0xB000 | len(body) + 9).to_bytes(2, "big") + number.to_bytes(2, "big") + b"\xc1\0\0" + body
    section += section_crc(section).to_bytes(4, "big")
    return (bytes([SYNC]) + (0x4000 | pid).to_bytes(2, "big") + b"\x10\0" + section).ljust(PACKET, bytes([FILL]))


TABLES = _table_packet(PAT_PID, 0x00, 1, PROGRAM.to_bytes(2, "big") + (0xE000 | PMT_PID).to_bytes(2, "big")) + _table_packet(
    PMT_PID, 0x02, PROGRAM,
    (0xE000 | DATA_PID).to_bytes(2, "big") + b"\xf0\0" + bytes([PRIVATE_TYPE]) + (0xE000 | DATA_PID).to_bytes(2, "big") + b"\xf0\0",
)


def _stamp_bytes(pts: np.ndarray) -> np.ndarray:
    out = np.empty((len(pts), 5), np.uint8)
    out[:, 0] = 0x21 | (pts >> 30 & 7) << 1
    out[:, 1] = pts >> 22 & 0xFF
    out[:, 2] = 1 | (pts >> 15 & 0x7F) << 1
    out[:, 3] = pts >> 7 & 0xFF
    out[:, 4] = 1 | (pts & 0x7F) << 1
    return out


def _packets(data: np.ndarray, pts: np.ndarray) -> np.ndarray:
    """Transport packets (k, p, 188) of ``k`` units of equal size, counters still zero."""
    k, n = data.shape
    pes = np.empty((k, 14 + n), np.uint8)
    pes[:, :6] = np.frombuffer(bytes([0, 0, 1, PRIVATE_STREAM]) + (n + 8).to_bytes(2, "big"), np.uint8)
    pes[:, 6:9] = (0x84, 0x80, 5)
    pes[:, 9:14] = _stamp_bytes(pts)
    pes[:, 14:] = data
    room = PACKET - 4
    first = room - 8
    if pes.shape[1] <= first:
        raise ValueError("units are larger than a packet")
    full, rest = divmod(pes.shape[1] - first, room)
    out = np.full((k, 1 + full + bool(rest), PACKET), FILL, np.uint8)
    out[:, :, 0], out[:, :, 1], out[:, :, 2], out[:, :, 3] = SYNC, DATA_PID >> 8, DATA_PID & 0xFF, 0x10
    out[:, 0, 1] |= 0x40
    out[:, 0, 3] = 0x30
    out[:, 0, 4], out[:, 0, 5] = 7, 0x50  # random access, clock reference
    base = pts % (1 << 33)
    for i, s in enumerate((25, 17, 9, 1)):
        out[:, 0, 6 + i] = base >> s & 0xFF
    out[:, 0, 10] = (base & 1) << 7 | 0x7E
    out[:, 0, 11] = 0
    out[:, 0, 12:] = pes[:, :first]
    out[:, 1 : 1 + full, 4:] = pes[:, first : first + full * room].reshape(k, full, room)
    if rest:
        pad = room - rest
        out[:, -1, 3] = 0x30
        out[:, -1, 4] = pad - 1
        if pad > 1:
            out[:, -1, 5] = 0
        out[:, -1, 4 + pad :] = pes[:, pes.shape[1] - rest :]
    return out


def padded(raw: bytes) -> bytes:
    n = max(UNIT, -(-len(raw) // UNIT) * UNIT)
    return raw.ljust(n, bytes([FILL]))


def mux(payload: bytes) -> bytes:
    """A transport stream that holds ``payload``, a positive multiple of ``UNIT`` bytes."""
    if not payload or len(payload) % UNIT:
        raise ValueError(f"the payload must be a positive multiple of {UNIT} bytes")
    data, size = np.frombuffer(payload, np.uint8), UNIT * UNITS_PER_PES
    whole = len(data) // size
    parts = []
    if whole:
        parts.append(_packets(data[: whole * size].reshape(whole, size), np.arange(whole, dtype=np.int64) * UNITS_PER_PES * UNIT_TICKS))
    if len(data) > whole * size:
        parts.append(_packets(data[None, whole * size :], np.array([whole * UNITS_PER_PES * UNIT_TICKS], np.int64)))
    rows = np.concatenate([p.reshape(-1, PACKET) for p in parts])
    rows[:, 3] |= (np.arange(len(rows)) & 15).astype(np.uint8)
    return TABLES + rows.tobytes()


@dataclass
class Stream:
    pid: int
    kind: int
    payload: bytes = b""
    stamps: list[int] = field(default_factory=list)
    random_access: list[int] = field(default_factory=list)  # indexes of units that start at a random-access point
    unit_stamps: list[int | None] = field(default_factory=list)  # one for each unit
    units: int = 0
    gaps: int = 0
    repeats: int = 0
    packets: int = 0


@dataclass
class Media:
    packets: int = 0
    skipped: int = 0
    bad_sections: int = 0
    programs: dict[int, int] = field(default_factory=dict)
    streams: dict[int, Stream] = field(default_factory=dict)


def _rows(raw: bytes) -> tuple[np.ndarray, int]:
    a = np.frombuffer(raw, np.uint8)
    if len(a) % PACKET == 0 and (a[::PACKET] == SYNC).all():
        return a.reshape(-1, PACKET), 0
    out, at, n = [], 0, len(a)
    while at + PACKET <= n:
        if a[at] == SYNC and (at + PACKET >= n or a[at + PACKET] == SYNC or at + 2 * PACKET > n):
            out.append(a[at : at + PACKET])
            at += PACKET
        else:
            at += 1
    return (np.stack(out) if out else np.empty((0, PACKET), np.uint8)), n - PACKET * len(out)


def _sections(rows: np.ndarray, media: Media):
    """Sections of a table's packets in order; one may span packets, and a packet may hold several."""
    held, last = b"", -1
    for r in rows:
        if not r[3] & 0x10:
            continue
        counter = int(r[3]) & 15
        if counter == last:
            continue  # a repeated packet
        if held and counter != (last + 1) & 15:
            media.bad_sections += 1
            held = b""
        last = counter
        at = 4 + (1 + int(r[4]) if r[3] & 0x20 else 0)
        if at >= PACKET:
            continue
        body = r[at:].tobytes()
        if not r[1] & 0x40:
            pieces = [held + body] if held else []
        else:
            begin = 1 + body[0]
            pieces = ([held + body[1:begin]] if held else []) + [body[begin:]]
        held = b""
        for n, piece in enumerate(pieces):
            while piece and piece[0] != FILL:
                size = 3 + ((piece[1] & 0x0F) << 8 | piece[2]) if len(piece) > 2 else PACKET
                if size > len(piece):
                    if n + 1 < len(pieces):  # the next section begins before this one is whole
                        media.bad_sections += 1
                    else:
                        held = piece
                    break
                if size < 12 or section_crc(piece[:size]):
                    media.bad_sections += 1
                else:
                    yield piece[:size]
                piece = piece[size:]
    media.bad_sections += bool(held)


def demux(raw: bytes | None) -> Media:
    rows, skipped = _rows(raw or b"")
    media = Media(len(rows), skipped)
    pid = (rows[:, 1].astype(np.int32) & 0x1F) << 8 | rows[:, 2]
    for s in _sections(rows[pid == PAT_PID], media):
        for i in range(8, len(s) - 4, 4):
            number = int.from_bytes(s[i : i + 2], "big")
            if number:
                media.programs[number] = int.from_bytes(s[i + 2 : i + 4], "big") & 0x1FFF
    for table in set(media.programs.values()):
        for s in _sections(rows[pid == table], media):
            i = 12 + (int.from_bytes(s[10:12], "big") & 0x0FFF)
            while i + 5 <= len(s) - 4:
                one = int.from_bytes(s[i + 1 : i + 3], "big") & 0x1FFF
                media.streams[one] = Stream(one, s[i])
                i += 5 + (int.from_bytes(s[i + 3 : i + 5], "big") & 0x0FFF)
    for one, stream in media.streams.items():
        _reassemble(rows[pid == one], stream)
    return media


def _reassemble(rows: np.ndarray, stream: Stream) -> None:
    stream.packets = len(rows)
    rows = rows[(rows[:, 3] & 0x10) != 0]
    if not len(rows):
        return
    counter = rows[:, 3].astype(np.int32) & 15
    step = np.diff(counter) & 15
    again = np.concatenate([[False], (step == 0) & (rows[1:] == rows[:-1]).all(axis=1)])
    stream.repeats = int(again.sum())
    rows, counter = rows[~again], counter[~again]
    has_field = (rows[:, 3] & 0x20) != 0
    announced = has_field & (rows[:, 4] > 0) & ((rows[:, 5] & 0x80) != 0)  # the discontinuity flag: a jump that is no loss
    gap = np.concatenate([[False], (np.diff(counter) & 15) != 1]) & ~announced
    stream.gaps = int(gap.sum())
    begin = np.minimum(4 + np.where(has_field, 1 + rows[:, 4].astype(np.int32), 0), PACKET)
    access = has_field & (rows[:, 4] > 0) & ((rows[:, 5] & 0x40) != 0)
    starts = np.flatnonzero((rows[:, 1] & 0x40) != 0)
    if not len(starts):
        return
    body = rows[np.arange(PACKET)[None, :] >= begin[:, None]]
    at = np.concatenate([[0], np.cumsum(PACKET - begin)])
    stops = np.append(starts[1:], len(rows))
    broken = np.flatnonzero(gap & ((rows[:, 1] & 0x40) == 0))  # a gap inside a unit ends what can be trusted of it
    kept = []
    for a, b in zip(starts.tolist(), stops.tolist(), strict=True):
        j = int(np.searchsorted(broken, a))
        if j < len(broken) and broken[j] < b:
            b = int(broken[j])
        unit = body[at[a] : at[b]]
        if len(unit) < 9 or unit[0] or unit[1] or unit[2] != 1:
            continue
        size = int(unit[4]) << 8 | int(unit[5])
        head = 9 + int(unit[8])
        stamp = None
        if unit[7] & 0x80 and len(unit) >= 14:
            p = unit[9:14].astype(np.int64)
            stamp = (int((p[0] >> 1 & 7) << 30 | p[1] << 22 | p[2] >> 1 << 15 | p[3] << 7 | p[4] >> 1))
            stream.stamps.append(stamp)
        stream.unit_stamps.append(stamp)
        if access[a]:
            stream.random_access.append(stream.units)
        stream.units += 1
        kept.append(unit[head : 6 + size if size else len(unit)])
    stream.payload = b"".join(k.tobytes() for k in kept)


def features(media: Media) -> str:
    parts = [f"packets={media.packets}", f"skipped={media.skipped}", f"programs={len(media.programs)}"]
    for s in media.streams.values():
        last = s.stamps[-1] if s.stamps else -1
        parts.append(f"pid={s.pid};type={s.kind};units={s.units};gaps={s.gaps};access={len(s.random_access)};first={s.stamps[0] if s.stamps else -1};last={last};bytes={len(s.payload)}")
    return "|".join(parts)


def store_texts(docs, id_col: str = "doc_id", text_col: str = "text", keep_media: bool = True):
    """(doc_id[, media], n_bytes, payload_bytes, payload_sha256, tail_crc32, media_bytes, media_sha256, feature) per row."""
    import pyarrow as pa
    from pyspark.sql import functions as F

    id_type = docs.schema[id_col].dataType.simpleString()
    names = ["doc_id"] + ["media"] * keep_media + ["n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"]
    schema = f"doc_id {id_type}, " + "media binary, " * keep_media + "n_bytes bigint, payload_bytes bigint, payload_sha256 string, tail_crc32 bigint, media_bytes bigint, media_sha256 string, feature string"
    types = [pa.binary()] * keep_media + [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]

    def run(batches):
        for big in batches:
            for batch in (big.slice(i, 256) for i in range(0, big.num_rows, 256)):
                out = []
                for text in batch.column(1).to_pylist():
                    raw = (text or "").encode("utf-8")
                    media = mux(padded(raw))
                    parsed = demux(media)
                    back = parsed.streams[DATA_PID].payload
                    out.append(([media] if keep_media else []) + [
                        len(raw), len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-32:]),
                        len(media), hashlib.sha256(media).hexdigest(), features(parsed)])
                yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, t) for c, t in zip(zip(*out), types))] if out else [batch.column(0), *(pa.array([], t) for t in types)], names)

    small_batches(docs.sparkSession)
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(trimmed(run), schema)


def scan_media(frame, media_col: str, id_col: str):
    """(id, pid, unit index, pts, random_access) of every packetised unit of a binary media column; pts is null where a unit has no stamp."""
    import pyarrow as pa
    from pyspark.sql import functions as F

    id_type = frame.schema[id_col].dataType.simpleString()

    def run(batches):
        for batch in batches:
            for i, raw in enumerate(batch.column(1).to_pylist()):
                rows = []
                for s in demux(raw).streams.values():
                    points = set(s.random_access)
                    rows += [(s.pid, k, p, k in points) for k, p in enumerate(s.unit_stamps)]
                if rows:
                    pid, unit, pts, access = zip(*rows)
                    yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array([i] * len(rows))), pa.array(pid, pa.int32()), pa.array(unit, pa.int64()), pa.array(pts, pa.int64()), pa.array(access, pa.bool_())], ["id", "pid", "unit", "pts", "random_access"])

    return frame.select(F.col(id_col).alias("id"), F.col(media_col).alias("media")).mapInArrow(run, f"id {id_type}, pid int, unit bigint, pts bigint, random_access boolean")
