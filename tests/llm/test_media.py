import hashlib
import zlib

from sparkmatch.llm import transport_stream as TS
from sparkmatch.llm.queries import op4_transport_streams
from tests.llm.helpers import make_docs


def slow_demux(raw):
    """Payload by a plain walk over the packets."""
    out, started = b"", False
    for i in range(0, len(raw), 188):
        p = raw[i : i + 188]
        if ((p[1] & 31) << 8 | p[2]) != TS.DATA_PID:
            continue
        at = 4 + (1 + p[4] if p[3] & 0x20 else 0)
        body = p[at:]
        if p[1] & 0x40:
            body = body[9 + body[8] :]
        out += body
    return out


def test_round_trip_sizes():
    for n in [*range(1, 20), 24, 25, 80, 200]:
        payload = bytes((i * 7 + n) % 256 for i in range(576 * n))
        raw = TS.mux(payload)
        m = TS.demux(raw)
        s = m.streams[TS.DATA_PID]
        assert s.payload == payload == slow_demux(raw) and not s.gaps and not m.skipped and not m.bad_sections
        assert s.units == -(-n // 8) == len(s.random_access) == len(s.stamps) and m.programs == {1: TS.PMT_PID}
        assert s.stamps == [i * 8 * 6480 for i in range(s.units)]


def test_faults_are_seen():
    payload = bytes(576 * 40)
    raw = TS.mux(payload)
    assert TS.demux(b"xx" + raw).skipped == 2
    lost = raw[: 188 * 6] + raw[188 * 7 :]
    s = TS.demux(lost).streams[TS.DATA_PID]
    assert s.gaps == 1 and s.units == 5 and len(s.payload) < len(payload)
    twice = raw[: 188 * 7] + raw[188 * 6 : 188 * 7] + raw[188 * 7 :]
    s = TS.demux(twice).streams[TS.DATA_PID]
    assert s.repeats == 1 and s.payload == payload
    bad = bytearray(raw)
    bad[10] ^= 1
    assert TS.demux(bytes(bad)).bad_sections == 1
    assert TS.demux(None).packets == 0 and not TS.demux(b"\x47" * 10).streams


def test_query(spark, sf):
    texts = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    rows = op4_transport_streams(spark, sf).collect()
    assert len(rows) == len(texts)
    for r in rows:
        raw = texts[r["doc_id"]].encode()
        want = raw + b"\xff" * (-len(raw) % 576 or (576 if not raw else 0))
        assert r["n_bytes"] == len(raw) and r["payload_bytes"] == len(want)
        assert r["payload_sha256"] == hashlib.sha256(want).hexdigest() and r["tail_crc32"] == zlib.crc32(want[-32:])


def test_odd_rows_and_scan(spark):
    docs = make_docs(spark, [None, "", "x" * 576, "y" * 20000]).selectExpr("*", "1 as media")
    out = TS.store_texts(docs)
    rows = {r["doc_id"]: r for r in out.collect()}
    assert rows[0]["payload_sha256"] == rows[1]["payload_sha256"] and rows[0]["payload_bytes"] == 576
    assert all(len(r["media"]) == r["media_bytes"] for r in rows.values())
    scan = TS.scan_media(out, "media", "doc_id").collect()
    assert len(scan) == 1 + 1 + 1 + 5 and all(r["random_access"] for r in scan)
    assert TS.store_texts(docs.limit(0)).count() == 0


def _table_packets(pid, table_id, number, body, counter=0):
    """A section cut into packets, the first one after a pointer."""
    section = bytes([table_id]) + (0xB000 | len(body) + 9).to_bytes(2, "big") + number.to_bytes(2, "big") + b"\xc1\0\0" + body
    section += TS.section_crc(section).to_bytes(4, "big")
    data, out = b"\0" + section, b""
    for i in range(0, len(data), 184):
        out += bytes([0x47]) + ((0x4000 if not i else 0) | pid).to_bytes(2, "big") + bytes([0x10 | counter & 15]) + data[i : i + 184].ljust(184, b"\xff")
        counter += 1
    return out


def test_tables_over_several_packets():
    entries = b"".join(bytes([0x0F]) + (0xE000 | 0x200 + i).to_bytes(2, "big") + (0xF000 | 30).to_bytes(2, "big") + bytes(30) for i in range(12))
    main = bytes([TS.PRIVATE_TYPE]) + (0xE000 | TS.DATA_PID).to_bytes(2, "big") + b"\xf0\0"
    table = _table_packets(TS.PMT_PID, 0x02, 1, (0xE000 | TS.DATA_PID).to_bytes(2, "big") + b"\xf0\0" + entries + main)
    assert len(table) == 3 * 188
    payload = bytes(range(64)) * 9
    raw = TS.mux(payload)
    m = TS.demux(raw[:188] + table + raw[376:])
    assert len(m.streams) == 13 and m.streams[TS.DATA_PID].payload == payload and not m.bad_sections
    cut = TS.demux(raw[:188] + table[:188] + table[376:] + raw[376:])
    assert cut.bad_sections >= 1 and not cut.streams


def test_announced_jump_is_no_gap():
    raw = bytearray(TS.mux(bytes(576 * 24)))
    start = 2 * 188
    units = [i for i in range(start, len(raw), 188) if raw[i + 1] & 0x40]
    for i in range(units[1], len(raw), 188):
        raw[i + 3] = raw[i + 3] & 0xF0 | (raw[i + 3] + 5) & 15
    assert TS.demux(bytes(raw)).streams[TS.DATA_PID].gaps == 1
    raw[units[1] + 5] |= 0x80
    s = TS.demux(bytes(raw)).streams[TS.DATA_PID]
    assert s.gaps == 0 and s.payload == bytes(576 * 24)


def test_units_without_stamps_and_equal_ids(spark):
    raw = bytearray(TS.mux(bytes(576 * 24)))
    second = [i for i in range(376, len(raw), 188) if raw[i + 1] & 0x40][1]
    raw[second + 12 + 7] &= 0x7F  # no stamp
    raw[second + 5] &= 0xBF  # no random access
    df = spark.createDataFrame([(1, raw), (1, raw), (None, raw)], "id long, media binary")
    got = sorted(((r["unit"], r["pts"], r["random_access"]) for r in TS.scan_media(df, "media", "id").collect()), key=repr)
    assert got == sorted([(0, 0, True), (1, None, False), (2, 16 * 6480, True)] * 3, key=repr)
    rows = TS.store_texts(make_docs(spark, {None: "a"}).union(make_docs(spark, {None: "a", 3: "b"})), keep_media=False).collect()
    assert len(rows) == 3 and len({r["media_sha256"] for r in rows}) == 2
