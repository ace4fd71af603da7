"""Transport streams and the capture index."""

import random

import numpy as np
import pyarrow as pa
import pytest
from comparing import rows_equal
from pyspark.sql import functions as F

from rankfuse.llm import bytescan as B
from rankfuse.llm import mpegts, queries, warcindex


def demux_plain(data: bytes) -> list[tuple]:
    """One packet at a time, for streams of whole packets: (pid, pts, random access, payload) of undamaged units."""
    pmts, streams, last, open_, out = set(), {}, {}, {}, []

    def close(pid):
        u = open_.pop(pid, None)
        if u:
            body = bytes(u["data"])
            n = body[4] << 8 | body[5]
            if body[:3] == b"\0\0\1" and (len(body) >= n + 6 if n else not u["broken"]) and not (u["broken"] and u["full_before"] < n + 6):
                t = body[9:14]
                pts = (t[0] >> 1 & 7) << 30 | t[1] << 22 | (t[2] >> 1) << 15 | t[3] << 7 | t[4] >> 1
                out.append((pid, pts, u["rap"], body[9 + body[8] : n + 6 if n else None]))

    for i in range(0, len(data), 188):
        p = data[i : i + 188]
        pid, pusi, field, has, cc = (p[1] & 31) << 8 | p[2], p[1] & 64, p[3] & 32, p[3] & 16, p[3] & 15
        at = 4 + (1 + p[4] if field else 0)
        if not has:
            continue
        body = p[at:]
        if pid == 0 or pid in pmts:
            size = 3 + ((body[2] & 15) << 8 | body[3])  # a section of its own after the pointer
            for a, b in mpegts.entries(body[1 : 1 + size], 0 if pid == 0 else 2):
                pmts.add(b) if pid == 0 else streams.__setitem__(a, b)
            continue
        if pid in last:
            step = (cc - last[pid][0]) & 15
            if step == 0 and last[pid][1] == p:
                continue
            if step != 1 and pid in open_ and not pusi:
                open_[pid]["full_before"] = min(open_[pid]["full_before"], len(open_[pid]["data"])) if open_[pid]["broken"] else len(open_[pid]["data"])
                open_[pid]["broken"] = True
        last[pid] = (cc, p)
        if pusi:
            close(pid)
            open_[pid] = {"data": bytearray(), "rap": bool(field and p[4] and p[5] & 64), "broken": False, "full_before": 1 << 60}
        if pid in open_:
            open_[pid]["data"] += body
    for pid in list(open_):
        close(pid)
    return [o for o in out if o[0] in streams]


def _streams(texts):
    k = next(B.blocks(pa.array(texts), 1 << 30))
    pk, per = mpegts.mux_block(k)
    at = np.concatenate([[0], np.cumsum(per)])
    return [pk[at[i] : at[i + 1]].tobytes() for i in range(len(texts))]


def _units(blobs):
    out = []
    for k in B.blocks(pa.array(blobs, pa.binary())):
        u = mpegts.demux_block(k)
        out += [(int(r) + k.first, int(p), int(t), bool(a), u["data"][u["offsets"][i] : u["offsets"][i + 1]].tobytes(), int(x)) for i, (r, p, t, a, x) in enumerate(zip(u["row"], u["pid"], u["pts"], u["random_access"], u["lost_before"], strict=True))]
    return out


def test_round_trip_and_damage_against_plain():
    rng = random.Random(1)
    texts = ["\n".join("x" * rng.choice([0, 1, 100, 168, 170, 171, 184, 400, 70000 if i == 3 else 9]) for _ in range(rng.randint(1, 25))) for i in range(12)] + [""]
    blobs = _streams(texts)
    for text, blob, i in zip(texts, blobs, range(99), strict=False):
        got = [u for u in _units(blobs) if u[0] == i]
        assert [u[4].decode() for u in got] == text.split("\n")
        assert [u[2] for u in got] == [n * mpegts.TICKS for n in range(len(got))]
        assert [u[3] for u in got] == [n % mpegts.RAP_EVERY == 0 for n in range(len(got))]
        assert [(u[1], u[2], u[3], u[4]) for u in got] == demux_plain(blob)
    hurt = []
    for blob in blobs[:8]:
        packets = [blob[i : i + 188] for i in range(0, len(blob), 188)]
        lost = rng.randrange(2, max(3, len(packets)))
        twice = rng.randrange(len(packets))
        hurt.append(b"".join(p * (2 if j == twice else 1) for j, p in enumerate(packets) if j != lost))
    units = _units(hurt)
    for i, blob in enumerate(hurt):
        assert [(u[1], u[2], u[3], u[4]) for u in units if u[0] == i] == demux_plain(blob)


def _packets(pid, data, counter=0, starts=True, room=184):
    """Payload packets of one identifier; packets with less room carry an adaptation field."""
    out = []
    while data:
        part, data = data[:room], data[room:]
        fill = 184 - len(part)
        field = bytes([fill - 1]) + (b"\0" + b"\xff" * (fill - 2) if fill > 1 else b"") if fill else b""
        out.append(bytes([0x47, 0x40 * starts | pid >> 8, pid & 255, (0x30 if fill else 0x10) | counter & 15]) + field + part)
        counter, starts = counter + 1, False
    return out


def _map(streams, number=1, version=0):
    body = bytes([0xE0 | 0x101 >> 8, 0x01, 0xF0, 0]) + b"".join(bytes([t, 0xE0 | p >> 8, p & 255, 0xF0, 3, 10, 1, 65]) for p, t in streams)
    n = len(body) + 9
    head = bytes([2, 0xB0 | n >> 8, n & 255, number >> 8, number & 255, 0xC1 | version << 1, 0, 0]) + body
    return head + mpegts.crc32(head).to_bytes(4, "big")


def _pes(payload, pts, dts=None):
    def stamp(mark, v):
        return bytes([mark << 4 | (v >> 30 & 7) << 1 | 1, v >> 22 & 255, (v >> 15 & 127) << 1 | 1, v >> 7 & 255, (v & 127) << 1 | 1])

    times = stamp(2, pts) if dts is None else stamp(3, pts) + stamp(1, dts)
    rest = bytes([0x80, 0x80 if dts is None else 0xC0, len(times)]) + times + payload
    return b"\0\0\1\xe0" + len(rest).to_bytes(2, "big") + rest


PAT2 = mpegts.PAT[1:]


@pytest.mark.parametrize("room", [184, 100, 9])
def test_program_maps_over_many_packets(room):
    streams = [(0x200 + i, 0x1B if i % 2 else 0x0F) for i in range(60)]  # a map of nearly 500 bytes
    table = _map(streams)
    packets = _packets(0, b"\0" + PAT2) + _packets(0x100, b"\0" + table, room=room)
    for i in (3, 40):
        packets += _packets(0x200 + i, _pes(b"payload %d" % i, 9000 + i, 4500 + i if i == 3 else None))
    k = next(B.blocks(pa.array([b"".join(packets)], pa.binary())))
    u = mpegts.demux_block(k)
    assert u["pid"].tolist() == [0x203, 0x228] and u["stream_type"].tolist() == [0x1B, 0x0F]
    assert u["pts"].tolist() == [9003, 9040] and u["both"].tolist() == [True, False] and u["dts"][0] == 4503
    lost = b"".join(p for j, p in enumerate(packets) if j != 2)  # a packet of the map is missing
    assert len(mpegts.demux_block(next(B.blocks(pa.array([lost], pa.binary()))))["row"]) == 0


def test_sections_that_share_packets():
    one, two = _map([(0x201, 6)]), _map([(0x300 + i, 6) for i in range(30)], 2)
    three = _map([(0x202, 6)], 3)
    data = one + two + three  # the second begins in the first packet and ends in the last
    first, rest = data[:183], data[183:]
    tail = len(one) + len(two) - 183  # bytes of the second in the second packet
    assert 0 < tail < 183 and len(rest) < 183
    packets = [(True, False, b"\0" + first), (True, False, bytes([tail]) + rest + b"\xff" * (183 - len(rest)))]
    assert mpegts.sections(packets) == [one, two, three]
    assert mpegts.sections([packets[0], (True, True, packets[1][2])]) == [one, three]
    cut = [(True, False, b"\0" + one[:2]), (False, False, one[2:] + b"\xff" * 9)]  # even the header is cut
    assert mpegts.sections(cut) == [one]
    assert mpegts.entries(one, 2) == [(0x201, 6)] and mpegts.entries(one[:-1] + b"x", 2) == [] and mpegts.entries(one, 0) == []
    later = bytearray(one)
    later[5] &= 0xFE  # not yet in force
    later[-4:] = mpegts.crc32(bytes(later[:-4])).to_bytes(4, "big")
    assert mpegts.entries(bytes(later), 2) == []


def test_counters_and_resynchronisation():
    blob = _streams(["\n".join("y" * 300 for _ in range(9))])[0]
    packets = [blob[i : i + 188] for i in range(0, len(blob), 188)]
    dropped = b"".join(packets[:4] + packets[6:])
    assert sum(u[5] for u in _units([dropped])) == 2
    noisy = b"junk\x47bytes" + blob
    assert [u[4] for u in _units([noisy])] == [u[4] for u in _units([blob])]
    broken_table = bytearray(blob)
    broken_table[20] ^= 0xFF  # checksum of the first association table
    assert _units([bytes(broken_table[: 188 * 6])]) == []


def test_streams_equal_sql(spark, sf_dir, duck):
    rows_equal(queries.transport_streams(spark, sf_dir), duck, queries.ORACLE_SQL["op4_transport_streams"])


def test_stream_edges(spark, awkward, nothing):
    media = mpegts.multiplex(awkward)
    assert media.where("stream IS NULL").count() == 1
    units = mpegts.demultiplex(media)
    back = units.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n"), F.sum(F.octet_length("payload")).alias("b"))
    got = {r["doc_id"]: (r["n"], r["b"]) for r in back.collect()}
    assert got[2] == (1, 0) and 1 not in got and got[4][0] == 4 and got[3] == (1, 1500000) and None in got
    assert mpegts.demultiplex(mpegts.multiplex(nothing)).collect() == []
    odd = spark.createDataFrame([(1, bytearray(b"")), (2, None), (3, bytearray(b"G" * 500)), (4, bytearray(b"short"))], "doc_id bigint, stream binary")
    assert mpegts.demultiplex(odd).collect() == []


# capture index --------------------------------------------------------------


@pytest.mark.parametrize("k", [0, 1, 2, 3, 7, 16])
def test_loser_tree(k):
    rng = random.Random(k)
    runs = [sorted((rng.randint(0, 9), i) for _ in range(rng.randint(0, 20))) for i in range(k)]
    assert list(warcindex.LoserTree([iter(r) for r in runs])) == sorted(x for r in runs for x in r)


def test_index_equals_sql(spark, sf_dir, duck):
    rows_equal(queries.capture_index(spark, sf_dir), duck, queries.ORACLE_SQL["op5_capture_index"])


def test_many_ranges_and_a_hot_url(spark):
    rng = random.Random(4)
    rows = [("http://www.a.com/x" if rng.random() < 0.6 else f"https://b{rng.randint(0, 20)}.org/", f"2024{rng.randint(0, 999):010d}", i, "d") for i in range(3000)]
    df = spark.createDataFrame(rows, "url string, ts string, page_id bigint, digest string").repartition(7)
    got = [tuple(r) for r in warcindex.merge(df, rows_per_range=150).orderBy("seq").collect()]
    keyed = sorted(("com,a)/x" if "a.com" in u else "org," + u[8:].split(".")[0] + ")", t, p, d) for u, t, p, d in rows)
    seen: dict = {}
    for i, (row, want) in enumerate(zip(got, keyed, strict=True), 1):
        seen[want[0]] = seen.get(want[0], 0) + 1
        assert row == (i, *want, seen[want[0]])


def test_index_edges(spark):
    schema = "url string, ts string, page_id bigint, digest string, url_key string, seq int"
    rows = [(None, "2", 1, "a", "k", 1), ("http://a.com", None, 2, "a", "k", 1), ("", "1", 3, "a", "k", 1), ("http://A.com:80/#x", "5", None, None, None, None), ("http://A.com:80/#x", "5", None, None, None, None), ("http://a.com/" + "y" * 100000, "1", 4, "b", "k", 2)]
    got = warcindex.merge(spark.createDataFrame(rows, schema)).orderBy("seq").collect()
    assert [(r["url_key"][:8], r["page_id"], r["capture_no"]) for r in got] == [(")", 3, 1), ("com,a)", None, 1), ("com,a)", None, 2), ("com,a)/y", 4, 1)]
    assert warcindex.merge(spark.createDataFrame([], schema)).collect() == []
    named = spark.createDataFrame([("http://a.com", "1", f"id{i % 7}", "d") for i in range(40)] + [("http://a.com", "1", None, "d")], "url string, ts string, page_id string, digest string").repartition(3)
    ids = [r["page_id"] for r in warcindex.merge(named, rows_per_range=5).orderBy("seq").collect()]
    assert ids == [None, *sorted(f"id{i % 7}" for i in range(40))]
