"""MPEG transport streams in a binary column.

``demultiplex`` reads whole streams: program association and program map tables,
continuity counters per packet identifier, packetised elementary packets with
their timestamps and random-access flags.  It works on all packets of a block of
rows at once.  ``multiplex`` writes such streams from text, one access unit a
line, and can lose packets on purpose; the tests and the query need it because
the tables hold no media.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame

from . import bytescan as B
from .frames import only

PACKET = 188
PMT_PID, ES_PID = 0x100, 0x101
STREAM_TYPE = 0x06
TICKS = 3600  # 1/25 s of the 90 kHz clock
RAP_EVERY = 10
NULL_PID = 0x1FFF


def crc32(data: bytes) -> int:
    """Checksum of program tables (polynomial 04C11DB7, not reflected)."""
    c = 0xFFFFFFFF
    for x in data:
        c ^= x << 24
        for _ in range(8):
            c = (c << 1 ^ 0x04C11DB7) & 0xFFFFFFFF if c & 0x80000000 else c << 1
    return c


def _section(table: int, number: int, body: bytes) -> bytes:
    n = len(body) + 9
    head = bytes([table, 0xB0 | n >> 8, n & 255, number >> 8, number & 255, 0xC1, 0, 0]) + body
    return bytes([0]) + head + crc32(head).to_bytes(4, "big")  # pointer field first


PAT = _section(0, 1, bytes([0, 1, 0xE0 | PMT_PID >> 8, PMT_PID & 255]))
PMT = _section(2, 1, bytes([0xE0 | ES_PID >> 8, ES_PID & 255, 0xF0, 0, STREAM_TYPE, 0xE0 | ES_PID >> 8, ES_PID & 255, 0xF0, 0]))


def _stamp(out: np.ndarray, at: np.ndarray, pts: np.ndarray) -> None:
    """33-bit timestamp with its marker bits, 5 bytes at ``at``."""
    out[at] = 0x21 | (pts >> 30 & 7) << 1
    out[at + 1] = pts >> 22 & 255
    out[at + 2] = 1 | (pts >> 15 & 127) << 1
    out[at + 3] = pts >> 7 & 255
    out[at + 4] = 1 | (pts & 127) << 1


def mux_block(k: B.Block, lose: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(packets x 188, packets per row).  ``lose``: rows that lose the first packet of their second unit."""
    s, e, row, line = B.splits(k, 10)
    n = len(s)
    if n == 0:
        return np.zeros((0, PACKET), np.uint8), np.zeros(k.n, np.int64)
    rap = line % RAP_EVERY == 0
    size = 14 + e - s
    room = np.where(rap, 182, 184)
    parts = 1 + np.maximum(0, -(-(size - room) // 184))
    # elementary data: header and line, end to end
    at = np.cumsum(size) - size
    es = np.zeros(int(size.sum()), np.uint8)
    es[at + 2], es[at + 3] = 1, 0xE0
    length = np.where(size - 6 > 65535, 0, size - 6)
    es[at + 4], es[at + 5] = length >> 8, length & 255
    es[at + 6], es[at + 7], es[at + 8] = 0x80, 0x80, 5
    _stamp(es, at + 9, (line.astype(np.int64) * TICKS) & (1 << 33) - 1)
    data, offsets = B.gather(k.data, s, e)
    es[np.arange(len(data)) + np.repeat(at + 14 - offsets[:-1], e - s)] = data
    # packets of the elementary stream
    unit = np.repeat(np.arange(n), parts)
    j = np.arange(len(unit)) - np.repeat(np.cumsum(parts) - parts, parts)
    begin = np.where(j == 0, 0, room[unit] + (j - 1) * 184)
    space = np.where(j == 0, room[unit], 184)
    fill = np.minimum(space, size[unit] - begin)
    per_row = np.bincount(row[unit], minlength=k.n)
    counter = np.arange(len(unit)) - np.repeat(np.cumsum(per_row) - per_row, per_row)
    pk = np.full((len(unit), PACKET), 0xFF, np.uint8)
    pk[:, 0], pk[:, 1], pk[:, 2] = 0x47, (ES_PID >> 8) | (j == 0) * 0x40, ES_PID & 255
    adapt = fill < 184
    pk[:, 3] = np.where(adapt, 0x30, 0x10) | counter & 15
    a = np.flatnonzero(adapt)
    pk[a, 4] = 183 - fill[a]
    b = a[fill[a] < 183]
    pk[b, 5] = np.where((j[b] == 0) & rap[unit[b]], 0x40, 0)
    payload, po = B.gather(es, at[unit] + begin, at[unit] + begin + fill)
    pk.ravel()[np.arange(len(payload)) + np.repeat(np.arange(len(unit)) * PACKET + PACKET - fill - po[:-1], fill)] = payload
    # tables before each random-access point
    first = np.flatnonzero((j == 0) & rap[unit])
    r = np.arange(len(first))
    table_no = r - np.searchsorted(row[unit[first]], row[unit[first]], side="left")
    tables = np.full((2, len(first), PACKET), 0xFF, np.uint8)
    for i, (pid, body) in enumerate(((0, PAT), (PMT_PID, PMT))):
        tables[i, :, 0], tables[i, :, 1], tables[i, :, 2] = 0x47, 0x40 | pid >> 8, pid & 255
        tables[i, :, 3] = 0x10 | table_no & 15
        tables[i, :, 4 : 4 + len(body)] = np.frombuffer(body, np.uint8)
    keep = np.ones(len(unit), bool)
    if lose is not None:
        keep = ~(lose[row[unit]] & (line[unit] == 1) & (j == 0))
    order = np.concatenate([np.flatnonzero(keep) * 3 + 2, first * 3, first * 3 + 1])
    rows = np.concatenate([row[unit][keep], row[unit[first]], row[unit[first]]])
    every = np.concatenate([pk[keep], tables[0], tables[1]])
    sort = np.argsort(order, kind="stable")
    return every[sort], np.bincount(rows, minlength=k.n)


def multiplex(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lose_every: int = 0) -> DataFrame:
    """One stream per text, one access unit per line: (doc_id, stream).  A null text has a null stream.

    Rows whose integer id is 5 modulo ``lose_every`` lose the first packet of their second unit.
    """

    def run(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        for k in B.blocks(batch.column(1)):
            ids = batch.column(0).slice(k.first, k.n)
            lose = np.asarray(ids.fill_null(0)).astype(np.int64) % lose_every == 5 if lose_every else None
            pk, per = mux_block(k, lose)
            offsets = np.concatenate([[0], np.cumsum(per)]) * PACKET
            streams = B.binary_array(pk.ravel(), offsets)
            yield pa.RecordBatch.from_arrays([ids, pa.compute.if_else(pa.array(k.valid), streams, pa.scalar(None, pa.binary()))], names=["doc_id", "stream"])

    src = only(docs, doc_id=id_col, text=text_col)
    return src.mapInArrow(B.arrow_map(run), f"doc_id {src.dtypes[0][1]}, stream binary")


def _aligned(k: B.Block) -> tuple[np.ndarray, np.ndarray]:
    """Starts of the packets and their rows; bytes out of step are skipped until packets line up again."""
    size = k.ends - k.starts
    per = size // PACKET
    start = np.repeat(k.starts, per) + (np.arange(per.sum()) - np.repeat(np.cumsum(per) - per, per)) * PACKET
    row = np.repeat(np.arange(k.n), per)
    odd = np.unique(row[k.data[start] != 0x47]) if len(start) else np.zeros(0, np.int64)
    if not len(odd):
        return start, row
    good = ~np.isin(row, odd)
    starts, rows = [start[good]], [row[good]]
    for r in odd.tolist():
        a, b = int(k.starts[r]), int(k.ends[r])
        sync = k.data[a:b] == 0x47
        found = []
        i = 0
        while i + PACKET <= len(sync):
            if sync[i] and (i + PACKET >= len(sync) or sync[i + PACKET]):
                found.append(a + i)
                i += PACKET
            else:
                step = np.flatnonzero(sync[i + 1 :])
                if not len(step):
                    break
                i += 1 + int(step[0])
        starts.append(np.array(found, np.int64))
        rows.append(np.full(len(found), r))
    start, row = np.concatenate(starts), np.concatenate(rows)
    order = np.argsort(start, kind="stable")
    return start[order], row[order]


def _cut(held: bytes, out: list[bytes]) -> bytes | None:
    """Move the whole sections at the front of ``held`` to ``out``; what is left of an unfinished one, None after stuffing."""
    while held and held[0] != 0xFF:
        if len(held) < 3:
            return held
        size = 3 + ((held[1] & 15) << 8 | held[2])
        if len(held) < size:
            return held
        out.append(held[:size])
        held = held[size:]
    return None


def sections(packets: list[tuple[bool, bool, bytes]]) -> list[bytes]:
    """Whole sections from the packets (starts a section, follows a loss, payload) of one table's identifier.

    A section may span packets, begin anywhere in one and share it with others; one
    that lost a packet is left out.
    """
    out: list[bytes] = []
    held: bytes | None = None
    for start, lost, payload in packets:
        if lost:
            held = None
        if start:
            skip = payload[0]
            if held is not None:
                _cut(held + payload[1 : 1 + skip], out)
            held = _cut(payload[1 + skip :], out)
        elif held is not None:
            held = _cut(held + payload, out)
    return out


def entries(p: bytes, which: int) -> list[tuple[int, int]]:
    """(program, map pid) of an association section or (stream pid, type) of a map; [] if it is another table, damaged or not yet in force."""
    if len(p) < 12 or p[0] != which or not p[5] & 1 or crc32(p) != 0:
        return []
    out = []
    end = len(p) - 4
    if which == 0:
        for i in range(8, end - 3, 4):
            if p[i] << 8 | p[i + 1]:
                out.append((p[i] << 8 | p[i + 1], (p[i + 2] & 31) << 8 | p[i + 3]))
    else:
        i = 12 + ((p[10] & 15) << 8 | p[11])
        while i + 5 <= end:
            out.append(((p[i + 1] & 31) << 8 | p[i + 2], p[i]))
            i += 5 + ((p[i + 3] & 15) << 8 | p[i + 4])
    return out


def _tables(d: np.ndarray, at: np.ndarray, key: np.ndarray, body: np.ndarray, start: np.ndarray, counter: np.ndarray, which: int) -> Iterator[tuple[int, list[tuple[int, int]]]]:
    """(row and pid, entries) of the tables in packets ``at``; equal packets are read once."""
    known: dict[bytes, list[tuple[int, int]]] = {}
    alone: dict[bytes, list[bytes] | None] = {}  # sections of a packet that holds only whole ones

    def read(section: bytes) -> list[tuple[int, int]]:
        if section not in known:
            known[section] = entries(section, which)
        return known[section]

    at = at[np.argsort(key[at], kind="stable")]
    if not len(at):
        return
    edge = np.flatnonzero(np.append(True, key[at][1:] != key[at][:-1]))
    for a, b in zip(edge.tolist(), np.append(edge[1:], len(at)).tolist(), strict=True):
        packets: list[tuple[bool, bool, bytes]] = []
        last = None
        whole = True
        for i in at[a:b].tolist():
            payload = d[body[i] : start[i] + PACKET].tobytes()
            begins, c = bool(d[start[i] + 1] & 0x40), int(counter[i])
            if last is not None and c == last[0] and payload == last[1]:
                continue  # sent twice
            packets.append((begins, last is not None and c != last[0] + 1 & 15, payload))
            last = (c, payload)
            if whole and payload not in alone:
                own: list[bytes] = []
                rest = _cut(payload[1 + payload[0] :], own) if payload[0] == 0 else b""
                alone[payload] = own if begins and rest is None and own else None
            whole = whole and begins and alone[payload] is not None
        found = dict.fromkeys(s for p in packets for s in alone[p[2]]) if whole else dict.fromkeys(sections(packets))
        for section in found:
            yield int(key[at[a]]), read(section)


def demux_block(k: B.Block) -> dict[str, np.ndarray]:
    """Access units of a block: row, pid, stream_type, unit, pts, random_access, lost_before, and payload (data, offsets)."""
    start, row = _aligned(k)
    d = k.data
    head = d[start[:, None] + np.arange(6)] if len(start) else np.zeros((0, 6), np.uint8)
    pid = (head[:, 1].astype(np.int64) & 31) << 8 | head[:, 2]
    pusi = (head[:, 1] & 0x40) > 0
    bad = (head[:, 1] & 0x80) > 0
    field = (head[:, 3] & 0x20) > 0
    has = ((head[:, 3] & 0x10) > 0) & ~bad
    counter = head[:, 3] & 15
    skip = np.where(field, 1 + head[:, 4].astype(np.int64), 0)
    flags = np.where(field & (head[:, 4] > 0), head[:, 5], 0)
    body = start + 4 + skip
    has &= skip < 184
    key = row * 8192 + pid
    # tables: which pids carry elementary streams
    types: dict[int, int] = {}
    maps: set[int] = set()
    for which in (0, 2):
        sel = has & ((pid == 0) if which == 0 else np.isin(key, np.array(sorted(maps), np.int64)))
        for k_of, found in _tables(d, np.flatnonzero(sel), key, body, start, counter, which):
            for a, b in found:
                if which == 0:
                    maps.add(k_of // 8192 * 8192 + b)
                else:
                    types[k_of // 8192 * 8192 + a] = b
    streams = np.array(sorted(types), np.int64)
    es = np.flatnonzero(has & np.isin(key, streams))
    es = es[np.argsort(key[es], kind="stable")]
    q = key[es]
    same = np.zeros(len(es), bool)
    same[1:] = q[1:] == q[:-1]
    gap = np.zeros(len(es), np.int64)
    gap[1:] = np.where(same[1:], (counter[es][1:].astype(np.int64) - counter[es][:-1]) & 15, 1)
    repeat = same & (gap == 0)
    if repeat.any():  # a packet may be sent twice, with the same bytes
        i = np.flatnonzero(repeat)
        equal = (d[start[es[i]][:, None] + np.arange(PACKET)] == d[start[es[i - 1]][:, None] + np.arange(PACKET)]).all(1)
        gap[i[~equal]] = 16
        drop = np.zeros(len(es), bool)
        drop[i[equal]] = True
        es, q, same, gap = es[~drop], q[~drop], same[~drop], gap[~drop]
    lost = np.where(same & ((flags[es] & 0x80) == 0), np.where(gap == 16, 15, gap - 1), 0)
    lead = pusi[es]
    unit = np.cumsum(lead | ~same) - 1  # packets of one stream up to the next start
    n = int(unit[-1]) + 1 if len(unit) else 0
    head_at = np.flatnonzero(lead | ~same)
    broken = np.bincount(unit, (lost > 0) & ~lead, minlength=n) > 0
    fill = start[es] + PACKET - body[es]
    data, offsets = B.gather(d, body[es], body[es] + fill)
    size = np.bincount(unit, fill, minlength=n).astype(np.int64)
    begin = np.cumsum(size) - size
    pad = np.concatenate([data, np.zeros(32, np.uint8)])
    h = pad[begin[:, None] + np.arange(19)].astype(np.int64) if n else np.zeros((0, 19), np.int64)
    declared = h[:, 4] << 8 | h[:, 5]
    pes = lead[head_at] & (h[:, 0] == 0) & (h[:, 1] == 0) & (h[:, 2] == 1) & (size >= 9 + h[:, 8])
    whole = np.where(declared > 0, size >= declared + 6, ~broken)
    # a unit of known length is whole if it was full before the gap
    if broken.any():
        inner = np.zeros(len(es), np.int64)
        inner[:] = np.cumsum(fill) - np.repeat(begin, np.bincount(unit, minlength=n)) - fill
        cut = np.full(n, np.iinfo(np.int64).max)
        i = np.flatnonzero((lost > 0) & ~lead)
        np.minimum.at(cut, unit[i], inner[i])
        whole = np.where(broken, (declared > 0) & (cut >= declared + 6), whole)
    stamped = (h[:, 7] & 0x80) > 0
    pts = (h[:, 9] >> 1 & 7) << 30 | h[:, 10] << 22 | (h[:, 11] >> 1) << 15 | h[:, 12] << 7 | h[:, 13] >> 1
    both = stamped & ((h[:, 7] & 0x40) > 0)
    dts = (h[:, 14] >> 1 & 7) << 30 | h[:, 15] << 22 | (h[:, 16] >> 1) << 15 | h[:, 17] << 7 | h[:, 18] >> 1
    ok = np.flatnonzero(pes & whole)
    # packets lost since the unit before that is in the result
    total = np.cumsum(lost)
    upto = total[head_at[ok]] if len(ok) else np.zeros(0, np.int64)
    k_of = q[head_at[ok]] if len(ok) else np.zeros(0, np.int64)
    base = np.zeros(len(ok), np.int64)
    if len(ok):
        new = np.ones(len(ok), bool)
        new[1:] = k_of[1:] != k_of[:-1]
        base[1:] = upto[:-1]
        first = np.searchsorted(q, k_of, side="left")
        base = np.where(new, total[first] - lost[first], base)
    a = begin[ok] + 9 + h[ok, 8]
    b = np.where(declared[ok] > 0, begin[ok] + 6 + declared[ok], begin[ok] + size[ok])
    packed, out = B.gather(data, a, b)
    no = np.arange(len(ok)) - np.searchsorted(k_of, k_of, side="left")
    return {"row": k_of // 8192, "pid": k_of % 8192, "stream_type": np.array([types[x] for x in k_of.tolist()], np.int64), "unit": no, "pts": pts[ok], "stamped": stamped[ok], "dts": dts[ok], "both": both[ok], "random_access": (flags[es[head_at[ok]]] & 0x40) > 0 if len(ok) else np.zeros(0, bool), "lost_before": upto - base, "data": packed, "offsets": out}


def demultiplex(media: DataFrame, id_col: str = "doc_id", stream_col: str = "stream") -> DataFrame:
    """Access units of transport streams.

    Returns (doc_id, pid, stream_type, unit, pts, dts, random_access, lost_before,
    payload): units of each elementary stream named by the program tables, in
    stream order.  Sections of the tables may span packets, share them and follow
    adaptation fields.  ``pts`` and ``dts`` count 1/90000 s (null if the packet has none);
    ``lost_before`` is the number of packets that continuity counters show
    missing since the unit before (modulo 16).  Repeated packets are dropped, a unit
    that lost packets is left out, bytes out of step are skipped.  Null and empty
    streams, and streams without valid tables, have no units.  Null ids stay;
    repeated rows give repeated units; other columns are ignored.
    """

    def run(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        for k in B.blocks(batch.column(1)):
            u = demux_block(k)
            if len(u["row"]):
                yield pa.RecordBatch.from_arrays(
                    [
                        batch.column(0).take(pa.array(u["row"] + k.first)),
                        pa.array(u["pid"].astype(np.int32)),
                        pa.array(u["stream_type"].astype(np.int32)),
                        pa.array(u["unit"]),
                        pa.array(u["pts"], mask=~u["stamped"]),
                        pa.array(u["dts"], mask=~u["both"]),
                        pa.array(u["random_access"]),
                        pa.array(u["lost_before"]),
                        B.binary_array(u["data"], u["offsets"]),
                    ],
                    names=["doc_id", "pid", "stream_type", "unit", "pts", "dts", "random_access", "lost_before", "payload"],
                )

    src = only(media, doc_id=id_col, stream=stream_col)
    return src.mapInArrow(B.arrow_map(run), f"doc_id {src.dtypes[0][1]}, pid int, stream_type int, unit bigint, pts bigint, dts bigint, random_access boolean, lost_before bigint, payload binary")
