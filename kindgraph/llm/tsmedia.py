"""MPEG transport streams as a media column (operator 7).

Writer: a program association table and a program map table open each stream and come again every
`tables_every` PES packets. The payload goes out as PES packets of private data, each with a 90 kHz
timestamp; the first transport packet of each has the random-access flag and a clock reference, the last is
stuffed in its adaptation field. Reader: checks sync bytes, the tables' CRCs and the continuity counter of
every PID, finds the stream through the two tables, reassembles the PES packets, and lists each one's
timestamp and the byte offset of its random-access point.

Null texts count as empty. Equal payloads give equal streams, as nothing but the payload goes in.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from functools import lru_cache

import numpy as np
from pyspark.sql import DataFrame

from .common import arrow_rows, read_table, saved, two, utf8

#: Fixed values of the format: packet size, sync byte, and the PIDs and stream type used here.
PACKET, SYNC = 188, 0x47
PAT_PID, PMT_PID, DATA_PID = 0x0000, 0x0100, 0x0101
PROGRAM, PRIVATE_DATA, PRIVATE_STREAM = 1, 0x06, 0xBD
UNIT, CLOCK = 576, 90000


@lru_cache(1)
def _crc_table() -> list[int]:
    out = []
    for i in range(256):
        c = i << 24
        for _ in range(8):
            c = (c << 1) ^ 0x04C11DB7 if c & 0x80000000 else c << 1
        out.append(c & 0xFFFFFFFF)
    return out


def section_crc(data: bytes) -> int:
    """The CRC-32 of MPEG sections: most significant bit first, no final inversion."""
    c, table = 0xFFFFFFFF, _crc_table()
    for b in data:
        c = ((c << 8) & 0xFFFFFFFF) ^ table[(c >> 24) ^ b]
    return c


def _section(table_id: int, number: int, body: bytes) -> bytes:
    head = struct.pack(">BHHBBB", table_id, 0xB000 | (len(body) + 9), number, 0xC1, 0, 0)
    return head + body + struct.pack(">I", section_crc(head + body))


@lru_cache(1)
def _tables() -> tuple[bytes, bytes]:
    """Two packets, with continuity counters of zero."""
    pat = _section(0, 1, struct.pack(">HH", PROGRAM, 0xE000 | PMT_PID))
    pmt = _section(2, PROGRAM, struct.pack(">HHBHH", 0xE000 | DATA_PID, 0xF000, PRIVATE_DATA, 0xE000 | DATA_PID, 0xF000))
    return tuple(struct.pack(">BHB", SYNC, 0x4000 | pid, 0x10) + (b"\0" + s).ljust(PACKET - 4, b"\xff") for pid, s in ((PAT_PID, pat), (PMT_PID, pmt)))


def _stamp(mark: int, t: int) -> bytes:
    return bytes((mark << 4 | (t >> 29) & 0xE | 1, (t >> 22) & 0xFF, (t >> 14) & 0xFE | 1, (t >> 7) & 0xFF, (t << 1) & 0xFE | 1))


def mux(payload: bytes, pes_bytes: int = 16 * UNIT, units_per_second: int = 50, tables_every: int = 8) -> bytes:
    """A whole stream. payload may be empty: then there are only the tables."""
    out, cc, tables_cc = [], 0, 0
    for k, start in enumerate(range(0, len(payload), pes_bytes) if payload else [0]):
        if k % tables_every == 0:
            for t in _tables():
                out.append(t[:3] + bytes([0x10 | tables_cc]) + t[4:])
            tables_cc = (tables_cc + 1) & 15
        part = payload[start:start + pes_bytes]
        if not part:
            break
        pts = (start // UNIT) * CLOCK // units_per_second & (1 << 33) - 1
        length = len(part) + 8
        pes = struct.pack(">IHBBB", 0x100 | PRIVATE_STREAM, length if length < 65536 else 0, 0x84, 0x80, 5) + _stamp(2, pts) + part
        clock = struct.pack(">BB", 7, 0x50) + struct.pack(">IH", pts >> 1, (pts & 1) << 15 | 0x7E00)  # a PCR with no extension, and the random-access flag
        out.append(_packets(pes, clock, cc))
        cc = (cc + len(out[-1]) // PACKET) & 15
    return b"".join(out)


def _packets(pes: bytes, first: bytes, cc: int) -> bytes:
    """A PES packet as transport packets: the first has an adaptation field, the last one is filled up by one."""
    room = PACKET - 4
    if len(pes) <= room - len(first):  # all in one: stuff the same field
        pad = room - len(first) - len(pes)
        field = bytes([first[0] + pad]) + first[1:] + b"\xff" * pad
        return struct.pack(">BHB", SYNC, 0x4000 | DATA_PID, 0x30 | cc) + field + pes
    rest = len(pes) - (room - len(first))
    full, tail = divmod(rest, room)
    n = 1 + full + (tail > 0)
    a = np.empty((n, PACKET), np.uint8)
    a[:, 0] = SYNC
    a[:, 1] = DATA_PID >> 8
    a[:, 2] = DATA_PID & 0xFF
    a[:, 3] = 0x10 | (cc + np.arange(n)) & 15
    a[0, 1] |= 0x40
    a[0, 3] |= 0x20
    data = np.frombuffer(pes, np.uint8)
    a[0, 4:4 + len(first)] = np.frombuffer(first, np.uint8)
    at = room - len(first)
    a[0, 4 + len(first):] = data[:at]
    if full:
        a[1:1 + full, 4:] = data[at:at + full * room].reshape(full, room)
    if tail:
        pad = room - tail
        a[-1, 3] |= 0x20
        a[-1, 4] = pad - 1
        if pad > 1:
            a[-1, 5] = 0
            a[-1, 6:4 + pad] = 0xFF
        a[-1, 4 + pad:] = data[at + full * room:]
    return a.tobytes()


def demux(media: bytes) -> dict:
    """payload, and what the stream says of itself: packets, PES packets, random-access points as (timestamp, byte offset), counter errors, table errors, lost sync bytes."""
    n = len(media) // PACKET
    a = np.frombuffer(media, np.uint8, n * PACKET).reshape(n, PACKET)
    lost = int((a[:, 0] != SYNC).sum()) + (len(media) % PACKET > 0)
    good = a[:, 0] == SYNC
    pid = (a[:, 1].astype(np.int32) & 0x1F) << 8 | a[:, 2]
    control = a[:, 3] >> 4 & 3
    field = np.where(control & 2, a[:, 4].astype(np.int32) + 1, 0)
    errors, bad = 0, 0
    for p in np.unique(pid[good]):
        at = np.flatnonzero(good & (pid == p) & (control & 1 > 0))
        cc = a[at, 3] & 15
        errors += int((cc[1:] != (cc[:-1] + 1) % 16).sum())

    def section(k: int) -> bytes | None:
        body = a[k, 4 + field[k]:].tobytes()
        s = body[1 + body[0]:]
        s = s[:3 + ((s[1] & 15) << 8 | s[2])]
        return s if section_crc(s) == 0 else None

    programs, streams = {}, {}
    for k in np.flatnonzero(good & (pid == PAT_PID)):
        if (s := section(k)) is None:
            bad += 1
            continue
        programs |= {(s[i + 2] & 31) << 8 | s[i + 3]: s[i] << 8 | s[i + 1] for i in range(8, len(s) - 4, 4)}
    for p in programs:
        for k in np.flatnonzero(good & (pid == p)):
            if (s := section(k)) is None:
                bad += 1
                continue
            i = 12 + ((s[10] & 15) << 8 | s[11])
            while i < len(s) - 4:
                streams[(s[i + 1] & 31) << 8 | s[i + 2]] = s[i]
                i += 5 + ((s[i + 3] & 15) << 8 | s[i + 4])
    parts, points, pes = [], [], 0
    for p in streams:
        at = np.flatnonzero(good & (pid == p) & (control & 1 > 0))
        starts = np.flatnonzero(a[at, 1] & 0x40)
        for x, y in zip(starts, [*starts[1:], len(at)]):
            rows = at[x:y]
            head = a[rows[0], 4 + field[rows[0]]:]
            skip = 9 + int(head[8])
            pts = None
            if head[7] & 0x80:
                h = [int(v) for v in head[9:14]]
                pts = (h[0] >> 1 & 7) << 30 | h[1] << 22 | h[2] >> 1 << 15 | h[3] << 7 | h[4] >> 1
            pieces = [head[skip:].tobytes()]
            mid = rows[1:]
            if len(mid):
                plain = field[mid] == 0
                cut = len(mid) if plain.all() else int(np.argmin(plain))
                pieces.append(a[mid[:cut], 4:].tobytes())
                pieces += [a[r, 4 + field[r]:].tobytes() for r in mid[cut:]]
            parts.append(b"".join(pieces))
            pes += 1
            if field[rows[0]] > 1 and a[rows[0], 5] & 0x40:
                points.append((pts, int(rows[0]) * PACKET))
    return {"payload": b"".join(parts), "packets": n, "pes": pes, "points": points, "counter_errors": errors, "table_errors": bad, "lost": lost, "programs": len(programs), "streams": sorted(streams.items())}


def padded(raw: bytes) -> bytes:
    """Bytes 255 appended up to a positive multiple of the unit."""
    return raw.ljust(max(1, -(-len(raw) // UNIT)) * UNIT, b"\xff")


def encode(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_bytes, media): every whole text as a transport stream."""

    def run(batches):
        for b in batches:
            raw = utf8(b.column(1))
            yield {"doc_id": b.column(0), "n_bytes": [len(x) for x in raw], "media": [mux(padded(x)) for x in raw]}

    return arrow_rows(two(docs, id_col, text_col), run, "doc_id long, n_bytes long, media binary")


def parse(streams: DataFrame) -> DataFrame:
    """(doc_id, n_bytes, media digest and size, payload, tables, counters, random-access points) of a media column; null media count as empty."""
    schema = "doc_id long, n_bytes long, media_bytes long, media_sha256 string, payload binary, packets long, pes long, counter_errors long, table_errors long, lost_sync long, points array<struct<pts:long,byte:long>>"

    def run(batches):
        for b in batches:
            media = [x or b"" for x in b.column(2).to_pylist()]
            got = [demux(x) for x in media]
            yield {
                "doc_id": b.column(0), "n_bytes": b.column(1), "media_bytes": [len(x) for x in media], "media_sha256": [hashlib.sha256(x).hexdigest() for x in media],
                "payload": [g["payload"] for g in got], "points": [[{"pts": t, "byte": o} for t, o in g["points"]] for g in got],
            } | {k: [g[s] for g in got] for k, s in (("packets", "packets"), ("pes", "pes"), ("counter_errors", "counter_errors"), ("table_errors", "table_errors"), ("lost_sync", "lost"))}

    return arrow_rows(streams.select("doc_id", "n_bytes", "media"), run, schema)


def digests(docs: DataFrame, **how) -> DataFrame:
    """Streams are written as a table in the shared folder, read back and parsed; one row for each document."""
    stored = saved(encode(docs, **how), "transport-streams", compression="zstd")
    schema = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"

    def run(batches):
        for b in batches:
            c = {f.name: b.column(i) for i, f in enumerate(b.schema)}
            payload = c["payload"].to_pylist()
            feature = [f"packets={p} pes={e} points={len(x)} last_pts={x[-1]['pts'] if x else -1} counter_errors={k} table_errors={t} lost={s}" for p, e, x, k, t, s in zip(*(c[n].to_pylist() for n in ("packets", "pes", "points", "counter_errors", "table_errors", "lost_sync")))]
            yield {k: c[k] for k in ("doc_id", "n_bytes", "media_bytes", "media_sha256")} | {"payload_bytes": [len(x) for x in payload], "payload_sha256": [hashlib.sha256(x).hexdigest() for x in payload], "tail_crc32": [zlib.crc32(x[-32:]) for x in payload], "feature": feature}

    return arrow_rows(parse(stored), run, schema)


def query(spark, sf_dir: str) -> DataFrame:
    return digests(read_table(spark, sf_dir, "documents"))
