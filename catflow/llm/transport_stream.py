"""MPEG transport streams as media columns: multiplexing, program tables, continuity, reassembly, timestamps.

`multiplex` stores bytes losslessly as the elementary stream of one program: a program association packet, a program
map packet, then one PES packet per access unit. Each access unit starts in a packet whose adaptation field holds the
clock reference and, for every `GROUP`-th unit, the random-access flag. `demultiplex` reads any such stream: it takes
the programs from the tables (CRC checked; each table is parsed once, however often it is repeated), counts breaks of the
continuity counters, drops repeated packets, joins the payloads of each elementary stream and lists the time and
random-access flag of every access unit. Where the sync byte is missing it goes on with the packet after, if that stands
in its place, or with the next place where three packets in a row begin.

Null or empty input is stored as the padded payload of one block of spaces; equal texts, also in repeated rows, give equal
streams, one row each; a null id stays null. Other columns of the table, whatever their names, are left out.
"""

from __future__ import annotations

import hashlib
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from catflow.llm.common import map_batches

PACKET, BLOCK = 188, 192
TABLE_PID, ES_PID, STREAM_TYPE, STREAM_ID = 0x1000, 0x0100, 0x06, 0xBD
TICKS, FIRST_PTS, CLOCK_BITS = 3600, 90_000, 33
GROUP = 4
#: Bytes of an access unit: what its first packet holds beside header, adaptation field and PES header, and 15 full packets.
HEAD, BODY = PACKET - 4 - 8 - 14, PACKET - 4
UNIT = HEAD + 15 * BODY


def _crc_table() -> list[int]:
    out = []
    for i in range(256):
        c = i << 24
        for _ in range(8):
            c = ((c << 1) ^ 0x04C11DB7 if c & 0x80000000 else c << 1) & 0xFFFFFFFF
        out.append(c)
    return out


_CRC = _crc_table()


def section_crc(data: bytes) -> int:
    """The CRC of program sections (polynomial 0x04C11DB7, not reflected)."""
    c = 0xFFFFFFFF
    for b in data:
        c = ((c << 8) & 0xFFFFFFFF) ^ _CRC[(c >> 24) ^ b]
    return c


def _section_packet(pid: int, table_id: int, ident: int, body: bytes, counter: int = 0) -> bytes:
    length = 5 + len(body) + 4
    section = bytes([table_id, 0xB0 | length >> 8, length & 255, ident >> 8, ident & 255, 0xC1, 0, 0]) + body
    section += section_crc(section).to_bytes(4, "big")
    head = bytes([0x47, 0x40 | pid >> 8, pid & 255, 0x10 | counter]) + b"\0"
    return (head + section).ljust(PACKET, b"\xff")


TABLES = _section_packet(0, 0, 1, bytes([0, 1, 0xE0 | TABLE_PID >> 8, TABLE_PID & 255])) + _section_packet(
    TABLE_PID, 2, 1, bytes([0xE0 | ES_PID >> 8, ES_PID & 255, 0xF0, 0, STREAM_TYPE, 0xE0 | ES_PID >> 8, ES_PID & 255, 0xF0, 0])
)


def _stamps(units: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Adaptation field body (clock reference and flags) and PES header of each access unit."""
    pts = (FIRST_PTS + units * TICKS) % (1 << CLOCK_BITS)
    af = np.zeros((len(units), 8), np.uint8)
    af[:, 0] = 7
    af[:, 1] = 0x10 | np.where(units % GROUP == 0, 0x40, 0)
    for j, shift in enumerate((25, 17, 9, 1)):
        af[:, 2 + j] = pts >> shift & 255
    af[:, 6] = (pts & 1) << 7 | 0x7E
    pes = np.zeros((len(units), 14), np.uint8)
    pes[:, :9] = (0, 0, 1, STREAM_ID, 0, 0, 0x80, 0x80, 5)
    pes[:, 9] = 0x21 | (pts >> 30 & 7) << 1
    pes[:, 10], pes[:, 11] = pts >> 22 & 255, (pts >> 15 & 127) << 1 | 1
    pes[:, 12], pes[:, 13] = pts >> 7 & 255, (pts & 127) << 1 | 1
    return af, pes


def multiplex(payload: bytes) -> bytes:
    """Store `payload` as a transport stream."""
    data = np.frombuffer(payload, np.uint8)
    full, rest = divmod(len(data), UNIT)
    af, pes = _stamps(np.arange(full + 1, dtype=np.int64))
    body = np.empty((full, 16, PACKET), np.uint8)
    if full:
        cut = data[: full * UNIT].reshape(full, UNIT)
        size = UNIT + 8
        body[:, :, 0], body[:, :, 1], body[:, :, 2] = 0x47, ES_PID >> 8, ES_PID & 255
        body[:, 0, 1] |= 0x40
        body[:, :, 3] = 0x10 | (np.arange(full * 16).reshape(full, 16) & 15)
        body[:, 0, 3] |= 0x20
        body[:, 0, 4:12], body[:, 0, 12:26] = af[:full], pes[:full]
        body[:, 0, 16], body[:, 0, 17] = size >> 8, size & 255
        body[:, 0, 26:] = cut[:, :HEAD]
        body[:, 1:, 4:] = cut[:, HEAD:].reshape(full, 15, BODY)
    out, counter = [TABLES, body.tobytes()], 0
    if rest:
        last = data[full * UNIT :].tobytes()
        head = bytearray(pes[full].tobytes())
        head[4], head[5] = (rest + 8) >> 8, (rest + 8) & 255
        room = max(0, HEAD - rest)
        field = bytearray(af[full].tobytes())
        field[0] += room
        out.append(bytes([0x47, 0x40 | ES_PID >> 8, ES_PID & 255, 0x30 | counter]) + bytes(field) + b"\xff" * room + bytes(head) + last[:HEAD])
        for at in range(HEAD, rest, BODY):
            counter = counter + 1 & 15
            piece = last[at : at + BODY]
            gap = BODY - len(piece)
            stuffing = b"" if not gap else b"\0" if gap == 1 else bytes([gap - 1, 0]) + b"\xff" * (gap - 2)
            out.append(bytes([0x47, ES_PID >> 8, ES_PID & 255, (0x30 if gap else 0x10) | counter]) + stuffing + piece)
    return b"".join(out)


def sections(packets: np.ndarray, starts: np.ndarray, offsets: np.ndarray, table_id: int) -> list[tuple[int, bytes]]:
    """(id, body) of the current sections of one kind, each once, in the order of their last arrival; a section with a
    wrong CRC is left out."""
    data, out, fine = b"", {}, {}
    for row, first, at in zip(packets, starts.tolist(), offsets.tolist(), strict=True):
        piece = row[at:].tobytes()
        if first and piece:
            skip = 1 + piece[0]
            data = piece[skip:]
        else:
            data += piece
        while len(data) >= 3 and data[0] != 0xFF:
            size = 3 + ((data[1] & 15) << 8 | data[2])
            if len(data) < size:
                break
            section, data = data[:size], data[size:]
            if section not in fine:
                fine[section] = size >= 12 and section[0] == table_id and section_crc(section) == 0 and section[5] & 1
            if fine[section]:
                own = (section[3] << 8 | section[4], section[8:-4])
                out.pop(own, None)
                out[own] = None
    return list(out)


def packet_starts(data: np.ndarray) -> tuple[np.ndarray, int]:
    """Where whole packets begin, and how often the sync byte was missing."""
    last = len(data) - PACKET
    if last < 0:
        return np.zeros(0, np.int64), 0
    even = np.arange(0, last + 1, PACKET)
    if (data[even] == 0x47).all():
        return even, 0
    sync = np.concatenate([data == 0x47, np.ones(3 * PACKET, bool)])
    n = len(data)
    likely = np.flatnonzero((data == 0x47) & sync[PACKET : n + PACKET] & sync[2 * PACKET : n + 2 * PACKET])
    found, lost, at = [], 0, 0
    while at <= last:
        rest = np.arange(at, last + 1, PACKET)
        bad = np.flatnonzero(data[rest] != 0x47)
        stop = bad[0] if len(bad) else len(rest)
        found.append(rest[:stop])
        if stop == len(rest):
            break
        lost, at = lost + 1, int(rest[stop])
        if sync[at + PACKET] and sync[at + 2 * PACKET] and at + PACKET <= last:
            at += PACKET
        else:
            after = np.searchsorted(likely, at + 1)
            at = int(likely[after]) if after < len(likely) else n
    return np.concatenate(found), lost


def demultiplex(media: bytes) -> dict:
    """Programs, continuity and, for each elementary stream, its bytes and access units.

    Returns programs {number: {pid: stream type}}, packets, lost_sync, continuity_errors, and streams
    {pid: {"data", "pts", "random_access", "unit_start"}}. Bytes outside of whole packets are ignored.
    """
    raw = np.frombuffer(media, np.uint8)
    starts, lost = packet_starts(raw)
    even = not lost and len(raw) >= PACKET
    pk = raw[: len(raw) // PACKET * PACKET].reshape(-1, PACKET) if even else raw[starts[:, None] + np.arange(PACKET)]
    good = pk[:, 1] & 0x80 == 0
    lost, pk = lost + int((~good).sum()), pk if good.all() else pk[good]
    pid = (pk[:, 1].astype(np.int32) & 0x1F) << 8 | pk[:, 2]
    start = pk[:, 1] & 0x40 > 0
    has_field, has_data = pk[:, 3] & 0x20 > 0, pk[:, 3] & 0x10 > 0
    offset = np.minimum(4 + np.where(has_field, 1 + pk[:, 4].astype(np.int32), 0), PACKET)
    flags = np.where(has_field & (pk[:, 4] > 0), pk[:, 5], 0)
    pick = lambda p: (rows := np.flatnonzero((pid == p) & has_data), pk[rows], start[rows], offset[rows])[1:]
    maps = {}
    for _, body in sections(*pick(0), 0):
        for at in range(0, len(body) - 3, 4):
            maps[body[at] << 8 | body[at + 1]] = (body[at + 2] & 0x1F) << 8 | body[at + 3]
    maps.pop(0, None)
    programs: dict[int, dict[int, int]] = {}
    for target in sorted(set(maps.values())):
        for number, body in sections(*pick(target), 2):
            if maps.get(number) == target and len(body) >= 4:
                at, found = 4 + ((body[2] & 15) << 8 | body[3]), {}
                while at + 5 <= len(body):
                    found[(body[at + 1] & 0x1F) << 8 | body[at + 2]] = body[at]
                    at += 5 + ((body[at + 3] & 15) << 8 | body[at + 4])
                programs[number] = found
    errors, streams = 0, {}
    for target in sorted({p for x in programs.values() for p in x}):
        rows = np.flatnonzero((pid == target) & has_data)
        counters = pk[rows, 3].astype(np.int32) & 15
        step = (counters[1:] - counters[:-1]) & 15
        again = np.zeros(len(rows), bool)
        again[1:] = (step == 0) & (pk[rows[1:], 4:] == pk[rows[:-1], 4:]).all(axis=1) if len(rows) > 1 else False
        errors += int(((step != 1) & ~again[1:] & (flags[rows[1:]] & 0x80 == 0)).sum())
        rows = rows[~again]
        streams[target] = _units(pk[rows], start[rows], offset[rows], flags[rows])
    return {"programs": programs, "packets": len(pk), "lost_sync": lost, "continuity_errors": errors, "streams": streams}


def _units(pk: np.ndarray, start: np.ndarray, offset: np.ndarray, flags: np.ndarray) -> dict:
    if start.any():
        first = int(np.argmax(start))
        pk, start, offset, flags = pk[first:], start[first:], offset[first:], flags[first:]
    else:
        pk, start, offset, flags = pk[:0], start[:0], offset[:0], flags[:0]
    body = pk[np.arange(PACKET) >= offset[:, None]]
    ends = np.cumsum(PACKET - offset)
    at = (ends - (PACKET - offset))[start]
    whole = at + 14 <= len(body)
    at = at[whole]
    head = body[at[:, None] + np.arange(14)].astype(np.int64) if len(at) else np.zeros((0, 14), np.int64)
    timed = head[:, 7] & 0x80 > 0
    pts = (head[:, 9] >> 1 & 7) << 30 | head[:, 10] << 22 | head[:, 11] >> 1 << 15 | head[:, 12] << 7 | head[:, 13] >> 1
    keep = np.ones(len(body), bool)
    size = 9 + head[:, 8]
    for j in range(int(size.max(initial=0))):
        keep[np.minimum(at[size > j] + j, len(body) - 1)] = False
    data = body[keep]
    unit_start = at - np.concatenate([[0], np.cumsum(size)[:-1]]).astype(np.int64) if len(at) else at
    return {"data": data.tobytes(), "pts": np.where(timed, pts, -1), "random_access": (flags[start][whole] & 0x40) > 0, "unit_start": unit_start}


def padded(text: bytes) -> bytes:
    return text + b" " * (-len(text) % BLOCK or (0 if text else BLOCK))


def store_text(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """key, n_bytes, media: every whole text (null: empty), padded and stored as a transport stream."""

    def work(batch):
        raw = [x.as_buffer() if x.is_valid else None for x in batch.column(1).cast(pa.large_binary())]
        raw = [b"" if x is None else x.to_pybytes() for x in raw]
        yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array([len(x) for x in raw], pa.int64()), pa.array([multiplex(padded(x)) for x in raw], pa.binary())], ["key", "n_bytes", "media"])

    # a few MB of media per batch: rows are cut so that one batch never holds more than a slab
    def cut(batch):
        step = max(1, min(256, int(batch.num_rows * (8 << 20) / max(batch.nbytes, 1))))
        for at in range(0, batch.num_rows, step):
            yield from work(batch.slice(at, step))

    return map_batches(docs.select(F.col(key).cast("long").alias("key"), F.col(text).alias("body")), cut, "key long, n_bytes long, media binary")


def media_features(media: DataFrame) -> DataFrame:
    """What the stored bytes tell when read back: payload, hashes, tables, continuity, and of every access unit its time,
    random-access flag and place in the payload."""

    def work(batch):
        rows = []
        for cell in batch.column(2):
            stored = cell.as_buffer().to_pybytes()
            seen = demultiplex(stored)
            es = seen["streams"].get(ES_PID) or {"data": b"", "pts": np.zeros(0, int), "random_access": np.zeros(0, bool), "unit_start": np.zeros(0, int)}
            data, pts, rap = es["data"], es["pts"], es["random_access"]
            step = np.diff(pts)
            feature = f"programs={len(seen['programs'])};packets={seen['packets']};breaks={seen['continuity_errors']};units={len(pts)};pts={pts[0] if len(pts) else -1}-{pts[-1] if len(pts) else -1};rap={int(rap.sum())};even={int(bool((step == TICKS).all()))}"
            units = [{"pts": None if t < 0 else t, "random_access": r, "start": at} for t, r, at in zip(pts.tolist(), rap.tolist(), es["unit_start"].tolist(), strict=True)]
            rows.append((len(data), hashlib.sha256(data).hexdigest(), zlib.crc32(data[-16:]), len(stored), hashlib.sha256(stored).hexdigest(), feature, seen["continuity_errors"], int(rap.sum()), units))
        cols = list(zip(*rows, strict=True))
        unit = pa.list_(pa.struct([("pts", pa.int64()), ("random_access", pa.bool_()), ("start", pa.int64())]))
        kinds = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.int64(), unit]
        names = ["payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "continuity_errors", "random_access_points", "access_units"]
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *[pa.array(c, k) for c, k in zip(cols, kinds, strict=True)]], ["doc_id", "n_bytes", *names])

    def cut(batch):
        step = max(1, min(256, int(batch.num_rows * (8 << 20) / max(batch.nbytes, 1))))
        for at in range(0, batch.num_rows, step):
            yield from work(batch.slice(at, step))

    schema = (
        "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string,"
        " feature string, continuity_errors long, random_access_points long, access_units array<struct<pts: long, random_access: boolean, start: long>>"
    )
    return map_batches(media, cut, schema)


def access_units(media: DataFrame) -> DataFrame:
    """One row per access unit: key, pid, unit, pts (null if absent), random_access, byte offset in the stream's data."""

    def work(batch):
        rows = []
        for key, cell in zip(batch.column(0).to_pylist(), batch.column(2), strict=True):
            for target, es in demultiplex(cell.as_buffer().to_pybytes())["streams"].items():
                for i, (pts, rap, at) in enumerate(zip(es["pts"].tolist(), es["random_access"].tolist(), es["unit_start"].tolist(), strict=True)):
                    rows.append((key, target, i, None if pts < 0 else pts, rap, at))
        kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.bool_(), pa.int64()]
        cols = list(zip(*rows, strict=True)) or [[]] * 6
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], ["key", "pid", "unit", "pts", "random_access", "offset"])

    return map_batches(media, work, "key long, pid int, unit long, pts long, random_access boolean, offset long")


def op1_transport_stream(spark, sf_dir):
    from catflow.llm.common import table

    return media_features(store_text(table(spark, sf_dir, "documents")))
