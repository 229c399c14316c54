"""Media columns: byte payloads held as MPEG transport streams (188-byte packets, ISO/IEC 13818-1).

``mux`` lays a payload out as one program: a program association table, a program map table and one private elementary
stream whose access units become packetized elementary packets with presentation timestamps, clock references and
random-access flags.  ``demux`` trusts nothing but the stored bytes: it follows the tables, checks their checksums and the
continuity counters, reassembles the elementary packets and reports timestamps and random-access points.

Defined results: a null text is the empty text; the empty text becomes one padded block, so every row has a stream; equal
payloads give equal streams; damaged streams raise no error, they are reported in ``errors``.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from minweave.llm.common import table, text_of

# Fixed values of the container format.
PACKET = 188
SYNC = 0x47
PAT_PID, PMT_PID, ES_PID = 0x0000, 0x1000, 0x0100
PRIVATE_PES_STREAM_TYPE = 0x06
PRIVATE_STREAM_1 = 0xBD
CRC_POLYNOMIAL = 0x04C11DB7
CLOCK_HZ = 90_000

BLOCK = 192  # payloads are padded to a multiple of this
UNIT = 48 * BLOCK  # bytes of payload in an access unit
FRAME_TICKS = CLOCK_HZ // 30
RANDOM_ACCESS_EVERY = 8  # access units


def pad(data: bytes) -> bytes:
    """The bytes followed by spaces up to a positive multiple of the block."""
    return data + b" " * ((-len(data)) % BLOCK if data else BLOCK)


@lru_cache(maxsize=1)
def _crc_table() -> list[int]:
    out = []
    for byte in range(256):
        value = byte << 24
        for _ in range(8):
            value = ((value << 1) ^ CRC_POLYNOMIAL if value & 0x80000000 else value << 1) & 0xFFFFFFFF
        out.append(value)
    return out


def section_crc(data: bytes) -> int:
    """The 32-bit checksum of table sections; over a section with its checksum it is zero."""
    value, lookup = 0xFFFFFFFF, _crc_table()
    for byte in data:
        value = ((value << 8) & 0xFFFFFFFF) ^ lookup[(value >> 24) ^ byte]
    return value


def _section(table_id: int, number: int, body: bytes) -> bytes:
    length = 5 + len(body) + 4
    head = bytes([table_id, 0xB0 | length >> 8, length & 255, number >> 8, number & 255, 0xC1, 0, 0]) + body
    return head + section_crc(head).to_bytes(4, "big")


def _table_packet(pid: int, section: bytes) -> bytes:
    packet = bytes([SYNC, 0x40 | pid >> 8, pid & 255, 0x10, 0]) + section
    return packet + b"\xff" * (PACKET - len(packet))


@lru_cache(maxsize=1)
def _tables() -> bytes:
    pat = _section(0, 1, bytes([0, 1, 0xE0 | PMT_PID >> 8, PMT_PID & 255]))
    es = bytes([PRIVATE_PES_STREAM_TYPE, 0xE0 | ES_PID >> 8, ES_PID & 255, 0xF0, 0])
    pmt = _section(2, 1, bytes([0xE0 | ES_PID >> 8, ES_PID & 255, 0xF0, 0]) + es)
    return _table_packet(PAT_PID, pat) + _table_packet(PMT_PID, pmt)


def _stamp(ticks: int) -> bytes:
    return bytes([0x21 | ticks >> 29 & 0x0E, ticks >> 22 & 255, 0x01 | ticks >> 14 & 0xFE, ticks >> 7 & 255, 0x01 | ticks << 1 & 0xFE])


def _read_stamp(raw: bytes) -> int:
    return (raw[0] >> 1 & 7) << 30 | raw[1] << 22 | raw[2] >> 1 << 15 | raw[3] << 7 | raw[4] >> 1


def _unit_packets(unit: bytes, index: int, counter: int) -> bytes:
    """One access unit as an elementary packet in transport packets."""
    ticks = index * FRAME_TICKS
    pes = b"\x00\x00\x01" + bytes([PRIVATE_STREAM_1]) + (8 + len(unit)).to_bytes(2, "big") + b"\x84\x80\x05" + _stamp(ticks % (1 << 33)) + unit
    flags = 0x10 | (0x40 if index % RANDOM_ACCESS_EVERY == 0 else 0)
    base = ticks % (1 << 33)
    clock = bytes([base >> 25 & 255, base >> 17 & 255, base >> 9 & 255, base >> 1 & 255, (base & 1) << 7 | 0x7E, 0])
    field = bytes([7, flags]) + clock
    room = PACKET - 4
    first = room - len(field)
    if len(pes) < first:  # everything fits the first packet
        field = bytes([7 + first - len(pes), flags]) + clock + b"\xff" * (first - len(pes))
        first = len(pes)
    rest = len(pes) - first
    full, tail = divmod(rest, room)
    n = 1 + full + (tail > 0)
    out = np.empty((n, PACKET), np.uint8)
    out[:, 0] = SYNC
    out[:, 1] = ES_PID >> 8
    out[0, 1] |= 0x40
    out[:, 2] = ES_PID & 255
    out[:, 3] = 0x10 | (counter + np.arange(n) & 15)
    out[0, 3] |= 0x20
    out[0, 4:] = np.frombuffer(field + pes[:first], np.uint8)
    if full:
        out[1 : 1 + full, 4:] = np.frombuffer(pes, np.uint8, full * room, first).reshape(full, room)
    if tail:
        gap = room - tail
        filler = bytes([gap - 1]) + (b"\x00" + b"\xff" * (gap - 2) if gap > 1 else b"")
        out[-1, 3] |= 0x20
        out[-1, 4:] = np.frombuffer(filler + pes[first + full * room :], np.uint8)
    return out.tobytes()


def mux(payload: bytes) -> bytes:
    """The payload as a transport stream."""
    out, counter = [_tables()], 0
    for index, at in enumerate(range(0, len(payload), UNIT)):
        packets = _unit_packets(payload[at : at + UNIT], index, counter)
        counter = counter + len(packets) // PACKET & 15
        out.append(packets)
    return b"".join(out)


def _section_of(packet: bytes) -> bytes | None:
    """The section that starts in this packet, or None where its checksum or form is wrong."""
    start = 4 + (1 + packet[4] if packet[3] & 0x20 else 0)
    start += 1 + packet[start] if start < PACKET else 0
    if start + 3 > PACKET:
        return None
    end = start + 3 + ((packet[start + 1] & 15) << 8 | packet[start + 2])
    section = packet[start:end]
    return section if end <= PACKET and len(section) >= 12 and section_crc(section) == 0 else None


def demux(stream: bytes) -> dict:
    """Payload, timestamps, random-access points and errors of a transport stream."""
    errors, pmt_pid, es_pid, cut = 0, None, None, len(stream) - len(stream) % PACKET
    errors += cut != len(stream)
    grid = np.frombuffer(stream, np.uint8, cut).reshape(-1, PACKET)
    good = (grid[:, 0] == SYNC) & (grid[:, 1] & 0x80 == 0)
    errors += int((~good).sum())
    pids = ((grid[:, 1] & 0x1F).astype(np.int32) << 8) | grid[:, 2]
    starts = (grid[:, 1] & 0x40) != 0
    for i in np.flatnonzero(good & starts & (pids == PAT_PID)):
        section = _section_of(grid[i].tobytes())
        errors += section is None
        if section and section[0] == 0:
            for at in range(8, len(section) - 4, 4):
                if section[at : at + 2] != b"\x00\x00":
                    pmt_pid = (section[at + 2] & 31) << 8 | section[at + 3]
    for i in np.flatnonzero(good & starts & (pids == (pmt_pid if pmt_pid is not None else -1))):
        section = _section_of(grid[i].tobytes())
        errors += section is None
        if section and section[0] == 2:
            at = 12 + ((section[10] & 15) << 8 | section[11])
            while at + 5 <= len(section) - 4:
                if section[at] == PRIVATE_PES_STREAM_TYPE:
                    es_pid = (section[at + 1] & 31) << 8 | section[at + 2]
                at += 5 + ((section[at + 3] & 15) << 8 | section[at + 4])
    rows = np.flatnonzero(good & (pids == (es_pid if es_pid is not None else -1)) & (grid[:, 3] & 0x10 != 0))
    counters = grid[rows, 3] & 15
    gaps = int((np.diff(counters.astype(np.int16)) % 16 != 1).sum()) if len(rows) > 1 else 0
    adapted = (grid[rows, 3] & 0x20) != 0
    begin = rows * PACKET + 4 + np.where(adapted, 1 + grid[rows, 4].astype(np.int64), 0)
    random_access = adapted & (grid[rows, 4] > 0) & (grid[rows, 5] & 0x40 != 0)
    heads = np.flatnonzero(starts[rows])
    payload, stamps, points = [], [], []
    begin, ends = begin.tolist(), ((rows + 1) * PACKET).tolist()
    for k, head in enumerate(heads.tolist()):
        last = int(heads[k + 1]) if k + 1 < len(heads) else len(begin)
        pes = b"".join([stream[begin[i] : ends[i]] for i in range(head, last)])
        declared = int.from_bytes(pes[4:6], "big")
        if pes[:3] != b"\x00\x00\x01" or len(pes) < 9 or len(pes) != declared + 6:
            errors += 1
            continue
        stamps.append(_read_stamp(pes[9:14]) if pes[7] & 0x80 else -1)
        if random_access[head]:
            points.append(stamps[-1])
        payload.append(pes[9 + pes[8] :])
    return {"payload": b"".join(payload), "timestamps": stamps, "random_access": points, "packets": len(grid), "discontinuities": gaps, "errors": int(errors)}


MEDIA = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("media", pa.binary())])


def encode_column(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_bytes, media): each text's padded bytes as a transport stream."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw = [x.as_buffer().to_pybytes() if x.as_buffer() else b"" for x in batch.column(1).cast(pa.binary())]
            for at in range(0, len(raw), 512):
                part = raw[at : at + 512]
                yield pa.record_batch([batch.column(0).slice(at, 512), pa.array([len(x) for x in part], pa.int64()), pa.array([mux(pad(x)) for x in part], pa.binary())], schema=MEDIA)

    rows = df.select(F.col(id_col).cast("long").alias("doc_id"), text_of(text_col).alias("text"))
    return rows.mapInArrow(run, "doc_id long, n_bytes long, media binary")


FEATURES = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, n_packets long, n_units long, discontinuities long, errors long, timestamps array<long>, random_access array<long>"


def decode_column(media: DataFrame) -> DataFrame:
    """What the stored streams hold: payload digests, timestamps and random-access points.

    ``feature`` states counts, the clock range and the payload's byte entropy in thousandths of a bit.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [x.split()[0] for x in FEATURES.split(", ")]
        for batch in batches:
            rows = []
            for doc_id, n_bytes, stream in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
                got = demux(stream)
                payload = got["payload"]
                share = np.bincount(np.frombuffer(payload, np.uint8), minlength=256)
                share = share[share > 0] / max(1, len(payload))
                entropy = round(-1000 * float((share * np.log2(share)).sum()))
                stamps = got["timestamps"]
                feature = f"units={len(stamps)};packets={got['packets']};rap={len(got['random_access'])};pts={stamps[0] if stamps else -1}-{stamps[-1] if stamps else -1};entropy={entropy};cc={got['discontinuities']};errors={got['errors']}"
                rows.append((doc_id, n_bytes, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]), len(stream), hashlib.sha256(stream).hexdigest(), feature, got["packets"], len(stamps), got["discontinuities"], got["errors"], stamps, got["random_access"]))
            columns = list(zip(*rows, strict=True)) or [[]] * len(names)
            kinds = [pa.string() if n in ("payload_sha256", "media_sha256", "feature") else pa.list_(pa.int64()) if n in ("timestamps", "random_access") else pa.int64() for n in names]
            yield pa.record_batch([pa.array(list(c), k) for c, k in zip(columns, kinds, strict=True)], names=names)

    return media.mapInArrow(run, FEATURES)


def op8_transport_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every text of documents through a transport stream and back."""
    return decode_column(encode_column(table(spark, sf_dir, "documents")))
