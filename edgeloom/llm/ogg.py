"""Media columns in Ogg containers: multiplexed pages with checksums, lacing, granule positions.

A text's bytes (zero-padded to a positive multiple of 64) are stored as 8-bit samples in one logical
stream; a second logical stream holds an index of block checksums.  Reading verifies every page checksum
and page number, reassembles packets from lacing values (also across pages), demultiplexes the logical
streams by serial number and derives timestamps from granule positions.

Edge cases: null and empty texts are 64 zero samples; equal texts give equal media (serial numbers come
from the content); repeated rows and null ids are kept; an empty table gives an empty result; further
columns are ignored; a damaged page raises :class:`OggError` (or is skipped with ``strict=False``).
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field
from hashlib import sha256

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

RATE = 8000
PACKET = 4080
INDEX_BLOCK = 1 << 16
_HEAD = struct.Struct("<4sBBqIIIB")
_SAMPLES, _INDEX = b"\x01u8pcm\x00\x00", b"\x01blkcrc\x00"
CONTINUED, FIRST, LAST = 1, 2, 4

_REVERSED = bytes(int(f"{i:08b}"[::-1], 2) for i in range(256))


def checksum(data: bytes) -> int:
    """Ogg's CRC-32 (most significant bit first, no inversions).

    It is the mirror image of zlib's, so bytes are mirrored, zlib's loop is used, and the result mirrored.
    """
    crc = zlib.crc32(data.translate(_REVERSED), 0xFFFFFFFF) ^ 0xFFFFFFFF
    return int.from_bytes(crc.to_bytes(4, "little").translate(_REVERSED), "big")


class OggError(ValueError):
    pass


@dataclass
class Stream:
    packets: list[bytes] = field(default_factory=list)
    granules: list[int] = field(default_factory=list)  # of the page that ends the packet; -1 where unknown
    pages: int = 0
    closed: bool = False
    part: bytes | None = None
    damaged: int = 0


def stream_pages(serial: int, packets: list[bytes], granules: list[int]) -> list[tuple[int, bytes]]:
    """(granule, page) of one logical stream.  The first packet has a page to itself; packets span pages where they must."""
    runs: list[tuple[list[tuple[bytes, bytes, int | None]], bool]] = []
    row: list[tuple[bytes, bytes, int | None]] = []
    used, continued = 0, False
    for i, packet in enumerate(packets):
        whole, last = divmod(len(packet), 255)
        values, at = b"\xff" * whole + bytes([last]), 0
        while values:
            if used == 255:
                runs.append((row, continued))
                row, used, continued = [], 0, at > 0
            n = min(255 - used, len(values))
            body = packet[at : at + 255 * n]
            at += len(body)
            row.append((values[:n], body, granules[i] if n == len(values) else None))
            values, used = values[n:], used + n
        if i == 0:
            runs.append((row, continued))
            row, used, continued = [], 0, False
    if row:
        runs.append((row, continued))
    out = []
    for k, (row, continued) in enumerate(runs):
        ends = [g for _, _, g in row if g is not None]
        lacing, body = b"".join(x[0] for x in row), b"".join(x[1] for x in row)
        flags = CONTINUED * continued | FIRST * (k == 0) | LAST * (k == len(runs) - 1)
        granule = ends[-1] if ends else -1
        blank = _HEAD.pack(b"OggS", 0, flags, granule, serial, k, 0, len(lacing)) + lacing + body
        out.append((granule, blank[:22] + struct.pack("<I", checksum(blank)) + blank[26:]))
    return out


def multiplex(streams: list[list[tuple[int, bytes]]]) -> bytes:
    """First pages of all streams, then pages in the order of granule positions (unknown ones stay behind their predecessor)."""
    rest = []
    for s, pages in enumerate(streams):
        at = 0
        for k, (granule, page) in enumerate(pages[1:]):
            at = max(at, granule)
            rest.append((at, s, k, page))
    return b"".join([pages[0][1] for pages in streams] + [x[3] for x in sorted(rest, key=lambda x: x[:3])])


def demultiplex(data: bytes, strict: bool = True) -> dict[int, Stream]:
    """Logical streams by serial number."""
    streams: dict[int, Stream] = {}
    at = 0
    while at < len(data):
        if len(data) - at < 27 or data[at : at + 4] != b"OggS":
            if strict:
                raise OggError(f"no page at {at}")
            at = data.find(b"OggS", at + 1)
            if at < 0:
                break
            continue
        _, version, flags, granule, serial, number, crc, n = _HEAD.unpack_from(data, at)
        lacing = data[at + 27 : at + 27 + n]
        body = at + 27 + n
        end = body + sum(lacing)
        page = data[at:end]
        if version or end > len(data) or len(lacing) < n or checksum(page[:22] + bytes(4) + page[26:]) != crc:
            if strict:
                raise OggError(f"page {number} of stream {serial} at {at} is damaged")
            at = max(at + 1, data.find(b"OggS", at + 1)) if data.find(b"OggS", at + 1) >= 0 else len(data)
            continue
        stream = streams.setdefault(serial, Stream())
        if number != stream.pages or bool(flags & FIRST) != (number == 0) or stream.closed:
            if strict:
                raise OggError(f"page {number} of stream {serial} is out of order")
            stream.damaged += 1
            stream.part = None
        if bool(flags & CONTINUED) != (stream.part is not None):
            if strict:
                raise OggError(f"page {number} of stream {serial} breaks a packet")
            stream.damaged += 1
        stream.pages = number + 1
        whole = not (flags & CONTINUED and stream.part is None)  # else: the end of a packet whose start is lost
        held, begin, pos, done = [stream.part] if stream.part else [], body, body, 0
        for value in lacing:
            pos += value
            if value < 255:
                held.append(data[begin:pos])
                if whole:
                    stream.packets.append(b"".join(held))
                    stream.granules.append(-1)
                    done += 1
                held, begin, whole = [], pos, True
        stream.part = b"".join([*held, data[begin:pos]]) if lacing and lacing[-1] == 255 else None
        if done:
            stream.granules[-1] = granule
        stream.closed = bool(flags & LAST)
        at = end
    if strict and any(not s.closed or s.part is not None for s in streams.values()):
        raise OggError("a logical stream does not end")
    return streams


def timestamps(stream: Stream, sizes: list[int], rate: int = RATE) -> list[float]:
    """End time of each packet in seconds: granules of page ends, filled in backwards by sample counts."""
    out, next_ = [0.0] * len(stream.packets), None
    for i in range(len(stream.packets) - 1, -1, -1):
        granule = stream.granules[i] if stream.granules[i] >= 0 else (next_ if next_ is not None else -1)
        out[i] = granule / rate
        next_ = granule - sizes[i]
    return out


def payload_of(text: str | None) -> tuple[int, bytes]:
    raw = text.encode() if isinstance(text, str) else b""
    return len(raw), raw + bytes(-len(raw) % 64 or (0 if raw else 64))


def encode(payload: bytes, n_bytes: int) -> bytes:
    """The container of one payload."""
    serial = zlib.crc32(payload)
    packets = [_SAMPLES + struct.pack("<IQ", RATE, n_bytes)] + [payload[i : i + PACKET] for i in range(0, len(payload), PACKET)]
    ends = [0] + [min(i + PACKET, len(payload)) for i in range(0, len(payload), PACKET)]
    blocks = range(0, len(payload), INDEX_BLOCK)
    index = [_INDEX + struct.pack("<I", INDEX_BLOCK)] + [struct.pack("<I", zlib.crc32(payload[i : i + INDEX_BLOCK])) for i in blocks]
    marks = [0] + [min(i + INDEX_BLOCK, len(payload)) for i in blocks]
    return multiplex([stream_pages(serial, packets, ends), stream_pages(serial ^ 1, index, marks)])


def decode(media: bytes) -> tuple[int, bytes, float, int, int]:
    """n_bytes, payload, duration in seconds, packets, pages; the payload is held against the index stream."""
    streams = demultiplex(media)
    samples = next(s for s in streams.values() if s.packets[0].startswith(_SAMPLES))
    index = next(s for s in streams.values() if s.packets[0].startswith(_INDEX))
    rate, n_bytes = struct.unpack_from("<IQ", samples.packets[0], len(_SAMPLES))
    payload = b"".join(samples.packets[1:])
    block = struct.unpack_from("<I", index.packets[0], len(_INDEX))[0]
    if [struct.unpack("<I", p)[0] for p in index.packets[1:]] != [zlib.crc32(payload[i : i + block]) for i in range(0, len(payload), block)]:
        raise OggError("samples differ from their index")
    times = timestamps(samples, [0] + [len(p) for p in samples.packets[1:]], rate)
    return n_bytes, payload, times[-1], len(samples.packets) - 1, sum(s.pages for s in streams.values())


def feature(payload: bytes, seconds: float, packets: int, pages: int) -> str:
    x = np.frombuffer(payload, np.uint8)
    level = x.astype(np.float32) - 128
    signs = np.count_nonzero((x[1:] >= 128) != (x[:-1] >= 128))
    return f"seconds={seconds:.6f};packets={packets};pages={pages};mean={float(level.mean(dtype=np.float64)):.4f};rms={float(np.sqrt(np.square(level).mean(dtype=np.float64))):.4f};crossings={signs};peak={int(x.max())}"


def to_media(docs: DataFrame) -> DataFrame:
    """doc_id and its media column (binary)."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for at in range(0, len(batch), 256):
                part = batch.iloc[at : at + 256]
                yield pd.DataFrame({"doc_id": part["doc_id"].astype("Int64"), "media": [encode(p, n) for n, p in map(payload_of, part["text"])]})

    return docs.select("doc_id", "text").mapInPandas(run, "doc_id long, media binary")


def media_features(media: DataFrame) -> DataFrame:
    """Read every media value back: sizes, digests and features."""
    schema = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            rows = []
            for doc_id, data in zip(batch["doc_id"].array, batch["media"]):
                n, payload, seconds, packets, pages = decode(data)
                rows.append((doc_id, n, len(payload), sha256(payload).hexdigest(), zlib.crc32(payload[-64:]), len(data), sha256(data).hexdigest(), feature(payload, seconds, packets, pages)))
            out = pd.DataFrame(rows, columns=[c.split()[0] for c in schema.split(", ")])
            yield out.assign(doc_id=pd.array([None if pd.isna(x) else int(x) for x in out["doc_id"]], dtype="Int64"))

    return media.select("doc_id", "media").mapInPandas(run, schema)
