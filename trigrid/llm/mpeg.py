"""Media columns: MPEG audio.

``store`` puts bytes into a layer III stream: an ID3v2 tag with the payload's size, a frame with the variable-bitrate table
(frame count, byte count, seek table), then protected frames whose main data carry the payload. ``parse`` reads any such
stream: it skips tags, resynchronises on frame headers, checks each frame's CRC-16, reads the variable-bitrate table, and
gives the exact duration and the byte offset of every frame.

Defined cases: a null text is empty, its payload 64 zero bytes. Bytes that are no stream parse to no frames. Null ids, repeated
rows and extra columns pass through; equal texts get equal values; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import strings, texts_of

#: Fixed values of the format: kbit/s by index for MPEG-1 layer III, for MPEG-2 and 2.5 layer III, and Hz by index for version 1.
RATES_1 = (0, 32, 40, 48, 56, 64, 80, 96, 112, 128, 160, 192, 224, 256, 320)
RATES_2 = (0, 8, 16, 24, 32, 40, 48, 56, 64, 80, 96, 112, 128, 144, 160)
HERTZ = (44100, 48000, 32000)

SIDE = 17  # side information of one channel, MPEG-1
HEAD = 4 + 2 + SIDE


@lru_cache(maxsize=1)
def _crc_table() -> list[int]:
    table = []
    for n in range(256):
        c = n << 8
        for _ in range(8):
            c = (c << 1 ^ 0x8005 if c & 0x8000 else c << 1) & 0xFFFF
        table.append(c)
    return table


@lru_cache(maxsize=4096)
def crc16(data: bytes) -> int:
    table, c = _crc_table(), 0xFFFF
    for b in data:
        c = (c << 8 & 0xFFFF) ^ table[c >> 8 ^ b]
    return c


@lru_cache(maxsize=4096)
def _head(index: int, used: int) -> bytes:
    """Header, checksum and side information of a 48 kHz mono frame whose main data hold ``used`` bytes."""
    header = bytes([0xFF, 0xFA, index << 4 | 1 << 2, 0xC0])
    first = min(8 * used, 4088)
    bits = first << (SIDE * 8 - 30) | (8 * used - first) << (SIDE * 8 - 89)  # the two granules' part2_3_length
    side = bits.to_bytes(SIDE, "big")
    return header + struct.pack(">H", crc16(header[2:] + side)) + side


def _syncsafe(n: int) -> bytes:
    return bytes([n >> 21 & 127, n >> 14 & 127, n >> 7 & 127, n & 127])


def store(payload: bytes) -> bytes:
    """A stream that carries ``payload``."""
    said = b"\x00payload_bytes\x00" + str(len(payload)).encode()
    frame = b"TXXX" + struct.pack(">I", len(said)) + b"\0\0" + said
    tag = b"ID3\x03\x00\x00" + _syncsafe(len(frame)) + frame
    top = 3 * RATES_1[-1]
    room = top - HEAD
    full, left = divmod(len(payload), room)
    parts = []
    if full:
        body = np.empty((full, top), dtype=np.uint8)
        body[:, :HEAD] = np.frombuffer(_head(len(RATES_1) - 1, room), dtype=np.uint8)
        body[:, HEAD:] = np.frombuffer(payload, dtype=np.uint8, count=full * room).reshape(full, room)
        parts.append(body.tobytes())
    last = 0
    if left:
        index = next(k for k in range(1, 15) if 3 * RATES_1[k] - HEAD >= left)
        last = 3 * RATES_1[index]
        parts.append((_head(index, left) + payload[full * room :]).ljust(last, b"\0"))
    frames = full + bool(left)
    info = 64  # kbit/s, the smallest whole frame that holds the table
    size = 3 * info + full * top + last
    # Frames are alike but the last, so the seek table is a line in the frame number.
    toc = bytes(min(255, 256 * (3 * info + p * frames // 100 * top) // size) for p in range(100))
    vbr = b"Xing" + struct.pack(">III", 7, frames, size) + toc
    lead = (_head(RATES_1.index(info), 0) + vbr).ljust(3 * info, b"\0")
    return tag + lead + b"".join(parts)


@dataclass
class Stream:
    """What a stream holds."""

    tags: dict[str, str] = field(default_factory=dict)
    offsets: list[int] = field(default_factory=list)
    bitrates: set[int] = field(default_factory=set)
    samples: int = 0
    hertz: int = 0
    crc_good: int = 0
    crc_bad: int = 0
    resyncs: int = 0
    vbr_frames: int | None = None
    vbr_bytes: int | None = None
    toc: bytes | None = None
    payload: bytes = b""

    @property
    def duration(self) -> tuple[int, int]:
        """Seconds as a fraction: samples and samples a second."""
        return self.samples, self.hertz or 1


@lru_cache(maxsize=65536)
def header(word: bytes) -> tuple[int, int, int, int, int, int] | None:
    """(frame bytes, samples, Hz, side bytes, protected, kbit/s) of a layer III header, or None."""
    if len(word) < 4 or word[0] != 0xFF or word[1] & 0xE0 != 0xE0:
        return None
    version, layer, protected = word[1] >> 3 & 3, word[1] >> 1 & 3, not word[1] & 1
    rate, hz, padding, mode = word[2] >> 4, word[2] >> 2 & 3, word[2] >> 1 & 1, word[3] >> 6
    if version == 1 or layer != 1 or rate in (0, 15) or hz == 3 or word[3] & 3 == 2:
        return None
    one = version == 3
    kbps, hertz = (RATES_1 if one else RATES_2)[rate], HERTZ[hz] >> (0 if one else 1 if version == 2 else 2)
    size = (144 if one else 72) * kbps * 1000 // hertz + padding
    side = (17 if mode == 3 else 32) if one else (9 if mode == 3 else 17)
    return size, 1152 if one else 576, hertz, side, int(protected), kbps


def _tag(data: bytes, out: dict[str, str]) -> int:
    """Bytes of the ID3v2 tag at the start; its text frames go to ``out``."""
    if data[:3] != b"ID3" or len(data) < 10:
        return 0
    size = sum((data[6 + k] & 127) << 7 * (3 - k) for k in range(4))
    at, end = 10, min(len(data), 10 + size)
    while at + 10 <= end and data[at : at + 1] == b"T":
        n = struct.unpack(">I", data[at + 4 : at + 8])[0] if data[3] < 4 else sum((data[at + 4 + k] & 127) << 7 * (3 - k) for k in range(4))
        text = data[at + 11 : min(end, at + 10 + n)].decode("latin-1")
        name, value = text.split("\0", 1) if data[at : at + 4] == b"TXXX" and "\0" in text else (data[at : at + 4].decode("latin-1"), text)
        out[name] = value
        at += 10 + n
    return 10 + size + 10 * bool(data[5] & 16)


def parse(data: bytes) -> Stream:
    out = Stream()
    at = _tag(data, out.tags)
    end = len(data) - (128 if data[-128:-125] == b"TAG" else 0)
    main: list[bytes] = []
    synced, first = False, True
    while at + 4 <= end:
        h = header(data[at : at + 4])
        # Out of step, a header counts only if a like header follows it, or the stream ends there.
        if h and at + h[0] <= end and (synced or at + h[0] == end or header(data[at + h[0] : at + h[0] + 4])):
            size, samples, hertz, side, protected, kbps = h
            body = at + 4 + 2 * protected
            if protected:
                good = crc16(data[at + 2 : at + 4] + data[body : body + side]) == data[at + 4] << 8 | data[at + 5]
                out.crc_good += good
                out.crc_bad += not good
            start = body + side
            if first and data[start : start + 4] in (b"Xing", b"Info"):
                flags = int.from_bytes(data[start + 4 : start + 8], "big")
                start += 8
                if flags & 1:
                    out.vbr_frames, start = int.from_bytes(data[start : start + 4], "big"), start + 4
                if flags & 2:
                    out.vbr_bytes, start = int.from_bytes(data[start : start + 4], "big"), start + 4
                if flags & 4:
                    out.toc = data[start : start + 100]
            elif first and data[at + 36 : at + 40] == b"VBRI":
                out.vbr_bytes, out.vbr_frames = struct.unpack(">II", data[at + 46 : at + 54])
            else:
                out.offsets.append(at)
                out.bitrates.add(kbps)
                out.samples += samples
                out.hertz = hertz
                if side == SIDE:
                    bits = int.from_bytes(data[body : body + SIDE], "big")
                    used = ((bits >> SIDE * 8 - 30 & 4095) + (bits >> SIDE * 8 - 89 & 4095)) // 8
                    main.append(data[body + side : min(body + side + used, at + size)])
            first, synced, at = False, True, at + size
        else:
            out.resyncs += synced
            synced = False
            at = data.find(b"\xff", at + 1, end)
            if at < 0:
                break
    out.payload = b"".join(main)
    if (n := out.tags.get("payload_bytes", "")).isdecimal():
        out.payload = out.payload[: int(n)]
    return out


def padded(text: str) -> bytes:
    raw = text.encode()
    return raw + bytes(-len(raw) % 64 or (0 if raw else 64))


def store_media(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes and the stream of every whole text."""

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(0, batch.num_rows, 500):
                part = strings(batch.slice(k, 500))
                yield pa.RecordBatch.from_arrays(
                    [batch.column("doc_id").slice(k, len(part)), pa.array([len(t.encode()) for t in part], pa.int64()), pa.array([store(padded(t)) for t in part], pa.binary())],
                    names=["doc_id", "n_bytes", "media"],
                )

    return texts_of(docs).mapInArrow(write, "doc_id long, n_bytes long, media binary")


def read_media(media: DataFrame) -> DataFrame:
    """Payload, duration, frame seek offsets, checks and table of every stream in column ``media``."""
    own = [f.name for f in media.schema if f.name != "media"]
    added = {
        "payload": pa.binary(), "samples": pa.int64(), "hertz": pa.int64(), "offsets": pa.list_(pa.int64()), "frames": pa.int64(),
        "crc_bad": pa.int64(), "resyncs": pa.int64(), "vbr_frames": pa.int64(), "vbr_bytes": pa.int64(), "media": pa.binary(),
    }

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in (b.slice(k, 200) for b in batches for k in range(0, b.num_rows, 200)):
            rows = []
            for data in batch.column("media").to_pylist():
                s = parse(data or b"")
                rows.append((s.payload, s.samples, s.hertz, s.offsets, len(s.offsets), s.crc_bad, s.resyncs, s.vbr_frames, s.vbr_bytes, data))
            cols = list(zip(*rows, strict=True)) or [()] * len(added)
            yield pa.RecordBatch.from_arrays(
                [*(batch.column(c) for c in own), *(pa.array(c, t) for c, t in zip(cols, added.values(), strict=True))], names=[*own, *added]
            )

    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in media.schema if f.name != "media")
    return media.mapInArrow(
        read, schema + ", payload binary, samples long, hertz long, offsets array<long>, frames long, crc_bad long, resyncs long, vbr_frames long, vbr_bytes long, media binary"
    )


def media_digest(docs: DataFrame) -> DataFrame:
    """Hashes of what was stored and read back, and the stream's features as text."""
    kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
    names = ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"]

    def digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for k in range(batch.num_rows):  # one stream in memory at a time
                m = batch.column("media")[k].as_py()
                s = parse(m)
                seek = zlib.crc32(np.array(s.offsets, dtype="<u8").tobytes())
                samples, hertz = s.duration
                feature = (
                    f"mpeg1-layer3 frames={len(s.offsets)} duration={samples}/{hertz}s crc_bad={s.crc_bad} "
                    f"resyncs={s.resyncs} vbr={s.vbr_frames}/{s.vbr_bytes} seek_crc32={seek}"
                )
                p = s.payload
                rows.append((len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-64:]), len(m), hashlib.sha256(m).hexdigest(), feature))
            cols = list(zip(*rows, strict=True)) or [()] * 6
            own = [batch.column("doc_id"), batch.column("n_bytes")]
            yield pa.RecordBatch.from_arrays([*own, *(pa.array(c, t) for c, t in zip(cols, kinds[2:], strict=True))], names=names)

    return store_media(docs).mapInArrow(
        digest,
        "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string",
    )
