"""Operator 7: media columns in MPEG audio (layer III, low sampling rates).

``write_stream`` stores a payload losslessly in a valid stream: an ID3v2 tag, a variable-bitrate
("Xing") frame with frame count, byte count and seek table, one checksummed frame for each 576 payload
bytes, an ID3v1 tag. Frames carry silence; the payload lies in their ancillary bytes (576 of them, as many
as the samples the frame plays).

``read_stream`` makes no use of how the stream was written: it skips tags, resynchronises on
frame headers (a header counts if another one of the same kind follows it or the stream ends), reads a Xing/Info or
VBRI table, verifies each checksum and gives the exact duration (samples and rate) and each frame's byte offset.

Null text counts as empty; the payload is then one block of padding. Equal texts give equal values.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

UNIT = 576
FILL = b"\xff"

# fixed values of the format: kbit/s by (version 1?, layer), Hz by version bits, samples by (version 1?, layer)
RATES = {
    (True, 1): (0, 32, 64, 96, 128, 160, 192, 224, 256, 288, 320, 352, 384, 416, 448),
    (True, 2): (0, 32, 48, 56, 64, 80, 96, 112, 128, 160, 192, 224, 256, 320, 384),
    (True, 3): (0, 32, 40, 48, 56, 64, 80, 96, 112, 128, 160, 192, 224, 256, 320),
    (False, 1): (0, 32, 48, 56, 64, 80, 96, 112, 128, 144, 160, 176, 192, 224, 256),
    (False, 2): (0, 8, 16, 24, 32, 40, 48, 56, 64, 80, 96, 112, 128, 144, 160),
    (False, 3): (0, 8, 16, 24, 32, 40, 48, 56, 64, 80, 96, 112, 128, 144, 160),
}
HERTZ = {3: (44100, 48000, 32000), 2: (22050, 24000, 16000), 0: (11025, 12000, 8000)}
SAMPLES = {(True, 1): 384, (True, 2): 1152, (True, 3): 1152, (False, 1): 384, (False, 2): 1152, (False, 3): 576}


@dataclass(frozen=True)
class Header:
    version: int  # 3: MPEG-1, 2: MPEG-2, 0: MPEG-2.5
    layer: int
    checked: bool
    kbps: int
    hertz: int
    mono: bool
    size: int
    samples: int

    @property
    def side(self) -> int:
        """Bytes of layer III side information."""
        return (17 if self.mono else 32) if self.version == 3 else (9 if self.mono else 17)


_headers: dict[bytes, Header | None] = {}


def parse_header(b: bytes) -> Header | None:
    """The header that four bytes hold, or None if they hold none."""
    if b in _headers:
        return _headers[b]
    out = None
    if len(b) == 4 and b[0] == 0xFF and b[1] & 0xE0 == 0xE0:
        version, layer = b[1] >> 3 & 3, 4 - (b[1] >> 1 & 3)
        rate, freq, pad = b[2] >> 4, b[2] >> 2 & 3, b[2] >> 1 & 1
        if version != 1 and layer != 4 and 0 < rate < 15 and freq != 3 and b[3] & 3 != 2:
            one = version == 3
            kbps, hertz, samples = RATES[one, layer][rate], HERTZ[version][freq], SAMPLES[one, layer]
            size = (12000 * kbps // hertz + pad) * 4 if layer == 1 else samples // 8 * 1000 * kbps // hertz + pad
            out = Header(version, layer, not b[1] & 1, kbps, hertz, b[3] >> 6 == 3, size, samples)
    if len(_headers) < 4096:
        _headers[b] = out
    return out


def _crc_table() -> list[int]:
    table = []
    for i in range(256):
        c = i << 8
        for _ in range(8):
            c = (c << 1 ^ 0x8005 if c & 0x8000 else c << 1) & 0xFFFF
        table.append(c)
    return table


_CRC = _crc_table()


def crc16(data: bytes) -> int:
    c = 0xFFFF
    for b in data:
        c = (c << 8 & 0xFFFF) ^ _CRC[c >> 8 ^ b]
    return c


def synchsafe(n: int) -> bytes:
    return bytes(n >> s & 127 for s in (21, 14, 7, 0))


#: Header of every frame written: MPEG-2 layer III, checksum, 144 kbit/s, 16 kHz, mono: 648 bytes, 576 samples.
_HEAD = bytes((0xFF, 0xF2, 13 << 4 | 2 << 2, 0xC0))
_SIDE = bytes(9)
_FRAME_HEAD = _HEAD + crc16(_HEAD[2:] + _SIDE).to_bytes(2, "big") + _SIDE
_SIZE = 648
_SPARE = _SIZE - len(_FRAME_HEAD) - UNIT


def write_stream(payload: bytes) -> bytes:
    """A stream that holds the payload, whose length must be a positive multiple of 576."""
    if not payload or len(payload) % UNIT:
        raise ValueError("the payload must be a positive multiple of 576 bytes")
    n = len(payload) // UNIT
    title = b"\x00payload"
    frame = b"TIT2" + struct.pack(">IH", len(title), 0) + title
    tag = b"ID3\x03\x00\x00" + synchsafe(len(frame)) + frame
    size = (n + 1) * _SIZE
    seek = bytes(min(255, (p * n // 100 + 1) * _SIZE * 256 // size) for p in range(100))
    info = b"Xing" + struct.pack(">III", 7, n, size) + seek
    table = (_FRAME_HEAD + info).ljust(_SIZE, b"\0")
    spare = bytes(_SPARE)
    frames = [_FRAME_HEAD + payload[i : i + UNIT] + spare for i in range(0, len(payload), UNIT)]
    return tag + table + b"".join(frames) + b"TAG" + b"payload".ljust(125, b"\0")


@dataclass
class Stream:
    tags: list[str] = field(default_factory=list)
    table: str = ""  # Xing, Info or VBRI
    table_frames: int = -1
    table_bytes: int = -1
    table_seek: list[int] = field(default_factory=list)
    offsets: list[int] = field(default_factory=list)
    samples: int = 0
    hertz: int = 0
    checked: int = 0
    bad: int = 0
    skipped: int = 0
    kbps: list[int] = field(default_factory=list)
    frames: list[tuple[int, Header]] = field(default_factory=list)

    @property
    def seconds(self) -> float:
        return self.samples / self.hertz if self.hertz else 0.0


def _tag_end(data: bytes, at: int, out: Stream) -> int:
    """The end of the tag that begins here, or ``at`` if none does."""
    if data[at : at + 3] == b"ID3" and len(data) >= at + 10 and max(data[at + 6 : at + 10]) < 128:
        n = 0
        for b in data[at + 6 : at + 10]:
            n = n << 7 | b
        out.tags.append(f"ID3v2.{data[at + 3]}")
        return at + 10 + n + (10 if data[at + 5] & 16 else 0)
    if data[at : at + 8] == b"APETAGEX" and len(data) >= at + 32:
        out.tags.append("APE")
        header = struct.unpack_from("<I", data, at + 20)[0] >> 29 & 1
        return at + 32 + (struct.unpack_from("<I", data, at + 12)[0] if header else 0)
    if data[at : at + 3] == b"TAG" and len(data) - at == 128:
        out.tags.append("ID3v1")
        return len(data)
    return at


def _follows(data: bytes, at: int, h: Header) -> bool:
    """Whether a frame at ``at`` is confirmed by what stands behind it."""
    end = at + h.size
    if end >= len(data):
        return end == len(data)
    if data[end : end + 3] in (b"TAG", b"ID3", b"APE"):
        return True
    g = parse_header(data[end : end + 4])
    return g is not None and (g.version, g.layer, g.hertz) == (h.version, h.layer, h.hertz)


def _table(data: bytes, at: int, h: Header, out: Stream) -> bool:
    """Reads a variable-bitrate table from a first frame."""
    x = at + 4 + (2 if h.checked else 0) + h.side
    kind = data[x : x + 4]
    if kind in (b"Xing", b"Info"):
        out.table, flags, x = kind.decode(), struct.unpack_from(">I", data, x + 4)[0], x + 8
        if flags & 1:
            out.table_frames, x = struct.unpack_from(">I", data, x)[0], x + 4
        if flags & 2:
            out.table_bytes, x = struct.unpack_from(">I", data, x)[0], x + 4
        if flags & 4:
            out.table_seek = list(data[x : x + 100])
        return True
    x = at + 36
    if data[x : x + 4] == b"VBRI" and at + h.size >= x + 26:
        out.table, out.table_bytes, out.table_frames = "VBRI", *struct.unpack_from(">II", data, x + 10)
        entries, scale, width = struct.unpack_from(">HHH", data, x + 18)
        body = data[x + 26 : x + 26 + entries * width]
        out.table_seek = [scale * int.from_bytes(body[i : i + width], "big") for i in range(0, len(body), width)] if width else []
        return True
    return False


def read_stream(data: bytes) -> Stream:
    out, at, n, locked = Stream(), 0, len(data), False
    while at < n:
        h = parse_header(data[at : at + 4])
        if h is None or at + h.size > n or not (locked or _follows(data, at, h)):
            locked = False
            end = _tag_end(data, at, out)
            if end > at:
                at = min(end, n)
                continue
            nxt = min((p for p in (data.find(b"\xff", at + 1), data.find(b"TAG", at + 1), data.find(b"APETAGEX", at + 1), data.find(b"ID3", at + 1)) if p > 0), default=n)
            out.skipped += nxt - at
            at = nxt
            continue
        locked = True
        if h.layer == 3 and not out.offsets and not out.table and _table(data, at, h, out):
            at += h.size
            continue
        if h.checked and h.layer == 3:
            out.checked += 1
            out.bad += crc16(data[at + 2 : at + 4] + data[at + 6 : at + 6 + h.side]) != int.from_bytes(data[at + 4 : at + 6], "big")
        out.offsets.append(at)
        out.frames.append((at, h))
        out.samples += h.samples
        out.hertz = out.hertz or h.hertz
        out.kbps.append(h.kbps)
        at += h.size
    return out


def payload_of(data: bytes, stream: Stream) -> bytes:
    """The ancillary bytes of the frames, 576 each."""
    return b"".join(data[(x := at + 6 + h.side) : x + UNIT] for at, h in stream.frames)


def padded(text: str | None) -> tuple[int, bytes]:
    raw = (text or "").encode()
    return len(raw), raw + FILL * (-len(raw) % UNIT or (0 if raw else UNIT))


def with_media(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_bytes, media: each text stored as an MPEG audio stream."""
    id_type = df.schema[id_col].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(0, batch.num_rows, 512):
                part = batch.slice(i, 512)
                made = [padded(t.as_py()) for t in part.column(1)]
                media = [write_stream(p) for _, p in made]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([n for n, _ in made], pa.int64()), pa.array(media, pa.binary())], names=["doc_id", "n_bytes", "media"])

    return df.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, f"doc_id {id_type}, n_bytes long, media binary")


def read_media(df: DataFrame, keep: bool = True) -> DataFrame:
    """Reads the media column back: payload digests, exact duration, seek offsets, a feature line.

    ``keep`` adds the durations and the offsets of all frames as columns of their own.
    """
    id_type = df.schema["doc_id"].dataType.simpleString()
    columns = {"doc_id": id_type, "n_bytes": "long", "payload_bytes": "long", "payload_sha256": "string", "tail_crc32": "long", "media_bytes": "long", "media_sha256": "string", "feature": "string"}
    columns |= {"samples": "long", "hertz": "int", "frame_offsets": "array<long>"} if keep else {}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows: list[list] = [[] for _ in range(9)]
            for value in batch.column(2):
                data = value.as_py() or b""
                s = read_stream(data)
                p = payload_of(data, s)
                offsets = s.offsets
                seek = zlib.crc32(struct.pack(f"<{len(offsets)}Q", *offsets))
                line = f"frames={len(offsets)};samples={s.samples};hertz={s.hertz};kbps={sum(s.kbps) / max(1, len(s.kbps)):.3f};crc_ok={s.checked - s.bad}/{s.checked};table={s.table}:{s.table_frames};tags={'+'.join(s.tags)};skipped={s.skipped};seek_crc32={seek:08x}"
                for col, v in zip(rows, (len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-32:]), len(data), hashlib.sha256(data).hexdigest(), line, s.samples, s.hertz, offsets), strict=True):
                    col.append(v)
            types = (pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.int32(), pa.list_(pa.int64()))
            cols = [pa.array(c, t) for c, t in zip(rows, types, strict=True)][: len(columns) - 2]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *cols], names=list(columns))

    return df.mapInArrow(run, ", ".join(f"{k} {v}" for k, v in columns.items()))
