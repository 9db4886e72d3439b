"""Operator 9: media columns in MPEG audio.

`scan` reads an elementary stream: it parses a leading tag, resynchronises on
frame headers (a header counts if a compatible one follows its frame, or the
stream ends there), parses the variable-bitrate table of the first frame,
verifies the frames' checksums, and gives exact durations and seek offsets.

`store` keeps arbitrary bytes losslessly in such a stream: every frame is a
valid layer III frame of digital silence (its side information says that no bit
of the main data is audio), so the rest of the frame is ancillary data, the
format's own unit for bytes that a decoder passes through. All but the last
frame have the highest bitrate; the last has the lowest that holds the rest, so
streams are variable-bitrate and carry the table that says so.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tandem.llm.common import table

# Fixed values of the format (MPEG audio, layers I to III).
_RATES_1 = {1: (0, 32, 64, 96, 128, 160, 192, 224, 256, 288, 320, 352, 384, 416, 448), 2: (0, 32, 48, 56, 64, 80, 96, 112, 128, 160, 192, 224, 256, 320, 384), 3: (0, 32, 40, 48, 56, 64, 80, 96, 112, 128, 160, 192, 224, 256, 320)}
_RATES_2 = {1: (0, 32, 48, 56, 64, 80, 96, 112, 128, 144, 160, 176, 192, 224, 256), 2: (0, 8, 16, 24, 32, 40, 48, 56, 64, 80, 96, 112, 128, 144, 160)}
_RATES_2[3] = _RATES_2[2]
_SAMPLING = {3: (44100, 48000, 32000), 2: (22050, 24000, 16000), 0: (11025, 12000, 8000)}
_CRC_POLYNOMIAL = 0x8005
_CRC_START = 0xFFFF

BLOCK = 64
_SIDE = 17
_FIXED = 4 + 2 + _SIDE
_SAMPLES = 1152
_OWNER = b"payload-bytes\0"


def _crc_table() -> np.ndarray:
    out = np.zeros(256, np.uint16)
    for i in range(256):
        c = i << 8
        for _ in range(8):
            c = (c << 1 ^ _CRC_POLYNOMIAL if c & 0x8000 else c << 1) & 0xFFFF
        out[i] = c
    return out


_TABLE = _crc_table()


def frame_crc(rows: np.ndarray) -> np.ndarray:
    """CRC-16 of each row of bytes (the last two header bytes, then the side information)."""
    c = np.full(len(rows), _CRC_START, np.uint16)
    for k in range(rows.shape[1]):
        c = (c << np.uint16(8)) ^ _TABLE[(c >> np.uint16(8)) ^ rows[:, k]]
    return c


@dataclass
class Header:
    version: int
    layer: int
    protected: bool
    bitrate: int
    sampling: int
    mono: bool
    length: int
    samples: int

    @property
    def side(self) -> int:
        return (17 if self.mono else 32) if self.version == 3 else (9 if self.mono else 17)


def parse_header(b: bytes, at: int) -> Header | None:
    if at + 4 > len(b) or b[at] != 0xFF or b[at + 1] & 0xE0 != 0xE0:
        return None
    version, layer = b[at + 1] >> 3 & 3, 4 - (b[at + 1] >> 1 & 3)
    rate, freq = b[at + 2] >> 4, b[at + 2] >> 2 & 3
    if version == 1 or layer == 4 or rate in (0, 15) or freq == 3:
        return None
    bitrate, sampling, pad = (_RATES_1 if version == 3 else _RATES_2)[layer][rate] * 1000, _SAMPLING[version][freq], b[at + 2] >> 1 & 1
    if layer == 1:
        length, samples = (12 * bitrate // sampling + pad) * 4, 384
    else:
        samples = 1152 if layer == 2 or version == 3 else 576
        length = samples // 8 * bitrate // sampling + pad
    return Header(version, layer, not b[at + 1] & 1, bitrate, sampling, b[at + 3] >> 6 == 3, length, samples)


@dataclass
class Scan:
    frames: int = 0
    samples: int = 0
    sampling: int = 0
    duration_us: int = 0
    crc_checked: int = 0
    crc_bad: int = 0
    skipped: int = 0
    tag_bytes: int = 0
    tags: dict[str, bytes] = field(default_factory=dict)
    vbr_frames: int | None = None
    vbr_bytes: int | None = None
    toc: bytes = b""
    offsets: np.ndarray = field(default_factory=lambda: np.empty(0, np.int64))
    lengths: np.ndarray = field(default_factory=lambda: np.empty(0, np.int64))


def _synchsafe(b: bytes) -> int:
    return b[0] << 21 | b[1] << 14 | b[2] << 7 | b[3]


def _read_tag(b: bytes, out: Scan) -> int:
    if b[:3] != b"ID3" or len(b) < 10 or any(x & 0x80 for x in b[6:10]):
        return 0
    end = min(len(b), 10 + _synchsafe(b[6:10]))
    at = 10
    while at + 10 <= end and b[at : at + 4].isalnum():
        size = _synchsafe(b[at + 4 : at + 8]) if b[3] == 4 else int.from_bytes(b[at + 4 : at + 8], "big")
        out.tags[b[at : at + 4].decode("latin-1")] = b[at + 10 : min(end, at + 10 + size)]
        at += 10 + size
    out.tag_bytes = end
    return end


def _read_vbr(b: bytes, at: int, h: Header, out: Scan) -> bool:
    for skip in (4 + h.side, 4 + 2 + h.side):
        p = at + skip
        if b[p : p + 4] in (b"Xing", b"Info") and p + 8 <= at + h.length:
            flags, q = int.from_bytes(b[p + 4 : p + 8], "big"), p + 8
            if flags & 1:
                out.vbr_frames, q = int.from_bytes(b[q : q + 4], "big"), q + 4
            if flags & 2:
                out.vbr_bytes, q = int.from_bytes(b[q : q + 4], "big"), q + 4
            if flags & 4:
                out.toc = b[q : q + 100]
            return True
    p = at + 4 + 32
    if b[p : p + 4] == b"VBRI" and p + 18 <= at + h.length:
        out.vbr_bytes, out.vbr_frames = struct.unpack(">II", b[p + 10 : p + 18])
        return True
    return False


def scan(b: bytes) -> Scan:
    """Reads a stream. Bytes that belong to no frame are counted, never fatal."""
    out, n = Scan(), len(b)
    at, first = _read_tag(b, out), True
    offsets, lengths, kept = [], [], None
    last: tuple[bytes, Header] | None = None
    synced = False
    while at + 4 <= n:
        key = b[at : at + 4]
        h = last[1] if last and last[0] == key else parse_header(b, at)
        ok = h is not None and h.length > 4 and at + h.length <= n
        if ok and kept is not None:
            ok = (h.version, h.layer, h.sampling) == kept
        if ok and not synced and at + h.length < n:  # wants a second header, unless the stream ends here
            follow = parse_header(b, at + h.length)
            ok = b[at + h.length : at + h.length + 3] == b"TAG" or (follow is not None and (follow.version, follow.layer, follow.sampling) == (h.version, h.layer, h.sampling))
        if not ok:
            if b[at : at + 3] == b"TAG" and at + 128 == n:
                out.tags["TAG"] = b[at:]
                at = n
                break
            synced = False
            following = b.find(b"\xff", at + 1)
            following = n if following < 0 else following
            out.skipped += following - at
            at = following
            continue
        last, synced, kept = (key, h), True, (h.version, h.layer, h.sampling)
        if not (first and h.layer == 3 and _read_vbr(b, at, h, out)):
            offsets.append(at)
            lengths.append(h.length)
            out.samples += h.samples
            out.sampling = h.sampling
        first = False
        at += h.length
    out.skipped += max(0, n - at)
    out.offsets, out.lengths = np.array(offsets, np.int64), np.array(lengths, np.int64)
    out.frames = len(offsets)
    out.duration_us = out.samples * 1_000_000 // out.sampling if out.sampling else 0
    _verify(b, out, last[1] if last else None)
    return out


def _verify(b: bytes, out: Scan, h: Header | None) -> None:
    if h is None or h.layer != 3 or not out.frames:
        return
    raw = np.frombuffer(b, np.uint8)
    protected = out.offsets[(raw[out.offsets + 1] & 1) == 0]
    mono = raw[protected + 3] >> 6 == 3
    for is_mono in (True, False):
        at = protected[mono == is_mono]
        side = (17 if is_mono else 32) if h.version == 3 else (9 if is_mono else 17)
        at = at[at + 6 + side <= len(raw)]
        if len(at):
            body = np.concatenate([np.arange(2, 4), np.arange(6, 6 + side)])
            given = raw[at + 4].astype(np.uint16) << np.uint16(8) | raw[at + 5]
            out.crc_checked += len(at)
            out.crc_bad += int((frame_crc(raw[at[:, None] + body]) != given).sum())


_LENGTHS = [144 * r * 1000 // 32000 for r in _RATES_1[3]]
_FULL = _LENGTHS[14]
_CAPACITY = _FULL - _FIXED


def _head(rate: int, protect: bool) -> bytes:
    return bytes([0xFF, 0xFA if protect else 0xFB, rate << 4 | 2 << 2, 3 << 6])


def _frames(payload: np.ndarray, rate: int) -> np.ndarray:
    """(frames, frame length) bytes, one frame for each row of payload."""
    out = np.zeros((len(payload), _LENGTHS[rate]), np.uint8)
    out[:, :4] = np.frombuffer(_head(rate, True), np.uint8)
    crc = int(frame_crc(np.concatenate([out[:1, 2:4], out[:1, 6:_FIXED]], 1))[0])
    out[:, 4], out[:, 5] = crc >> 8, crc & 0xFF
    out[:, _FIXED : _FIXED + payload.shape[1]] = payload
    return out


def _safe(n: int) -> bytes:
    return bytes([n >> 21 & 127, n >> 14 & 127, n >> 7 & 127, n & 127])


def store(payload: bytes) -> bytes:
    """A stream that holds payload; read it back with `load`."""
    raw = np.frombuffer(payload, np.uint8)
    whole = len(raw) // _CAPACITY
    body = [_frames(raw[: whole * _CAPACITY].reshape(whole, _CAPACITY), 14).tobytes()] if whole else []
    rest = raw[whole * _CAPACITY :]
    if len(rest):
        rate = next(r for r in range(1, 15) if _LENGTHS[r] - _FIXED >= len(rest))
        body.append(_frames(rest[None, :], rate).tobytes())
    audio = b"".join(body)
    frames = whole + bool(len(rest))
    info = bytearray(_LENGTHS[4])
    info[:4] = _head(4, False)
    total = len(info) + len(audio)
    marks = [min(255, 256 * (len(info) + min(frames * p // 100, whole) * _FULL) // total) for p in range(100)]
    info[4 + _SIDE : 4 + _SIDE + 116] = b"Xing" + struct.pack(">III", 7, frames, total) + bytes(marks)
    tag = b"PRIV" + _safe(len(_OWNER) + 8) + b"\0\0" + _OWNER + struct.pack(">Q", len(payload))
    return b"ID3\x04\0\0" + _safe(len(tag)) + tag + bytes(info) + audio


def load(stream: bytes, seen: Scan | None = None) -> bytes:
    """The payload of a stream that `store` made."""
    seen = seen or scan(stream)
    size = struct.unpack(">Q", seen.tags["PRIV"][len(_OWNER) :][:8])[0]
    raw = np.frombuffer(stream, np.uint8)
    full = seen.offsets[seen.lengths == _FULL]
    other = seen.offsets[seen.lengths != _FULL]
    parts = [raw[int(full[0]) : int(full[-1]) + _FULL].reshape(-1, _FULL)[:, _FIXED:].tobytes()] if len(full) else []
    parts += [raw[o + _FIXED : o + n].tobytes() for o, n in zip(other.tolist(), seen.lengths[seen.lengths != _FULL].tolist(), strict=True)]
    return b"".join(parts)[:size]


def padded(text: str | None) -> tuple[int, bytes]:
    raw = (text or "").encode()
    return len(raw), raw + bytes(max(BLOCK, -(-len(raw) // BLOCK) * BLOCK) - len(raw))


def feature(seen: Scan) -> str:
    seek = zlib.crc32(seen.offsets.astype("<i8").tobytes())
    return f"frames={seen.frames} duration_us={seen.duration_us} sampling={seen.sampling} vbr={seen.vbr_frames}/{seen.vbr_bytes} crc_bad={seen.crc_bad}/{seen.crc_checked} skipped={seen.skipped} seek_crc32={seek}"


MEDIA_SCHEMA = "frames long, samples long, sampling long, duration_us long, vbr_frames long, vbr_bytes long, crc_checked long, crc_bad long, skipped long, tag_bytes long, seek_offsets array<long>"


def media_columns(df: DataFrame, stream_col: str) -> DataFrame:
    """df with a struct column `audio` of what `scan` reads in a binary column:
    exact duration, table, checksums, and the byte offset of every frame. A null
    stream gives null; an empty one or one without frames gives zeros."""
    if "audio" in df.columns:
        raise ValueError("the input has a column named audio already")

    @F.pandas_udf(MEDIA_SCHEMA)
    def read(streams):
        import pandas as pd

        names = [x.split()[0] for x in MEDIA_SCHEMA.split(", ")]
        rows = [None if s is None else scan(bytes(s)) for s in streams]
        return pd.DataFrame([[None] * len(names) if r is None else [*(getattr(r, n) for n in names[:-1]), r.offsets.tolist()] for r in rows], columns=names)

    out = read(F.col(stream_col))
    return df.withColumn("audio", F.when(F.col(stream_col).isNotNull(), out))


_SCHEMA = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"


def _round_trip(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows = []
        for text in batch.column(1):
            size, payload = padded(text.as_py())
            stream = store(payload)
            seen = scan(stream)
            back = load(stream, seen)
            rows.append((size, len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-BLOCK:]), len(stream), hashlib.sha256(stream).hexdigest(), feature(seen)))
        columns = list(zip(*rows, strict=True)) if rows else [()] * 7
        types = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
        yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, t) for c, t in zip(columns, types, strict=True))], names=[x.split()[0] for x in _SCHEMA.split(", ")])


def stored_texts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Digest row of the stored form of every text (null: empty). Equal texts get
    equal values; repeated rows stay; other columns are ignored."""
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(_round_trip, _SCHEMA)


def op9_audio(spark: SparkSession, sf_dir: str) -> DataFrame:
    return stored_texts(table(spark, sf_dir, "documents"))
