"""MPEG audio columns: a frame-level reader, and lossless storage of payload bytes in frames.

The reader skips a leading ID3v2 tag and a closing ID3v1 tag, resynchronises on frame headers (a
header counts only if the next frame, or the end of the stream, follows where it says), reads the
Xing/Info or VBRI table of the first frame, verifies the CRC-16 of protected Layer III frames,
and gives exact durations in samples and the byte offset of every k-th frame for seeking.

The writer stores payload bytes as the ancillary data of silent Layer III frames (MPEG-1, mono,
48 kHz, 80 kbit/s: 240 bytes a frame): header, CRC-16, side information of zeros (no main data),
then 192 payload bytes. It puts an ID3v2 tag and an Info frame with frame count, byte count and a
table of contents in front. Any decoder plays the stream as silence.

Cases: null and empty bytes give zero frames; junk before, between and after frames is counted and
skipped; a truncated last frame is not a frame; streams of changing bit rate are read frame by
frame, runs of equal frames in one vector step.
"""

from __future__ import annotations

import hashlib
import zlib
from dataclasses import dataclass, field
from functools import lru_cache

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fuzzyplace.llm.common import map_batches, stored, type_of

#: Fixed values of the MPEG audio header (kbit/s by version group and layer, Hz by version).
BITRATES = {
    (1, 1): (0, 32, 64, 96, 128, 160, 192, 224, 256, 288, 320, 352, 384, 416, 448),
    (1, 2): (0, 32, 48, 56, 64, 80, 96, 112, 128, 160, 192, 224, 256, 320, 384),
    (1, 3): (0, 32, 40, 48, 56, 64, 80, 96, 112, 128, 160, 192, 224, 256, 320),
    (2, 1): (0, 32, 48, 56, 64, 80, 96, 112, 128, 144, 160, 176, 192, 224, 256),
    (2, 2): (0, 8, 16, 24, 32, 40, 48, 56, 64, 80, 96, 112, 128, 144, 160),
    (2, 3): (0, 8, 16, 24, 32, 40, 48, 56, 64, 80, 96, 112, 128, 144, 160),
}
RATES = {1: (44100, 48000, 32000), 2: (22050, 24000, 16000), 2.5: (11025, 12000, 8000)}

BLOCK = 192
FRAME = 240
#: MPEG-1 Layer III, CRC present; 80 kbit/s, 48 kHz; mono.
HEADER = bytes((0xFF, 0xFA, 0x64, 0xC0))
SIDE = 17
DATA_AT = 4 + 2 + SIDE


@dataclass(frozen=True)
class Header:
    version: float
    layer: int
    protected: bool
    kbps: int
    hz: int
    padding: int
    channels: int
    size: int
    samples: int
    side: int


@lru_cache(maxsize=4096)
def parse_header(raw: bytes) -> Header | None:
    """The meaning of four header bytes, or None if they are no header with a known frame length."""
    if len(raw) < 4 or raw[0] != 0xFF or raw[1] & 0xE0 != 0xE0:
        return None
    version = {0: 2.5, 2: 2, 3: 1}.get(raw[1] >> 3 & 3)
    layer = {1: 3, 2: 2, 3: 1}.get(raw[1] >> 1 & 3)
    rate, speed = raw[2] >> 4, raw[2] >> 2 & 3
    if version is None or layer is None or rate in (0, 15) or speed == 3:
        return None
    kbps, hz, padding = BITRATES[1 if version == 1 else 2, layer][rate], RATES[version][speed], raw[2] >> 1 & 1
    channels = 1 if raw[3] >> 6 == 3 else 2
    samples = 384 if layer == 1 else 576 if layer == 3 and version != 1 else 1152
    size = (12_000 * kbps // hz + padding) * 4 if layer == 1 else samples * 125 * kbps // hz + padding
    side = 0 if layer != 3 else {(True, 1): 17, (True, 2): 32, (False, 1): 9, (False, 2): 17}[version == 1, channels]
    return Header(version, layer, not raw[1] & 1, kbps, hz, padding, channels, size, samples, side)


@lru_cache(maxsize=4096)
def crc16(data: bytes) -> int:
    """CRC-16 with polynomial 0x8005 from 0xFFFF, as frames carry it."""
    crc = 0xFFFF
    for byte in data:
        crc ^= byte << 8
        for _ in range(8):
            crc = (crc << 1 ^ 0x8005) & 0xFFFF if crc & 0x8000 else crc << 1
    return crc


@dataclass
class Stream:
    """What a byte string holds as MPEG audio."""

    frames: int = 0
    samples: int = 0
    hz: int = 0
    kbps_min: int = 0
    kbps_max: int = 0
    version: float = 0
    layer: int = 0
    channels: int = 0
    crc_ok: int = 0
    crc_bad: int = 0
    skipped: int = 0
    tag_bytes: int = 0
    ended: int = 0  # where the last frame ends
    vbr: dict | None = None
    starts: list[tuple[int, int, int, int]] = field(default_factory=list)  # runs: (offset, frame size, count, data offset in the frame)

    @property
    def duration_us(self) -> int:
        """Exact duration, rounded to the microsecond."""
        return (self.samples * 1_000_000 + self.hz // 2) // self.hz if self.hz else 0

    def seek_offsets(self, every: int = 50) -> list[int]:
        """Byte offsets of frames 0, every, 2*every, ..."""
        out, seen = [], 0
        for offset, size, count, _ in self.starts:
            first = -seen % every
            out += [offset + k * size for k in range(first, count, every)]
            seen += count
        return out


def _tag_length(data: bytes) -> int:
    """Bytes of a leading ID3v2 tag."""
    if len(data) < 10 or data[:3] != b"ID3" or any(b & 0x80 for b in data[6:10]):
        return 0
    return 10 + (data[6] << 21 | data[7] << 14 | data[8] << 7 | data[9]) + (10 if data[5] & 0x10 else 0)


def _table(data: bytes, at: int, h: Header) -> dict | None:
    """The Xing, Info or VBRI table of a frame."""
    x = at + 4 + 2 * h.protected + h.side
    for x in (x, at + 4 + h.side):
        if data[x : x + 4] in (b"Xing", b"Info"):
            flags, y, out = int.from_bytes(data[x + 4 : x + 8], "big"), x + 8, {"kind": data[x : x + 4].decode()}
            for bit, name in ((1, "frames"), (2, "bytes")):
                if flags & bit:
                    out[name], y = int.from_bytes(data[y : y + 4], "big"), y + 4
            if flags & 4:
                out["toc"] = list(data[y : y + 100])
            return out
    x = at + 4 + 32
    if data[x : x + 4] == b"VBRI":
        return {"kind": "VBRI", "bytes": int.from_bytes(data[x + 10 : x + 14], "big"), "frames": int.from_bytes(data[x + 14 : x + 18], "big")}
    return None


def read_stream(data: bytes | None) -> Stream:
    """Parse a whole byte string.

    The last 128 bytes are a closing tag if they say so, unless the frames end exactly with the data:
    then they are a frame's bytes, whatever they hold.
    """
    if not data:
        return Stream()
    s = _parse(data, len(data))
    tag = len(data) - 128
    if tag >= 0 and data[tag : tag + 3] == b"TAG" and s.ended < len(data):
        s = _parse(data, tag)
        s.tag_bytes += 128
    return s


def _parse(data: bytes, end: int) -> Stream:
    """The tags and frames of the bytes before ``end``."""
    s = Stream()
    at = s.tag_bytes = min(_tag_length(data), end)
    view = np.frombuffer(data, np.uint8)
    synced = False
    while at + 4 <= end:
        h = parse_header(data[at : at + 4])
        after = at + h.size if h else 0
        if not h or after > end or not (synced or after == end or parse_header(data[after : after + 4])):
            nxt = data.find(b"\xff", at + 1, end)
            s.skipped += (nxt if nxt >= 0 else end) - at
            at, synced = (nxt if nxt >= 0 else end), False
            continue
        synced = True
        if not s.frames and s.vbr is None and (table := _table(data, at, h)):
            s.vbr, at, s.ended = table, after, after
            s.version, s.layer, s.channels, s.hz = h.version, h.layer, h.channels, h.hz
            continue
        count = (end - at) // h.size
        if count > 1:  # a run of frames that begin with the same four bytes
            heads = np.lib.stride_tricks.as_strided(view[at:], (count, 4), (h.size, 1))
            same = (heads == heads[0]).all(axis=1)
            count = count if same.all() else int(same.argmin())
        if h.protected and h.layer == 3:
            checked = np.lib.stride_tricks.as_strided(view[at:], (count, 6 + h.side), (h.size, 1))
            alike = (checked == checked[0]).all(axis=1)
            for rows in ([0] if alike.all() else range(count)):
                raw = checked[rows].tobytes()
                ok = crc16(raw[2:4] + raw[6:]) == int.from_bytes(raw[4:6], "big")
                n = count if alike.all() else 1
                s.crc_ok, s.crc_bad = s.crc_ok + n * ok, s.crc_bad + n * (not ok)
        if not s.frames:
            s.version, s.layer, s.channels, s.hz, s.kbps_min = h.version, h.layer, h.channels, h.hz, h.kbps
        s.kbps_min, s.kbps_max = min(s.kbps_min, h.kbps), max(s.kbps_max, h.kbps)
        s.frames += count
        s.samples += count * h.samples
        s.starts.append((at, h.size, count, 4 + 2 * h.protected + h.side))
        at = s.ended = at + count * h.size
    s.skipped += end - at
    return s


def pad(raw: bytes) -> bytes:
    """Bytes 32 appended up to a positive multiple of the block length."""
    return raw + b" " * ((-len(raw) % BLOCK) if raw else BLOCK)


def store(payload: bytes) -> bytes:
    """A playable stream that carries the payload (a positive multiple of the block length)."""
    blocks = np.frombuffer(payload, np.uint8).reshape(-1, BLOCK)
    frames = np.zeros((len(blocks) + 1, FRAME), np.uint8)
    crc = crc16(HEADER[2:4] + bytes(SIDE))
    frames[:, :4] = np.frombuffer(HEADER, np.uint8)
    frames[:, 4:6] = (crc >> 8, crc & 0xFF)
    frames[1:, DATA_AT : DATA_AT + BLOCK] = blocks
    toc = bytes(min(255, 256 * k // 100) for k in range(100))
    info = b"Info" + (7).to_bytes(4, "big") + len(blocks).to_bytes(4, "big") + frames.size.to_bytes(4, "big") + toc
    frames[0, DATA_AT : DATA_AT + len(info)] = np.frombuffer(info, np.uint8)
    return b"ID3\x04\x00\x00\x00\x00\x00\x00" + frames.tobytes()


def payload_of(data: bytes, stream: Stream) -> bytes:
    """The payload bytes that ``store`` put into a stream."""
    view, out = np.frombuffer(data, np.uint8), []
    for offset, size, count, skip in stream.starts:
        frames = np.lib.stride_tricks.as_strided(view[offset:], (count, size), (size, 1))
        out.append(frames[:, skip : skip + BLOCK].tobytes())
    return b"".join(out)


def feature(s: Stream) -> str:
    """A stream's properties in one line."""
    vbr = f"{s.vbr['kind']}:{s.vbr.get('frames')}:{s.vbr.get('bytes')}" if s.vbr else "none"
    seek = "|".join(map(str, s.seek_offsets(500)))
    return f"mpeg{s.version:g};layer={s.layer};hz={s.hz};ch={s.channels};kbps={s.kbps_min}-{s.kbps_max};frames={s.frames};samples={s.samples};us={s.duration_us};crc={s.crc_ok}/{s.crc_bad};skipped={s.skipped};vbr={vbr};seek={seek}"


def encode_texts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_bytes, media binary): every whole text in UTF-8, padded and stored as MPEG audio."""

    def run(cols):
        raws = [(t or "").encode() for t in cols["text"]]
        return {"id": cols["id"], "n_bytes": list(map(len, raws)), "media": [store(pad(r)) for r in raws]}

    out = map_batches(docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")), run, f"id {type_of(docs, id_col)}, n_bytes long, media binary")
    return out.withColumnRenamed("id", id_col)


def describe(media: DataFrame, id_col: str = "doc_id", media_col: str = "media") -> DataFrame:
    """Properties of every media value: duration, seek offsets of every 50th frame, checksums, tables."""

    def run(cols):
        out = {k: [] for k in ("id", "frames", "samples", "hz", "duration_us", "crc_ok", "crc_bad", "skipped_bytes", "tag_bytes", "vbr_kind", "seek")}
        for i, data in zip(cols["id"], cols["media"], strict=True):
            s = read_stream(data)
            for k, v in zip(out, (i, s.frames, s.samples, s.hz, s.duration_us, s.crc_ok, s.crc_bad, s.skipped, s.tag_bytes, s.vbr and s.vbr["kind"], s.seek_offsets()), strict=True):
                out[k].append(v)
        return out

    schema = f"id {type_of(media, id_col)}, frames long, samples long, hz int, duration_us long, crc_ok long, crc_bad long, skipped_bytes long, tag_bytes long, vbr_kind string, seek array<long>"
    return map_batches(media.select(F.col(id_col).alias("id"), F.col(media_col).alias("media")), run, schema).withColumnRenamed("id", id_col)


def digest(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Write the media column to the shared folder, read it back and digest what was read."""
    table = stored(encode_texts(docs, id_col, text_col), "media")

    def run(cols):
        out = {k: [] for k in ("id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature")}
        for i, n, data in zip(cols["id"], cols["n_bytes"], cols["media"], strict=True):
            s = read_stream(data)
            payload = payload_of(data, s)
            for k, v in zip(out, (i, n, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]), len(data), hashlib.sha256(data).hexdigest(), feature(s)), strict=True):
                out[k].append(v)
        return out

    schema = f"id {type_of(docs, id_col)}, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"
    return map_batches(table.select(F.col(id_col).alias("id"), "n_bytes", "media"), run, schema).withColumnRenamed("id", id_col)
