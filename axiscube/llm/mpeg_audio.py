"""MPEG audio columns: streams of Layer III frames that carry bytes, and a reader of any MPEG audio stream.

The reader skips an ID3v2 tag, resynchronises on frame headers (a header counts if the next frame's follows
where it should, or the stream or its tail tag does), parses Xing, Info and VBRI tables, verifies the CRC-16 checksums of
protected frames of all three layers, and gives exact durations and the byte offset of each frame. Any bytes can be read; a frame too short
for what its checksum covers fails it, and tables cut short keep the entries that are whole. The writer stores a payload
losslessly: 192 bytes in the main data of each frame, behind an all-zero side information, which decoders play as silence.
"""

from __future__ import annotations

import re
import struct
from dataclasses import dataclass, field
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from .common import map_columns, texts_of

UNIT = 192
# Fixed values of the MPEG audio formats: bit rates in kbit/s by (low-rate version, layer), sample rates of version 1, samples a frame.
RATES = {
    (False, 1): (0, 32, 64, 96, 128, 160, 192, 224, 256, 288, 320, 352, 384, 416, 448),
    (False, 2): (0, 32, 48, 56, 64, 80, 96, 112, 128, 160, 192, 224, 256, 320, 384),
    (False, 3): (0, 32, 40, 48, 56, 64, 80, 96, 112, 128, 160, 192, 224, 256, 320),
    (True, 1): (0, 32, 48, 56, 64, 80, 96, 112, 128, 144, 160, 176, 192, 224, 256),
    (True, 2): (0, 8, 16, 24, 32, 40, 48, 56, 64, 80, 96, 112, 128, 144, 160),
    (True, 3): (0, 8, 16, 24, 32, 40, 48, 56, 64, 80, 96, 112, 128, 144, 160),
}
HERTZ = (44100, 48000, 32000)
VERSIONS = {3: 1, 2: 2, 0: 4}  # version bits: the divisor of HERTZ
JOINT, MONO = 1, 3
# Of Layer II, how many subbands in a row have allocations of so many bits.
WIDTHS = {
    "low rate": ((4, 4), (7, 3), (19, 2)),
    "8": ((2, 4), (6, 3)),
    "12": ((2, 4), (10, 3)),
    "27": ((11, 4), (12, 3), (4, 2)),
    "30": ((11, 4), (12, 3), (7, 2)),
}


@dataclass
class Header:
    version: int
    layer: int
    protected: bool
    kbps: int
    hertz: int
    padding: int
    mode: int
    size: int
    samples: int
    extension: int = 0

    @property
    def channels(self) -> int:
        return 1 if self.mode == MONO else 2

    def bound(self, subbands: int) -> int:
        """The first subband whose allocation the channels share."""
        return min(subbands, 4 * self.extension + 4) if self.mode == JOINT else subbands

    @property
    def side(self) -> int:
        """Bytes of Layer III side information."""
        if self.version == 1:
            return 17 if self.mode == MONO else 32
        return 9 if self.mode == MONO else 17


_headers: dict[int, Header | None] = {}


def header(word: int) -> Header | None:
    """The frame header of 32 bits, or None if it is none (free format counts as none, as it states no size)."""
    if word in _headers:
        return _headers[word]
    got = None
    version, layer, rate, hertz = (word >> 19) & 3, (word >> 17) & 3, (word >> 12) & 15, (word >> 10) & 3
    if word >> 21 == 0x7FF and version != 1 and layer and rate not in (0, 15) and hertz != 3 and word & 3 != 2:
        layer, part = 4 - layer, VERSIONS[version]
        kbps, hz, pad = RATES[(part > 1, layer)][rate], HERTZ[hertz] // part, (word >> 9) & 1
        samples = 384 if layer == 1 else 576 if layer == 3 and part > 1 else 1152
        size = (12000 * kbps // hz + pad) * 4 if layer == 1 else samples // 8 * 1000 * kbps // hz + pad
        got = Header(part, layer, not (word >> 16) & 1, kbps, hz, pad, (word >> 6) & 3, size, samples, (word >> 4) & 3)
    if len(_headers) < 1 << 16:
        _headers[word] = got
    return got


def crc16(data: bytes, crc: int = 0xFFFF, bits: int | None = None) -> int:
    """The checksum of protected frames over the first `bits` bits (all): polynomial x^16 + x^15 + x^2 + 1."""
    left = 8 * len(data) if bits is None else bits
    for byte in data:
        crc ^= byte << 8 if left >= 8 else (byte & (0xFF00 >> left)) << 8
        for _ in range(max(0, min(8, left))):
            crc = ((crc << 1) ^ 0x8005 if crc & 0x8000 else crc << 1) & 0xFFFF
        left -= 8
    return crc


def layer2_widths(h: Header) -> list[int]:
    """Bits of the allocation of each subband of Layer II."""
    rate = h.kbps // h.channels
    if h.version > 1:
        kind = "low rate"
    elif rate <= 48:
        kind = "12" if h.hertz == 32000 else "8"
    else:
        kind = "27" if h.hertz == 48000 or rate <= 80 else "30"
    return [width for count, width in WIDTHS[kind] for _ in range(count)]


def covered_bits(frame: bytes, h: Header) -> int | None:
    """Bits after the checksum that it covers besides the header: side information (III), allocations (I), allocations and the selection of scale factors (II). None if the frame ends before."""
    room = 8 * (len(frame) - 6)
    if h.layer == 3:
        n = 8 * h.side
    elif h.layer == 1:
        bound = h.bound(32)
        n = 4 * (bound * h.channels + 32 - bound)
    else:
        widths = layer2_widths(h)
        bound = h.bound(len(widths))
        n = sum(w * (h.channels if sb < bound else 1) for sb, w in enumerate(widths))
        if n > room:
            return None
        field, at = int.from_bytes(frame[6:], "big"), room
        for sb, width in enumerate(widths):
            for _ in range(h.channels if sb < bound else 1):
                at -= width
                if (field >> at) & ((1 << width) - 1):  # a shared allocation has a selection for each channel
                    n += 2 if sb < bound else 2 * h.channels
    return n if n <= room else None


_checks: dict[tuple[bytes, int], int] = {}


def checksum_holds(frame: bytes, h: Header) -> bool:
    bits = covered_bits(frame, h)
    if bits is None:
        return False
    key = frame[2:4] + frame[6 : 6 + (bits + 7) // 8], 16 + bits
    if key not in _checks:
        if len(_checks) > 1 << 12:
            _checks.clear()
        _checks[key] = crc16(key[0], bits=key[1])
    return _checks[key] == int.from_bytes(frame[4:6], "big")


def _syncsafe(n: int) -> bytes:
    return bytes((n >> s) & 127 for s in (21, 14, 7, 0))


def _word(kbps: int, pad: int = 0) -> int:
    """A protected version 1, Layer III, 48 kHz, mono header."""
    return 0x7FF << 21 | 3 << 19 | 1 << 17 | RATES[(False, 3)].index(kbps) << 12 | 1 << 10 | pad << 9 | MONO << 6


# 240 and 288 bytes a frame: 4 of header, 2 of checksum, 17 of side information, 192 of payload, the rest zero.
_KBPS = (80, 96)
_PREFIX = {k: (w := struct.pack(">I", _word(k))) + struct.pack(">H", crc16(w[2:] + bytes(17))) + bytes(17) for k in _KBPS}


def frame_bytes(payload: bytes) -> bytes:
    """The payload, a multiple of 192 bytes, as a variable-bitrate stream: every fourth frame has the higher rate."""
    n = len(payload) // UNIT
    block = np.frombuffer(payload, np.uint8).reshape(n, UNIT)
    slots = np.zeros((n, header(_word(96)).size), np.uint8)
    high = np.arange(n) % 4 == 3
    for k, pick in zip(_KBPS, (~high, high), strict=True):
        slots[pick, : len(_PREFIX[k])] = np.frombuffer(_PREFIX[k], np.uint8)
    at = len(_PREFIX[80])
    slots[:, at : at + UNIT] = block
    small = header(_word(80)).size
    mask = np.ones(slots.shape, bool)
    mask[~high, small:] = False
    sizes = np.where(high, slots.shape[1], small)
    body = slots[mask].tobytes()
    # The first frame holds the table: frames, bytes, and 100 seek points in 256ths of the stream.
    offsets = np.r_[0, np.cumsum(sizes)] + small
    total = int(offsets[-1])
    toc = bytes(min(255, int(256 * offsets[p * n // 100] // total)) for p in range(100))
    table = b"Xing" + struct.pack(">III", 7, n, total) + toc
    first = (_PREFIX[80] + table).ljust(small, b"\0")
    return first + body


def encode(text: bytes) -> bytes:
    """A text as a stream with an ID3v2 tag that states its unpadded length; equal texts give equal streams."""
    size = max(UNIT, -(-len(text) // UNIT) * UNIT)
    note = b"\0n_bytes\0" + str(len(text)).encode()
    tag = b"TXXX" + struct.pack(">I", len(note)) + b"\0\0" + note
    return b"ID3\x03\0\0" + _syncsafe(len(tag)) + tag + frame_bytes(text.ljust(size, b" "))


@dataclass
class Stream:
    """What the reader found."""

    offsets: list[int] = field(default_factory=list)
    headers: list[Header] = field(default_factory=list)
    table: dict = field(default_factory=dict)
    tags: dict = field(default_factory=dict)
    checked: int = 0
    bad: int = 0
    skipped: int = 0  # bytes that belong to no frame or tag

    @property
    def seconds(self) -> Fraction:
        """The exact duration of the audio frames."""
        count: dict[tuple[int, int], int] = {}
        for h in self.headers:
            count[h.samples, h.hertz] = count.get((h.samples, h.hertz), 0) + 1
        return sum((Fraction(n * s, hz) for (s, hz), n in count.items()), Fraction(0))


def read(data: bytes) -> Stream:
    """Parse a stream; bytes that are no frame are skipped until headers agree again. Empty data has no frames."""
    out, at, end = Stream(), 0, len(data)
    while data[at : at + 3] == b"ID3" and at + 10 <= end:
        size = int.from_bytes(bytes([data[at + 6]]), "big") << 21 | data[at + 7] << 14 | data[at + 8] << 7 | data[at + 9]
        _id3(data[at + 10 : at + 10 + size], data[at + 3], out.tags)
        at += 10 + size + 10 * bool(data[at + 5] & 16)
    tail = end - 128 if end - at >= 128 and data[end - 128 : end - 125] == b"TAG" else -1
    synced = False
    while at + 4 <= end:
        if at == tail:  # a tag stands where frames end; the same bytes within a frame are its own
            out.tags["id3v1_title"] = data[at + 3 : at + 33].rstrip(b"\0 ").decode("latin-1")
            at = end
            break
        h = header(int.from_bytes(data[at : at + 4], "big"))
        if h is None or at + h.size > end:
            h = None
        elif not synced:
            nxt = at + h.size
            follow = header(int.from_bytes(data[nxt : nxt + 4], "big")) if nxt + 4 <= end else None
            if nxt not in (end, tail) and (follow is None or (follow.version, follow.layer, follow.hertz) != (h.version, h.layer, h.hertz)):
                h = None
        if h is None:
            synced = False
            nxt = data.find(b"\xff", at + 1, end)
            nxt = end if nxt < 0 else nxt
            nxt = tail if at < tail < nxt else nxt
            out.skipped += nxt - at
            at = nxt
            continue
        synced = True
        if h.protected:
            out.checked += 1
            out.bad += not checksum_holds(data[at : at + h.size], h)
        if not out.offsets and not out.table and (table := _vbr_table(data[at : at + h.size], h)):
            out.table = table
        else:
            out.offsets.append(at)
            out.headers.append(h)
        at += h.size
    out.skipped += max(0, end - at)
    return out


def _id3(body: bytes, version: int, tags: dict) -> None:
    at = 0
    while at + 10 <= len(body) and body[at] and version in (3, 4):
        name, size = body[at : at + 4].decode("latin-1"), int.from_bytes(body[at + 4 : at + 8], "big")
        if version == 4:
            size = body[at + 4] << 21 | body[at + 5] << 14 | body[at + 6] << 7 | body[at + 7]
        value = body[at + 10 : at + 10 + size]
        if name == "TXXX" and value:
            key, _, text = value[1:].partition(b"\0")
            tags[key.decode("latin-1")] = text.decode("latin-1")
        elif value:
            tags[name] = value[1:].decode("latin-1").rstrip("\0")
        at += 10 + size


def _vbr_table(frame: bytes, h: Header) -> dict:
    """The Xing or Info table after the side information, or the VBRI table 32 bytes after the header."""
    at = 4 + 2 * h.protected + h.side
    if h.layer == 3 and frame[at : at + 4] in (b"Xing", b"Info"):
        out, flags = {"kind": frame[at : at + 4].decode()}, int.from_bytes(frame[at + 4 : at + 8], "big")
        at += 8
        for bit, name in ((1, "frames"), (2, "bytes")):
            if flags & bit:
                out[name] = int.from_bytes(frame[at : at + 4], "big")
                at += 4
        if flags & 4:
            out["toc"] = list(frame[at : at + 100])
        return out
    if h.layer == 3 and frame[36:40] == b"VBRI" and len(frame) >= 62:
        _, _, _, size, frames, entries, scale, width, per = struct.unpack(">HHHIIHHHH", frame[40:62])
        whole = min(entries, (len(frame) - 62) // width if width else 0)
        points = [int.from_bytes(frame[62 + i * width : 62 + (i + 1) * width], "big") * scale for i in range(whole)]
        return {"kind": "VBRI", "bytes": size, "frames": frames, "seek": points, "per": per}
    return {}


def payload_of(data: bytes, stream: Stream | None = None) -> bytes:
    """The stored bytes, padding included, of a stream that encode made; frames that have no room for them hold none."""
    s = stream or read(data)
    start = len(_PREFIX[80])
    at = np.array([o for o, h in zip(s.offsets, s.headers, strict=True) if h.size >= start + UNIT], np.int64) + start
    return np.frombuffer(data, np.uint8)[at[:, None] + np.arange(UNIT)].tobytes() if len(at) else b""


def feature(s: Stream) -> str:
    """Frames, exact duration, table, checksums and ten frame seek offsets as one string."""
    n = len(s.offsets)
    t = s.seconds
    rates = sorted({h.kbps for h in s.headers})
    seek = [s.offsets[p * n // 10] for p in range(10)] if n else []
    return (
        f"frames={n};seconds={t.numerator}/{t.denominator};kbps={'-'.join(map(str, rates))};table={s.table.get('kind', 'none')}:{s.table.get('frames', 0)};"
        f"crc={s.checked - s.bad}/{s.checked};skipped={s.skipped};seek={'-'.join(map(str, seek))}"
    )


def add_media(docs: DataFrame, out: str = "media", text_col: str = "text") -> DataFrame:
    """docs with each whole text stored as an MPEG audio stream; null counts as empty, which takes one frame of spaces. A column of that name is replaced."""
    return map_columns(docs, lambda b: {out: pa.array([encode(t or b"") for t in texts_of(b, text_col)], pa.binary())}, {out: T.BinaryType()})


_NUMBER = re.compile("[0-9]{1,18}")
INFO = T.StructType(
    [
        T.StructField("n_bytes", T.LongType()),
        T.StructField("payload", T.BinaryType()),
        T.StructField("duration_us", T.LongType()),
        T.StructField("frames", T.LongType()),
        T.StructField("offsets", T.ArrayType(T.LongType())),
        T.StructField("bad_checksums", T.LongType()),
        T.StructField("feature", T.StringType()),
    ]
)


def read_media(df: DataFrame, media: str = "media") -> DataFrame:
    """df with what the reader finds in each stream, as the columns of INFO. A null stream has no frames, an empty payload and n_bytes null."""
    from pyspark.sql.pandas.types import to_arrow_type

    kinds = {f.name: to_arrow_type(f.dataType) for f in INFO.fields}

    def work(batch: pa.RecordBatch):
        rows = []
        for data in texts_of(batch, media):
            s = read(data or b"")
            n = s.tags.get("n_bytes", "")
            rows.append((int(n) if _NUMBER.fullmatch(n) else None, payload_of(data or b"", s), int(s.seconds * 1_000_000), len(s.offsets), s.offsets, s.bad, feature(s)))
        return {name: pa.array([r[i] for r in rows], kinds[name]) for i, name in enumerate(kinds)}

    return map_columns(df, work, {f.name: f.dataType for f in INFO.fields})
