"""Media column of MPEG audio streams: writing a payload into one, and reading any stream back.

Written streams are Layer III, 48 kHz, mono, with checksums: an ID3v2 tag that holds the payload's
length, a frame with a variable-bitrate table (frames, bytes, 100 seek points), then silent frames
whose ancillary bytes carry the payload. Every frame takes the least bitrate that holds what is left,
so at 48 kHz frames have whole lengths without padding slots.

The reader skips ID3v2 and trailing ID3v1 tags, searches for a header whose frame length leads to
another header (resynchronising after damage), reads Xing/Info and VBRI tables, checks each
frame's CRC over the protected bits, and gives exact durations (samples over rate as a fraction) and
the byte offset of every frame.

Defined cases: a null text is an empty payload of 64 zero bytes; streams without a frame have zero
duration and no offsets; rows are independent, so repeated rows repeat; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import zlib
from dataclasses import dataclass, field
from fractions import Fraction

from pyspark.sql import DataFrame

from .common import by_batch, pick

# Fixed values of the MPEG audio format (ISO/IEC 11172-3 and 13818-3): kbit/s by index 1..14,
# sampling rates by version and index, samples a frame, side information bytes of Layer III.
KBITS = {
    (1, 1): (32, 64, 96, 128, 160, 192, 224, 256, 288, 320, 352, 384, 416, 448),
    (1, 2): (32, 48, 56, 64, 80, 96, 112, 128, 160, 192, 224, 256, 320, 384),
    (1, 3): (32, 40, 48, 56, 64, 80, 96, 112, 128, 160, 192, 224, 256, 320),
    (2, 1): (32, 48, 56, 64, 80, 96, 112, 128, 144, 160, 176, 192, 224, 256),
    (2, 2): (8, 16, 24, 32, 40, 48, 56, 64, 80, 96, 112, 128, 144, 160),
    (2, 3): (8, 16, 24, 32, 40, 48, 56, 64, 80, 96, 112, 128, 144, 160),
}
RATES = {1: (44100, 48000, 32000), 2: (22050, 24000, 16000), 25: (11025, 12000, 8000)}
SAMPLES = {(1, 1): 384, (1, 2): 1152, (1, 3): 1152, (2, 1): 384, (2, 2): 1152, (2, 3): 576}
SIDE = {(1, False): 32, (1, True): 17, (2, False): 17, (2, True): 9}
TAG_OWNER = b"payload-bytes"

RATE, MONO_SIDE = 48000, SIDE[1, True]
BODY = 4 + 2 + MONO_SIDE  # header, checksum, side information
ROOM = {k: 3 * k - BODY for k in KBITS[1, 3]}  # 144 * kbit/s * 1000 / 48000 = 3 * kbit/s bytes a frame


def _crc_table() -> list[int]:
    table = []
    for b in range(256):
        c = b << 8
        for _ in range(8):
            c = (c << 1 ^ 0x8005 if c & 0x8000 else c << 1) & 0xFFFF
        table.append(c)
    return table


CRC = _crc_table()


def crc16(data: bytes, crc: int = 0xFFFF) -> int:
    """The format's checksum: polynomial 0x8005, all ones at the start."""
    for b in data:
        crc = (crc << 8 & 0xFFFF) ^ CRC[crc >> 8 ^ b]
    return crc


def syncsafe(n: int) -> bytes:
    return bytes(n >> s & 0x7F for s in (21, 14, 7, 0))


def from_syncsafe(b: bytes) -> int:
    return b[0] << 21 | b[1] << 14 | b[2] << 7 | b[3]


@dataclass(frozen=True)
class Header:
    version: int  # 1, 2 or 25 (the 2.5 extension)
    layer: int
    protected: bool
    kbits: int
    rate: int
    mono: bool
    length: int
    samples: int

    @property
    def side(self) -> int:
        return SIDE[1 if self.version == 1 else 2, self.mono] if self.layer == 3 else 0


_headers: dict[bytes, Header | None] = {}


def header(data: bytes, at: int) -> Header | None:
    """The frame header at an offset, None if the bits there are none (free format is not taken)."""
    key = data[at : at + 4]
    if key not in _headers:
        if len(_headers) > 4096:
            _headers.clear()
        _headers[key] = _header(key)
    return _headers[key]


def _header(b: bytes) -> Header | None:
    if len(b) < 4 or b[0] != 0xFF or b[1] & 0xE0 != 0xE0:
        return None
    version = {0: 25, 2: 2, 3: 1}.get(b[1] >> 3 & 3)
    layer = 4 - (b[1] >> 1 & 3)
    index, rate_at = b[2] >> 4, b[2] >> 2 & 3
    if version is None or layer == 4 or index in (0, 15) or rate_at == 3:
        return None
    family = 1 if version == 1 else 2
    kbits, rate, samples = KBITS[family, layer][index - 1], RATES[version][rate_at], SAMPLES[family, layer]
    slot = b[2] >> 1 & 1
    length = (12 * kbits * 1000 // rate + slot) * 4 if layer == 1 else samples // 8 * kbits * 1000 // rate + slot
    return Header(version, layer, not b[1] & 1, kbits, rate, b[3] >> 6 == 3, length, samples)


def silent(kbits: int) -> bytes:
    """Header, checksum and side information of a silent frame."""
    top = bytes((0xFF, 0xFA, KBITS[1, 3].index(kbits) + 1 << 4 | 1 << 2, 0xC0))
    side = bytes(MONO_SIDE)
    return top + crc16(top[2:] + side).to_bytes(2, "big") + side


SILENT = {k: silent(k) for k in KBITS[1, 3]}


def write_stream(payload: bytes) -> bytes:
    """A stream whose ancillary bytes are the payload."""
    frames, at, most = [], 0, max(ROOM)
    while at < len(payload):
        left = len(payload) - at
        kbits = most if left >= ROOM[most] else min(k for k in ROOM if ROOM[k] >= left)
        part = payload[at : at + ROOM[kbits]]
        frames.append(SILENT[kbits] + part + bytes(ROOM[kbits] - len(part)))
        at += len(part)
    n_bytes = sum(map(len, frames))
    ends, total = [], 0
    for f in frames:
        ends.append(total)
        total += len(f)
    table_k = 64
    size = 3 * table_k + n_bytes
    points = bytes(min(255, (3 * table_k + ends[k * len(frames) // 100]) * 256 // size) if frames else 0 for k in range(100))
    xing = b"Xing" + (7).to_bytes(4, "big") + len(frames).to_bytes(4, "big") + size.to_bytes(4, "big") + points
    first = SILENT[table_k] + xing + bytes(ROOM[table_k] - len(xing))
    private = TAG_OWNER + b"\0" + len(payload).to_bytes(8, "big")
    tag = b"PRIV" + syncsafe(len(private)) + b"\0\0" + private
    return b"".join([b"ID3\x04\0\0", syncsafe(len(tag)), tag, first, *frames])


@dataclass
class Stream:
    offsets: list[int] = field(default_factory=list)  # of audio frames, the seek table
    bodies: list[tuple[int, int]] = field(default_factory=list)  # ancillary bytes of silent frames
    tags: dict[str, bytes] = field(default_factory=dict)
    table: dict = field(default_factory=dict)
    samples: int = 0
    rate: int = 0
    bad_checksums: int = 0
    checked: int = 0
    resyncs: int = 0
    skipped: int = 0
    kbits: set[int] = field(default_factory=set)

    @property
    def duration(self) -> Fraction:
        return Fraction(self.samples, self.rate) if self.rate else Fraction(0)


def read_tags(data: bytes, tags: dict[str, bytes]) -> tuple[int, int]:
    """Parse tags at both ends; where audio begins and ends."""
    begin, end = 0, len(data)
    while data[begin : begin + 3] == b"ID3" and begin + 10 <= end:
        size, major = from_syncsafe(data[begin + 6 : begin + 10]), data[begin + 3]
        at, stop = begin + 10, min(begin + 10 + size, end)
        while at + 10 <= stop and data[at : at + 4].isalnum() and major >= 3:
            raw = data[at + 4 : at + 8]
            n = from_syncsafe(raw) if major == 4 else int.from_bytes(raw, "big")
            tags[data[at : at + 4].decode("latin-1")] = data[at + 10 : at + 10 + n]
            at += 10 + n
        begin = stop
    if end - begin >= 128 and data[end - 128 : end - 125] == b"TAG":
        tags["ID3v1"] = data[end - 125 : end]
        end -= 128
    return begin, end


def read_table(data: bytes, at: int, h: Header) -> dict:
    """A variable-bitrate table inside a frame, empty if there is none."""
    x = at + 4 + h.side
    for begin in (x, x + 2):
        if data[begin : begin + 4] in (b"Xing", b"Info"):
            flags, p = int.from_bytes(data[begin + 4 : begin + 8], "big"), begin + 8
            out: dict = {"kind": data[begin : begin + 4].decode()}
            for bit, name in ((1, "frames"), (2, "bytes")):
                if flags & bit:
                    out[name] = int.from_bytes(data[p : p + 4], "big")
                    p += 4
            if flags & 4:
                out["points"] = list(data[p : p + 100])
            return out
    v = at + 36
    if data[v : v + 4] == b"VBRI":
        num = lambda a, n: int.from_bytes(data[v + a : v + a + n], "big")
        entries, scale, width = num(18, 2), num(20, 2), num(22, 2)
        return {"kind": "VBRI", "bytes": num(10, 4), "frames": num(14, 4), "points": [num(26 + i * width, width) * scale for i in range(entries)] if 1 <= width <= 4 else []}
    return {}


def protected_bits(data: bytes, at: int, h: Header) -> bytes | None:
    """What a Layer III checksum covers; other layers' allocation bits are not decoded here."""
    return data[at + 2 : at + 4] + data[at + 6 : at + 6 + h.side] if h.layer == 3 else None


def read_stream(data: bytes) -> Stream:
    s = Stream()
    at, end = read_tags(data, s.tags)
    sure, seen = False, {}
    while at + 4 <= end:
        h = header(data, at)
        if h and (sure or at + h.length == end or (at + h.length + 4 <= end and header(data, at + h.length))) and at + h.length <= end:
            sure = True
            first = not s.offsets and not s.table
            if first:
                s.table = read_table(data, at, h)
            if h.protected and h.layer == 3:
                bits = protected_bits(data, at, h)
                if bits not in seen:
                    seen[bits] = crc16(bits)
                s.checked += 1
                s.bad_checksums += seen[bits] != int.from_bytes(data[at + 4 : at + 6], "big")
            if not (first and s.table):
                s.offsets.append(at)
                s.samples += h.samples
                s.rate = s.rate or h.rate
                s.kbits.add(h.kbits)
                body = at + 4 + 2 * h.protected + h.side
                if h.layer == 3 and not any(data[body - h.side : body]):
                    s.bodies.append((body, at + h.length))
            at += h.length
            continue
        s.resyncs += sure
        sure = False
        to = data.find(b"\xff", at + 1, end)
        to = end if to < 0 else to
        s.skipped += to - at
        at = to
    return s


def stored_payload(data: bytes, s: Stream) -> bytes:
    """The payload that ``write_stream`` stored."""
    owner, _, size = s.tags.get("PRIV", b"").partition(b"\0")
    n = int.from_bytes(size, "big") if owner == TAG_OWNER else 0
    return b"".join(data[a:b] for a, b in s.bodies)[:n]


def feature(s: Stream) -> str:
    d = s.duration
    seek = zlib.crc32(b"".join(o.to_bytes(8, "little") for o in s.offsets))
    return f"frames={len(s.offsets)};samples={s.samples};duration={d.numerator}/{d.denominator};kbits={min(s.kbits, default=0)}-{max(s.kbits, default=0)};checked={s.checked};bad={s.bad_checksums};table={s.table.get('kind', '')}:{s.table.get('frames', 0)}:{s.table.get('bytes', 0)};seek_crc32={seek}"


def store(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", multiple: int = 64) -> DataFrame:
    """(doc_id, n_bytes, media): every text as a stream."""

    def work(ids: list, texts: list) -> dict:
        raw = [(t or "").encode("utf-8", "surrogatepass") for t in texts]
        return {"doc_id": ids, "n_bytes": [len(r) for r in raw], "media": [write_stream(r + bytes(max(1, -(-len(r) // multiple)) * multiple - len(r))) for r in raw]}

    return by_batch(pick(docs, doc_id=id_col, text=text_col), "doc_id long, n_bytes long, media binary", work, "doc_id", "text")


def inspect(media: DataFrame, id_col: str = "doc_id", media_col: str = "media") -> DataFrame:
    """Exact duration, seek offsets, checks and table of every stream in a binary column."""
    schema = "doc_id long, samples long, rate int, frames long, offsets array<long>, checked long, bad_checksums long, resyncs long, skipped long, table_kind string, table_frames long, payload binary"

    def work(ids: list, blobs: list) -> dict:
        read = [(b or b"", read_stream(b or b"")) for b in blobs]
        return {
            "doc_id": ids, "samples": [s.samples for _, s in read], "rate": [s.rate for _, s in read], "frames": [len(s.offsets) for _, s in read], "offsets": [s.offsets for _, s in read],
            "checked": [s.checked for _, s in read], "bad_checksums": [s.bad_checksums for _, s in read], "resyncs": [s.resyncs for _, s in read], "skipped": [s.skipped for _, s in read],
            "table_kind": [s.table.get("kind", "") for _, s in read], "table_frames": [s.table.get("frames", 0) for _, s in read], "payload": [stored_payload(b, s) for b, s in read],
        }

    return by_batch(pick(media, doc_id=id_col, media=media_col), schema, work, "doc_id", "media")


def digest(media: DataFrame, id_col: str = "doc_id", media_col: str = "media") -> DataFrame:
    """Digests of what is read back from a column of stored texts."""
    schema = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"

    def work(ids: list, sizes: list, blobs: list) -> dict:
        out: dict[str, list] = {part.split()[0]: [] for part in schema.split(", ")}
        for i, n, b in zip(ids, sizes, blobs):
            s = read_stream(b)
            payload = stored_payload(b, s)
            for k, v in (("doc_id", i), ("n_bytes", n), ("payload_bytes", len(payload)), ("payload_sha256", hashlib.sha256(payload).hexdigest()), ("tail_crc32", zlib.crc32(payload[-64:])), ("media_bytes", len(b)), ("media_sha256", hashlib.sha256(b).hexdigest()), ("feature", feature(s))):
                out[k].append(v)
        return out

    return by_batch(pick(media, doc_id=id_col, n_bytes="n_bytes", media=media_col), schema, work, "doc_id", "n_bytes", "media")
