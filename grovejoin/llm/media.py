"""MPEG audio columns: framing, tags, variable-bitrate tables, checksums, durations and seek offsets.

A payload is carried losslessly in the main-data bytes of MPEG-2 Layer III mono frames of 576 samples: 576
payload bytes to a frame, each frame with its CRC-16 over header and side information. An ID3v2.4 tag
holds the unpadded length, and a first frame with a variable-bitrate table (`Xing`) holds frame and byte
counts and 100 seek points. The reader trusts none of this: it skips tags, searches for the next frame
header wherever one isn't confirmed (by its checksum, and by a header or the end behind it), and counts
durations from the frames it finds. It reads all three layers with their checksums, frames of free format (whose
size is the way to the next header like theirs), both kinds of variable-bitrate table, and ID3 tags 1, 2.2, 2.3 and
2.4, unsynchronised ones too.

Defined results: a null text is empty; an empty payload is one frame of padding; equal texts give equal
bytes; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

UNIT = 576

#: Fixed values of the format: bitrates in kbit/s by (version 1 or not, layer), sample rates in Hz by version bits.
BITRATES = {
    (True, 1): (0, 32, 64, 96, 128, 160, 192, 224, 256, 288, 320, 352, 384, 416, 448),
    (True, 2): (0, 32, 48, 56, 64, 80, 96, 112, 128, 160, 192, 224, 256, 320, 384),
    (True, 3): (0, 32, 40, 48, 56, 64, 80, 96, 112, 128, 160, 192, 224, 256, 320),
    (False, 1): (0, 32, 48, 56, 64, 80, 96, 112, 128, 144, 160, 176, 192, 224, 256),
    (False, 2): (0, 8, 16, 24, 32, 40, 48, 56, 64, 80, 96, 112, 128, 144, 160),
    (False, 3): (0, 8, 16, 24, 32, 40, 48, 56, 64, 80, 96, 112, 128, 144, 160),
}
RATES = {3: (44100, 48000, 32000), 2: (22050, 24000, 16000), 0: (11025, 12000, 8000)}
CRC_POLYNOMIAL, CRC_START = 0x8005, 0xFFFF


@dataclass(frozen=True)
class Frame:
    version: int  # 3: MPEG-1, 2: MPEG-2, 0: MPEG-2.5
    layer: int
    protected: bool
    bitrate: int  # kbit/s
    rate: int
    size: int
    samples: int
    side: int  # bytes of side information (Layer III)
    mono: bool = False
    extension: int = 0  # of joint stereo; 3 bits with its sign: 4 + the two bits, 0 for other modes
    pad: int = 0  # bytes


def parse_header(head: bytes) -> Frame | None:
    """The frame that 4 bytes announce, or None. A frame of free format, whose size no header tells, has size 0."""
    if len(head) < 4 or head[0] != 0xFF or head[1] & 0xE0 != 0xE0:
        return None
    version, layer = head[1] >> 3 & 3, 4 - (head[1] >> 1 & 3)
    rate_bits, index = head[2] >> 2 & 3, head[2] >> 4
    if version == 1 or layer == 4 or rate_bits == 3 or index == 15:
        return None
    first = version == 3
    rate, bitrate, pad = RATES[version][rate_bits], BITRATES[first, layer][index], head[2] >> 1 & 1
    mono, joint = head[3] >> 6 == 3, 4 + (head[3] >> 4 & 3) if head[3] >> 6 == 1 else 0
    if layer == 1:
        return Frame(version, layer, not head[1] & 1, bitrate, rate, (12_000 * bitrate // rate + pad) * 4 if bitrate else 0, 384, 0, mono, joint, 4 * pad)
    samples = 576 if layer == 3 and not first else 1152
    side = 0 if layer == 2 else (17 if mono else 32) if first else (9 if mono else 17)
    return Frame(version, layer, not head[1] & 1, bitrate, rate, samples // 8 * 1000 * bitrate // rate + pad if bitrate else 0, samples, side, mono, joint, pad)


def _crc_table() -> list[int]:
    table = []
    for byte in range(256):
        value = byte << 8
        for _ in range(8):
            value = (value << 1 ^ CRC_POLYNOMIAL if value & 0x8000 else value << 1) & 0xFFFF
        table.append(value)
    return table


_CRC = _crc_table()


def crc16(data: bytes, bits: int | None = None) -> int:
    """Of the first `bits` bits, or of all bytes."""
    value = CRC_START
    whole = len(data) if bits is None else bits // 8
    for byte in data[:whole]:
        value = (value << 8 & 0xFF00) ^ _CRC[value >> 8 ^ byte]
    if bits is not None:
        for k in range(bits % 8):
            one = value >> 15 ^ data[whole] >> (7 - k) & 1
            value = (value << 1 ^ CRC_POLYNOMIAL * one) & 0xFFFF
    return value


#: Fixed values of the format: bits of the allocation of each subband in Layer II, as runs of (bits, subbands), by table.
ALLOCATION_BITS = {
    "many, 27": ((4, 11), (3, 12), (2, 4)), "many, 30": ((4, 11), (3, 12), (2, 7)), "few, 8": ((4, 2), (3, 6)), "few, 12": ((4, 2), (3, 10)), "low rates": ((4, 4), (3, 7), (2, 19)),
}


def allocation_table(frame: Frame) -> tuple:
    """The Layer II table that version, sample rate and bitrate a channel choose."""
    if frame.version != 3:
        return ALLOCATION_BITS["low rates"]
    each = frame.bitrate // (1 if frame.mono else 2)
    if each == 0 or 56 <= each <= 80 or frame.rate == 48000 and each >= 56:
        return ALLOCATION_BITS["many, 27"]
    if each >= 96:
        return ALLOCATION_BITS["many, 30"]
    return ALLOCATION_BITS["few, 12" if frame.rate == 32000 else "few, 8"]


def protected_bits(body: bytes, frame: Frame) -> int:
    """How many bits behind the checksum it covers: side information (III), allocation (I), allocation and its selectors (II)."""
    if frame.layer == 3:
        return 8 * frame.side
    channels = 1 if frame.mono else 2
    bound = 4 * (frame.extension - 3) if frame.extension else 32
    if frame.layer == 1:
        return 4 * (32 if frame.mono else 2 * min(bound, 32) + 32 - min(bound, 32))
    widths = [w for w, n in allocation_table(frame) for _ in range(n)]
    at = selectors = 0
    word, length = int.from_bytes(body[:64], "big"), 8 * len(body[:64])
    for band, width in enumerate(widths):
        for _ in range(channels if band < bound else 1):
            if at + width > length:
                return at
            filled = word >> (length - at - width) & (1 << width) - 1
            at += width
            # beyond the bound both channels share an allocation but have a selector each
            selectors += 2 * (filled > 0) * (channels if band >= bound else 1)
    return at + selectors


def checksum_holds(data: bytes, at: int, frame: Frame) -> bool:
    """The stored CRC-16 of a protected frame covers the header's last 2 bytes and what protected_bits() says."""
    if not frame.protected:
        return True
    body = data[at + 6 : at + 6 + max(64, frame.side)]
    covered = protected_bits(body, frame)
    if covered > 8 * len(body):
        return False
    return crc16(data[at + 2 : at + 4] + body, 16 + covered) == int.from_bytes(data[at + 4 : at + 6], "big")


@dataclass
class Media:
    tags: dict[str, str] = field(default_factory=dict)
    offsets: list[int] = field(default_factory=list)
    frames: list[Frame] = field(default_factory=list)
    table: dict | None = None
    bad_checksums: int = 0
    skipped: int = 0

    @property
    def seconds(self) -> Fraction:
        return sum((Fraction(f.samples, f.rate) for f in self.frames), Fraction()) if len({f.rate for f in self.frames}) > 1 else Fraction(sum(f.samples for f in self.frames), self.frames[0].rate) if self.frames else Fraction()


def _syncsafe(n: int) -> bytes:
    return bytes(n >> s & 0x7F for s in (21, 14, 7, 0))


def _unsyncsafe(b: bytes) -> int:
    return b[0] << 21 | b[1] << 14 | b[2] << 7 | b[3]


def _text(raw: bytes) -> str:
    """A text frame's value: the first byte names its encoding."""
    how = {0: "latin-1", 1: "utf-16", 2: "utf-16-be", 3: "utf-8"}.get(raw[0] if raw else 0, "latin-1")
    return raw[1:].decode(how, "replace")


def read_tag(data: bytes) -> tuple[dict[str, str], int]:
    """Text frames of an ID3v2 tag at the start (user text by its description), and the bytes it takes."""
    if data[:3] != b"ID3" or len(data) < 10:
        return {}, 0
    version, flags, end, tags = data[3], data[5], 10 + _unsyncsafe(data[6:10]), {}
    body, at = data[10:end], 0
    if flags & 0x80 and version < 4:  # unsynchronised as a whole: a zero byte stands behind each 255
        body = body.replace(b"\xff\x00", b"\xff")
    if flags & 0x40 and version > 2:  # an extended header
        at = _unsyncsafe(body[:4]) if version == 4 else 4 + int.from_bytes(body[:4], "big")
    head, letters = (6, 3) if version == 2 else (10, 4)
    while at + head <= len(body) and body[at]:
        told = body[at + letters : at + 2 * letters]
        size = _unsyncsafe(told) if version == 4 else int.from_bytes(told, "big")
        name, raw = body[at : at + letters].decode("latin-1"), body[at + head : at + head + size]
        if version == 4 and body[at + 9] & 2:
            raw = raw.replace(b"\xff\x00", b"\xff")
        if name[:1] == "T" and raw:
            value = _text(raw)
            if name in ("TXXX", "TXX"):
                name, _, value = value.partition("\0")
            tags[name] = value.rstrip("\0")
        at += head + size
    return tags, end + 10 * bool(flags & 0x10 and version == 4)


def read_old_tag(data: bytes) -> dict[str, str]:
    """Fields of the 128 bytes at the end that begin with TAG."""
    if len(data) < 128 or data[-128:-125] != b"TAG":
        return {}
    fields, at, out = (("title", 30), ("artist", 30), ("album", 30), ("year", 4), ("comment", 30)), len(data) - 125, {}
    for name, size in fields:
        out[name] = data[at : at + size].split(b"\0")[0].decode("latin-1").rstrip()
        at += size
    if data[at - 2] == 0 and data[at - 1]:
        out["track"] = str(data[at - 1])
    return {k: v for k, v in out.items() if v} | {"genre": str(data[at])}


def free_size(data: bytes, at: int, frame: Frame) -> int:
    """Bytes of a frame of free format: the way to the next header of its kind, less what padding makes of it; 0 if none comes."""
    head, nxt = data[at : at + 4], at + 4 + frame.side
    while (nxt := data.find(head[:2], nxt)) >= 0:
        if nxt + 4 <= len(data) and data[nxt + 2] & 0xFC == head[2] & 0xFC:
            return nxt - at
        nxt += 1
    return 0


def parse_media(data: bytes) -> Media:
    out = Media()
    out.tags, at = read_tag(data)
    audio_end = at
    known: dict[bytes, Frame | None] = {}
    sums: dict[bytes, int] = {}
    n, confirmed, free = len(data), False, 0
    while at + 4 <= n:
        head = data[at : at + 4]
        frame = known[head] if head in known else known.setdefault(head, parse_header(head))
        size = frame.size if frame is not None else 0
        if frame is not None and not size:
            way = free or free_size(data, at, frame) - frame.pad
            size = way + frame.pad if way > 0 else n - at  # the last one goes to the end
        good = frame is not None and at + size <= n
        if good and frame.protected:
            if frame.layer == 3:
                covered = head[2:] + data[at + 6 : at + 6 + frame.side]
                if covered not in sums:
                    sums[covered] = crc16(covered)
                good = sums[covered] == data[at + 4] << 8 | data[at + 5]
            else:
                good = checksum_holds(data, at, frame)
            out.bad_checksums += not good
        if good and not confirmed:
            behind = at + size
            good = behind == n or parse_header(data[behind : behind + 4]) is not None or data[behind : behind + 3] == b"TAG"
        if not good:
            if data[at : at + 3] == b"TAG" and n - at == 128:
                break
            nxt = data.find(b"\xff", at + 1)
            nxt = n if nxt < 0 else nxt
            out.skipped += nxt - at
            at, confirmed = nxt, False
            continue
        confirmed = True
        if not frame.size:
            free = size - frame.pad
        if not out.frames and out.table is None and (table := read_table(data, at, frame)):
            out.table = table
        else:
            out.offsets.append(at)
            out.frames.append(frame)
        at += size
        # a last frame of free format, whose size nothing tells, goes to the end and says nothing about a tag there
        audio_end = at if frame.size or at < n else audio_end
    if audio_end <= n - 128:  # bytes of a frame that spell a tag aren't one
        out.tags |= {k: v for k, v in read_old_tag(data).items() if k not in out.tags}
    return out


def _table_at(frame: Frame) -> int:
    return 4 + 2 * frame.protected + frame.side


def read_table(data: bytes, at: int, frame: Frame) -> dict | None:
    """The variable-bitrate table of a first frame: frames, bytes, quality, and points (100 of 256ths), or steps: bytes between evenly spaced places."""
    p = at + 36  # the second kind stands 32 bytes behind the header, whatever the frame
    if data[p : p + 4] == b"VBRI" and len(data) >= p + 26:
        number = lambda lo, size: int.from_bytes(data[p + lo : p + lo + size], "big")
        count, scale, width = number(18, 2), number(20, 2), number(22, 2)
        steps = [scale * number(26 + width * k, width) for k in range(count)]
        return {"quality": number(8, 2), "bytes": number(10, 4), "frames": number(14, 4), "frames_a_step": number(24, 2), "steps": steps}
    p = at + _table_at(frame)
    if data[p : p + 4] not in (b"Xing", b"Info"):
        return None
    flags, p, out = int.from_bytes(data[p + 4 : p + 8], "big"), p + 8, {}
    for bit, name, size in ((1, "frames", 4), (2, "bytes", 4), (4, "points", 100), (8, "quality", 4)):
        if flags & bit:
            out[name] = list(data[p : p + size]) if name == "points" else int.from_bytes(data[p : p + size], "big")
            p += size
    return out


# MPEG-2 Layer III, protected, 144 kbit/s, 16 kHz, mono: 648 bytes, of which 15 are header, checksum and side information
_HEADER = bytes([0xFF, 0xF2, 0xD8, 0xC0])
_SIZE, _SIDE = 648, bytes(9)
_PREFIX = _HEADER + crc16(_HEADER[2:] + _SIDE).to_bytes(2, "big") + _SIDE
_BODY = len(_PREFIX)


def padded(raw: bytes) -> bytes:
    return raw + b"\xff" * (-len(raw) % UNIT if raw else UNIT)


def encode_media(raw: bytes) -> bytes:
    """The stored form of a payload."""
    payload = padded(raw)
    k = len(payload) // UNIT
    frames = np.zeros((k, _SIZE), np.uint8)
    frames[:, :_BODY] = np.frombuffer(_PREFIX, np.uint8)
    frames[:, _BODY : _BODY + UNIT] = np.frombuffer(payload, np.uint8).reshape(k, UNIT)
    points = bytes(min(255, 256 * (1 + p * k // 100) // (k + 1)) for p in range(100))
    first = _PREFIX + b"Xing" + (7).to_bytes(4, "big") + k.to_bytes(4, "big") + ((k + 1) * _SIZE).to_bytes(4, "big") + points
    user = b"\x03payload_bytes\0" + str(len(raw)).encode()
    frame = b"TXXX" + _syncsafe(len(user)) + b"\0\0" + user
    return b"ID3\x04\0\0" + _syncsafe(len(frame)) + frame + first.ljust(_SIZE, b"\0") + frames.tobytes()


def decode_media(data: bytes, media: Media) -> bytes:
    """The padded payload, from the frames that the parser found."""
    if not media.offsets:
        return b""
    steps = np.diff(media.offsets)
    if len(steps) == 0 or (steps == _SIZE).all():
        block = np.frombuffer(data, np.uint8, len(media.offsets) * _SIZE, media.offsets[0]).reshape(-1, _SIZE)
        return block[:, _BODY : _BODY + UNIT].tobytes()
    return b"".join(data[o + _BODY : o + _BODY + UNIT] for o in media.offsets)


def seek_points(media: Media, start: int, total: int) -> list[int]:
    """The 100 points (256ths of the bytes) that the frames found give: where each hundredth of the duration begins."""
    n = len(media.offsets)
    return [min(255, 256 * (media.offsets[p * n // 100] - start) // total) for p in range(100)]


def described_format(media: Media) -> str:
    """Versions and layers of the frames found."""
    kinds = sorted({(f.version, f.layer) for f in media.frames}, reverse=True)
    return "+".join(f"mpeg{ {3: '1', 2: '2', 0: '2.5'}[version]}-layer{layer}" for version, layer in kinds)


def describe(text: str | None) -> dict:
    raw = (text or "").encode()
    stored = encode_media(raw)
    media = parse_media(stored)
    payload = decode_media(stored, media)
    if payload != padded(raw) or media.tags.get("payload_bytes") != str(len(raw)) or media.table["frames"] != len(media.frames):
        raise ValueError("the stored media doesn't give its payload back")
    start = media.offsets[0] - _SIZE  # of the frame with the table
    if media.table["bytes"] != len(stored) - start or media.table["points"] != seek_points(media, start, len(stored) - start):
        raise ValueError("the table of the stored media doesn't tell its frames")
    seconds = media.seconds
    rates = ",".join(str(b) for b in sorted({f.bitrate for f in media.frames}))
    tags = ",".join(f"{k}:{v}" for k, v in sorted(media.tags.items()))
    sums = zlib.crc32(np.array(media.offsets, "<i8").tobytes())
    return {
        "n_bytes": len(raw), "payload_bytes": len(payload), "payload_sha256": hashlib.sha256(payload).hexdigest(), "tail_crc32": zlib.crc32(payload[-32:]),
        "media_bytes": len(stored), "media_sha256": hashlib.sha256(stored).hexdigest(),
        "feature": f"{described_format(media)};frames={len(media.frames)};rate={media.frames[0].rate};samples={sum(f.samples for f in media.frames)};seconds={seconds.numerator}/{seconds.denominator};bad_checksums={media.bad_checksums};skipped={media.skipped};seek_crc32={sums};kbits={rates};protected={sum(f.protected for f in media.frames)};tags={tags};table_frames={media.table['frames']};table_bytes={media.table['bytes']};points_crc32={zlib.crc32(bytes(media.table['points']))}",
        "n_frames": len(media.frames), "duration_numerator": seconds.numerator, "duration_denominator": seconds.denominator,
    }


_LONGS = ("n_bytes", "payload_bytes", "tail_crc32", "media_bytes", "n_frames", "duration_numerator", "duration_denominator")
_TEXTS = ("payload_sha256", "media_sha256", "feature")


def media_features(docs: DataFrame) -> DataFrame:
    """A row per document; narrow, a document at a time."""
    names = ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "n_frames", "duration_numerator", "duration_denominator"]
    arrow = pa.schema([(n, pa.string() if n in _TEXTS else pa.int64()) for n in names])

    def described(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(0).to_pylist()
            yield pa.RecordBatch.from_pylist([{"doc_id": d} | describe(batch.column(1)[i].as_py()) for i, d in enumerate(ids)], arrow)

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(described, ", ".join(f"{n} {'string' if n in _TEXTS else 'long'}" for n in names))


def media_column(docs: DataFrame) -> DataFrame:
    """doc_id, media (stored bytes) and seek_offsets (byte offset of each frame)."""
    arrow = pa.schema([("doc_id", pa.int64()), ("media", pa.binary()), ("seek_offsets", pa.list_(pa.int64()))])

    def stored(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i, d in enumerate(batch.column(0).to_pylist()):
                data = encode_media((batch.column(1)[i].as_py() or "").encode())
                yield pa.RecordBatch.from_pylist([{"doc_id": d, "media": data, "seek_offsets": parse_media(data).offsets}], arrow)

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(stored, "doc_id long, media binary, seek_offsets array<long>")
