"""Operator 6: MPEG audio as a media column.

Reading. Frame headers of MPEG 1, 2 and 2.5, layers I to III, are found by resynchronising: out of step, a header counts where the next one
follows at the distance it states, or the stream ends there; in step, one that has version, layer and sampling rate of the frame before it counts
by itself, so the last whole frame before damage is kept. Free-format frames, which state no bitrate, get their size from the distance
to the next header alike, where a third one confirms it or the stream ends. ID3v1 and ID3v2 tags (with unsynchronisation undone) and the Xing, Info and
VBRI tables of variable-bitrate streams are parsed, checksums of protected frames of all three layers are verified, and a row gets
its number of samples (without the encoder's delay and padding where the table states them), its duration in microseconds and the byte
offset of every frame for seeking.

Writing. Any payload can be stored losslessly: frames of layer III are silent, hold no coded sound, and carry the payload bytes in
the room that the format leaves for ancillary data; the bitrate of the last frame follows what is left, so the stream is a variable-bitrate
one with a seek table. The stored media live in a binary Parquet column in shared storage.

Defined results: null or empty media have no frames, duration 0 and no offsets; bytes that are no MPEG audio are counted as skipped; the
payload of media that this module did not write is null. A null text is an empty text. Repeated rows are treated each on their own.
"""

from __future__ import annotations

import hashlib
import json
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field, replace

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexigram.llm.shared import bounded_batches, materialize, table, text_or_empty

# Fixed values of the format: kbit/s by index 1 to 14, and sampling rates by index.
RATES = {
    (1, 1): (32, 64, 96, 128, 160, 192, 224, 256, 288, 320, 352, 384, 416, 448),
    (1, 2): (32, 48, 56, 64, 80, 96, 112, 128, 160, 192, 224, 256, 320, 384),
    (1, 3): (32, 40, 48, 56, 64, 80, 96, 112, 128, 160, 192, 224, 256, 320),
    (2, 1): (32, 48, 56, 64, 80, 96, 112, 128, 144, 160, 176, 192, 224, 256),
    (2, 2): (8, 16, 24, 32, 40, 48, 56, 64, 80, 96, 112, 128, 144, 160),
}
SAMPLING = {1: (44100, 48000, 32000), 2: (22050, 24000, 16000), 2.5: (11025, 12000, 8000)}
VERSIONS = {0: 2.5, 2: 2, 3: 1}
ENCODERS = (b"LAME", b"Lavc", b"Lavf")  # begin the field that states delay and padding
OWNER = b"payload\0"


@dataclass(frozen=True)
class Header:
    version: float
    layer: int
    protected: bool
    bitrate: int
    rate: int
    padding: int
    mono: bool
    mode_extension: int
    joint: bool
    free: int = 0  # bytes of a free-format frame without padding

    @property
    def samples(self) -> int:
        return 384 if self.layer == 1 else 576 if self.layer == 3 and self.version != 1 else 1152

    @property
    def size(self) -> int:
        if self.free:
            return self.free + self.padding * (4 if self.layer == 1 else 1)
        if self.layer == 1:
            return (12 * self.bitrate * 1000 // self.rate + self.padding) * 4
        return self.samples // 8 * self.bitrate * 1000 // self.rate + self.padding

    @property
    def kind(self) -> tuple[float, int, int]:
        return self.version, self.layer, self.rate

    @property
    def side(self) -> int:
        """Bytes of layer III's side information."""
        return (17 if self.mono else 32) if self.version == 1 else (9 if self.mono else 17)


_HEADERS: dict[bytes, Header | None] = {}


def _fields(four: bytes) -> Header | None:
    """A header with any bitrate index but the forbidden one; index 0, free format, has bitrate 0."""
    if len(four) == 4 and four[0] == 0xFF and four[1] & 0xE0 == 0xE0:
        version, layer = VERSIONS.get(four[1] >> 3 & 3), 4 - (four[1] >> 1 & 3)
        bits, rate = four[2] >> 4, four[2] >> 2 & 3
        if version and layer < 4 and bits < 15 and rate < 3 and four[3] & 3 != 2:
            rates = RATES[(1, layer) if version == 1 else (2, min(layer, 2))]
            return Header(version, layer, not four[1] & 1, rates[bits - 1] if bits else 0, SAMPLING[version][rate], four[2] >> 1 & 1, four[3] >> 6 == 3, four[3] >> 4 & 3, four[3] >> 6 == 1)
    return None


def header(four: bytes) -> Header | None:
    """The frame header in four bytes, if it is one that states a bitrate."""
    if four in _HEADERS:
        return _HEADERS[four]
    found = _fields(four)
    if found and not found.bitrate:
        found = None
    if len(_HEADERS) < 65536:
        _HEADERS[four] = found
    return found


# A free-format frame is taken to be no longer than this; the format's highest bitrates need a fraction of it.
FREE_LONGEST = 16384


def free_header(data: bytes, at: int, end: int, known: int = 0) -> Header | None:
    """The free-format frame at ``at``; ``known`` is the size without padding that the stream's frames before it had."""
    h = _fields(data[at : at + 4])
    if h is None or h.bitrate:
        return None
    unit = 4 if h.layer == 1 else 1

    def follows(to: int) -> Header | None:
        next_ = _fields(data[to : to + 4])
        return next_ if next_ and not next_.bitrate and next_.kind == h.kind else None

    if known:
        return replace(h, free=known)
    to = at + 4 + h.side * (h.layer == 3)
    while (to := data.find(data[at : at + 2], to, min(end, at + FREE_LONGEST) + 2)) >= 0:
        base = to - at - h.padding * unit
        if base > 0 and (base % unit == 0) and (second := follows(to)):
            third = to + base + second.padding * unit
            if third <= end < third + 4 or follows(third):
                return replace(h, free=base)
        to += 1
    return None


def _crc_table() -> list[int]:
    table_ = []
    for i in range(256):
        v = i << 8
        for _ in range(8):
            v = (v << 1 ^ 0x8005 if v & 0x8000 else v << 1) & 0xFFFF
        table_.append(v)
    return table_


_CRC = _crc_table()
_CRC_SEEN: dict[bytes, int] = {}


def crc16(data: bytes) -> int:
    """The format's checksum: polynomial 0x8005, all bits set at the start."""
    if data in _CRC_SEEN:
        return _CRC_SEEN[data]
    v = 0xFFFF
    for x in data:
        v = (v << 8 & 0xFFFF) ^ _CRC[v >> 8 ^ x]
    if len(_CRC_SEEN) < 65536:
        _CRC_SEEN[data] = v
    return v


def crc16_bits(data: bytes, bits: int) -> int:
    v = crc16(data[: bits // 8])
    for i in range(bits // 8 * 8, bits):
        top = v >> 15 ^ data[i // 8] >> 7 - i % 8 & 1
        v = (v << 1 & 0xFFFF) ^ (0x8005 if top else 0)
    return v


def checksum_holds(frame: bytes, h: Header) -> bool | None:
    """Whether a protected frame's checksum holds; None where it has none."""
    if not h.protected:
        return None
    stored = int.from_bytes(frame[4:6], "big")
    if h.layer == 3:
        return crc16(frame[2:4] + frame[6 : 6 + h.side]) == stored
    if h.layer == 2:
        bits = _layer2_bits(frame, h)
    else:
        shared = 4 * (h.mode_extension + 1) if h.joint else 32
        bits = 4 * (32 if h.mono else shared * 2 + 32 - shared)
    covered = frame[6 : 6 + (bits + 7) // 8]
    return len(covered) * 8 >= bits and crc16_bits(frame[2:4] + covered, 16 + bits) == stored


# Fixed values of layer II: how many subbands in a row have an allocation field of how many bits.
ALLOCATION = {"full": ((11, 4), (12, 3), (7, 2)), "few": ((2, 4), (10, 3)), "low_rate": ((4, 4), (7, 3), (19, 2))}


def _layer2_widths(h: Header) -> list[int]:
    """Bits of the allocation field of each subband that a layer II frame codes."""
    name, bands = "low_rate", 30
    if h.version == 1:
        kbit = (h.bitrate or 384) // (1 if h.mono else 2)
        name = "few" if kbit < 56 else "full"
        if name == "few":
            bands = 12 if h.rate == 32000 else 8
        else:
            bands = 30 if kbit >= 96 and h.rate != 48000 else 27
    return [width for n, width in ALLOCATION[name] for _ in range(n)][:bands]


def _layer2_bits(frame: bytes, h: Header) -> int:
    """Bits after the checksum that it covers: allocations, and the two bits of scale factor selection of every allocated subband and channel."""
    room = int.from_bytes(frame[6:70], "big")  # 30 subbands of two channels have 188 bits at most
    total, at, chosen = 8 * len(frame[6:70]), 0, 0
    channels = 1 if h.mono else 2
    for band, width in enumerate(_layer2_widths(h)):
        alone = h.joint and band >= 4 * (h.mode_extension + 1)
        for _ in range(1 if alone else channels):
            at += width
            if at <= total and room >> total - at & (1 << width) - 1:
                chosen += 2 if alone else 1
    return at + 2 * chosen


@dataclass
class Stream:
    """What a stream of MPEG audio holds."""

    tags: dict[str, bytes] = field(default_factory=dict)
    private: dict[bytes, bytes] = field(default_factory=dict)
    vbr: dict | None = None
    frames: list[tuple[int, Header]] = field(default_factory=list)  # those with sound, without the table's
    checked: int = 0
    bad: int = 0
    resyncs: int = 0
    skipped: int = 0

    @property
    def coded(self) -> int:
        return sum(h.samples for _, h in self.frames)

    @property
    def delay(self) -> int:
        return (self.vbr or {}).get("delay", 0)

    @property
    def samples(self) -> int:
        """Samples that sound: those coded less what the encoder put before and after them."""
        return max(0, self.coded - self.delay - (self.vbr or {}).get("padding", 0))

    @property
    def rate(self) -> int:
        return self.frames[0][1].rate if self.frames else 0

    @property
    def duration_us(self) -> int:
        return self.samples * 1_000_000 // self.rate if self.rate else 0

    def seek(self, sample: int) -> int | None:
        """Byte offset of the frame that holds a sample, counted from the first that sounds."""
        if not self.frames or not 0 <= sample < self.samples:
            return None
        return self.frames[(sample + self.delay) // self.frames[0][1].samples][0]


def _syncsafe(b: bytes) -> int:
    return b[0] << 21 | b[1] << 14 | b[2] << 7 | b[3]


def _id3v2(data: bytes, out: Stream) -> int:
    """Parse a leading tag; returns where it ends."""
    if len(data) < 10 or data[:3] != b"ID3":
        return 0
    major, flags, size = data[3], data[5], _syncsafe(data[6:10])
    whole = min(len(data), 10 + size + (10 if flags & 0x10 else 0))
    plain = lambda b: b.replace(b"\xff\x00", b"\xff")
    data = data[: 10 + size]
    if flags & 0x80 and major < 4:  # from version 4 on every frame says it for itself
        data = data[:10] + plain(data[10:])
    end, at = len(data), 10
    if flags & 0x40 and major >= 3 and at + 4 <= end:
        at += _syncsafe(data[at : at + 4]) if major == 4 else 4 + int.from_bytes(data[at : at + 4], "big")
    wide = 6 if major == 2 else 10
    while at + wide <= end and data[at]:
        name = data[at : at + (3 if major == 2 else 4)].decode("latin-1")
        raw = data[at + 3 : at + 6] if major == 2 else data[at + 4 : at + 8]
        n = _syncsafe(raw) if major == 4 else int.from_bytes(raw, "big")
        body = data[at + wide : min(end, at + wide + n)]
        if major == 4:
            body = body[4:] if data[at + 9] & 1 else body  # the length that it had
            body = plain(body) if data[at + 9] & 2 else body
        if name == "PRIV":
            owner, _, value = body.partition(b"\0")
            out.private[owner + b"\0"] = value
        else:
            out.tags[name] = body
        at += wide + n
    return whole


def _table(frame: bytes, h: Header) -> dict | None:
    """A variable-bitrate table in the first frame."""
    at = 4 + (2 if h.protected else 0) + h.side
    if h.layer == 3 and frame[at : at + 4] not in (b"Xing", b"Info") and h.protected:
        at -= 2  # some writers put the table as if there were no checksum
    if h.layer == 3 and (kind := frame[at : at + 4]) in (b"Xing", b"Info"):
        flags, at, out = int.from_bytes(frame[at + 4 : at + 8], "big"), at + 8, {"kind": kind.decode()}
        for bit, name, n in ((1, "frames", 4), (2, "bytes", 4), (4, "toc", 100), (8, "quality", 4)):
            if flags & bit:
                raw, at = frame[at : at + n], at + n
                out[name] = list(raw) if name == "toc" else int.from_bytes(raw, "big")
        if frame[at : at + 4] in ENCODERS and len(frame) >= at + 24:
            both = int.from_bytes(frame[at + 21 : at + 24], "big")
            out |= {"delay": both >> 12, "padding": both & 0xFFF}
        return out
    if frame[36:40] == b"VBRI":
        n = lambda a, b: int.from_bytes(frame[a:b], "big")
        entries, scale, width = n(54, 56), n(56, 58), n(58, 60)
        toc = [n(62 + i * width, 62 + (i + 1) * width) * scale for i in range(entries)]
        return {"kind": "VBRI", "quality": n(44, 46), "bytes": n(46, 50), "frames": n(50, 54), "frames_per_entry": n(60, 62), "toc": toc}
    return None


def parse(data: bytes) -> Stream:
    """Read a whole stream."""
    out = Stream()
    at = _id3v2(data, out)
    end = len(data)
    if end - at >= 128 and data[end - 128 : end - 125] == b"TAG":
        end -= 128
        for name, a, b in (("title", 3, 33), ("artist", 33, 63), ("album", 63, 93), ("year", 93, 97), ("comment", 97, 127)):
            if value := data[end + a : end + b].rstrip(b"\0 "):
                out.tags[name] = value
    first, synced, kind, known = True, False, None, 0
    while at + 4 <= end:
        h = header(data[at : at + 4]) or free_header(data, at, end, known if synced else 0)
        after = at + h.size if h else 0
        good = bool(h) and h.size >= 4 and after <= end
        good = good and (h.free > 0 or (synced and h.kind == kind) or after == end or after + 4 > end or header(data[after : after + 4]) is not None)
        if not good:
            if synced:
                out.resyncs += 1
            synced = False
            to = data.find(b"\xff", at + 1, end)
            to = to if to >= 0 else end
            out.skipped += to - at
            at = to
            continue
        synced, kind, known, frame = True, h.kind, h.free, data[at:after]
        holds = checksum_holds(frame, h)
        out.checked += holds is not None
        out.bad += holds is False
        vbr = _table(frame, h) if first else None
        if vbr:
            out.vbr = vbr
        else:
            out.frames.append((at, h))
        first, at = False, after
    out.skipped += max(0, end - at)
    return out


# The writer uses MPEG 1, layer III, 32 kHz, one channel, with checksums.
_SIDE = bytes(17)
_OVER = 4 + 2 + len(_SIDE)
_HEADS = [bytes([0xFF, 0xFA, i << 4 | 2 << 2, 0xC0]) for i in range(1, 15)]
_OPEN = [h + crc16(h[2:] + _SIDE).to_bytes(2, "big") + _SIDE for h in _HEADS]
_ROOM = [144 * kbit // 32 - _OVER for kbit in RATES[1, 3]]


def store_payload(payload: bytes, n_bytes: int) -> bytes:
    """A stream that carries ``payload``; ``n_bytes`` is its length before padding."""
    big, body, sizes = _ROOM[-1], [], []
    for at in range(0, len(payload), big):
        part = payload[at : at + big]
        k = next(i for i, room in enumerate(_ROOM) if room >= len(part))
        body.append(_OPEN[k] + part + bytes(_ROOM[k] - len(part)))
        sizes.append(len(body[-1]))
    total = sum(sizes) + len(_OPEN[5]) + _ROOM[5]
    starts, at = [], total - sum(sizes)
    for s in sizes:
        starts.append(at)
        at += s
    toc = bytes(min(255, 256 * starts[len(starts) * i // 100] // total) for i in range(100)) if starts else bytes(100)
    vbr = b"Xing" + (15).to_bytes(4, "big") + len(sizes).to_bytes(4, "big") + total.to_bytes(4, "big") + toc + (0).to_bytes(4, "big")
    first = _OPEN[5] + vbr + bytes(_ROOM[5] - len(vbr))
    note = OWNER + len(payload).to_bytes(8, "big") + n_bytes.to_bytes(8, "big") + zlib.crc32(payload).to_bytes(4, "big")
    length = b"\0" + str(len(sizes) * 36).encode()  # a frame of 1152 samples lasts 36 ms
    syncsafe = lambda n: bytes([n >> 21 & 127, n >> 14 & 127, n >> 7 & 127, n & 127])
    tag = b"".join(name + syncsafe(len(v)) + b"\0\0" + v for name, v in ((b"TLEN", length), (b"PRIV", note)))
    return b"ID3\x04\0\0" + syncsafe(len(tag)) + tag + first + b"".join(body)


def stored_payload(data: bytes, stream: Stream | None = None) -> tuple[bytes, int] | None:
    """The payload and its unpadded length; None if the stream has none. Raises if it is damaged."""
    stream = stream or parse(data)
    note = stream.private.get(OWNER)
    if note is None or len(note) != 20:
        return None
    size, n_bytes, crc = (int.from_bytes(note[a:b], "big") for a, b in ((0, 8), (8, 16), (16, 20)))
    payload = b"".join([data[at + _OVER : at + h.size] for at, h in stream.frames])[:size]
    if len(payload) != size or zlib.crc32(payload) != crc or stream.bad:
        raise ValueError("the stored payload is damaged")
    return payload, n_bytes


def feature(s: Stream) -> str:
    """A text of what the stream holds; the seek table by its checksum."""
    offsets = b"".join(at.to_bytes(8, "little") for at, _ in s.frames)
    kinds = sorted({(h.version, h.layer, h.rate, 1 if h.mono else 2) for _, h in s.frames})
    return json.dumps(
        {"kinds": kinds, "frames": len(s.frames), "samples": s.samples, "duration_us": s.duration_us, "bitrates": sorted({h.bitrate or h.free * 8 * h.rate // h.samples // 1000 for _, h in s.frames}), "vbr_frames": (s.vbr or {}).get("frames"), "vbr_bytes": (s.vbr or {}).get("bytes"), "checked": s.checked, "bad": s.bad, "resyncs": s.resyncs, "skipped": s.skipped, "tags": sorted(s.tags), "seek_crc32": zlib.crc32(offsets)},
        separators=(",", ":"),
    )


def payload_of(text: str, unit: int = 64) -> tuple[bytes, int]:
    """UTF-8 bytes, filled up with zeros to a positive multiple of ``unit``."""
    raw = text.encode()
    return raw + bytes((-len(raw)) % unit or (0 if raw else unit)), len(raw)


def store_texts(docs: DataFrame) -> DataFrame:
    """Write every text of ``docs(doc_id, text)`` as media to shared storage: ``doc_id, media``, read back."""
    bounded_batches(docs.sparkSession)

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            media = [store_payload(*payload_of(t)) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(media, pa.binary())], ["doc_id", "media"])

    return materialize(docs.select(F.col("doc_id").cast("long"), text_or_empty().alias("text")).mapInArrow(write, "doc_id long, media binary"), "media", "zstd")


def media_features(df: DataFrame, media: str = "media") -> DataFrame:
    """Replace the binary column by what it holds: ``samples, rate, duration_us, tags, vbr_frames, bad, resyncs, skipped, seek`` (an offset per frame)."""
    own = {"samples": pa.int64(), "rate": pa.int64(), "duration_us": pa.int64(), "tags": pa.list_(pa.string()), "vbr_frames": pa.int64(), "bad": pa.int64(), "resyncs": pa.int64(), "skipped": pa.int64(), "seek": pa.list_(pa.int64())}
    kept = [c for c in df.columns if c != media and c not in own]
    bounded_batches(df.sparkSession)

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            streams = [parse(x or b"") for x in b.column(len(kept)).to_pylist()]
            values = [(s.samples, s.rate, s.duration_us, sorted(s.tags), (s.vbr or {}).get("frames"), s.bad, s.resyncs, s.skipped, [at for at, _ in s.frames]) for s in streams]
            cols = [pa.array([v[i] for v in values], t) for i, t in enumerate(own.values())]
            yield pa.RecordBatch.from_arrays([*b.columns[: len(kept)], *cols], [*kept, *own])

    schema = df.select(*kept).schema
    for name, kind in (("samples", "long"), ("rate", "long"), ("duration_us", "long"), ("tags", "array<string>"), ("vbr_frames", "long"), ("bad", "long"), ("resyncs", "long"), ("skipped", "long"), ("seek", "array<long>")):
        schema = schema.add(name, df.selectExpr(f"cast(null as {kind}) x").schema["x"].dataType)
    return df.select(*kept, F.col(media).cast("binary")).mapInArrow(read, schema)


def digests(stored: DataFrame) -> DataFrame:
    """Per stored medium: what its payload and its own bytes hash to, and its features."""
    bounded_batches(stored.sparkSession)
    kinds = {"doc_id": pa.int64(), "n_bytes": pa.int64(), "payload_bytes": pa.int64(), "payload_sha256": pa.string(), "tail_crc32": pa.int64(), "media_bytes": pa.int64(), "media_sha256": pa.string(), "feature": pa.string()}

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = []
            for doc_id, media in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                stream = parse(media)
                payload, n = stored_payload(media, stream)
                rows.append((doc_id, n, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:]), len(media), hashlib.sha256(media).hexdigest(), feature(stream)))
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds.values(), strict=True)], list(kinds))

    return stored.select("doc_id", "media").mapInArrow(read, "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string")


def op6_mpeg_audio(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Store every whole text of ``documents`` as MPEG audio and report what the stored bytes hold."""
    return digests(store_texts(table(spark, sf_dir, "documents")))
