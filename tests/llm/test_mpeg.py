import hashlib
import zlib

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from lexigram.llm import mpeg


@settings(max_examples=60, deadline=None)
@given(st.binary(min_size=0, max_size=6000))
def test_payload_round_trip(data):
    payload = data + bytes(-len(data) % 64 or (0 if data else 64))
    media = mpeg.store_payload(payload, len(data))
    s = mpeg.parse(media)
    assert mpeg.stored_payload(media, s) == (payload, len(data))
    assert s.bad == s.resyncs == s.skipped == 0 and s.checked == len(s.frames) + 1
    assert s.vbr["frames"] == len(s.frames) and len(s.vbr["toc"]) == 100
    assert s.duration_us == len(s.frames) * 36000 and int(s.tags["TLEN"][1:]) * 1000 == s.duration_us
    assert s.vbr["bytes"] == sum(h.size for _, h in s.frames) + 576 - 0 or s.vbr["bytes"] == len(media) - s.frames[0][0] + mpeg._ROOM[5] + mpeg._OVER


def test_damage_and_resync():
    payload = bytes(range(256)) * 60
    media = mpeg.store_payload(payload, len(payload))
    whole = mpeg.parse(media)
    hurt = bytearray(media)
    hurt[whole.frames[2][0] + 4] ^= 0xFF  # a checksum
    assert mpeg.parse(bytes(hurt)).bad == 1
    with pytest.raises(ValueError):
        mpeg.stored_payload(bytes(hurt))
    at = whole.frames[3][0]
    junk = media[:at] + b"\xff\xfb\x00junk\xff" * 9 + media[at:]
    s = mpeg.parse(junk)
    assert len(s.frames) == len(whole.frames) and s.resyncs == 1 and s.skipped == 72
    cut = mpeg.parse(media[: at + 10])
    assert len(cut.frames) == 3


def test_headers():
    h = mpeg.header(bytes.fromhex("fffb9064"))
    assert (h.version, h.layer, h.bitrate, h.rate, h.size, h.samples) == (1, 3, 128, 44100, 417, 1152)
    h = mpeg.header(bytes.fromhex("fff384c4"))
    assert (h.version, h.layer, h.rate, h.samples) == (2, 3, 24000, 576)
    for bad in ("fffbf064", "fffb0064", "ffe20000", "00000000", "fff99064"[:6]):
        assert mpeg.header(bytes.fromhex(bad)) is None
    assert mpeg.crc16_bits(b"\xa5\x5a\xc3", 24) == mpeg.crc16(b"\xa5\x5a\xc3")


def test_tags_and_tables():
    frame = bytes.fromhex("fffb9064") + bytes(413)
    vbri = bytearray(frame)
    vbri[36:62] = b"VBRI" + (1).to_bytes(2, "big") + bytes(2) + (75).to_bytes(2, "big") + (4170).to_bytes(4, "big") + (10).to_bytes(4, "big") + (2).to_bytes(2, "big") + (1).to_bytes(2, "big") + (2).to_bytes(2, "big") + (5).to_bytes(2, "big")
    vbri[62:66] = (100).to_bytes(2, "big") + (200).to_bytes(2, "big")
    v1 = b"TAG" + b"Title".ljust(30, b"\0") + b"Artist".ljust(30) + bytes(30) + b"1999" + bytes(31)
    s = mpeg.parse(bytes(vbri) + frame * 9 + v1)
    assert s.vbr == {"kind": "VBRI", "quality": 75, "bytes": 4170, "frames": 10, "frames_per_entry": 5, "toc": [100, 200]}
    assert s.tags == {"title": b"Title", "artist": b"Artist", "year": b"1999"} and len(s.frames) == 9
    assert s.seek(0) == 417 and s.seek(1152 * 8) == 417 * 9 and s.seek(10**9) is None
    assert mpeg.parse(b"").duration_us == 0 and mpeg.parse(b"not audio at all").skipped == 16
    assert mpeg.stored_payload(frame * 3) is None


def test_columns_and_query(spark):
    docs = spark.createDataFrame([(1, None, "x"), (2, "", "x"), (3, "é" * 70000, "x"), (3, "é" * 70000, "x"), (None, "a", "x")], "doc_id long, text string, media string")
    stored = mpeg.store_texts(docs)
    for r in mpeg.digests(stored).collect():
        text = {1: "", 2: "", 3: "é" * 70000, None: "a"}[r.doc_id]
        payload, n = mpeg.payload_of(text)
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (n, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:]))
    rows = mpeg.media_features(stored).collect()
    assert len(rows) == 5 and all(r.samples == 1152 * len(r.seek) and r.bad == 0 for r in rows)
    none = spark.createDataFrame([(1, None), (2, bytearray())], "doc_id long, media binary")
    assert [r.samples for r in mpeg.media_features(none).collect()] == [0, 0]
    assert mpeg.digests(mpeg.store_texts(docs.limit(0))).count() == 0


def _plain_crc(bits):
    v = 0xFFFF
    for b in bits:
        v = (v << 1 & 0xFFFF) ^ (0x8005 if (v >> 15) ^ b else 0)
    return v


def _bits(data):
    return [x >> i & 1 for x in data for i in range(7, -1, -1)]


@pytest.mark.parametrize(
    "four, widths, shared_from",
    [
        ("fffca400", [4] * 11 + [3] * 12 + [2] * 7, 30),  # 192 kbit/s, 48 kHz and two channels: 27 bands, see below
        ("fffca000", [4] * 11 + [3] * 12 + [2] * 7, 30),  # 192 kbit/s, 44.1 kHz
        ("fffc1000", [4] * 2 + [3] * 6, 8),  # 32 kbit/s, two channels
        ("fffc18c0", [4] * 2 + [3] * 10, 12),  # 32 kbit/s, 32 kHz, one channel
        ("fffca060", [4] * 11 + [3] * 12 + [2] * 7, 12),  # joint from subband 12
        ("fff4a000", [4] * 4 + [3] * 7 + [2] * 19, 30),  # low sampling rates
    ],
)
def test_layer_two_checksums(four, widths, shared_from):
    import random

    rng, four = random.Random(four), bytes.fromhex(four)
    h = mpeg.header(four)
    if h.rate == 48000:
        widths = widths[:27]
    for _ in range(20):
        coded, chosen = [], 0
        for band, w in enumerate(widths):
            alone = band >= shared_from
            for _ in range(1 if h.mono or alone else 2):
                value = rng.choice([0, 0, rng.randrange(1 << w)])
                coded += [value >> i & 1 for i in range(w - 1, -1, -1)]
                chosen += (value > 0) * (2 if alone and not h.mono else 1)
        coded += [rng.randrange(2) for _ in range(2 * chosen)]
        check = _plain_crc(_bits(four[2:4]) + coded)
        rest = coded + [rng.randrange(2) for _ in range(-len(coded) % 8)]
        body = bytes(int("".join(map(str, rest[i : i + 8])), 2) for i in range(0, len(rest), 8))
        frame = (four + check.to_bytes(2, "big") + body).ljust(h.size, b"\x55")
        assert mpeg.checksum_holds(frame, h) is True
        hurt = bytearray(frame)
        hurt[6 + (len(coded) - 1) // 8] ^= 128 >> (len(coded) - 1) % 8
        assert mpeg.checksum_holds(bytes(hurt), h) is False
        s = mpeg.parse(frame * 3)
        assert (len(s.frames), s.checked, s.bad) == (3, 3, 0)


def test_free_format():
    for four, unit in (("fffb0064", 1), ("fffd0000", 1), ("ffff0000", 4)):
        plain, padded = bytes.fromhex(four), bytearray(bytes.fromhex(four))
        padded[2] |= 2
        a, b = plain + bytes(796), bytes(padded) + bytes(796 + unit)
        media = a + b + a + a + b
        s = mpeg.parse(media)
        assert [at for at, _ in s.frames] == [0, 800, 1600 + unit, 2400 + unit, 3200 + unit] and s.skipped == s.resyncs == 0
        assert s.coded == sum(h.samples for _, h in s.frames)
        s = mpeg.parse(media[:1700] + b"junk" + media)  # the cut frame takes the first one behind the junk with it
        assert len(s.frames) == 7 and s.resyncs == 1
    assert mpeg.parse(bytes.fromhex("fffb0064") + bytes(5000)).frames == []


def test_delay_and_padding():
    frame = bytes.fromhex("fffb9064") + bytes(413)
    first = bytearray(frame)
    at = 4 + 32
    head = b"Info" + (1).to_bytes(4, "big") + (9).to_bytes(4, "big")
    first[at : at + len(head)] = head
    lame = b"LAME3.100" + bytes(12) + (576 << 12 | 1000).to_bytes(3, "big")
    first[at + len(head) : at + len(head) + len(lame)] = lame
    s = mpeg.parse(bytes(first) + frame * 9)
    assert (s.coded, s.samples, s.delay) == (9 * 1152, 9 * 1152 - 1576, 576)
    assert s.duration_us == s.samples * 1_000_000 // 44100
    assert s.seek(0) == 417 and s.seek(1152 - 577) == 417 and s.seek(1152 - 576) == 2 * 417 and s.seek(s.samples) is None


def test_tags_without_synchronisation():
    frame = bytes.fromhex("fffb9064") + bytes(413)
    value = b"\0a\xff\xe0b"
    sent = value.replace(b"\xff", b"\xff\0")
    size = lambda n: bytes([n >> 21 & 127, n >> 14 & 127, n >> 7 & 127, n & 127])
    third = b"TIT2" + len(value).to_bytes(4, "big") + b"\0\0" + sent + b"TPE1" + (2).to_bytes(4, "big") + b"\0\0\0x"
    s = mpeg.parse(b"ID3\x03\0\x80" + size(len(third)) + third + frame * 2)
    assert s.tags == {"TIT2": value, "TPE1": b"\0x"} and len(s.frames) == 2 and s.skipped == 0
    fourth = b"TIT2" + size(len(sent) + 4) + b"\0\x03" + size(len(value)) + sent + b"TPE1" + size(2) + b"\0\0\0x"
    s = mpeg.parse(b"ID3\x04\0\0" + size(len(fourth)) + fourth + frame * 2)
    assert s.tags == {"TIT2": value, "TPE1": b"\0x"} and len(s.frames) == 2 and s.skipped == 0
