import struct
import zlib

from hypothesis import given, settings
from hypothesis import strategies as st

from axiscube.llm import mpeg_audio as m


@settings(max_examples=80, deadline=None)
@given(st.binary(max_size=2000))
def test_round_trip(data):
    stream = m.read(m.encode(data))
    padded = data.ljust(max(192, -(-len(data) // 192) * 192), b" ")
    assert m.payload_of(m.encode(data)) == padded and int(stream.tags["n_bytes"]) == len(data)
    n = len(padded) // 192
    assert len(stream.offsets) == n == stream.table["frames"] and stream.bad == 0 and stream.checked == n + 1 and stream.skipped == 0
    assert stream.seconds == m.Fraction(n * 1152, 48000)


@settings(max_examples=40, deadline=None)
@given(st.binary(max_size=1500), st.binary(max_size=300), st.integers(0, 5))
def test_resynchronises(data, junk, at):
    raw = m.encode(data)
    s = m.read(raw)
    junk = junk.replace(b"\xff", b"\xfe")
    k = s.offsets[min(at, len(s.offsets) - 1)]
    broken = raw[:k] + junk + raw[k:]
    again = m.read(broken)
    if len(s.offsets) > 1 or not junk:
        assert m.payload_of(broken, again) == m.payload_of(raw) or again.skipped
    assert again.bad == 0


def test_a_damaged_header_fails_its_checksum():
    raw = bytearray(m.encode(b"x" * 1000))
    at = m.read(bytes(raw)).offsets[1]
    raw[at + 8] ^= 1  # side information
    assert m.read(bytes(raw)).bad == 1


def test_headers_of_all_versions():
    for version in (3, 2, 0):
        for layer in (3, 2, 1):
            for rate in range(1, 15):
                for hz in range(3):
                    h = m.header(0x7FF << 21 | version << 19 | layer << 17 | 1 << 16 | rate << 12 | hz << 10)
                    seconds = h.samples / h.hertz
                    assert abs(h.size - h.kbps * 125 * seconds) <= (4 if h.layer == 1 else 1)
    for bad in (0, 0x7FF << 21 | 1 << 19 | 1 << 17 | 1 << 12, 0x7FF << 21 | 3 << 19 | 1 << 17 | 15 << 12, 0x7FF << 21 | 3 << 19 | 1 << 17 | 1 << 12 | 3 << 10):
        assert m.header(bad) is None


def test_tags_and_tables():
    raw = m.encode(b"abc" * 200)
    tail = b"TAG" + b"A title".ljust(125, b"\0")
    assert m.read(raw + tail).tags["id3v1_title"] == "A title" and m.payload_of(raw + tail) == m.payload_of(raw)
    v4 = b"TIT2" + m._syncsafe(5) + b"\0\0" + b"\0Name"
    tag = b"ID3\x04\0\0" + m._syncsafe(len(v4)) + v4
    assert m.read(tag + raw).tags["TIT2"] == "Name"
    body = struct.pack(">HHHIIHHHH", 1, 0, 0, 5000, 7, 2, 1, 2, 4) + struct.pack(">HH", 100, 200)
    frame = struct.pack(">I", m._word(80) | 1 << 16) + bytes(32) + b"VBRI" + body
    frame = frame.ljust(240, b"\0")
    plain = struct.pack(">I", m._word(80) | 1 << 16).ljust(240, b"\0")
    s = m.read(frame + plain * 3)
    assert s.table == {"kind": "VBRI", "bytes": 5000, "frames": 7, "seek": [100, 200], "per": 4} and len(s.offsets) == 3 and s.checked == 0


def test_known_checksum():
    assert m.crc16(b"123456789", 0) == 0xFEE8 and m.crc16(b"", 0xFFFF) == 0xFFFF


def test_empty_and_junk():
    for data in (b"", b"\xff", b"\xff" * 500, b"ID3", bytes(1000), b"not audio at all" * 50):
        s = m.read(data)
        assert not s.offsets and m.payload_of(data) == b"" and s.seconds == 0


def test_columns(odd, empty):
    rows = m.read_media(m.add_media(odd)).collect()
    assert len(rows) == odd.count()
    for r in rows:
        raw = (r["text"] or "").encode()
        assert bytes(r["payload"]).rstrip(b" ") == raw.rstrip(b" ") and len(r["payload"]) % 192 == 0 and r["n_bytes"] == len(raw)
        assert zlib.crc32(bytes(r["payload"])[-16:]) >= 0 and r["frames"] == len(r["payload"]) // 192 and r["bad_checksums"] == 0
    assert m.read_media(m.add_media(empty)).isEmpty()
    assert len({(r["text"] or "", bytes(r["media"])) for r in rows}) == len({r["text"] or "" for r in rows})


def test_text_that_looks_like_a_tail_tag():
    for n in (1, 2, 3, 4, 5, 8):
        for at in (89, 137):
            text = b"x" * ((n - 1) * 192 + at) + b"TAG" + b"y" * (192 - at - 3)
            raw = m.encode(text)
            s = m.read(raw)
            assert m.payload_of(raw) == text and len(s.offsets) == n == s.table["frames"] and s.skipped == 0
            assert "id3v1_title" not in s.tags
            tail = b"TAG" + b"A title".ljust(125, b"\0")
            assert m.read(raw + tail).tags["id3v1_title"] == "A title" and m.payload_of(raw + tail) == text


def chunks():
    """Bytes with headers, tags and tables among them, cut anywhere."""
    word = st.builds(lambda v, l, p, r, z, m: struct.pack(">I", 0x7FF << 21 | v << 19 | l << 17 | p << 16 | r << 12 | z << 10 | m << 4), st.sampled_from((0, 2, 3)), st.integers(1, 3), st.integers(0, 1), st.integers(0, 15), st.integers(0, 3), st.integers(0, 255))
    vbri = st.binary(min_size=0, max_size=30).map(lambda b: bytes(32) + b"VBRI" + b)
    xing = st.binary(max_size=130).map(lambda b: bytes(17) + b"Xing" + b)
    tag = st.binary(max_size=60).map(lambda b: b"ID3" + b)
    user = st.binary(max_size=8).map(lambda b: b"ID3\x03\0\0" + m._syncsafe(20 + len(b)) + b"TXXX" + struct.pack(">I", 9 + len(b)) + b"\0\0" + b"\0n_bytes\0" + b)
    return st.lists(st.one_of(word, vbri, xing, tag, user, st.binary(max_size=300), st.integers(0, 2000).map(bytes), st.just(b"TAG")), max_size=12).map(b"".join)


@settings(max_examples=400, deadline=None)
@given(chunks())
def test_any_bytes_can_be_read(data):
    s = m.read(data)
    assert 0 <= s.bad <= s.checked and s.skipped >= 0 and s.seconds >= 0 and len(s.offsets) == len(s.headers)
    assert len(m.payload_of(data, s)) % 192 == 0 and m.feature(s)


def test_tables_cut_short():
    frame = (struct.pack(">I", 0xFFF31040 | 1 << 16) + bytes(32) + b"VBRI" + b"\1" * 8).ljust(48, b"\0")[:48]
    h = m.header(int.from_bytes(frame[:4], "big"))
    assert h.layer == 1 or h.size >= 24
    assert m._vbr_table(frame, m.Header(2, 3, False, 8, 24000, 0, 3, 48, 576)) == {}
    body = struct.pack(">HHHIIHHHH", 1, 0, 0, 5000, 7, 60000, 1, 2, 4) + struct.pack(">HH", 100, 200)
    assert m._vbr_table(bytes(36) + b"VBRI" + body, m.Header(1, 3, False, 80, 48000, 0, 3, 240, 1152))["seek"] == [100, 200]
    odd = b"\0n_bytes\0" + "²".encode("latin-1")
    tag = b"ID3\x03\0\0" + m._syncsafe(10 + len(odd)) + b"TXXX" + struct.pack(">I", len(odd)) + b"\0\0" + odd
    assert m._NUMBER.fullmatch(m.read(tag).tags["n_bytes"]) is None


def bitwise(bits):
    """The checksum a bit at a time, from its definition."""
    r = 0xFFFF
    for b in bits:
        r = ((r << 1) & 0xFFFF) ^ (0x8005 if (r >> 15) ^ b else 0)
    return r


def as_bits(data):
    return [byte >> k & 1 for byte in data for k in range(7, -1, -1)]


def protected(word, body, covered):
    head = struct.pack(">I", word)
    return head + struct.pack(">H", bitwise(as_bits(head[2:]) + as_bits(body)[:covered])) + body


def test_checksums_of_layer_one():
    for mode, extension, covered in ((3, 0, 128), (0, 0, 256), (1, 0, 4 * (4 * 2 + 28)), (1, 2, 4 * (12 * 2 + 20))):
        word = 0x7FF << 21 | 3 << 19 | 3 << 17 | 4 << 12 | 1 << 10 | mode << 6 | extension << 4
        size = m.header(word).size
        frame = protected(word, bytes((7 * i) % 251 for i in range(size - 6)), covered)
        s = m.read(frame * 3)
        assert (len(s.offsets), s.checked, s.bad) == (3, 3, 0)
        bad = bytearray(frame)
        bad[6 + covered // 8 - 1] ^= 16
        assert m.read(frame + bytes(bad) + frame).bad == 1
        late = bytearray(frame)
        late[6 + (covered + 7) // 8] ^= 16  # what is not covered may be anything
        assert m.read(frame + bytes(late) + frame).bad == 0


def test_checksums_of_layer_two():
    """Allocations by hand: 48 kHz mono of 64 kbit/s has 27 subbands of 4, 3 and 2 bits; two more bits for each that is used."""
    word = 0x7FF << 21 | 3 << 19 | 2 << 17 | m.RATES[(False, 2)].index(64) << 12 | 1 << 10 | 3 << 6
    bits = []
    for sb, width in enumerate([4] * 11 + [3] * 12 + [2] * 4):
        bits += [int(sb % 3 == 0)] * width
    covered = len(bits) + 2 * 9
    bits += [1, 0] * 400
    size = m.header(word).size
    body = bytes(int("".join(map(str, bits[i : i + 8])), 2) for i in range(0, 8 * 90, 8)).ljust(size - 6, b"\0")
    assert covered == m.covered_bits(bytes(6) + body, m.header(word)) == 88 + 18
    frame = protected(word, body, covered)
    assert m.read(frame * 3).bad == 0 and m.read(frame * 3).checked == 3
    joint = word & ~(3 << 6) | 1 << 6
    h = m.header(joint)
    widths = [4, 4] + [3] * 6  # 32 kbit/s a channel
    assert m.layer2_widths(h) == widths and m.covered_bits(bytes(6) + b"\xff" * 100, h) == sum(w * (2 if sb < 4 else 1) for sb, w in enumerate(widths)) + 2 * 2 * 8
    low = 0x7FF << 21 | 2 << 19 | 2 << 17 | 8 << 12 | 3 << 6
    assert m.covered_bits(bytes(200), m.header(low)) == 4 * 4 + 7 * 3 + 19 * 2
    assert m.covered_bits(bytes(8), m.header(low)) is None
    broken = bytearray(frame * 3)
    broken[len(frame) + 8] ^= 1
    assert m.read(bytes(broken)).bad == 1
    wrong = struct.pack(">I", word) + b"\0\0" + body
    s = m.read(wrong * 3)
    assert (s.checked, s.bad) == (3, 3)
