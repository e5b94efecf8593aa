import hashlib
import random
import struct
from collections import Counter

import numpy as np
from fixtures import frame, rows, with_extra

from orbitguard.llm import fingerprints, media


def padded(t):
    raw = (t or "").encode()
    return raw + bytes(-len(raw) % 64 if raw else 64)


def test_media_round_trip(spark):
    out = media.read_media(media.store_media(with_extra(frame(spark)))).collect()
    assert len(out) == len(rows())
    for r in out:
        p = padded(r.text)
        i = r.media_info
        assert (i.payload_bytes, i.payload_sha256, i.width) == (len(p), hashlib.sha256(p).hexdigest(), 512)
        assert bytes(r.media[:2]) == b"\xff\xd8" and bytes(r.media[-2:]) == b"\xff\xd9"
    assert media.store_media(frame(spark, [])).count() == 0


def test_many_frames_and_bad_streams(spark):
    long = random.Random(1).randbytes(64 * 8200)
    stream = media.encode_payloads([long])[0]
    frames = media.decode_thumbnails([stream])[0]
    assert len(frames) == 2 and np.concatenate([t for *_, t in frames]).tobytes() == long
    rows_ = [(bytearray(stream),), (bytearray(b"no picture"),), (None,)]
    got = media.read_media(spark.createDataFrame(rows_, "media binary")).select("media_info.*").collect()
    assert [r.frames for r in got] == [2, None, None]


def test_colour_with_subsampling_and_ac():
    """A general baseline stream: three components, 4:2:0, AC coefficients, restart every 2 units; sizes that are no multiples."""
    rng = random.Random(4)
    w, h, q = 50, 40, 3
    across, down = 4, 3
    dc_spec = bytes([0, 0, 0, 12] + [0] * 12) + bytes(range(12))
    ac_spec = bytes([0] * 8 + [256 - 1] + [0] * 7) + bytes(range(255))  # codes of 9 bits for symbols 0 .. 254
    bits, out, dc, want = "", b"", [0, 0, 0], {}

    def value(v):
        n = abs(v).bit_length()
        return n, (format(v if v > 0 else v + (1 << n) - 1, f"0{n}b") if n else "")

    def flush():
        nonlocal bits, out
        bits += "1" * (-len(bits) % 8)
        out += bytes(int(bits[i : i + 8], 2) for i in range(0, len(bits), 8)).replace(b"\xff", b"\xff\x00")
        bits = ""

    for u in range(across * down):
        if u and u % 2 == 0:
            flush()
            out += bytes([0xFF, 0xD0 + (u // 2 - 1) % 8])
            dc = [0, 0, 0]
        for c, k in [(0, 0), (0, 1), (0, 2), (0, 3), (1, 0), (2, 0)]:
            level = rng.randint(-300, 300)
            n, extra = value(level - dc[c])
            dc[c] = level
            bits += format(n, "04b") + extra
            if c == 0:
                want[u // across * 2 + k // 2, u % across * 2 + k % 2] = level
            at = 1
            while at < 64:
                kind = rng.random()
                if kind < 0.3:
                    bits += format(0, "09b")
                    break
                if kind < 0.4 and at + 16 <= 63:
                    bits += format(0xF0, "09b")
                    at += 16
                    continue
                run = min(rng.randint(0, 6), 63 - at)
                v = rng.choice([-1, 1]) * rng.randint(1, 100)
                n, extra = value(v)
                bits += format(run << 4 | n, "09b") + extra
                at += run + 1
    flush()
    seg = media._segment
    head = b"\xff\xd8" + seg(0xE0, b"JFIF\0") + seg(0xDB, b"\0" + bytes([q] + [1] * 63)) + seg(0xFE, b"comment")
    head += seg(0xC0, struct.pack(">BHHB", 8, h, w, 3) + bytes([1, 0x22, 0, 2, 0x11, 0, 3, 0x11, 0])) + seg(0xC4, b"\0" + dc_spec) + seg(0xC4, b"\x10" + ac_spec) + seg(0xDD, b"\0\2")
    stream = head + seg(0xDA, bytes([3, 1, 0, 2, 0, 3, 0, 0, 63, 0])) + out + b"\xff\xd9"
    ((width, height, thumb),) = media.decode_thumbnails([stream])[0]
    assert (width, height, thumb.shape) == (w, h, (5, 7))
    for y in range(5):
        for x in range(7):
            assert thumb[y, x] == min(255, max(0, (want[y, x] * q + 4) // 8 + 128))


def weighted_jaccard(a, b):
    a, b = Counter(a.split()), Counter(b.split())
    keys = a.keys() | b.keys()
    return sum(min(a[k], b[k]) for k in keys) / max(1, sum(max(a[k], b[k]) for k in keys))


def test_collision_rate_is_generalised_jaccard():
    rng = random.Random(2)
    errors = []
    for _ in range(60):
        pool = [f"t{i}" for i in range(40)]
        a = [rng.choice(pool) for _ in range(100)]
        b = a[: rng.randrange(100)] + [rng.choice(pool) for _ in range(rng.randrange(100))]
        a, b = " ".join(a), " ".join(b)
        errors.append(fingerprints.likeness(fingerprints.signature(a), fingerprints.signature(b)) - weighted_jaccard(a, b))
    assert abs(np.mean(errors)) < 0.015 and np.std(errors) < 0.06
    assert fingerprints.likeness(fingerprints.signature(""), fingerprints.signature(" ")) == 1.0
    assert fingerprints.likeness(fingerprints.signature(""), fingerprints.signature("a")) == 0.0


def test_large_vocabularies_stay_apart():
    """Texts without a common word are not alike, however many words they have; blocks and the bounded table change nothing."""
    a, b = (" ".join(f"{c}{i}" for i in range(20_000)) for c in "ab")
    one, two = fingerprints.signature(a), fingerprints.signature(b)
    assert fingerprints.likeness(one, two) <= 1 / fingerprints.SAMPLES
    half = " ".join(f"a{i}" for i in range(10_000)) + " " + " ".join(f"b{i}" for i in range(10_000))
    assert abs(fingerprints.likeness(one, fingerprints.signature(half)) - 1 / 3) < 0.15
    fresh = fingerprints._Draws()
    terms = np.random.default_rng(1).integers(0, 2**64, 3000, dtype=np.uint64)
    for part in (terms, terms[::-1]):
        rows = fresh(part)
        assert all((x[rows] == y).all() for x, y in zip(fresh.table, fingerprints.draws(part)))


def test_a_full_table_of_draws_makes_the_rest_again(monkeypatch):
    monkeypatch.setattr(fingerprints, "KEPT", 10)
    monkeypatch.setattr(fingerprints, "RECENT", 50)
    fresh = fingerprints._Draws()
    terms = np.random.default_rng(2).integers(0, 2**64, 50, dtype=np.uint64)
    for part in (terms[:7], terms[3:40], terms[8:30], terms, terms[20:]):
        rows = fresh(part)
        assert all((x[rows] == y).all() for x, y in zip(fresh.table, fingerprints.draws(part)))
    assert len(fresh.place) == 10


def test_edited_and_next(spark):
    data = sorted(rows(), key=lambda r: (r[0], r[1] or ""))
    for part in (data, data[:1], data[3:5]):
        got = sorted((r.doc_id, r.n_chars, r.edited_sha256, r.fingerprint, r.near_edited, r.near_next) for r in fingerprints.fingerprint_documents(with_extra(frame(spark, part))).collect())
        want = []
        for r, nxt in zip(part, part[1:] + part[:1]):
            t, n = r[1] or "", nxt[1] or ""
            e = fingerprints.edited(t, n)
            assert e == t[: len(t) - len(t) // 2] + n[: len(t) // 2]
            want.append((r[0], len(t), hashlib.sha256(e.encode()).hexdigest(), fingerprints.as_text(fingerprints.signature(t)), fingerprints.likeness(fingerprints.signature(t), fingerprints.signature(e)), fingerprints.likeness(fingerprints.signature(t), fingerprints.signature(n))))
        assert got == sorted(want)
    null = [(None, "first of all", None, None, 1), *data[:6]]
    got = fingerprints.fingerprint_documents(frame(spark, null)).collect()
    assert len(got) == 7 and sum(r.doc_id is None for r in got) == 1
    assert fingerprints.fingerprint_documents(frame(spark, [])).count() == 0
