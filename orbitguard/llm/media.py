"""Baseline JPEG media columns: lossless storage of bytes as DC levels, and DC-only thumbnails.

The decoder takes any 8-bit baseline Huffman JPEG (grey or colour, subsampled or not, with or
without restart intervals): it parses the markers, Huffman-decodes the scan and rebuilds the
luminance thumbnail from the DC coefficients alone, one pixel an 8x8 block. It is written in
numpy and walks all restart segments of a batch in lockstep.

The encoder stores one payload byte as one constant 8x8 block. With a DC quantiser of 8 the DC
level is the sample minus 128, so the thumbnail is the payload itself. A restart interval is one
row of 64 blocks, so that segments decode independently. A frame holds at most 8191 block rows
(JPEG's height limit); a longer payload becomes several frames, one behind the other.
"""

from __future__ import annotations

import hashlib
import struct
from collections import defaultdict
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from orbitguard.llm.common import crc, small_batches, whole

SIDE, FRAME_ROWS = 64, 8191
#: Restart segments that are walked at once.
LANES = 24_000


# ---------------------------------------------------------------- writing

def _segment(marker: int, body: bytes) -> bytes:
    return struct.pack(">BBH", 0xFF, marker, len(body) + 2) + body


def _header(rows: int) -> bytes:
    dc = bytes([1] * 9 + [0] * 7) + bytes(range(8, -1, -1))  # category c has a code of 9 - c bits
    ac = bytes([1] + [0] * 15) + b"\0"  # end of block only
    return b"".join((
        b"\xff\xd8", _segment(0xDB, b"\0" + bytes([8] + [1] * 63)),
        _segment(0xC0, struct.pack(">BHHBBBB", 8, 8 * rows, 8 * SIDE, 1, 1, 0x11, 0)),
        _segment(0xC4, b"\x00" + dc), _segment(0xC4, b"\x10" + ac), _segment(0xDD, struct.pack(">H", SIDE)),
        _segment(0xDA, b"\x01\x01\x00\x00\x3f\x00"),
    ))


@lru_cache(maxsize=1)
def _block_codes() -> np.ndarray:
    """By DC difference + 255: code, magnitude bits and the end of block, 10 bits in all."""
    out = np.zeros(511, np.uint16)
    for d in range(-255, 256):
        c = abs(d).bit_length()
        code = (1 << (9 - c)) - 2  # 8 - c ones and a zero
        out[d + 255] = (code << c | (d if d >= 0 else d + (1 << c) - 1)) << 1
    return out


def encode_payloads(payloads: list[bytes]) -> list[bytes]:
    """A JPEG stream for each payload, whose length is a positive multiple of 64."""
    level = np.frombuffer(b"".join(payloads), np.uint8).reshape(-1, SIDE).astype(np.int16) - 128
    diff = level.copy()
    diff[:, 1:] -= level[:, :-1]
    s = _block_codes()[diff + 255].reshape(len(level), SIDE // 4, 4)
    a, b, c, d = (s[:, :, i] for i in range(4))
    coded = np.empty((len(level), SIDE // 4, 5), np.uint8)
    coded[:, :, 0], coded[:, :, 1] = a >> 2, (a & 3) << 6 | b >> 4
    coded[:, :, 2], coded[:, :, 3], coded[:, :, 4] = (b & 15) << 4 | c >> 6, (c & 63) << 2 | d >> 8, d & 255
    rows = np.zeros((len(level), coded.shape[1] * 5 + 2), np.uint8)
    rows[:, :-2] = coded.reshape(len(level), -1)
    width = np.ones(rows.shape, np.int8)
    width[:, :-2] += rows[:, :-2] == 255  # a zero is stuffed behind
    rows[:, -2] = 255
    at, starts, row = [], [], 0
    for p in payloads:
        n = len(p) // SIDE
        for first in range(0, n, FRAME_ROWS):
            k = min(FRAME_ROWS, n - first)
            rows[row + first : row + first + k, -1] = 0xD0 + np.arange(k) % 8
            rows[row + first + k - 1, -1] = 0xD9
            at.append((row + first, k))
        row += n
        starts.append(len(at))
    stuffed = np.repeat(rows.ravel(), width.ravel())
    ends = np.cumsum(width.ravel(), dtype=np.int64)
    stuffed[ends[width.ravel() == 2] - 1] = 0
    row_end = np.concatenate(([0], ends.reshape(rows.shape)[:, -1]))
    frames = [_header(k) + stuffed[row_end[r] : row_end[r + k]].tobytes() for r, k in at]
    return [b"".join(frames[i:j]) for i, j in zip([0, *starts], starts)]


# ---------------------------------------------------------------- reading

class Frame:
    """Markers of one baseline frame and its entropy-coded segments."""

    def __init__(self, data: bytes, start: int):
        if data[start : start + 2] != b"\xff\xd8":
            raise ValueError("no start of image")
        quant: dict[int, bytes] = {}
        tables: dict[int, bytes] = {}
        at, restart = start + 2, 0
        while True:
            if data[at] != 0xFF:
                raise ValueError("marker expected")
            kind = data[at + 1]
            if kind == 0xFF:
                at += 1
                continue
            size = int.from_bytes(data[at + 2 : at + 4], "big")
            body = data[at + 4 : at + 2 + size]
            at += 2 + size
            if kind == 0xDB:
                while body:
                    wide, i = body[0] >> 4, body[0] & 15
                    quant[i] = body[1 : 65 + 64 * wide][: 1 + wide]
                    body = body[65 + 64 * wide :]
            elif kind == 0xC4:
                while body:
                    n = sum(body[1:17])
                    tables[body[0]] = body[1 : 17 + n]
                    body = body[17 + n :]
            elif kind == 0xC0:
                bits, self.height, self.width, n = struct.unpack(">BHHB", body[:6])
                if bits != 8:
                    raise ValueError("8-bit samples only")
                parts = {body[6 + 3 * i]: (body[7 + 3 * i] >> 4, body[7 + 3 * i] & 15, body[8 + 3 * i]) for i in range(n)}
            elif 0xC1 <= kind <= 0xCF and kind not in (0xC4, 0xC8, 0xCC):
                raise ValueError("not a baseline frame")
            elif kind == 0xDD:
                restart = int.from_bytes(body, "big")
            elif kind == 0xDA:
                scan = [(body[1 + 2 * i], body[2 + 2 * i]) for i in range(body[0])]
                break
        if len(scan) != len(parts):
            raise ValueError("one interleaved scan is expected")
        h0, v0, q0 = parts[scan[0][0]]
        if len(parts) == 1:
            h0 = v0 = 1
        hm, vm = max(max(h for h, _, _ in parts.values()), 1), max(v for _, v, _ in parts.values())
        if len(parts) == 1:
            hm = vm = 1
        self.quant = int.from_bytes(quant[q0], "big")
        self.h, self.v = h0, v0
        self.across, self.down = -(-self.width // (8 * hm)), -(-self.height // (8 * vm))
        self.shape = (-(-self.height * v0 // (8 * vm)), -(-self.width * h0 // (8 * hm)))
        # blocks of one MCU: component, DC and AC table; the luminance comes first
        self.layout = tuple((c, tables[t >> 4], tables[16 | t & 15]) for c, (i, t) in enumerate(scan) for _ in range(1 if len(parts) == 1 else parts[i][0] * parts[i][1]))
        buf = np.frombuffer(data, np.uint8, offset=at)
        marks = np.flatnonzero(buf[:-1] == 255)
        after = buf[marks + 1]
        stop = marks[(after != 0) & ((after < 0xD0) | (after > 0xD7))][0]
        inside = marks < stop
        cuts = marks[inside & (after != 0)]
        keep = np.ones(stop, bool)
        keep[marks[inside & (after == 0)] + 1] = False
        keep[cuts] = keep[cuts + 1] = False
        self.bytes = buf[:stop][keep]
        self.starts = np.concatenate(([0], np.cumsum(keep)[cuts] if len(cuts) else [])).astype(np.int64)
        mcus = self.across * self.down
        self.units = np.full(len(self.starts), restart or mcus, np.int64)
        self.units[-1] = mcus - self.units[:-1].sum()
        self.end = at + int(stop)


@lru_cache(maxsize=256)
def _lookup(spec: bytes) -> np.ndarray:
    """By the next 16 bits: code length and symbol."""
    out, code, k = np.zeros(65536, np.uint16), 0, 16
    for length in range(1, 17):
        for _ in range(spec[length - 1]):
            low = code << (16 - length)
            out[low : low + (1 << (16 - length))] = length << 8 | spec[k]
            code, k = code + 1, k + 1
        code <<= 1
    return out


_ONE = np.uint64(1)


def _walk(data: np.ndarray, bit: np.ndarray, units: np.ndarray, layout: tuple) -> np.ndarray:
    """DC levels of the luminance blocks, a row for each segment; all segments advance together."""
    padded = np.concatenate((data, np.zeros(16, np.uint8)))
    words = np.ndarray((len(data) + 8,), ">u8", padded.tobytes(), strides=(1,))
    luma = sum(c == 0 for c, _, _ in layout)
    steps = int(units.max())
    out = np.zeros((len(bit), steps * luma), np.int32)
    order = np.argsort(-units, kind="stable")  # the segments that are still on form a prefix
    bit, left = bit[order].copy(), units[order]
    level = np.zeros((1 + max(c for c, _, _ in layout), len(bit)), np.int32)
    half = np.array([0] + [1 << (s - 1) for s in range(1, 17)], np.int64)
    span = np.array([0] + [(1 << s) - 1 for s in range(1, 17)], np.int64)
    for u in range(steps):
        n = int(np.searchsorted(-left, -u))  # those with more than u units
        k = 0
        for c, dc, ac in layout:
            pos = bit[:n]
            w = words[pos >> 3].astype(np.uint64) << (pos & 7).astype(np.uint64)
            e = _lookup(dc)[(w >> np.uint64(48)).astype(np.int64)].astype(np.int64)
            size, length = e & 255, e >> 8
            v = ((w << length.astype(np.uint64)) >> _ONE >> (63 - size).astype(np.uint64)).astype(np.int64)
            v -= np.where(v < half[size], span[size], 0)
            level[c, :n] += v.astype(np.int32)
            if c == 0:
                out[:n, u * luma + k] = level[0, :n]
                k += 1
            used = length + size
            w <<= used.astype(np.uint64)
            pos = pos + used
            on, coef, look = None, None, _lookup(ac)
            while True:
                e = look[(w >> np.uint64(48)).astype(np.int64)].astype(np.int64)
                rs, length = e & 255, e >> 8
                if on is None:
                    pos += length + (rs & 15)
                    coef = 1 + np.where(rs == 0, 64, (rs >> 4) + 1)
                    on = np.flatnonzero(coef < 64)
                    coef = coef[on]
                else:
                    pos[on] += length + (rs & 15)
                    coef = coef + np.where(rs == 0, 64, (rs >> 4) + 1)
                    go = coef < 64
                    on, coef = on[go], coef[go]
                if not len(on):
                    break
                p = pos[on]
                w = words[p >> 3].astype(np.uint64) << (p & 7).astype(np.uint64)
            bit[:n] = pos
    back = np.empty_like(order)
    back[order] = np.arange(len(order))
    return out[back]


def decode_thumbnails(streams: list[bytes]) -> list[list[tuple[int, int, np.ndarray]]]:
    """For each stream its frames: width, height and the DC-only luminance thumbnail."""
    frames: list[list[Frame]] = []
    for data in streams:
        own, at = [], 0
        while at < len(data):
            f = Frame(data, at)
            own.append(f)
            at = f.end + 2
        frames.append(own)
    alike: dict[tuple, list[Frame]] = defaultdict(list)
    for f in (f for own in frames for f in own):
        alike[f.layout].append(f)
    for layout, group in alike.items():
        base = np.cumsum([0] + [len(f.bytes) for f in group[:-1]])
        levels = _walk(np.concatenate([f.bytes for f in group]), np.concatenate([8 * (b + f.starts) for b, f in zip(base, group)]), np.concatenate([f.units for f in group]), layout)
        luma, row = sum(c == 0 for c, _, _ in layout), 0
        for f in group:
            part = levels[row : row + len(f.starts)]
            row += len(f.starts)
            if (f.units == f.units[0]).all():
                dc = part[:, : f.units[0] * luma].reshape(-1)
            else:
                dc = np.concatenate([x[: u * luma] for x, u in zip(part, f.units)])
            grid = dc.reshape(f.down, f.across, f.v, f.h).transpose(0, 2, 1, 3).reshape(f.down * f.v, f.across * f.h)[: f.shape[0], : f.shape[1]]
            # a block's mean is DC / 8
            f.thumbnail = np.clip((grid * f.quant + 4) // 8 + 128, 0, 255).astype(np.uint8)
    return [[(f.width, f.height, f.thumbnail) for f in own] for own in frames]


def _pooled(thumb: np.ndarray, n: int) -> np.ndarray:
    for axis in (0, 1):
        cut = np.arange(n) * thumb.shape[axis] // n
        width = np.maximum(np.diff(np.append(cut, thumb.shape[axis])), 1)
        thumb = np.add.reduceat(thumb.astype(np.float64), cut, axis=axis) / (width[:, None] if axis == 0 else width)
    return thumb


def thumbnail_hash(thumb: np.ndarray) -> str:
    """Average hash and row-gradient hash of the thumbnail, pooled to 8x8: 32 hexadecimal digits."""
    small = _pooled(thumb, 8)
    bits = np.concatenate(((small > small.mean()).ravel(), (np.roll(small, -1, 1) > small).ravel()))
    return np.packbits(bits).tobytes().hex()


# ---------------------------------------------------------------- columns

def _in_parts(items: list, size, most: int) -> Iterator[list]:
    part, total = [], 0
    for x in items:
        part.append(x)
        total += size(x)
        if total >= most:
            yield part
            part, total = [], 0
    if part:
        yield part


def stored_media(text: Column) -> Column:
    """Binary JPEG of a text's UTF-8 bytes, padded with bytes 0 to a positive multiple of 64 (null: empty)."""

    @F.pandas_udf("binary")
    def stored(texts: pd.Series) -> pd.Series:
        raw = [t.encode() for t in texts]
        padded = [r + bytes(-len(r) % SIDE if r else SIDE) for r in raw]
        return pd.Series([m for part in _in_parts(padded, len, LANES * SIDE) for m in encode_payloads(part)], dtype=object)

    return stored(whole(text))


def media_features(media: Column) -> Column:
    """Struct of what is read back: width, height (of all frames), frames, payload_bytes, payload_sha256, tail_crc32,
    feature (dimensions and thumbnail hash). A null or unreadable stream gives nulls."""

    @F.pandas_udf("width int, height int, frames int, payload_bytes long, payload_sha256 string, tail_crc32 long, feature string")
    def read(streams: pd.Series) -> pd.DataFrame:
        out = []
        for part in _in_parts(streams.tolist(), lambda s: len(s or b""), LANES * SIDE):
            try:
                found = decode_thumbnails([s or b"" for s in part])
            except (ValueError, IndexError, KeyError, struct.error):
                found = []
                for s in part:  # one bad stream must not spoil the others
                    try:
                        found += decode_thumbnails([s or b""])
                    except (ValueError, IndexError, KeyError, struct.error):
                        found.append([])
            for frames in found:
                if not frames or len({w for w, _, _ in frames}) > 1:
                    out.append((None,) * 7)
                    continue
                thumb = np.concatenate([t for _, _, t in frames])
                payload = thumb.tobytes()
                w, h = frames[0][0], sum(x[1] for x in frames)
                out.append((w, h, len(frames), len(payload), hashlib.sha256(payload).hexdigest(), crc(payload[-64:]), f"{w}x{h}:{thumbnail_hash(thumb)}"))
        frame = pd.DataFrame(out, columns=["width", "height", "frames", "payload_bytes", "payload_sha256", "tail_crc32", "feature"])
        return frame.astype({k: "Int64" for k in ("width", "height", "frames", "payload_bytes", "tail_crc32")})

    return read(media)


def store_media(docs: DataFrame, text: str = "text") -> DataFrame:
    """docs with a binary column media; a column of that name is replaced. Scan only: no shuffle.

    Null and empty texts give one row of 64 zero bytes; repeated rows give equal streams.
    """
    small_batches(docs.sparkSession)
    return docs.withColumn("media", stored_media(F.col(text)))


def read_media(frame: DataFrame, media: str = "media") -> DataFrame:
    """frame with a struct column media_info of what decoding the stored bytes yields."""
    return frame.withColumn("media_info", media_features(F.col(media)))
