"""md5 of many short keys at once: the draws of hashing.keyed, in numpy."""

from __future__ import annotations

import hashlib
from math import floor, sin

import numpy as np

#: Keys that are hashed at once (what a round touches stays in cache), and bytes of a key that fit one block.
ROWS, ONE_BLOCK = 4096, 55
_ADD = [floor(abs(sin(i + 1)) * (1 << 32)) for i in range(64)]
_TURN = [t for four in ((7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21)) for t in four * 4]
_WORD = [(i, (5 * i + 1) % 16, (3 * i + 5) % 16, 7 * i % 16)[i // 16] for i in range(64)]
_TENS = 10 ** np.arange(19, dtype=np.int64)


def _first_words(block: np.ndarray) -> np.ndarray:
    """The first two 64-bit words of the digests of padded one-block messages (a row each)."""
    words = np.ascontiguousarray(block.view("<u4").T)
    same = (words == words[:, :1]).all(axis=1)
    n = words.shape[1]
    a, b, c, d = (np.full(n, x, np.uint32) for x in (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476))
    f, t = np.empty(n, np.uint32), np.empty(n, np.uint32)
    for i in range(64):
        if i < 16:
            np.bitwise_xor(c, d, out=f)
            f &= b
            f ^= d
        elif i < 32:
            np.bitwise_xor(b, c, out=f)
            f &= d
            f ^= c
        elif i < 48:
            np.bitwise_xor(b, c, out=f)
            f ^= d
        else:
            np.bitwise_not(d, out=f)
            f |= b
            f ^= c
        f += a
        w = _WORD[i]
        if same[w]:
            f += np.uint32((_ADD[i] + int(words[w, 0])) & 0xFFFFFFFF)
        else:
            f += np.uint32(_ADD[i])
            f += words[w]
        np.right_shift(f, np.uint32(32 - _TURN[i]), out=t)
        f <<= np.uint32(_TURN[i])
        f |= t
        f += b
        a, b, c, d, f = d, f, b, c, a
    for x, start in ((a, 0x67452301), (b, 0xEFCDAB89), (c, 0x98BADCFE), (d, 0x10325476)):
        x += np.uint32(start)
    return np.stack([(p.byteswap().astype(np.uint64) << np.uint64(32)) | q.byteswap() for p, q in ((a, b), (c, d))], axis=1)


def _digits(v: np.ndarray) -> np.ndarray:
    return np.maximum(np.searchsorted(_TENS, v, side="right"), 1)


def digests(prefix: str, *columns: np.ndarray) -> np.ndarray:
    """The two 64-bit words of the md5 of prefix and the columns' integers, joined by colons; words compare as hex digests do."""
    columns = [np.asarray(c, np.int64) for c in columns]
    n, head = len(columns[0]), prefix.encode()
    if any(len(c) and c.min() < 0 for c in columns) or len(head) + 20 * len(columns) - 1 > ONE_BLOCK:
        keys = (f"{prefix}{':'.join(map(str, r))}".encode() for r in zip(*(c.tolist() for c in columns)))
        return np.frombuffer(b"".join(hashlib.md5(k).digest() for k in keys), ">u8").reshape(-1, 2).astype(np.uint64)
    out, size = np.empty((n, 2), np.uint64), [_digits(c) for c in columns]
    shape = np.zeros(n, np.int64)
    for s in size:
        shape = shape * 20 + s
    for one in np.unique(shape).tolist():
        at = np.flatnonzero(shape == one)
        for first in range(0, len(at), ROWS):
            rows = at[first : first + ROWS]
            block = np.zeros((len(rows), 64), np.uint8)
            block[:, : len(head)] = np.frombuffer(head, np.uint8)
            end = len(head)
            for j, (c, s) in enumerate(zip(columns, size)):
                if j:
                    block[:, end] = ord(":")
                    end += 1
                left = c[rows]
                width = int(s[rows[0]])
                for place in range(end + width - 1, end - 1, -1):
                    rest = left // 10
                    block[:, place] = left - rest * 10 + ord("0")
                    left = rest
                end += width
            block[:, end] = 0x80
            block[:, 56:58] = (end * 8) & 0xFF, (end * 8) >> 8
            out[rows] = _first_words(block)
    return out
