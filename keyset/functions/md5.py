"""The first four bytes of MD5 hashes of many short strings at once, round by round over arrays (RFC 1321)."""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa

#: Strings that go through the rounds together.
AT_ONCE = 16_384
SHIFTS = [x for four in ((7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21)) for x in four * 4]
SINES = np.floor(np.abs(np.sin(np.arange(1, 65))) * 2.0**32).astype(np.uint32)
WORDS = [[i, (5 * i + 1) % 16, (3 * i + 5) % 16, (7 * i) % 16][i // 16] for i in range(64)]
START = np.array([0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476], np.uint32)
#: Bytes that fit into one block.
ONE_BLOCK = 55


def heads(strings: pa.Array) -> np.ndarray:
    """The hash's first eight hexadecimal digits as a number, for each of a string array without nulls."""
    return np.concatenate([np.zeros(0, np.int64), *[_heads(strings.slice(i, AT_ONCE)) for i in range(0, len(strings), AT_ONCE)]])


def _heads(strings: pa.Array) -> np.ndarray:
    b = strings.cast(pa.binary())
    offsets = np.frombuffer(b.buffers()[1], np.int32)[b.offset : b.offset + len(b) + 1]
    sizes = np.diff(offsets)
    if len(sizes) and sizes.max() > ONE_BLOCK:
        return np.array([int(hashlib.md5(x).hexdigest()[:8], 16) for x in b.to_pylist()], np.int64)
    data = np.frombuffer(b.buffers()[2], np.uint8)[offsets[0] : offsets[-1]] if offsets[-1] > offsets[0] else np.zeros(0, np.uint8)
    block = np.zeros((len(b), 64), np.uint8)
    block[:, :ONE_BLOCK][np.arange(ONE_BLOCK) < sizes[:, None]] = data
    block[np.arange(len(b)), sizes] = 0x80
    block[:, 56:58] = (sizes.astype("<u2") * 8).astype("<u2").view(np.uint8).reshape(-1, 2)
    return _rounds(np.ascontiguousarray(block.view("<u4").T))


def _rounds(words: np.ndarray) -> np.ndarray:
    a, b, c, d = (np.full(words.shape[1], x, np.uint32) for x in START)
    f, g = np.empty_like(a), np.empty_like(a)
    used = words.any(axis=1)
    for i in range(64):
        if i < 16:
            np.bitwise_xor(c, d, out=f)
            np.bitwise_and(f, b, out=f)
            np.bitwise_xor(f, d, out=f)
        elif i < 32:
            np.bitwise_xor(b, c, out=f)
            np.bitwise_and(f, d, out=f)
            np.bitwise_xor(f, c, out=f)
        elif i < 48:
            np.bitwise_xor(b, c, out=f)
            np.bitwise_xor(f, d, out=f)
        else:
            np.bitwise_not(d, out=f)
            np.bitwise_or(f, b, out=f)
            np.bitwise_xor(f, c, out=f)
        np.add(f, a, out=f)
        np.add(f, SINES[i], out=f)
        if used[WORDS[i]]:
            np.add(f, words[WORDS[i]], out=f)
        s = np.uint32(SHIFTS[i])
        np.left_shift(f, s, out=g)
        np.right_shift(f, np.uint32(32) - s, out=f)
        np.bitwise_or(f, g, out=f)
        np.add(f, b, out=a)  # the old a is free: it becomes the new b
        a, b, c, d = d, a, b, c
    return (a + START[0]).byteswap().astype(np.int64)
