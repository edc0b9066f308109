"""The first 32 bits of the md5 of strings that hold a number, many at once.

One string at a time most of the work lies outside the digest; here each step of it is a few
operations on arrays that stay in a core's cache.  Messages fit one block, and what follows a
prefix can be laid out once for all prefixes of that length.
"""

from __future__ import annotations

import math

import numpy as np

CHUNK = 1 << 15
_SHIFTS = np.repeat(np.array([[7, 12, 17, 22], [5, 9, 14, 20], [4, 11, 16, 23], [6, 10, 15, 21]]), 4, axis=0).reshape(-1).tolist()
_SINES = [np.uint32(math.floor(abs(math.sin(k + 1)) * 2**32)) for k in range(64)]
_WORD = [*range(16), *((5 * k + 1) % 16 for k in range(16)), *((3 * k + 5) % 16 for k in range(16)), *((7 * k) % 16 for k in range(16))]
_START = [np.uint32(x) for x in (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)]


def laid_out(numbers: np.ndarray, before: int, suffix: str = "") -> np.ndarray:
    """The words of messages number || suffix behind ``before`` free bytes, a row a word, and their bits in the last row."""
    numbers = np.asarray(numbers, np.int64)
    below = numbers < 0
    size = np.where(below, 0 - numbers.astype(np.uint64), numbers.astype(np.uint64))
    n_digits = np.searchsorted(np.array([10**k for k in range(1, 20)], np.uint64), size, side="right") + 1
    kind = np.where(below, -n_digits, n_digits)
    kinds, tail = np.unique(kind).tolist(), suffix.encode()
    longest = before + max([abs(k) + (k < 0) for k in kinds], default=0) + len(tail)
    if longest > 55:
        raise ValueError("a message must fit one block")
    words = np.zeros((longest // 4 + 2, len(numbers)), np.uint32)
    for k in kinds:
        at = slice(None) if len(kinds) == 1 else np.flatnonzero(kind == k)
        left, codes = size[at].astype(np.uint32 if abs(k) < 10 else np.uint64), []
        for _ in range(abs(k)):
            rest = left // left.dtype.type(10)
            codes.append((left - rest * left.dtype.type(10)).astype(np.uint32) + np.uint32(48))
            left = rest
        message = [*(b"-" if k < 0 else b""), *codes[::-1], *tail, 128]
        for j, code in enumerate(message, before):
            words[j // 4, at] |= (np.uint32(code) if isinstance(code, int) else code) << np.uint32(8 * (j % 4))
        words[-1, at] = 8 * (before + len(message) - 1)
    return words


def heads(prefix: bytes, words: np.ndarray) -> np.ndarray:
    """The first four digest bytes, as one number, of each message ``laid_out`` behind as many bytes as ``prefix`` has."""
    out = np.empty(words.shape[1], np.uint32)
    for lo in range(0, len(out), CHUNK):
        out[lo : lo + CHUNK] = _heads(prefix, words[:, lo : lo + CHUNK])
    return out


def _heads(prefix: bytes, words: np.ndarray) -> np.ndarray:
    n = words.shape[1]
    front = [int.from_bytes(prefix[k : k + 4], "little") for k in range(0, len(prefix), 4)]
    block: list[np.ndarray | int] = [0] * 16
    for k in range(len(words) - 1):
        block[k] = words[k] | np.uint32(front[k]) if k < len(front) else words[k]
    block[14] = words[-1]
    a, b, c, d = (np.full(n, x, np.uint32) for x in _START)
    mix, turned = np.empty(n, np.uint32), np.empty(n, np.uint32)
    for k in range(61):  # the last three steps do not reach the first word
        if k < 16:  # choose c or d by b
            np.bitwise_xor(c, d, out=mix)
            np.bitwise_and(mix, b, out=mix)
            np.bitwise_xor(mix, d, out=mix)
        elif k < 32:  # choose b or c by d
            np.bitwise_xor(b, c, out=mix)
            np.bitwise_and(mix, d, out=mix)
            np.bitwise_xor(mix, c, out=mix)
        elif k < 48:
            np.bitwise_xor(b, c, out=mix)
            np.bitwise_xor(mix, d, out=mix)
        else:
            np.bitwise_not(d, out=mix)
            np.bitwise_or(mix, b, out=mix)
            np.bitwise_xor(mix, c, out=mix)
        np.add(mix, a, out=mix)
        word = block[_WORD[k]]
        np.add(mix, _SINES[k], out=mix)
        if isinstance(word, np.ndarray):  # the others are 0
            np.add(mix, word, out=mix)
        s = _SHIFTS[k]
        np.left_shift(mix, np.uint32(s), out=turned)
        np.right_shift(mix, np.uint32(32 - s), out=mix)
        np.bitwise_or(mix, turned, out=mix)
        np.add(mix, b, out=mix)
        a, b, c, d, mix = d, mix, b, c, a
    return (b + _START[0]).byteswap()


def md5_heads(prefix: str, numbers: np.ndarray, suffix: str = "") -> np.ndarray:
    """The first eight hex digits of md5(prefix || number || suffix) as 32-bit numbers."""
    front, out = prefix.encode(), np.empty(len(numbers), np.uint32)
    for lo in range(0, len(out), CHUNK):
        out[lo : lo + CHUNK] = _heads(front, laid_out(numbers[lo : lo + CHUNK], len(front), suffix))
    return out
