"""The draws of the column forms for whole arrays of tokens: MD5 in numpy, one block a message."""

from __future__ import annotations

import hashlib

import numpy as np

_TURNS = [7, 12, 17, 22] * 4 + [5, 9, 14, 20] * 4 + [4, 11, 16, 23] * 4 + [6, 10, 15, 21] * 4
_SINES = [int(abs(np.sin(i + 1)) * 2**32) & 0xFFFFFFFF for i in range(64)]
_START = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)
#: Messages of one step; their arrays stay in cache.
CHUNK = 1 << 15


def _compress(m: list, n: int) -> tuple[np.ndarray, np.ndarray]:
    """First two words of the digests of n one-block messages; a message word is an array or, if all share it, an int."""
    a, b, c, d = (np.full(n, x, np.uint32) for x in _START)
    f, t = np.empty(n, np.uint32), np.empty(n, np.uint32)
    for i in range(64):
        if i < 16:
            at = i
            np.bitwise_and(np.bitwise_xor(c, d, out=f), b, out=f)
            np.bitwise_xor(f, d, out=f)
        elif i < 32:
            at = (5 * i + 1) % 16
            np.bitwise_and(np.bitwise_xor(b, c, out=f), d, out=f)
            np.bitwise_xor(f, c, out=f)
        elif i < 48:
            at = (3 * i + 5) % 16
            np.bitwise_xor(np.bitwise_xor(b, c, out=f), d, out=f)
        else:
            at = 7 * i % 16
            np.bitwise_or(np.bitwise_not(d, out=f), b, out=f)
            np.bitwise_xor(f, c, out=f)
        f += a
        if isinstance(m[at], np.ndarray):
            f += m[at]
            f += np.uint32(_SINES[i])
        else:
            f += np.uint32((_SINES[i] + m[at]) & 0xFFFFFFFF)
        np.left_shift(f, np.uint32(_TURNS[i]), out=t)
        f >>= np.uint32(32 - _TURNS[i])
        f |= t
        np.add(f, b, out=a)
        a, b, c, d = d, a, b, c
    return a + np.uint32(_START[0]), b + np.uint32(_START[1])


def _digits(x: np.ndarray) -> np.ndarray:
    """Numbers of digits; 0 for negative numbers."""
    out, most = (x >= 0).astype(np.uint8), len(str(x.max())) if len(x) else 0
    for i in range(1, most):
        out += x >= 10**i
    return out


def _messages(before: bytes, doc: np.ndarray, doc_digits: int, pos: np.ndarray, pos_digits: int, after: bytes) -> list:
    """The 16 words of before + doc + ':' + pos + after, padded, where all numbers have as many digits."""
    text = bytearray(before + b"\0" * doc_digits + b":" + b"\0" * pos_digits + after)
    length = len(text)
    text += b"\x80" + b"\0" * (55 - length) + (8 * length).to_bytes(8, "little")
    words: list = [int.from_bytes(text[i : i + 4], "little") for i in range(0, 64, 4)]
    for number, first, count in ((doc, len(before), doc_digits), (pos, len(before) + doc_digits + 1, pos_digits)):
        left = number.astype(np.uint32 if count < 10 else np.uint64)
        ten, zero = left.dtype.type(10), left.dtype.type(48)
        for at in range(first + count - 1, first - 1, -1):
            tens = left // ten
            digit = tens * ten
            np.subtract(left, digit, out=digit)
            digit += zero
            digit = digit.astype(np.uint32, copy=False)
            digit <<= np.uint32(8 * (at % 4))
            digit += words[at // 4] if isinstance(words[at // 4], np.ndarray) else np.uint32(words[at // 4])
            words[at // 4], left = digit, tens
    return words


def digests(seed: int, epoch: int, doc: np.ndarray, pos: np.ndarray, draw: int) -> tuple[np.ndarray, np.ndarray]:
    """First and second four bytes, big-endian, of the md5 of each seed:epoch:doc:pos:draw."""
    first, second = np.empty(len(doc), np.uint32), np.empty(len(doc), np.uint32)
    before, after = f"{seed}:{epoch}:".encode(), f":{draw}".encode()
    kinds = _digits(doc).astype(np.int16) * 32 + _digits(pos)
    for kind in np.flatnonzero(np.bincount(kinds)):
        every = np.flatnonzero(kinds == kind)
        digits = int(kind) // 32, int(kind) % 32
        if not min(digits) or sum(digits) + len(before) + len(after) + 1 > 55:  # signs, and messages of more than a block
            for i in every:
                held = hashlib.md5(b"%b%d:%d%b" % (before, doc[i], pos[i], after)).digest()
                first[i], second[i] = int.from_bytes(held[:4], "little"), int.from_bytes(held[4:8], "little")
            continue
        for lo in range(0, len(every), CHUNK):
            at = every[lo : lo + CHUNK]
            first[at], second[at] = _compress(_messages(before, doc[at], digits[0], pos[at], digits[1], after), len(at))
    return first.byteswap(), second.byteswap()


def uniforms(seed: int, epoch: int, doc: np.ndarray, pos: np.ndarray, draw: int) -> np.ndarray:
    """`draws.uniform` of whole arrays."""
    first, second = digests(seed, epoch, doc, pos, draw)
    return (first.astype(np.uint64) << np.uint64(20) | second.astype(np.uint64) >> np.uint64(12)).astype(np.float64) / float(1 << 52)


def initial_topics(seed: int, doc: np.ndarray, pos: np.ndarray, topics: int) -> np.ndarray:
    """`draws.initial_topic` of whole arrays."""
    return (digests(seed, 0, doc, pos, 0)[0] % np.uint32(topics)).astype(np.int64)
