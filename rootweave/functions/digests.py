"""Leading digits of md5 for many short strings at once, step by step over whole arrays."""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np

#: Strings that go through the steps together: their arrays stay in the cache.
HELD = 1 << 14
_K = [int(abs(math.sin(i + 1)) * 2**32) for i in range(64)]
_TURN = [s[i % 4] for s in ((7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21)) for i in range(16)]
_WORD = [*range(16), *((5 * i + 1) % 16 for i in range(16)), *((3 * i + 5) % 16 for i in range(16)), *(7 * i % 16 for i in range(16))]
_BEGIN = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)
_ALL = 0xFFFFFFFF


def first_word(words: list[np.ndarray | int], n: int) -> np.ndarray:
    """First word of the digest of n messages of one block; a word of the block is an array, or a number that all share."""
    a, b, c, d = (np.full(n, x, np.uint32) for x in _BEGIN)
    f, t = np.empty(n, np.uint32), np.empty(n, np.uint32)
    for i in range(61):  # the last three steps leave the first word alone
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
            np.invert(d, out=f)
            f |= b
            f ^= c
        f += a
        word, add = words[_WORD[i]], _K[i]
        if isinstance(word, int):
            add += word
        else:
            f += word
        f += np.uint32(add & _ALL)
        np.left_shift(f, np.uint32(_TURN[i]), out=t)
        f >>= np.uint32(32 - _TURN[i])
        f |= t
        f += b
        a, d, c, b, f = d, c, b, f, a
    return b + np.uint32(_BEGIN[0])


def numbers_hash7(head: bytes, digits: np.ndarray, tail: bytes) -> np.ndarray:
    """HASH7 of head, a number and tail, one block in all; digits (number of digits, n): the numbers' characters."""
    begin, end = len(head), len(head) + len(digits)
    text = (head + bytes(len(digits)) + tail + b"\x80").ljust(64, b"\0")
    words: list[np.ndarray | int] = []
    for w in range(0, 64, 4):
        word: np.ndarray | int = int.from_bytes(text[w : w + 4], "little")
        for k in range(max(w, begin), min(w + 4, end)):
            word = digits[k - begin] << np.uint32(8 * (k - w)) | (word if isinstance(word, np.ndarray) else np.uint32(word))
        words.append(word)
    words[14] = 8 * (end + len(tail))
    return (first_word(words, digits.shape[1]).byteswap() >> np.uint32(4)).astype(np.int64)


def hash7(numbers: np.ndarray, around: list[tuple[str, str]]) -> Iterator[np.ndarray]:
    """For each (head, tail) in turn HASH7 of every number between them."""
    size = np.where(numbers >= 0, 1, 0)
    for d in range(1, 19):
        size[numbers >= 10**d] = d + 1
    parts = []
    for d in np.unique(size).tolist():
        rows = np.flatnonzero(size == d)
        for at in range(0, len(rows), HELD):
            some = rows[at : at + HELD]
            digits, rest = np.empty((d, len(some)), np.uint32), numbers[some]
            for k in reversed(range(d)):
                rest, last = np.divmod(rest, 10)
                digits[k] = last + 48
            parts.append((some, digits))
    for head, tail in around:
        out = np.empty(len(numbers), np.int64)
        for some, digits in parts:
            if len(digits) and len(head) + len(digits) + len(tail) <= 55:
                out[some] = numbers_hash7(head.encode(), digits, tail.encode())
            else:  # below 0, or more than a block
                out[some] = [int(hashlib.md5(f"{head}{x}{tail}".encode()).hexdigest()[:7], 16) for x in numbers[some].tolist()]
        yield out
