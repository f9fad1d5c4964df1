"""Counts and draws over arrays, for the tasks that hold a range of a trace."""

from __future__ import annotations

import numpy as np

CHUNK = 1 << 15
TURNS = ((7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21))
SINES = [int(abs(np.sin(i + 1)) * 2**32) for i in range(64)]
STATE = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)


def count_levels(values: np.ndarray) -> np.ndarray:
    """How many greater values come before each of some distinct values: from the highest bit of their ranks down, ones before a
    zero inside a group of equal higher bits."""
    m = len(values)
    now = np.empty(m, np.int32)
    now[np.argsort(values, kind="stable")] = np.arange(m, dtype=np.int32)
    at, place, out = np.arange(m, dtype=np.int32), np.arange(m, dtype=np.int32), np.zeros(m, np.int64)
    upto = np.zeros(m + 1, np.int32)
    for bit in reversed(range(max(0, m - 1).bit_length())):
        one = (now >> bit) & 1
        np.cumsum(one, out=upto[1:])
        start = now >> (bit + 1) << (bit + 1)  # ranks are dense, so that a group begins at its own first rank
        ones = upto[:-1] - upto[start]
        zero = one == 0
        out[at[zero]] += ones[zero]
        to = np.where(zero, place - ones, start + (1 << bit) + ones)
        now[to], at[to] = now.copy(), at.copy()
    return out


def _first_word(words: list[np.ndarray | int]) -> np.ndarray:
    """The first four bytes of the MD5 of one block of sixteen words, big-endian as its digits are written."""
    a, b, c, d = (np.full(len(words[0]), x, np.uint32) for x in STATE)
    f, g = np.empty_like(a), np.empty_like(a)
    for i in range(64):
        turn, place = divmod(i, 16)
        if turn == 0:
            np.bitwise_xor(c, d, out=f)
            f &= b
            f ^= d
        elif turn == 1:
            np.bitwise_xor(b, c, out=f)
            f &= d
            f ^= c
        elif turn == 2:
            np.bitwise_xor(b, c, out=f)
            f ^= d
        else:
            np.bitwise_not(d, out=f)
            f |= b
            f ^= c
        word = words[(place, 5 * i + 1, 3 * i + 5, 7 * i)[turn] % 16]
        a += f
        if isinstance(word, int):
            a += np.uint32((SINES[i] + word) & 0xFFFFFFFF)
        else:
            a += word
            a += np.uint32(SINES[i])
        s = TURNS[turn][i % 4]
        np.left_shift(a, np.uint32(s), out=g)
        a >>= np.uint32(32 - s)
        a |= g
        a += b
        a, b, c, d = d, a, b, c
    a += np.uint32(STATE[0])
    return a.byteswap()


def draws(seed: int, start: int, n: int) -> np.ndarray:
    """windows.draw(seed, t) for n ticks t from `start`: the same numbers, by arrays."""
    out = np.empty(n, np.uint32)
    head = f"{seed}:".encode()
    at = start
    while at < start + n:
        digits = len(str(at))
        to = min(start + n, 10**digits, at + CHUNK)
        size = len(head) + digits
        block = np.zeros((to - at, (size // 4 + 1) * 4), np.uint8)
        block[:, : len(head)] = np.frombuffer(head, np.uint8)
        rest = np.arange(at, to, dtype=np.int64)
        for k in range(size - 1, len(head) - 1, -1):
            rest, digit = np.divmod(rest, 10)
            block[:, k] = digit + 48
        block[:, size] = 0x80
        words = block.view("<u4")
        filled = [np.ascontiguousarray(words[:, k]) for k in range(words.shape[1])]
        out[at - start : to - start] = _first_word([*filled, *[0] * (14 - len(filled)), 8 * size, 0])
        at = to
    return out
