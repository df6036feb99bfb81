"""MD5 of many pairs of ids at once, as far as its first 32 bits: enough to leave out nearly all pairs before they are ordered by it."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np

_START = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)
_ADD = [int(abs(math.sin(i + 1)) * 2**32) for i in range(64)]
_TURN = ((7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21))
_WORD = (lambda i: i, lambda i: (5 * i + 1) % 16, lambda i: (3 * i + 5) % 16, lambda i: 7 * i % 16)


def _first_bits(words: list, size: int) -> np.ndarray:
    """First 32 bits, as a number, of the digests of blocks given by words: arrays where blocks differ, else numbers. The last three steps do not touch them."""
    a, b, c, d = (np.full(size, x, np.uint32) for x in _START)
    t = np.empty(size, np.uint32)
    for i in range(61):
        kind, w = i // 16, words[_WORD[i // 16](i)]
        if kind == 0:
            np.bitwise_xor(c, d, out=t)
            np.bitwise_and(t, b, out=t)
            np.bitwise_xor(t, d, out=t)
        elif kind == 1:
            np.bitwise_xor(b, c, out=t)
            np.bitwise_and(t, d, out=t)
            np.bitwise_xor(t, c, out=t)
        elif kind == 2:
            np.bitwise_xor(b, c, out=t)
            np.bitwise_xor(t, d, out=t)
        else:
            np.invert(d, out=t)
            np.bitwise_or(t, b, out=t)
            np.bitwise_xor(t, c, out=t)
        np.add(a, t, out=a)
        if isinstance(w, np.ndarray):
            np.add(a, w, out=a)
            w = 0
        np.add(a, np.uint32((_ADD[i] + w) % 2**32), out=a)
        turn = _TURN[kind][i % 4]
        np.left_shift(a, np.uint32(turn), out=t)
        np.right_shift(a, np.uint32(32 - turn), out=a)
        np.bitwise_or(a, t, out=a)
        np.add(a, b, out=a)
        a, b, c, d = d, a, b, c
    return (b + np.uint32(_START[0])).byteswap()


def _by_length(ids: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(places, characters) of ids whose decimal form has the same length."""
    text = ids.astype("S20")
    n = np.char.str_len(text)
    for k in np.unique(n):
        at = np.flatnonzero(n == k)
        yield at, text[at].view(np.uint8).reshape(len(at), 20)[:, :k]


def pair_bits(seed: int, left: np.ndarray, right: np.ndarray, cells: int = 1 << 15) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(i, j, bits) of every pair of the ids once: their places, and the first 32 bits of the md5 of 'seed,left,right'.

    i and j are to be broadcast against each other and bits has their common shape.
    """
    start = np.frombuffer(f"{seed},".encode(), np.uint8)
    for i, a in _by_length(left):
        for j, b in _by_length(right):
            n, at = len(start) + a.shape[1] + 1 + b.shape[1], len(start) + a.shape[1]
            if n > 55:
                raise ValueError("seed and ids do not fit one block")
            x, y = np.zeros((len(i), 64), np.uint8), np.zeros((len(j), 64), np.uint8)
            x[:, : len(start)], x[:, len(start) : at], x[:, at] = start, a, ord(",")
            y[:, at + 1 : n], y[:, n] = b, 0x80
            x, y = x.view("<u4"), y.view("<u4")
            fixed = [(x[:, k] == x[0, k]).all() and (y[:, k] == y[0, k]).all() for k in range(16)]
            cols = min(len(j), cells)
            rows = max(1, cells // cols)
            for p in range(0, len(i), rows):
                for o in range(0, len(j), cols):
                    u, v = x[p : p + rows], y[o : o + cols]
                    words = [int(x[0, k] | y[0, k]) if fixed[k] else (u[:, k, None] | v[:, k]).ravel() for k in range(16)]
                    words[14] = 8 * n
                    yield i[p : p + rows, None], j[o : o + cols], _first_bits(words, len(u) * len(v)).reshape(len(u), len(v))
