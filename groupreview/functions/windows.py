"""Character windows of many texts and their fingerprints, in numpy blocks of bounded size.

A window is a run of bytes that starts and ends at characters. Fingerprints are taken of
blocks of windows of several texts at once, so short texts cost no more than long ones.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator

import numpy as np

#: Characters of one piece of a long text, and windows of one block.
PIECE, BLOCK = 1 << 17, 1 << 13
#: Bytes a digest takes in one step.
_STEP_BYTES = 55
_TURNS = ((7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21))
_SINES = [int(abs(np.sin(np.float64(i + 1))) * 2**32) for i in range(64)]


def rows_of(data: np.ndarray, start: np.ndarray, size: np.ndarray, width: int) -> np.ndarray:
    """(len(start), width) bytes of the windows, zero behind their ends. data has at least
    width bytes behind the last start."""
    out = np.lib.stride_tricks.sliding_window_view(data, width)[start]
    if len(size) and int(size.min()) < width:
        out[np.arange(width) >= size[:, None]] = 0
    return out


def md5_top60(data: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """The first 15 hexadecimal digits of the MD5 digest of each window, as a number."""
    fits = size <= _STEP_BYTES
    out = np.empty(len(start), np.uint64)
    if not fits.all():
        out[~fits] = [int(hashlib.md5(data[a : a + n].tobytes()).hexdigest()[:15], 16) for a, n in zip(start[~fits].tolist(), size[~fits].tolist())]
    at, length = start[fits], size[fits]
    if not len(at):
        return out
    message = np.zeros((len(at), 64), np.uint8)
    width = int(length.max())
    message[:, :width] = rows_of(data, at, length, width)
    message[np.arange(len(at)), length] = 0x80
    words = message.view("<u4")
    words[:, 14] = length * 8
    words = np.ascontiguousarray(words.T)
    state = [np.full(len(at), x, np.uint32) for x in (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)]
    a, b, c, d = (x.copy() for x in state)
    f, t = np.empty_like(a), np.empty_like(a)
    for i in range(64):
        turn = i >> 4
        if turn == 0:
            np.bitwise_xor(c, d, out=f)
            f &= b
            f ^= d
            g = i
        elif turn == 1:
            np.bitwise_xor(b, c, out=f)
            f &= d
            f ^= c
            g = (5 * i + 1) % 16
        elif turn == 2:
            np.bitwise_xor(b, c, out=f)
            f ^= d
            g = (3 * i + 5) % 16
        else:
            np.invert(d, out=f)
            f |= b
            f ^= c
            g = 7 * i % 16
        f += a
        f += words[g]
        f += np.uint32(_SINES[i])
        by = _TURNS[turn][i & 3]
        np.right_shift(f, np.uint32(32 - by), out=t)
        f <<= np.uint32(by)
        f |= t
        f += b
        a, b, c, d, f = d, f, b, c, a
    first = (a + state[0]).byteswap().astype(np.uint64) << np.uint64(32)
    out[fits] = (first | (b + state[1]).byteswap()) >> np.uint64(4)
    return out


def _pieces(texts: list[str | None], length: int, short: str) -> Iterator[tuple[int, str]]:
    """(text number, piece): pieces of a long text overlap, so each window is in one of them."""
    for k, t in enumerate(texts):
        if t and (short == "whole" or len(t) >= length):
            for at in range(0, max(1, len(t) - length + 1), PIECE):
                yield k, t[at : at + PIECE + length - 1]


def least_values(texts: list[str | None], n: int, length: int, short: str, values: Callable[[np.ndarray, np.ndarray, np.ndarray], np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """(len(texts), n) of the smallest value of each function over all windows of ``length``
    characters, and which texts have a window. values(data, start, size) is (n, windows)."""
    out = np.full((len(texts), n), np.uint64((1 << 64) - 1))
    some = np.zeros(len(texts), bool)
    group: list[tuple[int, str]] = []
    chars = 0

    def flush() -> None:
        parts = [p.encode("utf-8", "surrogatepass") for _, p in group]
        data = np.frombuffer(b"".join(parts) + bytes(4 * length + 64), np.uint8)
        total = sum(map(len, parts))
        starts = np.flatnonzero((data[:total] & 0xC0) != 0x80)
        many = np.array([len(p) for _, p in group], np.int64)  # characters of each piece
        windows = np.maximum(many - length, 0) + 1
        owner = np.repeat(np.arange(len(group)), windows)
        first = np.cumsum(many) - many
        at = np.arange(int(windows.sum())) - np.repeat(np.cumsum(windows) - windows, windows) + np.repeat(first, windows)
        ends = np.append(starts, total)[at + np.repeat(np.minimum(many, length), windows)]
        start = starts[at]
        text = np.array([k for k, _ in group], np.int64)
        for a in range(0, len(at), BLOCK):
            z = min(a + BLOCK, len(at))
            v = values(data, start[a:z], ends[a:z] - start[a:z])
            cut = np.flatnonzero(np.concatenate([[True], owner[a + 1 : z] != owner[a : z - 1]]))
            least = np.minimum.reduceat(v, cut, axis=1).T
            np.minimum.at(out, text[owner[a:z][cut]], least)
        some[text] = True

    for k, piece in _pieces(texts, length, short):
        group.append((k, piece))
        chars += len(piece)
        if chars >= PIECE:
            flush()
            group, chars = [], 0
    if group:
        flush()
    return out, some
