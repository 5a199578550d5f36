"""Spark's ``xxhash64`` of byte windows in numpy (the public XXH64 function, seed 42)."""

from __future__ import annotations

import numpy as np

from groupreview.functions.windows import rows_of

# fixed values of the public hash function
_P1, _P2, _P3, _P4, _P5 = (np.uint64(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))
SEED = np.uint64(42)


def _turn(x: np.ndarray, by: int) -> np.ndarray:
    return (x << np.uint64(by)) | (x >> np.uint64(64 - by))


def _round(x: np.ndarray) -> np.ndarray:
    return _turn(x * _P2, 31) * _P1


def _finish(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(33))) * _P2
    x = (x ^ (x >> np.uint64(29))) * _P3
    return x ^ (x >> np.uint64(32))


def _equal_sizes(rows: np.ndarray) -> np.ndarray:
    """Hashes of rows (windows, size)."""
    count, size = rows.shape
    padded = np.zeros((count, -(-max(size, 1) // 8) * 8), np.uint8)
    padded[:, :size] = rows
    words = np.ascontiguousarray(padded.view("<u8").T).astype(np.uint64)
    at = 0
    if size >= 32:
        lanes = [np.full(count, x, np.uint64) for x in (SEED + _P1 + _P2, SEED + _P2, SEED, SEED - _P1)]
        while size - at >= 32:
            for k in range(4):
                lanes[k] = _turn(lanes[k] + words[at // 8 + k] * _P2, 31) * _P1
            at += 32
        out = sum((_turn(v, by) for v, by in zip(lanes, (1, 7, 12, 18))), np.zeros(count, np.uint64))
        for v in lanes:
            out = (out ^ _round(v)) * _P1 + _P4
    else:
        out = np.full(count, SEED + _P5, np.uint64)
    out = out + np.uint64(size)
    while size - at >= 8:
        out = _turn(out ^ _round(words[at // 8]), 27) * _P1 + _P4
        at += 8
    if size - at >= 4:
        four = words[at // 8] & np.uint64(0xFFFFFFFF)
        out = _turn(out ^ (four * _P1), 23) * _P2 + _P3
        at += 4
    for k in range(at, size):
        out = _turn(out ^ (rows[:, k].astype(np.uint64) * _P5), 11) * _P1
    return _finish(out)


def window_hashes(data: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """xxhash64 of each window."""
    with np.errstate(over="ignore"):
        sizes = np.unique(size)
        if len(sizes) == 1:
            return _equal_sizes(rows_of(data, start, size, int(sizes[0])))
        out = np.empty(len(start), np.uint64)
        for n in sizes.tolist():
            own = size == n
            out[own] = _equal_sizes(rows_of(data, start[own], size[own], n))
        return out


def then_number(hashes: np.ndarray, number: int) -> np.ndarray:
    """xxhash64 of what gave the hashes, followed by an int column."""
    with np.errstate(over="ignore"):
        out = hashes + _P5 + np.uint64(4)
        out = out ^ (np.uint64(number) * _P1)
        return _finish(_turn(out, 23) * _P2 + _P3)
