"""Families of one-to-one 64-bit functions over character sequences.

``xor60`` and ``native64`` are column expressions; ``xor_windows`` and ``native_windows``
give the same values, and ``rabin_windows`` and ``affine_windows`` those of two more
families, as numpy functions over windows of UTF-8 bytes.
"""

from __future__ import annotations

import hashlib
import random
from functools import lru_cache

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

from groupreview.functions.windows import md5_top60, rows_of
from groupreview.functions.xxh64 import then_number, window_hashes

FAMILIES = ("xor60", "native64", "rabin64", "affine64")


def xor_constants(n: int) -> list[int]:
    """60-bit constants that differ in their top bits, so that n orders differ."""
    return [int(hashlib.md5(f"sig{i}".encode()).hexdigest()[:15], 16) for i in range(n)]


def xor60(seq: Column, n: int) -> list[Column]:
    base = F.conv(F.substring(F.md5(seq.cast("binary")), 1, 15), 16, 10).cast("long")
    return [base.bitwiseXOR(F.lit(c)) for c in xor_constants(n)]


def native64(seq: Column, n: int) -> list[Column]:
    """Signed values of xxhash64; the minimum is taken of the sign-flipped value."""
    return [F.xxhash64(seq, F.lit(i)) for i in range(n)]


def _degree(x: int) -> int:
    return x.bit_length() - 1


def _mod(a: int, m: int) -> int:
    while a.bit_length() >= m.bit_length():
        a ^= m << (a.bit_length() - m.bit_length())
    return a


def _multiply_mod(a: int, b: int, m: int) -> int:
    out = 0
    while b:
        if b & 1:
            out ^= a
        a, b = _mod(a << 1, m), b >> 1
    return _mod(out, m)


def _gcd(a: int, b: int) -> int:
    while b:
        a, b = b, _mod(a, b)
    return a


def irreducible(p: int) -> bool:
    """Over GF(2), for a degree that is a power of two: x**(2**d) = x, and
    x**(2**(d/2)) - x has no factor in common."""
    d = _degree(p)
    x = 2
    for i in range(1, d + 1):
        x = _multiply_mod(x, x, p)
        if i == d // 2 and _gcd(p, x ^ 2) != 1:
            return False
    return x == 2


@lru_cache
def polynomials(n: int, degree: int = 64, seed: int = 1) -> tuple[int, ...]:
    rng, found = random.Random(seed), []
    while len(found) < n:
        p = (1 << degree) | rng.getrandbits(degree) | 1
        if p not in found and irreducible(p):
            found.append(p)
    return tuple(found)


def rabin_remainder(data: bytes, poly: int) -> int:
    """Bitwise long division of the message 1 followed by data: the reference."""
    return _mod(int.from_bytes(b"\x01" + data), poly)


@lru_cache
def _tables(n: int, seed: int) -> np.ndarray:
    """(n, 256): remainder of byte * x**64, for the step value = value * x**8 + byte."""
    return np.array([[_mod(b << 64, p) for b in range(256)] for p in polynomials(n, seed=seed)], np.uint64)


def _joined(windows: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    size = np.array([len(w) for w in windows], np.int64)
    width = int(size.max()) if len(size) else 0
    return np.frombuffer(b"".join(windows) + bytes(width), np.uint8), np.cumsum(size) - size, size


def rabin_windows(data: np.ndarray, start: np.ndarray, size: np.ndarray, n: int, seed: int = 1) -> np.ndarray:
    """(n, windows) of Rabin fingerprints, a byte position of all windows at a time."""
    tables = _tables(n, seed)
    longest = int(size.max()) if len(size) else 0
    columns = np.ascontiguousarray(rows_of(data, start, size, longest).T.astype(np.uint64)) if longest else []
    shortest = int(size.min()) if len(size) else 0
    out = np.ones((n, len(start)), np.uint64)
    for value, table in zip(out, tables):
        for k, column in enumerate(columns):
            step = (value << np.uint64(8)) ^ table[(value >> np.uint64(56)).view(np.int64)]
            step ^= column
            value[:] = step if k < shortest else np.where(size > k, step, value)
    return out


def rabin64(windows: list[bytes], n: int, seed: int = 1) -> np.ndarray:
    return rabin_windows(*_joined(windows), n, seed)


def affine_windows(data: np.ndarray, start: np.ndarray, size: np.ndarray, n: int, seed: int = 1) -> np.ndarray:
    """(n, windows): odd multiplier and offset modulo 2**64 over one base, a polynomial in
    a random odd number over the bytes, with its bits mixed."""
    rng = np.random.default_rng(seed)
    factor = rng.integers(0, 2**64, n, dtype=np.uint64) | np.uint64(1)
    offset = rng.integers(0, 2**64, n, dtype=np.uint64)
    root = rng.integers(0, 2**64, 1, dtype=np.uint64) | np.uint64(5)
    base = size.astype(np.uint64)
    longest = int(size.max()) if len(size) else 0
    for k, column in enumerate(rows_of(data, start, size, longest).T if longest else []):
        step = base * root + column + np.uint64(1)
        base = np.where(size > k, step, base)
    for shift, by in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB), (31, 1)):
        base = (base ^ (base >> np.uint64(shift))) * np.uint64(by)
    return factor[:, None] * base[None, :] + offset[:, None]


def affine64(windows: list[bytes], n: int, seed: int = 1) -> np.ndarray:
    return affine_windows(*_joined(windows), n, seed)


def xor_windows(data: np.ndarray, start: np.ndarray, size: np.ndarray, n: int) -> np.ndarray:
    """(n, windows): the same values as ``xor60``."""
    return np.array(xor_constants(n), np.uint64)[:, None] ^ md5_top60(data, start, size)[None, :]


def native_windows(data: np.ndarray, start: np.ndarray, size: np.ndarray, n: int) -> np.ndarray:
    """(n, windows): the same values as ``native64``, unsigned."""
    base = window_hashes(data, start, size)
    return np.array([then_number(base, i) for i in range(n)])
