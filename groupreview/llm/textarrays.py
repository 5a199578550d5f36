"""Word and shingle hashes of whole texts in numpy, in blocks of bounded size."""

from __future__ import annotations

import ctypes
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

#: Bytes of text that are hashed at a time.
BLOCK = 1 << 18
_BASE = 0x9E3779B97F4A7C15 | 1
_BLANK = np.zeros(256, bool)
_BLANK[[0x20, *range(0x09, 0x0E)]] = True
_powers: dict[str, np.ndarray] = {}


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit values with avalanche (the splitmix64 finalizer)."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """base**i and base**-i modulo 2**64 for i < n or more."""
    if not _powers or len(_powers["up"]) < n:
        n = max(n, BLOCK + 1)
        down = pow(_BASE, -1, 1 << 64)
        for name, b in (("up", _BASE), ("down", down)):
            x = np.full(n, b, np.uint64)
            x[0] = 1
            _powers[name] = np.multiply.accumulate(x)
    return _powers["up"], _powers["down"]


def word_hashes(data: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Hash and start of each word ``[^\\x20\\x09-\\x0D]+`` of data, A-Z in lower case."""
    arr = np.frombuffer(data.lower(), np.uint8)
    n = len(arr)
    edge = np.diff(np.concatenate([[False], ~_BLANK[arr], [False]]).view(np.int8))
    starts, ends = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
    up, down = powers(n)
    sums = np.zeros(n + 1, np.uint64)
    np.cumsum((arr.astype(np.uint64) + np.uint64(1)) * up[:n], out=sums[1:])
    return mix((sums[ends] - sums[starts]) * down[starts] + (ends - starts).astype(np.uint64)), starts


def _pieces(data: bytes) -> Iterator[bytes]:
    """Parts of at most BLOCK bytes, cut at white space where there is any."""
    at = 0
    while len(data) - at > BLOCK:
        block = data[at : at + BLOCK]
        blank = np.flatnonzero(_BLANK[np.frombuffer(block, np.uint8)])
        if len(blank):
            end = at + int(blank[-1]) + 1
        else:  # one word longer than a block stays whole
            rest = np.flatnonzero(_BLANK[np.frombuffer(data, np.uint8, offset=at)])
            end = at + int(rest[0]) + 1 if len(rest) else len(data)
        yield data[at:end]
        at = end
    yield data[at:]


def text_words(texts: list[bytes]) -> Iterator[np.ndarray]:
    """For each text the hashes of its words, in order."""
    group: list[bytes] = []
    size = 0

    def flush() -> Iterator[np.ndarray]:
        if group:
            hashes, starts = word_hashes(b"\n".join(group))
            at = np.cumsum([0, *(len(t) + 1 for t in group)])
            cut = np.searchsorted(starts, at)
            for a, b in zip(cut[:-1], cut[1:]):
                yield hashes[a:b]
            group.clear()

    for text in texts:
        if len(text) > BLOCK:
            yield from flush()
            size = 0
            yield np.concatenate([word_hashes(p)[0] for p in _pieces(text)])
            continue
        if size + len(text) > BLOCK:
            yield from flush()
            size = 0
        group.append(text)
        size += len(text) + 1
    yield from flush()


def shingle_set(words: np.ndarray, n: int = 5) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the n-word shingles; fewer words are one shingle."""
    if not len(words):
        return words
    k = min(n, len(words))
    h = np.full(len(words) - k + 1, k, np.uint64)
    for i in range(k):
        h = h * np.uint64(0xD6E8FEB86659FD93) + words[i : len(words) - k + 1 + i]
        h ^= h >> np.uint64(29)
    return np.unique(mix(h))


_trim = getattr(ctypes.CDLL(None), "malloc_trim", None)


_kept: dict[str, dict] = {}


def kept(owner: str | None) -> dict:
    """What an operator keeps in a worker from one task to the next. What others kept goes:
    workers live on through the stages of a pipeline."""
    for other in [x for x in _kept if x != owner]:
        del _kept[other]
    return _kept.setdefault(owner, {}) if owner else {}


def release(owner: str | None = None) -> None:
    """Give freed memory back: workers live on, and an executor counts all of them."""
    kept(owner)
    pa.default_memory_pool().release_unused()
    if _trim:
        _trim(0)


def slices(batches: Iterator[pa.RecordBatch], rows: int = 500, owner: str | None = None) -> Iterator[pa.RecordBatch]:
    """Batches of at most so many rows: what a task holds beside them stays small."""
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)
        release(owner)


def as_bytes(column: pa.Array) -> list[bytes]:
    """UTF-8 bytes of a string column, null as empty."""
    return [x or b"" for x in column.cast(pa.binary()).to_pylist()]


def list_column(parts: list[np.ndarray], kind: pa.DataType) -> pa.ListArray:
    offsets = np.cumsum([0, *map(len, parts)]).astype(np.int32)
    flat = np.concatenate(parts) if parts else np.empty(0, np.int64)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat.view(np.int64) if flat.dtype == np.uint64 else flat, kind))
