"""Min-fingerprint signatures and resemblance."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from groupreview.functions import fingerprint
from groupreview.functions.windows import least_values

SIGNATURES, SEQUENCE, BITS = 10, 20, 16
#: Texts in Python's memory at a time.
ROWS = 500


def compute_signatures(df: DataFrame, text: str = "text", n: int = SIGNATURES, seq_len: int = SEQUENCE, j: int = BITS, family: str = "xor60", id_col: str = "doc_id", short: str = "whole") -> DataFrame:
    """(id, sigs): for each of n functions the smallest unsigned value over all character
    sequences, cut to its j low bits. Texts without a sequence have null signatures. Ids are
    expected to be unique."""
    if family not in fingerprint.FAMILIES:
        raise ValueError(f"unknown family {family!r}; one of {fingerprint.FAMILIES}")
    if not (n > 0 and 1 <= j <= 64 and seq_len > 0):
        raise ValueError("n and seq_len must be positive and j between 1 and 64")
    return _numpy_signatures(df, text, n, seq_len, j, family, id_col, short)


_KERNELS = {"xor60": fingerprint.xor_windows, "native64": fingerprint.native_windows, "rabin64": fingerprint.rabin_windows, "affine64": fingerprint.affine_windows}


def _numpy_signatures(df: DataFrame, text: str, n: int, seq_len: int, j: int, family: str, id_col: str, short: str) -> DataFrame:
    """A narrow step: no row per sequence and no shuffle; minima are taken before bits are cut."""
    kind = df.schema[id_col].dataType.simpleString()
    kernel = _KERNELS[family]
    mask = np.uint64((1 << j) - 1)

    def values(data: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
        return kernel(data, start, size, n)

    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, ROWS):
                part = batch.slice(at, ROWS)
                least, some = least_values(part.column(1).to_pylist(), n, seq_len, short, values)
                flat = pa.array((least & mask).view(np.int64).ravel())
                sigs = pa.ListArray.from_arrays(pa.array(np.arange(0, n * (len(some) + 1), n, dtype=np.int32)), flat, mask=pa.array(~some))
                yield pa.RecordBatch.from_arrays([part.column(0), sigs], [id_col, "sigs"])

    return df.select(id_col, text).mapInArrow(f, f"{id_col} {kind}, sigs array<long>")


def equal_positions(a: str | Column, b: str | Column) -> Column:
    a, b = (F.col(x) if isinstance(x, str) else x for x in (a, b))
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x == y).cast("int")), F.lit(0), lambda s, x: s + F.coalesce(x, F.lit(0)))


def estimate_resemblance(a: str, b: str, n: int, j: int, correct: bool = False) -> Column:
    """Share of equal positions; corrected for chance if asked."""
    share = equal_positions(a, b) / F.lit(float(n))
    chance = 2.0**-j
    return (share - chance) / (1 - chance) if correct else share


def exact_resemblance(pairs: DataFrame, seqs: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """pairs (a, b) with common sequences over all sequences of both."""
    sizes = seqs.groupBy(id_col).agg(F.count("*").alias("n"))
    left = pairs.join(seqs.select(F.col(id_col).alias("a"), "seq"), "a")
    common = left.join(seqs.select(F.col(id_col).alias("b"), "seq"), ["b", "seq"]).groupBy("a", "b").agg(F.count("*").alias("common"))
    out = pairs.join(common, ["a", "b"], "left").join(sizes.select(F.col(id_col).alias("a"), F.col("n").alias("na")), "a").join(sizes.select(F.col(id_col).alias("b"), F.col("n").alias("nb")), "b")
    both = F.coalesce("common", F.lit(0))
    return out.select("a", "b", (both / (F.col("na") + F.col("nb") - both)).alias("resemblance"))


def chance_given_positions(j: int, m: int) -> float:
    """Probability that m given positions agree by chance."""
    return 2.0 ** (-j * m)


def chance_at_least(n: int, j: int, m: int) -> float:
    """Probability that any m or more of n positions agree by chance."""
    p = 2.0**-j
    return math.fsum(math.comb(n, k) * p**k * (1 - p) ** (n - k) for k in range(m, n + 1))


def min_match_of(pct: int, n: int) -> int:
    """The number of equal signatures that a percentage asks for, rounded up."""
    m = (pct * n + 99) // 100
    if m < 1:
        raise ValueError("a threshold of no signatures matches everything")
    return m
