"""Repeated byte strings across documents by distributed suffix sorting.

A byte goes when it is covered by a ``SPAN``-byte string that also starts in a
document with a smaller doc_id. Whole copies of a text with a smaller doc_id go first, by
digest: all their strings start there too. Three passes over a table of document chunks
do the rest:

1. Every SPAN-byte string is represented by the smallest of its 24-byte anchors
   (a minimizer: equal strings have equal anchors at equal places). The distinct
   anchor hashes of a chunk are dealt by hash; a bitmap says which occur elsewhere.
2. Strings with a repeated anchor can repeat. Runs of them that share an anchor are
   cut out as windows of at most 76 bytes, equal windows of a chunk become one with
   the smallest doc_id, and windows are dealt by anchor. A task names equal windows
   and sorts the suffixes of the others with a period-three difference cover: sampled
   triples are sorted and named, names are sorted by recursion until they cover SPAN
   bytes, the remaining suffixes are merged, and adjacent SPAN-byte prefixes are
   compared byte by byte. Each string gets the smallest doc_id it starts in.
3. A bitmap of what repeats goes back to the chunk, which marks and digests bytes.

A passage in a third of all documents reaches a task once per chunk, and the text of
documents is never shuffled: chunks lie in a bucketed table, and chunk numbers are chosen
so that all chunks of a task fall into one bucket. Partitions and buckets grow with the
input. An anchor with more than ``Limits.hot`` windows, such as a common separator line between
different texts, is not sorted in one task: its windows are cut into single SPAN-byte
strings, each an anchor of its own, which are dealt evenly.

Defined cases: null texts are empty; a null doc_id counts as larger than all others;
rows with equal doc_id do not repeat each other; matches never cross documents; an
empty table gives an empty result; other columns of the input are ignored.
"""

from __future__ import annotations

import hashlib
import uuid
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bound_batches, materialize, new_path, note_table, partitions_for
from .textarrays import mix, powers, release

SPAN, ANCHOR = 50, 24


@dataclass(frozen=True)
class Limits:
    """How much a task holds at a time; results do not depend on it."""

    chunk: int = 1 << 20  # bytes of text in a chunk
    chunk_rows: int = 20_000  # documents in a chunk
    block: int = 1 << 18  # bytes hashed at a time
    sort: int = 1 << 18  # bytes of one suffix sort, but for an anchor's windows
    hot: int = 50_000  # windows of an anchor that are sorted in one task


#: Bytes of input for a bucket of the chunk table, for a task and for a group of windows.
BUCKET_BYTES, TASK_BYTES, GROUP_BYTES = 256 << 20, 16 << 20, 4 << 20
#: Chunks of a row group of the chunk table.
GROUP_CHUNKS = 4
_NUMBERS = 40
_POSITION = 28
_LAST = (1 << 63) - 1


# ---- suffix ranks -------------------------------------------------------------------


def cover_ranks(s: np.ndarray, reach: int, limit: int = SPAN) -> np.ndarray:
    """For each suffix of s, how many suffixes are smaller, exact as far as ``limit``
    bytes; a symbol of s stands for ``reach`` bytes and lies in 1 .. 2**32 - 1."""
    n = len(s)
    p = np.concatenate([s.astype(np.uint64), np.zeros(5, np.uint64)])
    most = max(n, int(p.max()))  # no symbol or rank is above it
    if most >> 32:
        raise OverflowError(f"{n} symbols up to {int(p.max())} do not fit suffix ranks of 32 bits")
    if n < 8:
        view = np.lib.stride_tricks.sliding_window_view(np.concatenate([p, np.zeros(n, np.uint64)]), n + 3)[:n]
        return np.unique(view, axis=0, return_inverse=True)[1].reshape(-1) if n else np.empty(0, np.int64)
    # a last sampled triple without an end in it would read on into the next residue: the empty suffix ends it
    one, two, zero = np.arange(1, n + (n % 3 == 1), 3), np.arange(2, n, 3), np.arange(0, n, 3)
    sample = np.concatenate([one, two])
    field = np.uint64(32 if most >> 21 else 21)
    heads = (p[:-1] << field) | p[1:]
    if most >> 21:  # three wide fields exceed 64 bits: two of them are named first, over all places
        heads = np.unique(heads, return_inverse=True)[1].astype(np.uint64)
    triples = (heads[sample] << field) | p[sample + 2]
    named, names = np.unique(triples, return_inverse=True)
    if len(named) < len(sample) and reach * 3 < limit:
        names = cover_ranks(names + 1, reach * 3, limit)
    sampled = np.sort(names)
    rank = np.zeros(n + 5, np.uint64)
    rank[sample] = names.astype(np.uint64) + np.uint64(1)
    pair = lambda i: (p[i] << field) | rank[i + 1]
    triple = lambda i: (heads[i] << field) | rank[i + 2]
    zero_pair, zero_triple = np.sort(pair(zero)), np.sort(triple(zero))
    out = np.empty(n + 1, np.int64)
    out[sample] = np.searchsorted(sampled, names)
    out[one] += np.searchsorted(zero_pair, pair(one))
    out[two] += np.searchsorted(zero_triple, triple(two))
    own = pair(zero)
    out[zero] = np.searchsorted(zero_pair, own) + np.searchsorted(np.sort(pair(one)), own) + np.searchsorted(np.sort(triple(two)), triple(zero))
    return out[:n]


def prefix_groups(text: np.ndarray, starts: np.ndarray, span: int = SPAN) -> tuple[np.ndarray, np.ndarray]:
    """starts in suffix order, and where a new span-byte prefix begins among them."""
    rank = cover_ranks(text.astype(np.int64) + 1, 1, span)
    order = starts[np.argsort(rank[starts], kind="stable")]
    rows = np.lib.stride_tricks.sliding_window_view(text, span)
    fresh = np.ones(len(order), bool)
    step = 1 << 17
    for a in range(1, len(order), step):
        b = min(a + step, len(order))
        fresh[a:b] = (rows[order[a:b]] != rows[order[a - 1 : b - 1]]).any(axis=1)
    return order, fresh


# ---- chunks and anchors -------------------------------------------------------------


def bucket_hash(x: np.ndarray) -> np.ndarray:
    """Spark's bucket hash (32-bit Murmur3 with seed 42) of longs."""
    word = lambda v: v.astype(np.uint32)
    turn = lambda v, r: (v << np.uint32(r)) | (v >> np.uint32(32 - r))
    h = np.full(len(x), 42, np.uint32)
    for part in (word(x & np.uint64(0xFFFFFFFF)), word(x >> np.uint64(32))):
        h ^= turn(part * np.uint32(0xCC9E2D51), 15) * np.uint32(0x1B873593)
        h = turn(h, 13) * np.uint32(5) + np.uint32(0xE6546B64)
    h ^= np.uint32(8)
    for shift, by in ((16, 0x85EBCA6B), (13, 0xC2B2AE35)):
        h = (h ^ (h >> np.uint32(shift))) * np.uint32(by)
    return (h ^ (h >> np.uint32(16))).view(np.int32).astype(np.int64)


def _chunk_numbers(part: int, buckets: int) -> Iterator[int]:
    """Different longs of a partition that all fall into one of the buckets."""
    step = 1 << 12
    for at in range(0, 1 << _NUMBERS, step):
        x = np.arange(at, at + step, dtype=np.uint64) | np.uint64(part << _NUMBERS)
        yield from x[bucket_hash(x) % buckets == part % buckets].tolist()


def _chunk_batches(buckets: int, limits: Limits) -> Callable:
    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        numbers = _chunk_numbers(TaskContext.get().partitionId(), buckets)
        ids: list[int] = []
        texts: list[bytes] = []
        others: list[list] = []
        size = 0

        def out(schema: pa.Schema) -> pa.RecordBatch:
            kept = [pa.array([list(c)], pa.list_(x.type)) for c, x in zip(zip(*others), list(schema)[2:])]
            return pa.RecordBatch.from_arrays(
                [pa.array([next(numbers)], pa.int64()), pa.array([ids], pa.list_(pa.int64())), pa.array([[len(t) for t in texts]], pa.list_(pa.int64())),
                 pa.array([[hashlib.blake2b(t, digest_size=16).digest() for t in texts]], pa.list_(pa.binary())), pa.array([b"".join(texts)], pa.binary()), *kept],
                ["chunk", "ids", "sizes", "digests", "body", *schema.names[2:]])

        for batch in batches:
            for i, t, *other in zip(batch.column(0).to_pylist(), batch.column(1).cast(pa.binary()).to_pylist(), *(c.to_pylist() for c in batch.columns[2:])):
                t = t or b""
                if ids and (size + len(t) > limits.chunk or len(ids) >= limits.chunk_rows):
                    yield out(batch.schema)
                    ids, texts, others, size = [], [], [], 0
                ids.append(_LAST if i is None else i)
                texts.append(t)
                others.append(other)
                size += len(t)
        if ids:
            yield out(batch.schema)

    return f


def chunk_table(docs: DataFrame, keep: tuple[str, ...] = (), limits: Limits = Limits()) -> DataFrame:
    """Documents packed into chunks, bucketed by chunk; the columns
    ``keep`` go along as arrays named keep_<column>."""
    spark = docs.sparkSession
    given = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", *(F.col(c).alias(f"keep_{c}") for c in keep))
    more = "".join(f", {x.name} array<{x.dataType.simpleString()}>" for x in given.schema[2:])
    buckets = partitions_for(docs, BUCKET_BYTES)
    chunks = given.mapInArrow(_chunk_batches(buckets, limits), "chunk long, ids array<long>, sizes array<long>, digests array<binary>, body binary" + more)
    name = f"groupreview_chunks_{uuid.uuid4().hex}"
    note_table(name)
    # the reader holds a row group at a time
    chunks.write.option("parquet.block.row.count.limit", GROUP_CHUNKS).bucketBy(buckets, "chunk").option("path", new_path(spark, "chunks")).format("parquet").saveAsTable(name)
    return spark.table(name)


def find_copies(chunks: DataFrame) -> DataFrame:
    """chunk, copies: places of documents whose whole text is that of a smaller doc_id."""
    each = chunks.select("chunk", F.posexplode(F.arrays_zip("ids", "sizes", "digests")).alias("at", "d")).filter(F.col("d.sizes") >= SPAN)
    each = each.select("chunk", "at", F.col("d.ids").alias("id"), F.col("d.digests").alias("digest"))
    first = each.groupBy("digest").agg(F.min("id").alias("first"), F.max("id").alias("last")).filter("first < last")
    return each.join(first, "digest").filter("id > first").groupBy("chunk").agg(F.collect_list("at").alias("copies"))


def anchor_runs(body: bytes, sizes: np.ndarray, copies: list[int] | None = None, block: int = Limits.block) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start, stop, anchor hash) of maximal runs of SPAN-byte strings with one anchor,
    outside the documents at the places ``copies``."""
    data = np.frombuffer(body, np.uint8)
    ends = np.cumsum(sizes)
    valid = np.zeros(len(data) + 1, bool)
    for a, b in zip(ends - sizes, ends - SPAN + 1):
        valid[a : max(a, b)] = True
    for k in copies or []:
        valid[ends[k] - sizes[k] : ends[k]] = False
    width = SPAN - ANCHOR + 1
    up, down = powers(block + 2 * SPAN)
    low = np.uint64((1 << _POSITION) - 1)
    found = []
    for at in range(0, max(len(data) - SPAN + 1, 0), block):
        piece = data[at : at + block + SPAN - 1]
        n = len(piece)
        sums = np.zeros(n + 1, np.uint64)
        np.cumsum((piece.astype(np.uint64) + np.uint64(1)) * up[:n], out=sums[1:])
        grams = mix((sums[ANCHOR:] - sums[:-ANCHOR]) * down[: n - ANCHOR + 1])
        key = (grams & ~low) | np.arange(len(grams), dtype=np.uint64)
        least, have = key, 1
        while have * 2 <= width:
            least = np.minimum(least[:-have], least[have:])
            have *= 2
        if have < width:
            least = np.minimum(least[: len(least) - (width - have)], least[width - have :])
        ok = valid[at : at + len(least)]
        pos = np.where(ok, (least & low).astype(np.int64), -1)
        cut = np.flatnonzero(np.concatenate([[True], pos[1:] != pos[:-1]]))
        stop = np.append(cut[1:], len(pos))
        use = pos[cut] >= 0
        found.append((cut[use] + at, stop[use] + at, mix(grams[pos[cut[use]]])))  # smallest hashes are not even, their mix is
    if not found:
        return np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0, np.uint64)
    return tuple(np.concatenate(x) for x in zip(*found))


def _bucket_of(hashes: np.ndarray, buckets: int) -> np.ndarray:
    return ((hashes >> np.uint64(32)) * np.uint64(buckets)) >> np.uint64(32)


def _slices(hashes: np.ndarray, buckets: int) -> Iterator[tuple[int, int, int]]:
    """(bucket, from, to) over hashes in ascending order."""
    b = _bucket_of(hashes, buckets)
    cut = np.flatnonzero(np.concatenate([[True], b[1:] != b[:-1]])) if len(b) else []
    for a, z in zip(cut, [*cut[1:], len(b)]):
        yield int(b[a]), int(a), int(z)


def _each(batch: pa.RecordBatch, *names: str) -> Iterator[tuple]:
    """The rows of a batch, one in Python's memory at a time."""
    for k in range(batch.num_rows):
        yield tuple(batch.column(c)[k].as_py() for c in names)
    release()


def _rows(out: list[tuple], names: list[str]) -> pa.RecordBatch:
    cols = list(zip(*out)) if out else [[], [], []]
    return pa.RecordBatch.from_arrays([pa.array(cols[0], pa.int32()), pa.array(cols[1], pa.int64()), pa.array(cols[2], pa.binary())], names)


_SENT = ["bucket", "chunk", "payload"]


def _send_anchors(buckets: int, limits: Limits) -> Callable:
    """The distinct anchors of a chunk, and how many runs have each (two bytes)."""

    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for chunk, sizes, body, copies in _each(batch, "chunk", "sizes", "body", "copies"):
                u, many = np.unique(anchor_runs(body, np.array(sizes, np.int64), copies, limits.block)[2], return_counts=True)
                many = np.minimum(many, 0xFFFF).astype(np.uint16)
                yield _rows([(b, chunk, u[a:z].tobytes() + many[a:z].tobytes()) for b, a, z in _slices(u, buckets)], _SENT)

    return f


def _find_repeated(limits: Limits) -> Callable:
    """Two bitmaps over the anchors each chunk sent: elsewhere too, and hot."""

    def f(table: pa.Table) -> pa.Table:
        sent = table["payload"].to_pylist()
        parts = [np.frombuffer(x, np.uint64, len(x) // 10) for x in sent]
        many = np.concatenate([np.frombuffer(x, np.uint16, offset=len(x) // 10 * 8) for x in sent])
        every, which, chunks = np.unique(np.concatenate(parts), return_inverse=True, return_counts=True)
        hot = np.bincount(which, many) > limits.hot
        flags = np.array([chunks > 1, hot])[:, which]
        out, at = [], 0
        for bucket, chunk, u in zip(table["bucket"].to_pylist(), table["chunk"].to_pylist(), parts):
            both = flags[:, at : at + len(u)]
            at += len(u)
            if both.any():
                out.append((bucket, chunk, np.packbits(both, axis=1).tobytes()))
        return pa.Table.from_batches([_rows(out, _SENT)])

    return f


# ---- windows -------------------------------------------------------------------------


def _spread(at: np.ndarray, many: np.ndarray) -> np.ndarray:
    """at[k], at[k] + 1, ... (many[k] of them) for each k."""
    own = np.cumsum(many) - many
    return np.arange(int(many.sum())) + np.repeat(at - own, many)


def string_hashes(body: bytes, starts: np.ndarray) -> np.ndarray:
    """64-bit hashes of the SPAN-byte strings at starts. Strings of equal hash are still
    compared byte by byte."""
    data, out = np.frombuffer(body, np.uint8), np.zeros(len(starts), np.uint64)
    for k in range(SPAN if len(starts) else 0):
        out = out * np.uint64(0xD6E8FEB86659FD93) + data[starts + k]
    return mix(out)


class Windows:
    """The distinct windows of a chunk whose anchors repeat, by bucket and anchor."""

    def __init__(self, ids: list[int], sizes: list[int], body: bytes, copies: list[int] | None, bits: list | None, buckets: int, limits: Limits):
        ids, sizes = np.array(ids, np.int64), np.array(sizes, np.int64)
        start, stop, anchor = anchor_runs(body, sizes, copies, limits.block)
        doc = np.searchsorted(np.cumsum(sizes), start, side="right")
        u, which = np.unique(anchor, return_inverse=True)
        repeated, hot = np.zeros(len(u), bool), np.zeros(len(u), bool)
        got = {x["bucket"]: x["payload"] for x in bits or []}
        for b, a, z in _slices(u, buckets):
            if b in got:
                both = np.unpackbits(np.frombuffer(got[b], np.uint8).reshape(2, -1), axis=1, count=z - a)
                repeated[a:z], hot[a:z] = both
        first = np.full(len(u), len(ids), np.int64)
        last = np.full(len(u), -1, np.int64)
        np.minimum.at(first, which, doc)
        np.maximum.at(last, which, doc)
        use = (repeated | (first < last))[which]  # elsewhere, or in two documents here
        whole, cut = use & ~hot[which], use & hot[which]
        many = (stop - start)[cut]
        single = _spread(start[cut], many)  # hot anchors give way to whole strings
        start, stop = np.concatenate([start[whole], single]), np.concatenate([stop[whole], single + 1])
        doc, anchor = np.concatenate([doc[whole], np.repeat(doc[cut], many)]), np.concatenate([anchor[whole], string_hashes(body, single)])
        use = np.argsort(anchor, kind="stable")
        self.start, self.stop, self.owner = start[use], stop[use], ids[doc[use]]
        self.window = np.empty(len(use), np.int64)
        seen: dict[bytes, int] = {}
        for k, (a, z) in enumerate(zip(self.start.tolist(), self.stop.tolist())):
            self.window[k] = seen.setdefault(body[a : z + SPAN - 1], len(seen))
        self.texts = list(seen)
        self.least = np.full(len(seen), _LAST, np.int64)
        np.minimum.at(self.least, self.window, self.owner)
        self.anchor = np.zeros(len(seen), np.uint64)
        self.anchor[self.window] = anchor[use]
        self.slices = list(_slices(self.anchor, buckets))


def _pack(texts: list[bytes], least: np.ndarray, anchor: np.ndarray) -> bytes:
    sizes = np.array([len(t) for t in texts], np.uint8)
    return np.uint32(len(texts)).tobytes() + least.tobytes() + anchor.tobytes() + sizes.tobytes() + b"".join(texts)


def _unpack(data: bytes) -> tuple[list[bytes], np.ndarray, np.ndarray]:
    n = int(np.frombuffer(data, np.uint32, 1)[0])
    least, anchor = np.frombuffer(data, np.int64, n, 4), np.frombuffer(data, np.uint64, n, 4 + 8 * n)
    sizes = np.frombuffer(data, np.uint8, n, 4 + 16 * n)
    at = np.cumsum([4 + 17 * n, *sizes.astype(np.int64)]).tolist()
    return [data[a:b] for a, b in zip(at, at[1:])], least, anchor


def _send_windows(buckets: int, limits: Limits) -> Callable:
    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for chunk, ids, sizes, body, copies, bits in _each(batch, "chunk", "ids", "sizes", "body", "copies", "bits"):
                w = Windows(ids, sizes, body, copies, bits, buckets, limits)
                yield _rows([(b, chunk, _pack(w.texts[a:z], w.least[a:z], w.anchor[a:z])) for b, a, z in w.slices], _SENT)

    return f


def least_owners(texts: list[bytes], least: np.ndarray, anchor: np.ndarray, most: int = Limits.sort) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The smallest owner of every SPAN-byte string of distinct windows, one window after
    the other; where each window's strings begin, and how many they are."""
    lengths = np.array([len(t) for t in texts], np.int64)
    many = lengths - SPAN + 1
    begin = np.cumsum(many) - many
    out = np.repeat(least, many)
    order = np.argsort(anchor, kind="stable")
    a = anchor[order]
    cut = np.flatnonzero(np.concatenate([[True], a[1:] != a[:-1]])) if len(a) else np.empty(0, np.int64)
    stop = np.append(cut[1:], len(a))
    use = stop - cut > 1  # else no other window has this anchor
    bytes_of = np.concatenate([[0], np.cumsum(lengths[order])])
    block: list[np.ndarray] = []
    size = 0

    def sort() -> None:
        some = np.concatenate(block)
        text = np.frombuffer(b"".join([texts[k] for k in some.tolist()]), np.uint8)
        at = np.cumsum(lengths[some]) - lengths[some]
        starts = _spread(at, many[some])
        found, fresh = prefix_groups(text, starts)
        owner = np.zeros(len(text), np.int64)
        owner[starts] = np.repeat(least[some], many[some])
        owner[found] = np.minimum.reduceat(owner[found], np.flatnonzero(fresh))[np.cumsum(fresh) - 1]
        out[_spread(begin[some], many[some])] = owner[starts]

    for x, z in zip(cut[use].tolist(), stop[use].tolist()):
        more = int(bytes_of[z] - bytes_of[x])
        if block and size + more > most:
            sort()
            block, size = [], 0
        block.append(order[x:z])
        size += more
    if block:
        sort()
    return out, begin, many


def _find_owners(limits: Limits) -> Callable:
    def f(table: pa.Table) -> pa.Table:
        release()
        sent = [_unpack(x) for x in table["payload"].to_pylist()]
        number: dict[bytes, int] = {}
        named = [np.array([number.setdefault(t, len(number)) for t in texts], np.int64) for texts, _, _ in sent]
        least = np.full(len(number), _LAST, np.int64)
        anchor = np.zeros(len(number), np.uint64)
        for k, (_, d, h) in zip(named, sent):
            np.minimum.at(least, k, d)
            anchor[k] = h
        owners, begin, many = least_owners(list(number), least, anchor, limits.sort)
        out = []
        for bucket, chunk, k, (_, d, _) in zip(table["bucket"].to_pylist(), table["chunk"].to_pylist(), named, sent):
            flags = owners[_spread(begin[k], many[k])] < np.repeat(d, many[k])
            if flags.any():
                out.append((bucket, chunk, np.packbits(flags).tobytes()))
        return pa.Table.from_batches([_rows(out, _SENT)])

    return f


def _removed(ids: list[int], sizes: list[int], body: bytes, copies: list[int] | None, bits: list | None, found: list | None, buckets: int, limits: Limits) -> np.ndarray:
    """Which bytes of a chunk go."""
    w = Windows(ids, sizes, body, copies, bits, buckets, limits)
    got = {x["bucket"]: x["payload"] for x in found or []}
    many = np.array([len(t) - SPAN + 1 for t in w.texts], np.int64)
    flags = np.zeros(int(many.sum()), bool)
    begin = np.concatenate([[0], np.cumsum(many)])
    for b, a, z in w.slices:
        if b in got:
            flags[begin[a] : begin[z]] = np.unpackbits(np.frombuffer(got[b], np.uint8), count=int(begin[z] - begin[a]))
    own = many[w.window]
    start = _spread(w.start, own)  # of every string of every run
    gone = np.repeat(w.owner > w.least[w.window], own) | flags[_spread(begin[w.window], own)]
    step = np.bincount(start[gone], minlength=len(body) + SPAN + 1)[: len(body) + 1]
    step[SPAN:] -= step[:-SPAN].copy() if len(step) > SPAN else 0
    out = np.cumsum(step[:-1]) > 0
    ends = np.cumsum(sizes)
    for k in copies or []:
        out[ends[k] - sizes[k] : ends[k]] = True
    return out


def _apply(buckets: int, texts: bool, keep: tuple[str, ...], limits: Limits) -> Callable:
    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k, (ids, sizes, body, copies, bits, found) in enumerate(_each(batch, "ids", "sizes", "body", "copies", "bits", "found")):
                gone = _removed(ids, sizes, body, copies, bits, found, buckets, limits)
                data, at = np.frombuffer(body, np.uint8), 0
                removed, spans, kept = [], [], []
                for n in sizes:
                    g = gone[at : at + n]
                    removed.append(int(g.sum()))
                    spans.append(int(g[:1].sum() + (g[1:] & ~g[:-1]).sum()) if removed[-1] else 0)
                    kept.append(data[at : at + n][~g].tobytes() if removed[-1] else body[at : at + n])
                    at += n
                last = pa.array([x.decode("utf-8", "ignore") for x in kept] if texts else [hashlib.sha256(x).hexdigest() for x in kept], pa.string())
                yield pa.RecordBatch.from_arrays(
                    [pa.array([None if i == _LAST else i for i in ids], pa.int64()), pa.array(sizes, pa.int64()), pa.array(removed, pa.int64()), pa.array(spans, pa.int64()), last,
                     *(batch.column(f"keep_{c}")[k].values for c in keep)],
                    ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_text" if texts else "kept_sha256", *(f"keep_{c}" for c in keep)])

    return f


def _per_chunk(found: DataFrame, name: str) -> DataFrame:
    return found.groupBy("chunk").agg(F.collect_list(F.struct("bucket", "payload")).alias(name))


def remove_repeats(docs: DataFrame, texts: bool = False, keep: tuple[str, ...] = (), limits: Limits = Limits()) -> DataFrame:
    """Per row: doc_id, n_bytes, n_removed, n_spans and kept_sha256, or with ``texts``
    kept_text (bytes of a character cut in two are dropped there), and the columns ``keep`` as keep_<column>."""
    bound_batches(docs.sparkSession)
    chunks = chunk_table(docs, keep, limits)
    tasks, buckets = partitions_for(docs, TASK_BYTES), 4 * partitions_for(docs, 4 * GROUP_BYTES)
    sent = "bucket int, chunk long, payload binary"
    copies = materialize(find_copies(chunks), "copies")
    single = chunks.join(copies.hint("shuffle_hash"), "chunk", "left")
    anchors = single.select("chunk", "sizes", "body", "copies").mapInArrow(_send_anchors(buckets, limits), sent)
    repeated = materialize(anchors.repartition(tasks, "bucket").groupBy("bucket").applyInArrow(_find_repeated(limits), sent), "anchors")
    flagged = single.join(_per_chunk(repeated, "bits").hint("shuffle_hash"), "chunk", "left")
    windows = flagged.select("chunk", "ids", "sizes", "body", "copies", "bits").mapInArrow(_send_windows(buckets, limits), sent)
    owners = materialize(windows.repartition(tasks, "bucket").groupBy("bucket").applyInArrow(_find_owners(limits), sent), "owners")
    marked = flagged.join(_per_chunk(owners, "found").hint("shuffle_hash"), "chunk", "left")
    more = "".join(f", keep_{c} {docs.schema[c].dataType.simpleString()}" for c in keep)
    return marked.select("ids", "sizes", "body", "copies", "bits", "found", *(f"keep_{c}" for c in keep)).mapInArrow(
        _apply(buckets, texts, keep, limits), f"doc_id long, n_bytes long, n_removed long, n_spans long, {'kept_text' if texts else 'kept_sha256'} string{more}")
