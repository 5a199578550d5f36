"""WARC archives with a two-level capture index.

Writing: each task writes gzip members, one record each, to archive files in the
shared folder through its file system, and reports where each record lies. Of equal
payloads one page carries the response; the others are revisit records that name it.

Index: captures are sorted by reversed-host URL key and page, packed into compressed
blocks in block files, and behind its blocks each file has a sparse directory with the
last entry, offset and length of each block. What a searcher holds is one row per file.
A lookup binary-searches the files, reads the byte range of one directory, binary-searches
it for the block, reads the byte range of the block, binary-searches its lines and reads
the byte range of the record. ``find_captures`` does so for any number of captures: they
are sorted like the index, so a task reads each block it needs once.

Equal payloads are payloads of equal SHA-1 and length.

Defined cases: null payloads are empty; a null url has the key ``-`` and the target
``urn:page:<id>``; a null page_id is written as an empty id and comes back null; rows
with equal page_id are separate captures; an empty table gives an empty result; other
columns of the input are ignored. Files are named by task attempt and only those the
index names are read, so a lost task leaves nothing behind that counts.
"""

from __future__ import annotations

import base64
import hashlib
import json
import re
import zlib
from bisect import bisect_left
from collections.abc import Iterator
from urllib.parse import quote, urlsplit

import pyarrow as pa
import pyarrow.fs as pafs
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bound_batches, materialize, new_path, partitions_for

#: Lines of an index block, and bytes of an archive file.
BLOCK_LINES, FILE_BYTES = 512, 256 << 20
#: Repeated digests that are broadcast (some 60 bytes each), index files a searcher knows,
#: and payload bytes of a batch of read records.
BROADCAST_DIGESTS, MOST_FILES, BATCH_BYTES = 500_000, 1_000_000, 8 << 20
#: Bytes of captures that one task sorts.
TASK_BYTES = 64 << 20
DATE = "2024-01-01T00:00:00Z"
_ZIP = 31  # window bits of a gzip member


def url_key(url: str | None) -> str:
    """Reversed host, then path and query, in lower case: ``com,example,www)/a?b``."""
    if not url:
        return "-"
    url = re.sub(r"[\s\x00-\x1f\x7f-\x9f]", lambda m: quote(m[0]), url.strip())  # a key has no blanks
    try:
        parts = urlsplit(url)
        host, port = parts.hostname or "", parts.port
    except ValueError:
        return url.lower()
    if not host:
        return url.lower()
    port = f":{port}" if port and port not in (80, 443) else ""
    query = "?" + "&".join(sorted(parts.query.split("&"))) if parts.query else ""
    return (",".join(reversed(host.split("."))) + port + ")" + (parts.path or "/") + query).lower()


def digest(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def record(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None) -> bytes:
    """One WARC record: a response, or a revisit whose HTTP head keeps the payload's length."""
    name = "" if page_id is None else str(page_id)
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    body = http if refers_to is not None else http + payload
    target = (url or f"urn:page:{name}").replace("\r", "%0d").replace("\n", "%0a")
    head = [
        "WARC/1.1", f"WARC-Type: {'response' if refers_to is None else 'revisit'}", f"WARC-Record-ID: <urn:page:{name}>", f"WARC-Target-URI: {target}", f"WARC-Date: {DATE}",
        f"WARC-Payload-Digest: sha1:{digest(payload)}", "Content-Type: application/http; msgtype=response", f"Content-Length: {len(body)}",
    ]
    if refers_to is not None:
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:page:{refers_to}>"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + body + b"\r\n\r\n"


def parse_record(data: bytes) -> dict:
    """Header fields, HTTP fields and payload of one record."""
    head, _, rest = data.partition(b"\r\n\r\n")
    lines = head.decode().split("\r\n")
    fields = {k.lower(): v for k, _, v in (x.partition(": ") for x in lines[1:])}
    body = rest[: int(fields["content-length"])]
    http, _, payload = body.partition(b"\r\n\r\n")
    fields["http-length"] = next(x.split(b": ")[1] for x in http.split(b"\r\n") if x.lower().startswith(b"content-length")).decode()
    return fields | {"payload": payload}


def _pack(data: bytes) -> bytes:
    z = zlib.compressobj(1, zlib.DEFLATED, _ZIP)
    return z.compress(data) + z.flush()


class _Files:
    """Files in the shared folder, read and written by offset."""

    def __init__(self, root: str):
        self.fs, self.root = pafs.FileSystem.from_uri(root)
        self.open_files: dict[str, pa.NativeFile] = {}

    def create(self, name: str) -> pa.NativeFile:
        self.fs.create_dir(self.root, recursive=True)
        return self.fs.open_output_stream(f"{self.root}/{name}", compression=None)  # members are compressed here

    def read(self, name: str, offset: int, length: int) -> bytes:
        if name not in self.open_files:
            if len(self.open_files) >= 64:
                self.close()
            self.open_files[name] = self.fs.open_input_file(f"{self.root}/{name}")
        return self.open_files[name].read_at(length, offset)

    def close(self) -> None:
        for f in self.open_files.values():
            f.close()
        self.open_files.clear()


def _stem(kind: str) -> str:
    at = TaskContext.get()
    return f"{kind}-{at.partitionId():06d}-{at.taskAttemptId()}"


def with_roles(pages: DataFrame) -> DataFrame:
    """page_id, url, payload and refers_to: null for the page of a payload with the largest id.

    Only digests are grouped. Payloads stay where they are while the digests that repeat
    are few enough to broadcast; beyond that they are joined by digest, and a popular page
    is split by the adaptive skew join."""
    raw = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.encode(F.coalesce(F.col("html"), F.lit("")), "UTF-8").alias("payload"))
    raw = raw.withColumns({"size": F.octet_length("payload"), "sha": F.unhex(F.sha1("payload"))})
    last = raw.groupBy("sha", "size").agg(F.max("page_id").alias("last"), F.count("*").alias("many")).filter("many > 1").drop("many")
    last = materialize(last, "repeated")
    if last.count() <= BROADCAST_DIGESTS:
        last = F.broadcast(last)
    joined = raw.join(last, ["sha", "size"], "left")
    named = F.col("last").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("last"))
    return joined.select("page_id", "url", "payload", F.when(named, F.col("last")).alias("refers_to"))


_CAPTURE = "key string, page_id long, file string, offset long, length long"


def write_archives(pages: DataFrame, root: str) -> DataFrame:
    """Write pages (see with_roles) below root; one row per capture: its key and place."""

    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        files, out, name, at, number = _Files(root), None, "", 0, 0
        for batch in batches:
            rows = []
            for page_id, url, payload, refers_to in zip(*(c.to_pylist() for c in batch.columns)):
                if out is None or at >= FILE_BYTES:
                    if out:
                        out.close()
                    name, at, number = f"{_stem('pages')}-{number:04d}.warc.gz", 0, number + 1
                    out = files.create(name)
                member = _pack(record(page_id, url, payload, refers_to))
                out.write(member)
                rows.append((url_key(url), page_id, name, at, len(member)))
                at += len(member)
            out and out.flush()
            yield _batch(rows, ["key", "page_id", "file", "offset", "length"], [pa.string(), pa.int64(), pa.string(), pa.int64(), pa.int64()])
        if out:
            out.close()

    return pages.mapInArrow(f, _CAPTURE)


def _batch(rows: list[tuple], names: list[str], types: list[pa.DataType]) -> pa.RecordBatch:
    cols = list(zip(*rows)) if rows else [[] for _ in names]
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, types)], names)


_FILE = "first_key string, last_key string, file string, offset long, length long, blocks long, captures long"


def _order(key: str, page_id: int | None) -> tuple[str, int, int]:
    return (key, 0, 0) if page_id is None else (key, 1, page_id)


def write_index(captures: DataFrame, root: str) -> DataFrame:
    """Sort captures by key and page into compressed blocks with a directory per file; a row
    per file says where its directory lies."""

    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        files, out, name, at, count = _Files(root), None, "", 0, 0
        lines: list[tuple] = []
        sparse: list[tuple] = []  # last key and page, offset, length of each block
        first = ""

        def block() -> None:
            nonlocal out, name, at, lines, first
            if out is None:
                name, first = f"{_stem('index')}.cdx.gz", lines[0][0]
                out = files.create(name)
            member = _pack("".join(f"{k} {json.dumps(dict(zip(('id', 'file', 'offset', 'length'), x)))}\n" for k, *x in lines).encode())
            sparse.append((*lines[-1][:2], at, len(member)))
            out.write(member)
            at, lines = at + len(member), []

        for batch in batches:
            for line in zip(*(c.to_pylist() for c in batch.columns)):
                lines.append(line)
                count += 1
                if len(lines) >= BLOCK_LINES:
                    block()
        if lines:
            block()
        rows = []
        if out:
            member = _pack(json.dumps(sparse).encode())
            out.write(member)
            out.close()
            rows.append((first, sparse[-1][0], name, at, len(member), len(sparse), count))
        yield _batch(rows, [x.split()[0] for x in _FILE.split(", ")], [pa.string()] * 3 + [pa.int64()] * 4)

    tie = F.xxhash64("file", "offset")  # one page may be a third of all rows: it spreads over ranges
    parts = partitions_for(captures, TASK_BYTES)
    return captures.withColumn("tie", tie).repartitionByRange(parts, "key", "page_id", "tie").sortWithinPartitions("key", "page_id", "file", "offset").drop("tie").mapInArrow(f, _FILE)


def build(pages: DataFrame, root: str | None = None) -> tuple[str, DataFrame]:
    """Archives and index of pages (page_id, url, html); returns root and the index files."""
    root, _, directory = _build(pages, root)
    return root, directory


def _build(pages: DataFrame, root: str | None = None) -> tuple[str, DataFrame, DataFrame]:
    bound_batches(pages.sparkSession)
    root = root or new_path(pages.sparkSession, "warc")
    captures = materialize(write_archives(with_roles(pages), root), "captures")
    return root, captures, materialize(write_index(captures, root), "directory")


def top_directory(directory: DataFrame) -> list[dict]:
    """The rows of the index files in key order: a row per task that wrote the index."""
    rows = directory.orderBy("last_key", "first_key", "file").limit(MOST_FILES + 1).collect()
    if len(rows) > MOST_FILES:
        raise ValueError(f"more than {MOST_FILES} index files: write the index with fewer tasks")
    return [r.asDict() for r in rows]


def read_block(files: _Files, name: str, offset: int, length: int) -> list[tuple[str, dict]]:
    text = zlib.decompress(files.read(name, offset, length), _ZIP).decode()
    return [(k, json.loads(x)) for k, _, x in (line.partition(" ") for line in text.split("\n") if line)]


class Index:
    """Searches the index; the last directory and block read are kept."""

    def __init__(self, root: str, top: list[dict]):
        self.files, self.top = _Files(root), top
        self.lasts = [d["last_key"] for d in top]
        self._sparse: dict[str, list] = {}
        self._block: tuple = (None, [], [])

    def _directory(self, d: dict) -> list:
        if d["file"] not in self._sparse:
            if len(self._sparse) >= 16:
                self._sparse.clear()
            sparse = json.loads(zlib.decompress(self.files.read(d["file"], d["offset"], d["length"]), _ZIP))
            self._sparse[d["file"]] = [(_order(k, i), at, n) for k, i, at, n in sparse]
        return self._sparse[d["file"]]

    def _lines(self, name: str, offset: int, length: int) -> tuple[list, list]:
        if self._block[0] != (name, offset):
            found = read_block(self.files, name, offset, length)
            self._block = ((name, offset), [_order(k, x["id"]) for k, x in found], found)
        return self._block[1:]

    def places(self, low: tuple, high: tuple) -> Iterator[dict]:
        """Captures whose order lies in low .. high."""
        for d in self.top[bisect_left(self.lasts, low[0]) :]:
            if d["first_key"] > high[0]:
                return
            sparse = self._directory(d)
            for last, at, n in sparse[bisect_left(sparse, low, key=lambda x: x[0]) :]:
                orders, found = self._lines(d["file"], at, n)
                for k in range(bisect_left(orders, low), len(orders)):
                    if orders[k] > high:
                        break
                    yield found[k][1]
                if last > high:
                    break

    def record(self, place: dict) -> dict:
        return parse_record(zlib.decompress(self.files.read(place["file"], place["offset"], place["length"]), _ZIP))


def lookup(root: str, top: list[dict], url: str) -> list[dict]:
    """Records of one URL. top: see top_directory."""
    key, index = url_key(url), Index(root, top)
    found = [index.record(x) for x in index.places((key, 0, 0), (key, 2, 0))]
    index.files.close()
    return found


def _page(name: str) -> int | None:
    return int(x) if (x := name.removeprefix("<urn:page:").removesuffix(">")) else None


def _row(r: dict, place: dict) -> tuple:
    refers, sha = r.get("warc-refers-to"), r["warc-payload-digest"].removeprefix("sha1:")
    if not refers and digest(r["payload"]) != sha:
        raise ValueError(f"damaged payload of page {place['id']} in {place['file']}")
    return _page(r["warc-record-id"]), r["warc-target-uri"], r["payload"], int(r["http-length"]), sha, r["warc-type"], _page(refers) if refers else None


_READ = "page_id long, url string, payload binary, payload_bytes long, payload_digest string, record_type string, refers_to long"


def _read_batches(rows: Iterator[tuple], payloads: bool = True) -> Iterator[pa.RecordBatch]:
    """Batches of records of bounded bytes."""
    names = [x.split()[0] for x in _READ.split(", ")]
    types = [pa.int64(), pa.string(), pa.binary(), pa.int64(), pa.string(), pa.string(), pa.int64()]
    out: list[tuple] = []
    size = 0
    for row in rows:
        out.append(row if payloads else (*row[:2], None, *row[3:]))
        size += 500 + (len(row[2]) if payloads else 0)
        if size >= BATCH_BYTES:
            yield _batch(out, names, types)
            out, size = [], 0
    yield _batch(out, names, types)


def find_captures(root: str, directory: DataFrame, wanted: DataFrame, payloads: bool = True) -> DataFrame:
    """Every capture of the pages named in wanted (key, page_id), found through the index;
    without payloads they are read and checked but not returned."""
    top = top_directory(directory)

    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index = Index(root, top)

        def rows() -> Iterator[tuple]:
            for batch in batches:
                for key, page_id in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                    at = _order(key, page_id)
                    for place in index.places(at, at):
                        yield _row(index.record(place), place)

        yield from _read_batches(rows(), payloads)
        index.files.close()

    parts = partitions_for(wanted, TASK_BYTES)
    ordered = wanted.select("key", "page_id").distinct().repartitionByRange(parts, "key", "page_id").sortWithinPartitions("key", "page_id")
    return ordered.mapInArrow(f, _READ)


def read_archives(root: str, directory: DataFrame) -> DataFrame:
    """Every capture, index file by index file: its url, payload and the digest columns."""

    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for d in batch.to_pylist():
                index = Index(root, [d])
                yield from _read_batches(_row(index.record(x), x) for x in index.places(("", 0, 0), (d["last_key"], 2, 0)))
                index.files.close()

    spread = directory.repartition(partitions_for(directory, TASK_BYTES))
    return spread.mapInArrow(f, _READ)


def round_trip(pages: DataFrame) -> DataFrame:
    """Per page: page_id, payload_bytes, payload_digest, record_type, refers_to, each found
    in the archives by its key."""
    root, captures, directory = _build(pages)
    found = find_captures(root, directory, captures, payloads=False)
    return found.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


ORACLE = """
SELECT page_id, octet_length(encode(coalesce(html, '')))::BIGINT AS payload_bytes,
       array_to_string(list_transform(range(0, 32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567',
         1 + ((('0x' || substr(sha1(coalesce(html, '')), (1 + 5 * (i // 4))::INT, 5))::BIGINT >> (15 - 5 * (i % 4))) & 31)::INT, 1)), '') AS payload_digest,
       CASE WHEN page_id = last THEN 'response' ELSE 'revisit' END AS record_type, CASE WHEN page_id <> last THEN last END AS refers_to
FROM (SELECT *, max(page_id) OVER (PARTITION BY coalesce(html, '')) AS last FROM pages)
"""
