"""Plain-text mail archives as a Spark data source, one partition a file."""

from __future__ import annotations

import email
import email.policy
from collections.abc import Iterator

import pyarrow.fs as pafs
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

SCHEMA = "file string, number long, message_id string, sender string, recipients string, subject string, sent_at string, body string"


class MboxDataSource(DataSource):
    """``spark.read.format("mbox").load(uri)`` of a file or folder of mail archives; messages
    start at lines ``From `` after an empty line, and ``>From `` is unescaped."""

    @classmethod
    def name(cls) -> str:
        return "mbox"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return MboxReader(self.options["path"])


class MboxReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path if "://" in path or path.startswith("file:") else "file://" + path

    def partitions(self) -> list[InputPartition]:
        fs, at = pafs.FileSystem.from_uri(self.path)
        info = fs.get_file_info(at)
        if info.type == pafs.FileType.File:
            return [InputPartition(at)]
        return [InputPartition(x.path) for x in sorted(fs.get_file_info(pafs.FileSelector(at)), key=lambda x: x.path) if x.is_file and not x.base_name.startswith(("_", "."))]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        fs, _ = pafs.FileSystem.from_uri(self.path)
        with fs.open_input_stream(partition.value) as f:
            for k, raw in enumerate(split_archive(f)):
                yield (partition.value, k, *parse(raw))


def split_archive(f) -> Iterator[bytes]:
    """Raw messages of an archive, one in memory at a time."""
    rest, lines, blank = b"", None, True
    while True:
        chunk = f.read(1 << 16)
        rest += chunk
        *whole, rest = rest.split(b"\n") if chunk else (*rest.split(b"\n"), b"")
        for line in whole:
            if blank and line.startswith(b"From "):
                if lines is not None:
                    yield b"\n".join(lines)
                lines = []
            elif lines is not None:
                lines.append(line[1:] if line.lstrip(b">").startswith(b"From ") and line.startswith(b">") else line)
            blank = not line.strip(b"\r")
        if not chunk:
            break
    if lines is not None:
        yield b"\n".join(lines)


def parse(raw: bytes) -> tuple:
    m = email.message_from_bytes(raw, policy=email.policy.default)
    part = m.get_body(("plain", "html"))
    try:
        body = part.get_content() if part else ""
    except (LookupError, KeyError):
        body = part.get_payload(decode=True).decode("utf-8", "replace")
    return tuple(None if m[h] is None else str(m[h]) for h in ("Message-ID", "From", "To", "Subject", "Date")) + (body,)


def register(spark) -> None:
    spark.dataSource.register(MboxDataSource)
