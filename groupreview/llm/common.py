"""Shared pieces of the corpus operators: table reading, shared storage, word splitting."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

from groupreview.session import drop_folder, input_bytes, materialize, new_path, note_table, partitions_for, read_table, scratch, shared_dir, write_out

__all__ = ["BLANKS", "bound_batches", "drop_folder", "input_bytes", "materialize", "new_path", "note_table", "partitions_for", "read_table", "scratch", "shared_dir", "words", "write_out"]

#: White space that ends a word, as a Java and RE2 character class body.
BLANKS = r"\x20\x09-\x0D"


#: Rows of a batch between Spark and Python; an executor holds a batch of each running
#: task twice outside its heap. Bytes are bounded by Spark itself (maxBytesPerBatch, 64 MB).
BATCH_ROWS = 500


def bound_batches(spark: SparkSession) -> None:
    """Lower the rows of a batch where the session still has the default."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if spark.conf.get(key) == "10000":
        spark.conf.set(key, str(BATCH_ROWS))


def words(text: Column | str, lower: bool = False) -> Column:
    """Words ``[^\\x20\\x09-\\x0D]+`` of a text as an array; null and blank texts: none."""
    col = F.coalesce(F.col(text) if isinstance(text, str) else text, F.lit(""))
    col = F.btrim(F.lower(col) if lower else col, F.lit(" \t\n\x0b\x0c\r"))
    return F.when(col == "", F.array().cast("array<string>")).otherwise(F.split(col, f"[{BLANKS}]+"))
