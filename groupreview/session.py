"""Session helpers: table reading and storage that all executors share."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager
from contextvars import ContextVar

from pyspark.sql import DataFrame, SparkSession


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``; a temporary folder only where the session names none and runs in one process."""
    at = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not at:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        at = "file://" + tempfile.mkdtemp(prefix="groupreview-")
        spark.conf.set("spark.checkpoint.dir", at)
    return at.rstrip("/")


_made: ContextVar[list[str] | None] = ContextVar("made", default=None)


def new_path(spark: SparkSession, tag: str) -> str:
    folder = f"{shared_dir(spark)}/groupreview-{uuid.uuid4().hex}"
    if (made := _made.get()) is not None:
        made.append(folder)
    return f"{folder}/{tag}"


def drop_folder(spark: SparkSession, folder: str) -> None:
    """Remove a folder of the shared storage; one that is gone is no error."""
    at = spark._jvm.org.apache.hadoop.fs.Path(folder)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def note_table(name: str) -> None:
    """A catalogue table that goes with the scratch folders."""
    if (made := _made.get()) is not None:
        made.append(f"table:{name}")


@contextmanager
def scratch(spark: SparkSession) -> Iterator[list[str]]:
    """Folders and tables that are made inside go when it ends, but for those taken off the list.
    Only for results that are written by then: a lazy one would still read them."""
    token = _made.set([])
    try:
        yield _made.get()
    finally:
        for made in _made.get():
            if made.startswith("table:"):
                spark.sql(f"DROP TABLE IF EXISTS {made.removeprefix('table:')}")
            else:
                drop_folder(spark, made)
        _made.reset(token)


def materialize(df: DataFrame, tag: str) -> DataFrame:
    """Cut lineage with a Parquet table in the shared folder."""
    path = new_path(df.sparkSession, tag)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def write_out(df: DataFrame, tag: str) -> tuple[DataFrame, str]:
    """As materialize; also returns the folder, for drop_folder."""
    path = new_path(df.sparkSession, tag)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path), path.removesuffix(f"/{tag}")


def shuffle_partitions(spark: SparkSession) -> int:
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))


def spread(scan: DataFrame) -> DataFrame:
    """A plain scan dealt over all cores where it has fewer splits than those: a small table
    in one file. Large tables have more splits and are not shuffled."""
    spark = scan.sparkSession
    cores = spark.sparkContext.defaultParallelism
    return scan if scan.rdd.getNumPartitions() >= cores else scan.repartition(max(cores, shuffle_partitions(spark)))


def input_bytes(df: DataFrame) -> int | None:
    """Bytes that the optimizer expects of df; None where it has no idea, as for local rows."""
    size = int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())
    return size if size < 1 << 60 else None


def partitions_for(df: DataFrame, bytes_each: int) -> int:
    """Partitions of about so many bytes, at least the session's shuffle partitions."""
    return max(shuffle_partitions(df.sparkSession), -(-(input_bytes(df) or 0) // bytes_each))
