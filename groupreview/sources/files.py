"""Readers with explicit schemas, and sinks of tagged exports."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from groupreview.session import shuffle_partitions

BAD_COLUMN = "bad_record"


def read_json(spark: SparkSession, path: str, schema: str, mode: str = "PERMISSIVE") -> DataFrame:
    """PERMISSIVE keeps unreadable lines in BAD_COLUMN; DROPMALFORMED and FAILFAST as named."""
    full = f"{schema}, {BAD_COLUMN} string" if mode == "PERMISSIVE" else schema
    return spark.read.schema(full).option("mode", mode).option("columnNameOfCorruptRecord", BAD_COLUMN).json(path)


def read_csv(spark: SparkSession, path: str, schema: str, mode: str = "PERMISSIVE") -> DataFrame:
    full = f"{schema}, {BAD_COLUMN} string" if mode == "PERMISSIVE" else schema
    return spark.read.schema(full).option("mode", mode).option("columnNameOfCorruptRecord", BAD_COLUMN).csv(path, header=True, multiLine=True, escape='"')


def read_text(spark: SparkSession, path: str, whole: bool = False) -> DataFrame:
    return spark.read.text(path, wholetext=whole)


def read_orc(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.orc(path)


def write_partitioned(df: DataFrame, path: str, by: list[str]) -> None:
    """Overwrites only the partitions that df has rows of."""
    df.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy(*by).parquet(path)


def write_bucketed(df: DataFrame, table: str, path: str, by: list[str], buckets: int | None = None) -> DataFrame:
    n = buckets or shuffle_partitions(df.sparkSession)
    df.write.mode("overwrite").bucketBy(n, *by).sortBy(*by).option("path", path).format("parquet").saveAsTable(table)
    return df.sparkSession.table(table)


def write_json(df: DataFrame, path: str) -> None:
    df.write.mode("overwrite").json(path)


def write_csv(df: DataFrame, path: str) -> None:
    df.write.mode("overwrite").csv(path, header=True, escape='"')
