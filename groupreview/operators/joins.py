"""Joins that Spark has no operator for, as plans of ones it has."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def null_safe(df: DataFrame) -> DataFrame:
    """(doc_id, q): size of each row's class of toxic, nulls being one class."""
    sizes = df.groupBy("toxic").agg(F.count("*").alias("q")).withColumnRenamed("toxic", "class")
    return df.join(sizes, F.col("toxic").eqNullSafe(F.col("class"))).select("doc_id", "q")


def range_join(points: DataFrame, ranges: DataFrame, value: str, lo: str, hi: str, width: int) -> DataFrame:
    """Points inside [lo, hi): ranges are cut into bins of ``width`` and joined by bin."""
    cut = ranges.withColumn("bin", F.explode(F.sequence(F.floor(F.col(lo) / width), F.floor((F.col(hi) - 1) / width))))
    return points.withColumn("bin", F.floor(F.col(value) / width)).join(cut, "bin").filter((F.col(value) >= F.col(lo)) & (F.col(value) < F.col(hi))).drop("bin")


def interval_join(left: DataFrame, right: DataFrame, key: str, ts: str, other_ts: str, seconds: int) -> DataFrame:
    """right.other_ts within ``seconds`` before left.ts: an equi-join on key and time bin."""
    bin_of = lambda c: F.floor(F.unix_seconds(F.col(c).cast("timestamp")) / seconds)
    a = left.withColumn("bin", bin_of(ts))
    b = right.withColumn("bin", F.explode(F.array(bin_of(other_ts), bin_of(other_ts) + 1)))
    gap = F.unix_micros(F.col(ts).cast("timestamp")) - F.unix_micros(F.col(other_ts).cast("timestamp"))
    return a.join(b, [key, "bin"]).filter((gap >= 0) & (gap <= seconds * 1_000_000)).drop("bin")


def asof_join(left: DataFrame, right: DataFrame, key: str, ts: str, value: str) -> DataFrame:
    """For each left row the value of the latest right row at or before it, ties to the
    larger value: one sort of the union, no pairs."""
    both = left.withColumns({value: F.lit(None).cast(right.schema[value].dataType), "side": F.lit(1)}).unionByName(right.withColumn("side", F.lit(0)), allowMissingColumns=True)
    w = Window.partitionBy(key).orderBy(ts, "side", value).rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("found", F.last(F.when(F.col("side") == 0, F.col(value)), ignorenulls=True).over(w)).filter("side = 1").drop("side", value).withColumnRenamed("found", value)


def star_pairs(posting: DataFrame) -> DataFrame:
    """(x, y): the first document of each term with each other one, not all pairs."""
    first = posting.groupBy("term").agg(F.min("doc_id").alias("x"))
    return posting.join(first, "term").filter("doc_id > x").select("x", F.col("doc_id").alias("y"))


def longest_per_source(docs: DataFrame, k: int) -> DataFrame:
    """(source, doc_id, n_chars) of the k longest documents a source; each source is first
    cut to k rows in hashed parts, so a hot source is never sorted in one task."""
    order = [F.col("n_chars").desc(), F.col("doc_id")]
    part = F.pmod(F.xxhash64("doc_id"), F.lit(64))
    rows = docs.select("source", "doc_id", "n_chars").withColumn("part", part)
    rows = rows.withColumn("k", F.row_number().over(Window.partitionBy("source", "part").orderBy(*order))).filter(F.col("k") <= k)
    return rows.withColumn("k", F.row_number().over(Window.partitionBy("source").orderBy(*order))).filter(F.col("k") <= k).select("source", "doc_id", "n_chars")


def salted_join(left: DataFrame, right: DataFrame, key: str, salts: int) -> DataFrame:
    """An equi-join whose hot keys on the left are dealt to ``salts`` tasks."""
    a = left.withColumn("salt", F.pmod(F.xxhash64(*left.columns), F.lit(salts)).cast("int"))
    b = right.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return a.join(b, [key, "salt"]).drop("salt")


def sessionize(df: DataFrame, key: str, ts: str, tie: str, gap_seconds: int) -> DataFrame:
    """Adds session: numbers from 1 per key, a new one after a longer gap."""
    w = Window.partitionBy(key).orderBy(ts, tie)
    micros = lambda c: F.unix_micros(c.cast("timestamp"))
    fresh = F.when(micros(F.col(ts)) - micros(F.lag(ts).over(w)) <= gap_seconds * 1_000_000, 0).otherwise(1)
    return df.withColumn("fresh", fresh).withColumn("session", F.sum("fresh").over(w.rowsBetween(Window.unboundedPreceding, 0))).drop("fresh")


def stratified_sample(df: DataFrame, stratum: str, shares: dict[str, float], other: float, id_col: str) -> DataFrame:
    """Rows whose id hash lies below their stratum's share; the same at every run."""
    h = F.conv(F.substring(F.md5(F.col(id_col).cast("string").cast("binary")), 1, 4), 16, 10).cast("int")
    bound = F.lit(round(other * 65536))
    for value, share in shares.items():
        bound = F.when(F.col(stratum) == value, F.lit(round(share * 65536))).otherwise(bound)
    return df.filter(h < bound)
