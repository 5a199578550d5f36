"""Signature index: posting rows per position and value, and the at-least query."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from groupreview.session import shuffle_partitions


def build_signature_index(sigs: DataFrame, id_col: str = "doc_id", meta: DataFrame | None = None, path: str | None = None, table: str | None = None) -> DataFrame:
    """Rows (pos, value, id, meta...). With ``table`` the rows are written bucketed and sorted
    by position and value, so a lookup reads one bucket and a join needs no exchange."""
    rows = sigs.filter(F.col("sigs").isNotNull()).select(id_col, F.posexplode("sigs").alias("pos", "value"))
    if meta is not None:
        rows = rows.join(meta, id_col)
    if table:
        writer = rows.write.bucketBy(shuffle_partitions(sigs.sparkSession), "pos", "value").sortBy("pos", "value").mode("overwrite")
        (writer.option("path", path) if path else writer).saveAsTable(table)
        return sigs.sparkSession.table(table)
    if path:
        rows.write.mode("overwrite").partitionBy("pos").parquet(path)
        return sigs.sparkSession.read.parquet(path)
    return rows


def at_least(index: DataFrame, seeds: DataFrame, m: int, id_col: str = "doc_id", positional: bool = True, where: Column | None = None) -> DataFrame:
    """For each seed (seed_id, sigs) the ids that share at least m of its signatures, with
    the count. ``positional=False`` compares bare values. Seeds are a stated, small set."""
    terms = seeds.select("seed_id", F.posexplode("sigs").alias("pos", "value"))
    rows = index if where is None else index.filter(where)
    on = ["pos", "value"] if positional else ["value"]
    if not positional:
        terms, rows = terms.select("seed_id", "value").distinct(), rows.select(id_col, "value").distinct()
    hits = rows.join(terms, on).groupBy("seed_id", id_col).agg(F.count("*").alias("n_match"))
    return hits.filter(F.col("n_match") >= m)


def _leave_one_out(vectors: DataFrame) -> DataFrame:
    """vectors (sigs, ...) with a row for each position left out (pos, rest), and one with the
    whole vector at position -1."""
    keys = F.transform(F.sequence(F.lit(0), F.size("sigs") - 1), lambda p: F.struct(
        p.alias("pos"), F.concat(F.slice("sigs", F.lit(1), p), F.slice("sigs", p + 2, F.size("sigs"))).alias("rest")))
    whole = F.array(F.struct(F.lit(-1).alias("pos"), F.col("sigs").alias("rest")))
    return vectors.select("*", F.inline(F.concat(whole, keys)))


def build_count_index(sigs: DataFrame) -> DataFrame:
    """Rows (pos, rest, n): how many vectors are equal but for the position pos; position -1
    counts equal vectors. For count_all_but_one."""
    vectors = sigs.filter(F.col("sigs").isNotNull()).groupBy("sigs").agg(F.count("*").alias("n"))
    return _leave_one_out(vectors).groupBy("pos", "rest").agg(F.sum("n").alias("n"))


def count_all_but_one(index: DataFrame, seeds: DataFrame) -> DataFrame:
    """(seed_id, n): how many stored vectors share all signatures of a seed, or all but one,
    without a row for a pair: vectors that differ in one position share one key, equal ones
    share the key of every position and are taken off again. Seeds without any are left out."""
    seeds = seeds.filter(F.col("sigs").isNotNull())
    terms = _leave_one_out(seeds.select("sigs").distinct())
    weight = F.when(F.col("pos") < 0, 1 - F.size("sigs")).otherwise(1)
    found = terms.join(index, ["pos", "rest"]).groupBy("sigs").agg(F.sum(F.col("n") * weight).alias("n"))
    return seeds.join(found.filter("n > 0"), "sigs").select("seed_id", "n")


def regroup(index: DataFrame, sigs: DataFrame, seed_ids: list[int], m: int, id_col: str = "doc_id") -> DataFrame:
    """Groups of viewed seeds under another threshold: one lookup each."""
    seeds = sigs.filter(F.col(id_col).isin(seed_ids)).select(F.col(id_col).alias("seed_id"), "sigs")
    return at_least(index, seeds, m, id_col)
