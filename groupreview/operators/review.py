"""Tags, assignment to reviewers, propagation and conflicts."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def latest_tags(tags: DataFrame) -> DataFrame:
    """(doc_id, tag, reviewer, ts): the newest tag of each document wins; ties go to the
    larger event."""
    newest = tags.groupBy("doc_id").agg(F.max(F.struct("ts", "event_id", "tag", "reviewer")).alias("t"))
    return newest.select("doc_id", "t.tag", "t.reviewer", "t.ts")


def assign_groups(groups: DataFrame, reviewers: int, seed: int = 0) -> DataFrame:
    """(leader_id, size, reviewer): whole groups, dealt in order of size in a snake, so loads
    stay near each other. Ranks are taken inside size classes of powers of two."""
    sizes = groups.groupBy("leader_id").agg(F.count("*").alias("size"))
    cls = F.floor(F.log2(F.col("size").cast("double"))).cast("int")
    w = Window.partitionBy("cls", "sub").orderBy(F.col("size").desc(), F.xxhash64("leader_id", F.lit(seed)), "leader_id")
    # a class may be large: it is dealt in 64 hashed parts
    ranked = sizes.withColumn("cls", cls).withColumn("sub", F.pmod(F.xxhash64("leader_id"), F.lit(64)).cast("int")).withColumn("k", F.row_number().over(w) - 1)
    turn, place = F.floor(F.col("k") / reviewers), F.col("k") % reviewers
    snake = F.when(turn % 2 == 0, place).otherwise(reviewers - 1 - place)
    return ranked.select("leader_id", "size", F.pmod(snake + F.col("cls") + F.col("sub"), F.lit(reviewers)).cast("int").alias("reviewer"))


def propagate_tags(groups: DataFrame, group_tags: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """(id, tag): tags of groups (leader_id, tag) on all their members."""
    return groups.join(group_tags, "leader_id").select(id_col, "tag").distinct()


def tag_conflicts(propagated: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """(id, n_tags, tags) of documents that got several tags through several groups."""
    c = propagated.groupBy(id_col).agg(F.count_distinct("tag").alias("n_tags"), F.array_join(F.array_sort(F.collect_set("tag")), ",").alias("tags"))
    return c.filter("n_tags > 1")


def reduce_volume(docs: DataFrame, keywords: list[str] = (), pattern: str | None = None, where: str | None = None, text: str = "text") -> DataFrame:
    """Documents left by keyword, pattern and context filters, in that order of cost."""
    out = docs if where is None else docs.filter(where)
    for k in keywords:
        out = out.filter(F.contains(F.lower(text), F.lit(k.lower())))
    return out if pattern is None else out.filter(F.regexp_like(F.col(text), F.lit(pattern)))


def export_tagged(docs: DataFrame, tags: DataFrame, tag: str, path: str, form: str = "parquet") -> None:
    """Write the documents whose latest tag is ``tag``, exactly those."""
    chosen = docs.join(latest_tags(tags).filter(F.col("tag") == tag).select("doc_id"), "doc_id", "left_semi")
    chosen.write.mode("overwrite").format(form).save(path)
