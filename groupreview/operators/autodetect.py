"""Kinds of near-duplicate groups, templates and differences."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from groupreview.operators.grouping import content_hash, greedy_cover_groups
from groupreview.operators.signatures import compute_signatures, min_match_of


def classify_groups(members: DataFrame, content: DataFrame, id_col: str = "msg_id") -> DataFrame:
    """(leader_id, size, n_contents, kind). content: id, content_hash, n_segments.

    Several contents and single segments only: automated. All identical: bulk. Some with
    more segments: forwarded. One member: single.
    """
    g = members.join(content, id_col).groupBy("leader_id").agg(
        F.count("*").alias("size"), F.count_distinct("content_hash").alias("n_contents"), F.max("n_segments").alias("most"))
    kind = F.when(F.col("size") == 1, "single").when(F.col("n_contents") == 1, "bulk").when(F.col("most") > 1, "forwarded").otherwise("automated")
    return g.select("leader_id", "size", "n_contents", kind.alias("kind"))


def automated_groups(mail: DataFrame, text: str = "body", pct: int = 50, n: int = 10, j: int = 16, id_col: str = "msg_id") -> tuple[DataFrame, DataFrame]:
    """Members and classes of all groups of mail (id, text, n_segments)."""
    sigs = compute_signatures(mail, text, n=n, j=j, id_col=id_col)
    members = greedy_cover_groups(sigs, min_match_of(pct, n), n, id_col)
    return members, classify_groups(members, mail.select(id_col, content_hash([text]).alias("content_hash"), "n_segments"), id_col)


def automated_census(classes: DataFrame) -> DataFrame:
    """Per kind: groups, documents, largest group."""
    return classes.groupBy("kind").agg(F.count("*").alias("n_groups"), F.sum("size").alias("n_docs"), F.max("size").alias("largest"))


def tokens(df: DataFrame, text: str, id_col: str) -> DataFrame:
    return df.select(id_col, F.posexplode(F.split(text, r"[ \n]+")).alias("pos", "token"))


def group_template(members: DataFrame, mail: DataFrame, text: str = "body", id_col: str = "msg_id") -> DataFrame:
    """(leader_id, pos, token, is_slot): token positions that are constant over members
    with the group's most frequent token count, and those that vary."""
    words = members.join(mail, id_col).select("leader_id", id_col, F.split(text, r"[ \n]+").alias("w"))
    sizes = words.groupBy("leader_id", F.size("w").alias("n")).agg(F.count("*").alias("c"))
    usual = sizes.groupBy("leader_id").agg(F.max(F.struct("c", "n")).alias("m")).select("leader_id", F.col("m.n").alias("n"))
    rows = words.join(usual, "leader_id").filter(F.size("w") == F.col("n")).select("leader_id", F.posexplode("w").alias("pos", "token"))
    per = rows.groupBy("leader_id", "pos").agg(F.min("token").alias("low"), F.max("token").alias("high"))
    return per.select("leader_id", "pos", F.when(F.col("low") == F.col("high"), F.col("low")).otherwise("*").alias("token"), (F.col("low") != F.col("high")).alias("is_slot"))


def diff_members(members: DataFrame, mail: DataFrame, text: str = "body", id_col: str = "msg_id") -> DataFrame:
    """(leader_id, id, only_member, only_leader): words that one of the two lacks."""
    w = mail.select(id_col, F.split(text, r"[ \n]+").alias("w"))
    lead = w.select(F.col(id_col).alias("leader_id"), F.col("w").alias("lw"))
    both = members.join(w, id_col).join(lead, "leader_id")
    diff = lambda a, b: F.array_join(F.array_sort(F.array_except(a, b)), " ")
    return both.select("leader_id", id_col, diff("w", "lw").alias("only_member"), diff("lw", "w").alias("only_leader"))
