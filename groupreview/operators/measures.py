"""Accuracy and cost measures. Groupings are (leader_id, id), references (id, ref_id)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def n_clusters(groups: DataFrame) -> DataFrame:
    return groups.agg(F.count_distinct("leader_id").alias("n_clusters"))


def cluster_precision(groups: DataFrame, ref: DataFrame, id_col: str = "msg_id") -> DataFrame:
    """(leader_id, size, precision): pairs of one reference class over all pairs, by sums;
    a cluster of one has precision 1."""
    cells = groups.join(ref, id_col).groupBy("leader_id", "ref_id").agg(F.count("*").alias("c"))
    sums = cells.groupBy("leader_id").agg(F.sum("c").alias("size"), F.sum(F.col("c") * (F.col("c") - 1)).alias("good"))
    return sums.select("leader_id", "size", F.coalesce(F.try_divide(F.col("good").cast("double"), F.col("size") * (F.col("size") - 1)), F.lit(1.0)).alias("precision"))


def mean_precision(precision: DataFrame) -> DataFrame:
    return precision.agg(F.count("*").alias("n_clusters"), F.avg("precision").alias("mean_precision"))


def fragmentation(groups: DataFrame, ref: DataFrame, id_col: str = "msg_id") -> DataFrame:
    """Clusters that hold mails of each reference class."""
    return groups.join(ref, id_col).groupBy("ref_id").agg(F.count_distinct("leader_id").alias("n_clusters"), F.count("*").alias("n_docs"))


def recovers(groups: DataFrame, ref: DataFrame, id_col: str = "msg_id") -> DataFrame:
    """One row: is the grouping exactly the reference."""
    cells = groups.join(ref, id_col).select("leader_id", "ref_id").distinct()
    return cells.agg(((F.count("*") == F.count_distinct("leader_id")) & (F.count("*") == F.count_distinct("ref_id"))).alias("recovered"))


def f1(p: Column, r: Column) -> Column:
    return F.when(p.isNull() | r.isNull(), None).when(p + r == 0, 0.0).otherwise(2 * p * r / (p + r))


def precision_recall(answer: DataFrame, gold: DataFrame, keys: list[str], id_col: str) -> DataFrame:
    """Per keys: C correct, N answered, D in gold, precision C/N and recall C/D."""
    cols = [*keys, id_col]
    a = answer.select(*cols).distinct().withColumn("in_answer", F.lit(1))
    g = gold.select(*cols).distinct().withColumn("in_gold", F.lit(1))
    both = a.join(g, cols, "full").groupBy(*keys).agg(
        F.sum(F.when(F.col("in_answer").isNotNull() & F.col("in_gold").isNotNull(), 1).otherwise(0)).alias("c"),
        F.count("in_answer").alias("n"), F.count("in_gold").alias("d"))
    p, r = F.try_divide(F.col("c").cast("double"), F.col("n")), F.try_divide(F.col("c").cast("double"), F.col("d"))
    return both.select(*keys, "c", "n", "d", p.alias("precision"), r.alias("recall"), f1(p, r).alias("f1"))


def average(scores: DataFrame, how: str = "macro") -> DataFrame:
    """One row of precision, recall and F1: means over queries or of pooled counts."""
    if how == "macro":
        p, r = F.avg("precision"), F.avg("recall")
    elif how == "micro":
        p, r = F.try_divide(F.sum("c").cast("double"), F.sum("n")), F.try_divide(F.sum("c").cast("double"), F.sum("d"))
    else:
        raise ValueError("how must be 'macro' or 'micro'")
    one = scores.agg(p.alias("precision"), r.alias("recall"), F.avg("f1").alias("mean_f1"))
    return one.select("precision", "recall", f1(F.col("precision"), F.col("recall")).alias("f1"), "mean_f1")


def pooled_truth(t1: DataFrame, t2: DataFrame, gold: DataFrame, keys: list[str], id_col: str) -> DataFrame:
    """The verified part of two methods' answers together."""
    cols = [*keys, id_col]
    return t1.select(*cols).union(t2.select(*cols)).distinct().join(gold.select(*cols).distinct(), cols, "left_semi")


def prf_by_class(pred: DataFrame, gold: DataFrame, id_col: str = "msg_id") -> DataFrame:
    """Two-class precision and recall of each concept against the rest; inputs (id, concept)."""
    return precision_recall(pred, gold, ["concept"], id_col)


def label_counts(gold: DataFrame) -> DataFrame:
    """Mails per class and split with subtotals; gold (id, concept, split)."""
    return gold.cube("concept", "split").agg(F.count("*").alias("n"))


def avg_thread_size(threads: DataFrame, id_col: str = "msg_id") -> DataFrame:
    """Mean over threads, and over mails (the size of a queried mail's thread)."""
    sizes = threads.groupBy("thread_id").agg(F.count("*").alias("size"))
    return sizes.agg(F.count("*").alias("n_threads"), F.avg("size").alias("over_threads"), (F.sum(F.col("size") * F.col("size")) / F.sum("size")).alias("over_mails"))


#: Documents a reviewer reads in a day: 200,000 by 25 people in half a year of working days.
DOCS_PER_DAY = 200_000 / (25 * 126)


def review_effort(groups: DataFrame, rate: float = DOCS_PER_DAY) -> DataFrame:
    """Units to read one by one and by groups, with reviewer-days at the given rate."""
    n = groups.agg(F.count("*").alias("documents"), F.count_distinct("leader_id").alias("units"))
    return n.select("documents", "units", (F.col("documents") / rate).alias("days_single"), (F.col("units") / rate).alias("days_grouped"))


def grouping_cost(sigs: DataFrame, groups: DataFrame, n: int, j: int) -> DataFrame:
    """Bits stored per document, index queries (one per group) and membership rows."""
    return groups.agg(F.count_distinct("leader_id").alias("index_queries"), F.count("*").alias("memberships")).withColumn("bits_per_document", F.lit(n * j)).crossJoin(
        sigs.agg(F.count("*").alias("documents")))  # one row each


def partition_agreement(groups: DataFrame, ref: DataFrame, id_col: str = "msg_id") -> DataFrame:
    """Pair recall, purity and adjusted Rand index from contingency sums."""
    cells = groups.join(ref, id_col).groupBy("leader_id", "ref_id").agg(F.count("*").alias("c"))
    two = lambda c: F.sum(c * (c - 1) / 2)
    rows = cells.groupBy("leader_id").agg(F.sum("c").alias("a"), F.max("c").alias("most"))
    cols = cells.groupBy("ref_id").agg(F.sum("c").alias("b"))
    one = cells.agg(two(F.col("c")).alias("both"), F.sum("c").alias("n")).crossJoin(rows.agg(two(F.col("a")).alias("pa"), F.sum("most").alias("pure"))).crossJoin(cols.agg(two(F.col("b")).alias("pb")))
    pairs = F.col("n") * (F.col("n") - 1) / 2
    expected = F.col("pa") * F.col("pb") / pairs
    return one.select(F.try_divide("both", "pb").alias("pair_recall"), (F.col("pure") / F.col("n")).alias("purity"), F.try_divide(F.col("both") - expected, (F.col("pa") + F.col("pb")) / 2 - expected).alias("adjusted_rand"))


def estimate_error(pairs: DataFrame) -> DataFrame:
    """pairs (estimate, resemblance): count and mean absolute error by band of a tenth."""
    band = F.floor(F.col("resemblance") * 10) / 10
    return pairs.groupBy(band.alias("band")).agg(F.count("*").alias("n"), F.avg(F.abs(F.col("estimate") - F.col("resemblance"))).alias("mean_error"))
