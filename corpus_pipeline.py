"""A corpus pipeline of five operators: toxic documents go, one document of each
near-duplicate group stays, byte strings that repeat across documents are cut, documents
that hold a benchmark item go, and what is left is encoded into pieces.

Each stage takes the documents its predecessor kept and returns documents, the last
one ids; ``run`` writes each result as Parquet in the shared folder and reads it again.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from groupreview.llm import decontamination, minhash, pieces, suffixes, toxicity
from groupreview.llm.common import drop_folder, materialize, read_table, scratch, write_out

#: No SQL twin: learned scores, sketches and Viterbi paths have none.
ORACLE_SQL = None
#: Ids up to which a list of them is broadcast (8 bytes each).
BROADCAST_IDS = 1_000_000


def _without(docs: DataFrame, gone: DataFrame, tag: str) -> DataFrame:
    """docs whose doc_id is not in gone (one column, gone_id); rows without a doc_id all stay,
    since a verdict on the null id is one on all of them."""
    gone = materialize(gone.filter("gone_id IS NOT NULL").distinct(), tag)
    if gone.count() <= BROADCAST_IDS:
        gone = F.broadcast(gone)
    return docs.join(gone, docs["doc_id"] == gone["gone_id"], "left_anti")


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    others = tuple(c for c in docs.columns if c != "doc_id")
    scored = toxicity.score(docs, toxicity.fit(docs, read_table(spark, sf_dir, "labels")), keep=others)
    return scored.filter("predicted = 0").select("doc_id", *(F.col(f"keep_{c}").alias(c) for c in others)).select(*docs.columns)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    found = minhash.near_duplicates(docs)
    return _without(docs, found.filter("NOT kept").select(F.col("doc_id").alias("gone_id")), "duplicates")


def cut_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    others = tuple(c for c in docs.columns if c not in ("doc_id", "text", "n_chars"))
    cut = suffixes.remove_repeats(docs, texts=True, keep=others)
    made = {"doc_id": F.col("doc_id"), "text": F.col("kept_text"), "n_chars": F.length("kept_text").cast("long")}
    return cut.select(*(made.get(c, F.col(f"keep_{c}")).alias(c) for c in docs.columns))


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    pairs = decontamination.find_contained(docs, read_table(spark, sf_dir, "benchmark"))
    return _without(docs, pairs.select(F.col("doc_id").alias("gone_id")), "contaminated")


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pieces.encode_documents(docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("near_duplicates", drop_near_duplicates),
    ("repeated_strings", cut_repeats),
    ("decontamination", drop_contaminated),
    ("pieces", encode),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Only the input of the last stage is left in the shared folder."""
    docs, before = read_table(spark, sf_dir, "documents"), None
    for name, stage in STAGES[:-1]:
        with scratch(spark) as made:
            docs, folder = write_out(stage(spark, docs, sf_dir), name)
            made.remove(folder)
        if before:
            drop_folder(spark, before)
        before = folder
    return STAGES[-1][1](spark, docs, sf_dir)
