"""Character sequences of texts."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from groupreview.session import materialize

#: Characters of a block: a position inside a UTF-8 string is found by walking, so long
#: texts are first cut into overlapping blocks and only these into sequences.
BLOCK = 256
#: Characters up to which a text's sequences are counted in one piece, and ids up to which a
#: list of them is broadcast.
WHOLE, BROADCAST_IDS = 1 << 20, 1_000_000


def char_sequences(df: DataFrame, text: str, seq_len: int = 20, id_col: str = "doc_id", distinct: bool = True, short: str = "whole") -> DataFrame:
    """Rows (id, seq) of all sequences of seq_len characters; a text of p characters has
    p - seq_len + 1. Shorter texts are one sequence (``whole``) or none (``skip``); null and
    empty texts have none."""
    n = F.length(text)
    least = F.lit(1 if short == "whole" else seq_len)
    blocks = df.filter(n >= least).select(
        F.col(id_col), F.col(text).alias("t"), F.explode(F.sequence(F.lit(0), F.greatest(F.lit(0), n - seq_len), F.lit(BLOCK))).alias("at"))
    blocks = blocks.select(id_col, F.substring("t", F.col("at") + 1, F.lit(BLOCK + seq_len - 1)).alias("b"))
    rows = blocks.select(id_col, "b", F.explode(F.sequence(F.lit(1), F.greatest(F.lit(1), F.length("b") - seq_len + 1))).alias("i"))
    rows = rows.select(id_col, F.substring("b", F.col("i"), F.lit(seq_len)).alias("seq"))
    return rows.distinct() if distinct else rows


def _count_batches(seq_len: int):
    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            many, distinct = [], []
            for text in batch.column(1):  # one in Python's memory at a time
                t = text.as_py()
                n = max(len(t) - seq_len + 1, 1)
                many.append(n)
                distinct.append(len({t[i : i + seq_len] for i in range(n)}))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(many, pa.int64()), pa.array(distinct, pa.int64())], ["id", "n_sequences", "n_distinct"])

    return f


def count_sequences(df: DataFrame, text: str, seq_len: int = 20, id_col: str = "doc_id", whole: int = WHOLE) -> DataFrame:
    """(id, n_sequences, n_distinct) of all ids with a text. Texts are counted where they are
    read; only ids of several rows, and texts above ``whole`` characters, become a row per
    sequence and are dealt."""
    given = df.filter(F.length(text) > 0).select(F.col(id_col).alias("id"), F.col(text).alias("t"))
    apart = given.groupBy("id").agg(F.count("*").alias("c"), F.max(F.length("t")).alias("longest"))
    apart = materialize(apart.filter((F.col("c") > 1) | (F.col("longest") > whole)).select(F.col("id").alias("apart")), "apart")
    side = F.broadcast(apart) if apart.count() <= BROADCAST_IDS else apart
    on = F.col("id").eqNullSafe(F.col("apart"))
    kind = given.schema["id"].dataType.simpleString()
    one = given.join(side, on, "left_anti").mapInArrow(_count_batches(seq_len), f"id {kind}, n_sequences long, n_distinct long")
    per = char_sequences(given.join(side, on, "left_semi"), "t", seq_len, "id", distinct=False).groupBy("id", "seq").agg(F.count("*").alias("c"))
    rest = per.groupBy("id").agg(F.sum("c").alias("n_sequences"), F.count("*").alias("n_distinct"))
    return one.unionByName(rest).withColumnRenamed("id", id_col)
