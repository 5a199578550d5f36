"""User-defined functions, each equal to a built-in form where there is one."""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from groupreview.functions.segmenting import PATTERN
from groupreview.functions.subject import PREFIX
from groupreview.operators.annotators import PATTERNS
from groupreview.operators.signatures import compute_signatures

_PREFIX, _BLANK = re.compile(PREFIX), re.compile(r"[ \t\n\r]+")


def _normal(subject: str | None) -> str:
    return _BLANK.sub(" ", _PREFIX.sub("", (subject or "").lower())).strip(" ")


def subject_udf():
    return F.udf(_normal, "string")


def subject_pandas_udf():
    @F.pandas_udf("string")
    def f(s: pd.Series) -> pd.Series:
        return s.map(_normal)

    return f


def subject_arrow_udf():
    @F.arrow_udf("string")
    def f(s: pa.Array) -> pa.Array:
        bare = pc.replace_substring_regex(pc.utf8_lower(pc.fill_null(s, "")), PREFIX, "")
        return pc.utf8_trim(pc.replace_substring_regex(bare, r"[ \t\n\r]+", " "), " ")

    return f


def subject_iterator_udf():
    @F.pandas_udf("string")
    def f(parts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for s in parts:
            yield s.map(_normal)

    return f


def byte_lengths(docs: DataFrame) -> DataFrame:
    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pc.cast(pc.binary_length(b.column(1)), pa.int64())], ["doc_id", "n_bytes"])

    return docs.select("doc_id", "text").mapInArrow(f, "doc_id long, n_bytes long")


def rank_in_pandas(docs: DataFrame) -> DataFrame:
    """(source, doc_id, r): ranks by length; a group is one source's narrow rows."""

    def f(pdf: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"source": pdf["source"], "doc_id": pdf["doc_id"], "r": pdf["n_chars"].rank(method="min", ascending=False).astype("int64")})

    return docs.select("source", "doc_id", "n_chars").groupBy("source").applyInPandas(f, "source string, doc_id long, r long")


def compare_taggings(a: DataFrame, b: DataFrame) -> DataFrame:
    """(doc_id, first, second): the least tag of each of two taggings of a document."""

    def f(key, x: pd.DataFrame, y: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"doc_id": [key[0]], "first": [x["tag"].min() if len(x) else None], "second": [y["tag"].min() if len(y) else None]})

    two = (df.select("doc_id", "tag").distinct().groupBy("doc_id") for df in (a, b))
    return next(two).cogroup(next(two)).applyInPandas(f, "doc_id long, first string, second string")


def spans_by_udtf(docs: DataFrame) -> DataFrame:
    """(doc_id, begin, finish, found): address annotations as rows."""
    pattern = PATTERNS["address"]

    @F.udtf(returnType="begin int, finish int, found string")
    class Spans:
        def eval(self, text: str):
            for m in re.finditer(pattern, text or ""):
                yield m.start(), m.end(), m[0]

    return docs.select("doc_id", "text").lateralJoin(Spans(F.col("text").outer())).select("doc_id", "begin", "finish", "found")


def segments_by_udtf(mail: DataFrame) -> DataFrame:
    """(msg_id, idx, block): blocks of a body as rows."""
    pattern = PATTERN

    @F.udtf(returnType="idx int, block string")
    class Blocks:
        def eval(self, body: str):
            yield from enumerate(re.split(pattern, "\n" + (body or "")))

    return mail.select("msg_id", "body").lateralJoin(Blocks(F.col("body").outer())).select("msg_id", "idx", "block")


def merged_signatures(docs: DataFrame, n: int = 10) -> DataFrame:
    """(source, sigs): the signature of all texts of a source together is the position-wise
    minimum of untruncated signatures. Partial minima are taken per task, in SQL."""
    sigs = compute_signatures(docs, "text", n=n, j=64, family="xor60")
    rows = docs.select("doc_id", "source").join(sigs, "doc_id").filter("sigs IS NOT NULL")

    @F.pandas_udf("array<long>")
    def least(s: pd.Series) -> list:
        return np.stack(s.to_numpy()).min(axis=0).tolist()

    # the grouped-aggregate form gathers a source; it runs over hashed parts of it first
    part = F.pmod(F.xxhash64("doc_id"), F.lit(16))
    parts = rows.groupBy("source", part.alias("part")).agg(least("sigs").alias("sigs"))
    merged = parts.groupBy("source").agg(least("sigs").alias("sigs"))
    return merged.select("source", F.array_join(F.col("sigs").cast("array<string>"), ",").alias("sigs"))


def cosine_topk(vectors: DataFrame, every: int, k: int) -> DataFrame:
    """(query_id, vec_id, cosine): for each vector whose id is divisible by ``every`` its k
    nearest others. Queries go through all rows in blocks of a broadcast array whose size
    is checked; each task keeps k rows a query before the shuffle."""
    queries = [(r["vec_id"], r["embedding"]) for r in vectors.filter(F.col("vec_id") % every == 0).select("vec_id", "embedding").collect()]
    if len(queries) > 100_000:
        raise ValueError("the query set is to be given in blocks of at most 100,000")
    ids = np.array([i for i, _ in queries], np.int64)
    q = np.array([v for _, v in queries], np.float64).reshape(len(queries), -1)
    q /= np.maximum(np.linalg.norm(q, axis=1, keepdims=True), 1e-12)

    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x = np.array(b.column(1).to_pylist(), np.float64)
            if not len(ids) or not len(x):
                continue
            x /= np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-12)
            own = b.column(0).to_numpy()
            score = np.where(ids[:, None] == own[None, :], -np.inf, q @ x.T)
            take = np.argsort(-score, axis=1, kind="stable")[:, :k]
            value = np.take_along_axis(score, take, axis=1).ravel()
            keep = np.isfinite(value)
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(ids, take.shape[1])[keep]), pa.array(own[take.ravel()][keep]), pa.array(value[keep])], ["query_id", "vec_id", "cosine"])

    from pyspark.sql import Window

    found = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), "embedding").mapInArrow(f, "query_id long, vec_id long, cosine double")
    w = Window.partitionBy("query_id").orderBy(F.round("cosine", 9).desc(), "vec_id")
    return found.withColumn("k", F.row_number().over(w)).filter(F.col("k") <= k).select("query_id", "vec_id", F.round("cosine", 6).alias("cosine"))
