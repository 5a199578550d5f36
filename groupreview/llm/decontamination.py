"""Benchmark decontamination by MinHash containment search, in DataFrame
functions only.

Test items are not partitioned by size; ``size_class`` is only reported. Each item
keeps its ``sketch`` smallest shingle hashes (its MinHash sample) and derives how many of them a document that holds at least ``threshold``
of the item must show: the expected number less ``sigmas`` deviations of the
sample. Small items are sketched whole, so short items inside very long documents
are found by the same rule. Candidates are verified by exact shingle containment.

Defined cases: null or blank texts and items have no shingles and match nothing;
items of fewer than five words are one shingle of their own length and documents
are shingled at that length too; rows with equal doc_id count as one document and
each gets its verdict; equal items are all reported; empty tables give no matches;
other columns of the inputs are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

from .common import materialize, words

WORDS, THRESHOLD, SKETCH, SIGMAS = 5, 0.75, 64, 6.0
#: Rows of an item table up to which it is broadcast (24 bytes a row).
BROADCAST_ROWS = 2_000_000


def _grams(hashes: str, n: int) -> str:
    inside = ", ".join(f"get({hashes}, i + {k})" for k in range(n))
    return f"CASE WHEN size({hashes}) < {n} THEN cast(array() AS array<bigint>) ELSE array_distinct(transform(sequence(0, size({hashes}) - {n}), i -> xxhash64({n}, {inside}))) END"


def item_shingles(items: DataFrame, n: int = WORDS) -> DataFrame:
    """item_id, length (words of its shingles), size of the set, h."""
    df = items.select("item_id", words("text", lower=True).alias("w"))
    df = df.filter(F.size("w") > 0).select("item_id", F.expr("transform(w, x -> xxhash64(x))").alias("wh"))
    grams: Column = F.when(F.size("wh") >= n, F.expr(_grams("wh", n)))
    for k in range(n - 1, 0, -1):
        grams = grams.when(F.size("wh") == k, F.expr(_grams("wh", k)))
    df = df.select("item_id", F.least(F.size("wh"), F.lit(n)).alias("length"), grams.alias("g"))
    return df.select("item_id", "length", F.size("g").alias("size"), F.explode("g").alias("h"))


def item_sketches(shingles: DataFrame, sketch: int = SKETCH, threshold: float = THRESHOLD, sigmas: float = SIGMAS) -> DataFrame:
    """item_id, size_class, needed hits, h: the MinHash sample of each item."""
    w = Window.partitionBy("item_id").orderBy("h")
    taken = F.least(F.col("size"), F.lit(sketch))
    # a sample without replacement: its deviation shrinks as it nears the whole set
    spread = F.sqrt(taken * threshold * (1 - threshold) * (F.col("size") - taken) / F.greatest(F.col("size") - 1, F.lit(1)))
    return shingles.withColumn("k", F.row_number().over(w)).filter(F.col("k") <= sketch).select(
        "item_id", F.floor(F.log2(F.col("size").cast("double"))).cast("int").alias("size_class"),
        F.greatest(F.ceil(taken * threshold - sigmas * spread - 1e-9), F.lit(1)).alias("needed"), "h")


def _doc_shingles(docs: DataFrame, lengths: list[int]) -> DataFrame:
    df = docs.select("doc_id", words("text", lower=True).alias("w"))
    df = df.filter(F.size("w") > 0).select("doc_id", F.expr("transform(w, x -> xxhash64(x))").alias("wh"))
    grams = [F.expr(_grams("wh", k)) for k in lengths]
    return df.select("doc_id", F.explode(F.concat(*grams) if len(grams) > 1 else grams[0]).alias("h"))


def find_contained(docs: DataFrame, items: DataFrame, threshold: float = THRESHOLD, n: int = WORDS, sketch: int = SKETCH) -> DataFrame:
    """Pairs (doc_id, item_id, n_shared, n_item, containment) with containment >= threshold."""
    shingles = materialize(item_shingles(items, n), "items")
    lengths = sorted(r["length"] for r in shingles.select("length").distinct().collect())  # at most n values
    sized = (lambda d: F.broadcast(d)) if shingles.count() <= BROADCAST_ROWS else (lambda d: d)
    if not lengths:
        lengths = [n]
    sketches = item_sketches(shingles, sketch, threshold)
    hits = _doc_shingles(docs, lengths).join(sized(sketches), "h")
    found = hits.groupBy("doc_id", "item_id", "needed").agg(F.count_distinct("h").alias("hits"))
    found = materialize(found.filter(F.col("hits") >= F.col("needed")).select("doc_id", "item_id"), "candidates")
    ids = found.select("doc_id").distinct()
    few = found.count() <= BROADCAST_ROWS
    again = docs.select("doc_id", "text").join(
        (F.broadcast(ids) if few else ids).withColumnRenamed("doc_id", "found_id"), F.col("doc_id").eqNullSafe(F.col("found_id")), "left_semi")
    pairs = (F.broadcast(found) if few else found).select(F.col("doc_id").alias("found_id"), F.col("item_id").alias("found_item"))
    checked = _doc_shingles(again, lengths).join(sized(shingles), "h")
    checked = checked.join(pairs, F.col("doc_id").eqNullSafe(F.col("found_id")) & (F.col("item_id") == F.col("found_item")), "left_semi")
    exact = checked.groupBy("doc_id", "item_id", F.col("size").alias("n_item")).agg(F.count_distinct("h").alias("n_shared"))
    share = F.col("n_shared") / F.col("n_item")
    return exact.filter(F.col("n_shared") >= threshold * F.col("n_item")).select(
        "doc_id", "item_id", "n_shared", F.col("n_item").cast("long").alias("n_item"), F.round(share, 6).alias("containment"))


def decontaminate(docs: DataFrame, items: DataFrame, threshold: float = THRESHOLD, n: int = WORDS, sketch: int = SKETCH) -> DataFrame:
    """Per row of docs: doc_id, n_items, item_ids (ascending, joined by commas), containment (largest), contaminated."""
    pairs = find_contained(docs, items, threshold, n, sketch)
    per_doc = pairs.groupBy("doc_id").agg(
        F.count("*").alias("n"), F.array_join(F.array_sort(F.collect_list("item_id")).cast("array<string>"), ",").alias("ids"), F.max("containment").alias("most"))
    per_doc = materialize(per_doc.withColumnRenamed("doc_id", "pair_doc"), "contained")
    joined = docs.select("doc_id").join(per_doc, F.col("doc_id").eqNullSafe(F.col("pair_doc")), "left")
    return joined.select(
        "doc_id", F.coalesce("n", F.lit(0)).alias("n_items"), F.coalesce("ids", F.lit("")).alias("item_ids"),
        F.coalesce("most", F.lit(0.0)).alias("containment"), F.col("n").isNotNull().alias("contaminated"))


ORACLE_PAIRS = r"""
WITH iw AS (
  SELECT item_id, list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM benchmark
), dw AS (
  SELECT doc_id, list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents
), ig AS (
  SELECT DISTINCT item_id, least(5, len(w)) AS k, array_to_string(w[i:i + least(5, len(w)) - 1], ' ') AS g
  FROM (SELECT item_id, w, unnest(range(1, greatest(len(w) - 5 + 1, 1) + 1)) AS i FROM iw WHERE len(w) > 0)
), ks AS (SELECT DISTINCT k FROM ig
), dg AS (
  SELECT DISTINCT doc_id, k, array_to_string(w[i:i + k - 1], ' ') AS g
  FROM (SELECT doc_id, w, k, unnest(range(1, len(w) - k + 2)) AS i FROM dw, ks WHERE len(w) >= k)
), sizes AS (SELECT item_id, count(*) AS n_item FROM ig GROUP BY item_id
), shared AS (
  SELECT doc_id, item_id, count(*) AS n_shared FROM dg JOIN ig USING (k, g) GROUP BY doc_id, item_id
), pairs AS (
  SELECT doc_id, item_id, n_shared / n_item AS c FROM shared JOIN sizes USING (item_id) WHERE n_shared >= 0.75 * n_item
)"""

ORACLE = ORACLE_PAIRS + r"""
SELECT doc_id, count(item_id) AS n_items, coalesce(string_agg(item_id::VARCHAR, ',' ORDER BY item_id), '') AS item_ids,
       coalesce(round(max(c), 6), 0.0) AS containment, count(item_id) > 0 AS contaminated
FROM documents LEFT JOIN pairs USING (doc_id) GROUP BY doc_id
"""
