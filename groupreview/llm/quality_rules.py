"""Quality rules with host-level verdicts, in DataFrame functions only.

Each text gets base counts and a base failure. Failures are summed per host, the
host's rate is shrunk towards the corpus by a beta prior fitted to all hosts by
moments, and documents of a host go too if its shrunk rate is more than
``host_max_ratio`` times the corpus rate. Hosts that differ only by chance are shrunk to
nearly the same rate, so none of them goes.

Defined cases: null or blank texts have no words and fail; rows with a null host
form one host; repeated rows are judged one by one; an empty table gives an empty
result; other columns of the input are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import BLANKS, materialize, words


@dataclass(frozen=True)
class Rules:
    min_words: int = 50
    max_repeat_pct: int = 50
    host_max_ratio: float = 2.0


#: Bits of a packed trigram key that hold the word position; the rest is hash prefix.
POSITION_BITS = 26


def base_counts(docs: DataFrame, host: str = "source") -> DataFrame:
    """doc_id, host, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words.

    Repeated trigrams are found inside the row: each window is hashed to 64 bits,
    hash prefix and position are packed into one long, the longs are sorted and
    neighbours compared on the full hash. Where different hashes of a text share a prefix,
    or positions need more bits, whole hashes are sorted with their positions instead.
    """
    mask = (1 << POSITION_BITS) - 1
    df = docs.select(
        F.col("doc_id"),
        F.col(host).alias("host"),
        F.coalesce(F.col("text"), F.lit("")).alias("t"),
    ).withColumn("w", words("t"))
    df = df.select(
        "doc_id",
        "host",
        F.size("w").cast("long").alias("n_words"),
        F.length(F.regexp_replace("t", f"[{BLANKS}]+", "")).cast("long").alias("word_chars"),
        F.length(F.regexp_replace("t", r"[^#*$%&|<>]+", "")).cast("long").alias("n_symbols"),
        F.expr(rf"filter(split(t, '\n'), x -> x rlike '[^{BLANKS}]')".replace("\\", "\\\\")).alias("lines"),
        F.expr("transform(w, x -> xxhash64(x))").alias("wh"),
    ).withColumn(
        "h",
        F.expr("CASE WHEN n_words < 3 THEN cast(array() AS array<bigint>) ELSE transform(sequence(0, cast(n_words AS int) - 3), i -> xxhash64(get(wh, i), get(wh, i + 1), get(wh, i + 2))) END"),
    )
    df = df.withColumn("mixed", F.expr("size(array_distinct(h)) < size(h)"))
    df = df.withColumn("s", F.expr(f"CASE WHEN mixed THEN sort_array(transform(h, (x, i) -> (x & {~mask}L) | i)) END"))
    prefix, at = f"shiftright(get(s, j{{0}}), {POSITION_BITS})", f"get(h, cast(get(s, j{{0}}) & {mask}L AS int))"
    alike = lambda d: f"get(s, j{d}) IS NOT NULL AND {prefix.format(d)} = {prefix.format('')}"
    clash = f"exists(sequence(1, size(s) - 1), j -> {alike('-1')} AND {at.format('-1')} <> {at.format('')})"
    df = df.withColumn("e", F.expr(f"CASE WHEN mixed AND (n_words > {1 << POSITION_BITS}L OR {clash}) THEN sort_array(transform(h, (x, i) -> struct(x AS x, cast(i AS bigint) AS i))) END"))
    near = f"({alike('-1')}) OR ({alike('+1')})"
    whole = "get(e, j-1).x = get(e, j).x OR get(e, j+1).x = get(e, j).x"
    df = df.withColumn("p", F.expr(f"""CASE WHEN e IS NOT NULL THEN sort_array(transform(filter(sequence(0, size(e) - 1), j -> {whole}), j -> get(e, j).i))
        WHEN mixed THEN sort_array(transform(filter(sequence(0, size(s) - 1), j -> {near}), j -> get(s, j) & {mask}L)) END"""))
    covered = "aggregate(p, named_struct('c', 0L, 'q', -3L), (a, x) -> named_struct('c', a.c + least(3L, x - a.q), 'q', x), a -> a.c)"
    return df.select(
        "doc_id",
        "host",
        "n_words",
        "word_chars",
        "n_symbols",
        F.expr("cast(size(lines) - size(array_distinct(lines)) AS bigint)").alias("n_dup_lines"),
        F.expr(f"CASE WHEN mixed THEN {covered} ELSE 0L END").alias("n_repeat_words"),
    )


def host_rates(based: DataFrame) -> DataFrame:
    """host, n, too_short, too_repetitive, failed, the shrunk failure rate and that of the corpus.

    The prior has the mean of the hosts' rates and, by moments, a strength of
    mean (1 - mean) / variance - 1, held between 1 and 10^6.
    """
    hosts = based.groupBy("host").agg(
        F.count("*").alias("n"),
        F.count_if("too_short").alias("too_short"),
        F.count_if("too_repetitive").alias("too_repetitive"),
        F.count_if("base_failed").alias("failed"),
    )
    prior = hosts.agg(
        (F.sum("failed") / F.sum("n")).alias("mean"),
        F.coalesce(F.var_pop(F.col("failed") / F.col("n")), F.lit(0.0)).alias("var"),
    ).select(
        "mean",
        F.expr("CASE WHEN var <= 0 THEN 1e6D ELSE least(1e6D, greatest(1D, mean * (1 - mean) / var - 1)) END").alias("strength"),
    )
    return hosts.crossJoin(F.broadcast(prior)).select(  # prior is one row
        "host", "n", "too_short", "too_repetitive", "failed",
        ((F.col("failed") + F.col("mean") * F.col("strength")) / (F.col("n") + F.col("strength"))).alias("host_rate"),
        F.col("mean").alias("corpus_rate"),
    )


def apply_rules(docs: DataFrame, rules: Rules = Rules(), host: str = "source") -> DataFrame:
    """Per row: doc_id, the counts, base_failed, host_rate and kept."""
    based = base_counts(docs, host).withColumns({
        "too_short": F.col("n_words") < rules.min_words,
        "too_repetitive": 100 * F.col("n_repeat_words") > rules.max_repeat_pct * F.col("n_words"),
    })
    based = materialize(based.withColumn("base_failed", F.col("too_short") | F.col("too_repetitive")), "rules")
    rates = host_rates(based).select(F.col("host").alias("host_key"), "host_rate", "corpus_rate")
    joined = based.join(rates, F.col("host").eqNullSafe(F.col("host_key")), "left")
    return joined.select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed",
        F.round("host_rate", 6).alias("host_rate"),
        (~F.col("base_failed") & (F.col("host_rate") <= rules.host_max_ratio * F.col("corpus_rate"))).alias("kept"),
    )


ORACLE = r"""
WITH d AS (
  SELECT doc_id, source AS host, coalesce(text, '') AS t FROM documents
), w AS (
  SELECT doc_id, host, t, list_filter(regexp_split_to_array(t, '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w,
         list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines
  FROM d
), g AS (
  SELECT doc_id, i, w[i] || ' ' || w[i + 1] || ' ' || w[i + 2] AS tri
  FROM (SELECT doc_id, w, unnest(range(1, len(w) - 1)) AS i FROM w)
), r AS (
  SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, tri) AS c FROM g) WHERE c > 1
), rep AS (
  SELECT doc_id, count(DISTINCT p) AS n_repeat_words
  FROM (SELECT doc_id, unnest([i, i + 1, i + 2]) AS p FROM r) GROUP BY doc_id
), b AS (
  SELECT w.doc_id, host, len(w)::BIGINT AS n_words, length(regexp_replace(t, '[\x20\x09-\x0D]+', '', 'g'))::BIGINT AS word_chars,
         length(regexp_replace(t, '[^#*$%&|<>]+', '', 'g'))::BIGINT AS n_symbols,
         (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines, coalesce(n_repeat_words, 0)::BIGINT AS n_repeat_words
  FROM w LEFT JOIN rep USING (doc_id)
), f AS (
  SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM b
), hosts AS (
  SELECT host, count(*) AS n, count(*) FILTER (base_failed) AS failed FROM f GROUP BY host
), prior AS (
  SELECT sum(failed) / sum(n) AS mean, coalesce(var_pop(failed / n), 0) AS v FROM hosts
), strength AS (
  SELECT mean, CASE WHEN v <= 0 THEN 1e6 ELSE least(1e6, greatest(1, mean * (1 - mean) / v - 1)) END AS s FROM prior
), rates AS (
  SELECT host, mean, (failed + mean * s) / (n + s) AS host_rate FROM hosts, strength
)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       round(host_rate, 6) AS host_rate, NOT base_failed AND host_rate <= 2 * mean AS kept
FROM f JOIN rates ON f.host IS NOT DISTINCT FROM rates.host
"""
