"""Preference formatting of paired conversations, in DataFrame functions only.

A pair has a chosen and a rejected conversation. Their longest common prefix of
whole turns (role and text equal) is rendered once as the prompt; what follows on
either side is rendered as a completion with character spans that mark what is
trained on (assistant turns) and what is masked (all other turns and markers).

Defined cases: null roles and texts render as empty strings and are equal to each
other; turns are ordered by turn, then role and text, so ties and repeated rows have
a fixed place; identical conversations give two empty completions; a missing side
is a conversation without turns; an empty table gives no pairs; other columns of
the input are ignored. One conversation is one training example and is rendered as
one value; nothing larger is ever gathered.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

_TURN = "array<struct<turn:bigint,role:string,text:string>>"


def gather(turns: DataFrame, key: str = "conv_id") -> DataFrame:
    """One row per conversation: key, turns (ordered array of turn, role, text)."""
    item = F.struct(
        F.col("turn").cast("long").alias("turn"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    return turns.groupBy(F.col(key).alias(key)).agg(F.array_sort(F.collect_list(item)).alias("turns"))


def common_prefix(a: str, b: str) -> Column:
    """Number of leading turns that are equal in role and text."""
    return F.expr(
        f"coalesce(array_position(transform(zip_with(slice({a}, 1, least(size({a}), size({b}))), slice({b}, 1, least(size({a}), size({b}))),"
        f" (x, y) -> x.role = y.role AND x.text = y.text), z -> cast(z AS int)), 0), 0)").cast("int")


def _rendered(turn: str) -> str:
    return f"concat('<|', {turn}.role, '|>\\n', {turn}.text, '<|end|>\\n')"


def render(arr: str) -> Column:
    return F.expr(f"array_join(transform({arr}, x -> {_rendered('x')}), '')")


def trained_spans(arr: str) -> Column:
    """[start, end) in characters of the rendered turns that carry loss: the text of
    assistant turns with its end marker."""
    walk = (
        f"aggregate({arr}, named_struct('at', 0, 's', cast(array() AS array<struct<start:int,end:int>>)),"
        f" (a, x) -> named_struct('at', a.at + length({_rendered('x')}), 's', CASE WHEN x.role = 'assistant'"
        f" THEN array_append(a.s, named_struct('start', a.at + length(x.role) + 5, 'end', a.at + length({_rendered('x')}) - 1)) ELSE a.s END), a -> a.s)")
    return F.expr(walk)


def format_preferences(pairs: DataFrame) -> DataFrame:
    """pairs: pair_id, chosen, rejected (arrays of turn structs). Adds n_prefix, prompt and,
    for each side, completion text and trained spans."""
    empty = F.array().cast(_TURN)
    df = pairs.select("pair_id", F.coalesce("chosen", empty).alias("chosen"), F.coalesce("rejected", empty).alias("rejected"))
    first_unequal = common_prefix("chosen", "rejected")
    shortest = F.least(F.size("chosen"), F.size("rejected"))
    df = df.withColumn("n_prefix", F.when(first_unequal > 0, first_unequal - 1).otherwise(shortest))
    df = df.select(
        "pair_id", "n_prefix", F.expr("slice(chosen, 1, n_prefix)").alias("p"),
        F.expr("slice(chosen, n_prefix + 1, size(chosen))").alias("c"), F.expr("slice(rejected, n_prefix + 1, size(rejected))").alias("r"))
    return df.select(
        "pair_id", "n_prefix", render("p").alias("prompt"), render("c").alias("chosen"), trained_spans("c").alias("chosen_spans"),
        render("r").alias("rejected"), trained_spans("r").alias("rejected_spans"))


def neighbour_pairs(turns: DataFrame) -> DataFrame:
    """Preference pairs out of plain conversations: chosen is the conversation itself;
    rejected keeps its first half (rounded up) and goes on with the turns of its neighbour (conv_id with
    the lowest bit flipped) from there, so that every pair has a prefix to find."""
    convs = gather(turns)
    other = convs.select(F.col("conv_id").bitwiseXOR(F.lit(1)).alias("other_id"), F.col("turns").alias("other"))
    joined = convs.join(other, F.col("conv_id") == F.col("other_id"), "left")
    half = "cast((size(turns) + 1) / 2 AS int)"
    return joined.select(
        F.col("conv_id").alias("pair_id"), F.col("turns").alias("chosen"),
        F.expr(f"concat(slice(turns, 1, {half}), coalesce(slice(other, {half} + 1, greatest(size(other), 0)), cast(array() AS {_TURN})))").alias("rejected"))


def spans_text(col: str) -> Column:
    return F.expr(f"array_join(transform({col}, x -> concat(x.start, '-', x.end)), ',')")


def preference_query(turns: DataFrame) -> DataFrame:
    df = format_preferences(neighbour_pairs(turns))
    return df.select(
        F.col("pair_id").alias("conv_id"), F.col("n_prefix").cast("long").alias("n_prefix"), "prompt",
        F.col("chosen").alias("chosen_completion"), spans_text("chosen_spans").alias("chosen_trained"),
        F.col("rejected").alias("rejected_completion"), spans_text("rejected_spans").alias("rejected_trained"))


def _sql_spans(side: str) -> str:
    return f"""SELECT conv_id, string_agg('<|' || role || '|>' || chr(10) || text || '<|end|>' || chr(10), '' ORDER BY k) AS body,
       string_agg(CASE WHEN role = 'assistant' THEN (pos + length(role) + 5)::VARCHAR || '-' || (pos + length(role) + length(text) + 12)::VARCHAR END, ',' ORDER BY k) AS spans
  FROM (SELECT *, coalesce(sum(length(role) + length(text) + 13) OVER (PARTITION BY conv_id ORDER BY k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS pos
        FROM {side} JOIN lcp USING (conv_id) WHERE k > n_prefix) GROUP BY conv_id"""


ORACLE = f"""
WITH t AS (
  SELECT conv_id, coalesce(role, '') AS role, coalesce(text, '') AS text,
         row_number() OVER (PARTITION BY conv_id ORDER BY turn, coalesce(role, ''), coalesce(text, '')) AS k,
         count(*) OVER (PARTITION BY conv_id) AS n
  FROM conversations
), c AS (SELECT conv_id, k, role, text FROM t
), sizes AS (SELECT DISTINCT conv_id, n, (n + 1) // 2 AS half FROM t
), r AS (
  SELECT conv_id, k, role, text FROM t WHERE k <= (n + 1) // 2
  UNION ALL
  SELECT sizes.conv_id, t.k, t.role, t.text FROM sizes JOIN t ON t.conv_id = xor(sizes.conv_id, 1) AND t.k > sizes.half
), diff AS (
  SELECT coalesce(c.conv_id, r.conv_id) AS conv_id, min(coalesce(c.k, r.k)) AS k
  FROM c FULL JOIN r ON c.conv_id = r.conv_id AND c.k = r.k
  WHERE (c.role = r.role AND c.text = r.text) IS DISTINCT FROM true GROUP BY 1
), lcp AS (SELECT conv_id, (coalesce(diff.k - 1, n))::BIGINT AS n_prefix FROM sizes LEFT JOIN diff USING (conv_id)
), prompts AS (
  SELECT conv_id, string_agg('<|' || role || '|>' || chr(10) || text || '<|end|>' || chr(10), '' ORDER BY k) AS body
  FROM c JOIN lcp USING (conv_id) WHERE k <= n_prefix GROUP BY conv_id
), cc AS ({_sql_spans('c')}
), rr AS ({_sql_spans('r')}
)
SELECT conv_id, n_prefix, coalesce(prompts.body, '') AS prompt, coalesce(cc.body, '') AS chosen_completion, coalesce(cc.spans, '') AS chosen_trained,
       coalesce(rr.body, '') AS rejected_completion, coalesce(rr.spans, '') AS rejected_trained
FROM lcp LEFT JOIN prompts USING (conv_id) LEFT JOIN cc USING (conv_id) LEFT JOIN rr USING (conv_id)
"""
