"""Concept annotation by dictionaries, patterns and rules, with consolidation."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from groupreview.functions.segmenting import FOOTER

FOCUS = ("audit", "confidential", "financial", "intellectual_property", "legal", "privileged")
FILTER = ("bulk", "private")
CONCEPTS = tuple(sorted(FOCUS + FILTER))
IMPLIES = (("privileged", "legal"), ("intellectual_property", "legal"), ("privileged", "confidential"))
CONTRADICTS = (("bulk", "confidential"),)


def dictionary_pattern(terms: list[str], whole_word: bool = True) -> str:
    """One alternation for a dictionary, longest terms first."""
    escaped = ["".join(f"\\{c}" if c in r".^$*+?{}[]|()\\" else c for c in t) for t in sorted(terms, key=lambda t: (-len(t), t))]
    body = "|".join(escaped)
    return rf"(?i)(?:^|[^A-Za-z0-9])(?:{body})(?:[^A-Za-z0-9]|$)" if whole_word else f"(?i)(?:{body})"


CURRENCY = r"(?i)(?:(?:\$|usd ?|eur ?)[0-9][0-9,.]*|[0-9][0-9,.]* ?(?:dollars|euros|usd|eur))"


@dataclass(frozen=True)
class Rule:
    """A concept holds if all patterns of all_of, one of any_of and none of none_of match
    the part of the text, and a near pair lies within so many characters."""

    concept: str
    part: str = "all"  # all, body (without footer) or footer
    all_of: tuple[str, ...] = ()
    any_of: tuple[str, ...] = ()
    none_of: tuple[str, ...] = ()
    near: tuple[str, str, int] | None = None

    def column(self, text: str) -> Column:
        t = part_of(text, self.part)
        ok = F.lit(True)
        for p in self.all_of:
            ok = ok & F.regexp_like(t, F.lit(p))
        if self.any_of:
            some = F.lit(False)
            for p in self.any_of:
                some = some | F.regexp_like(t, F.lit(p))
            ok = ok & some
        for p in self.none_of:
            ok = ok & ~F.regexp_like(t, F.lit(p))
        if self.near:
            a, b, chars = self.near
            ok = ok & F.regexp_like(t, F.lit(rf"(?is)(?:{a}).{{0,{chars}}}(?:{b})|(?:{b}).{{0,{chars}}}(?:{a})"))
        return F.coalesce(ok, F.lit(False))


def part_of(text: str, part: str) -> Column:
    t = F.col(text)
    if part == "footer":
        return F.when(F.regexp_like(t, F.lit(FOOTER)), F.regexp_extract(t, r"(?s)" + FOOTER + r"(.*)$", 1)).otherwise("")
    if part == "body":
        return F.regexp_replace(t, r"(?s)" + FOOTER + r".*$", "")
    if part == "all":
        return t
    raise ValueError(f"unknown part {part!r}")


FOCUS_RULES = (
    Rule("privileged", "footer", all_of=(r"(?i)attorney.client privilege|legally privileged",)),
    Rule("legal", any_of=(dictionary_pattern(["lawsuit", "litigation", "counsel", "subpoena", "plaintiff", "defendant", "deposition", "arbitration", "indemnity"]),), none_of=(r"(?i)dear subscriber",)),
    Rule("legal", "footer", any_of=(r"(?i)attorney.client privilege",)),
    Rule("legal", any_of=(dictionary_pattern(["patent", "trademark", "copyright"]),)),
    Rule("financial", near=(CURRENCY.removeprefix("(?i)"), "payment|invoice|amount|price|revenue|budget|transfer", 80)),
    Rule("intellectual_property", any_of=(dictionary_pattern(["patent", "copyright", "trademark", "trade secret", "tradesecret", "nda", "invention disclosure"]),)),
    Rule("audit", any_of=(dictionary_pattern(["auditor", "auditors", "audit trail", "audit report", "internal audit", "sarbanes"]),)),
    Rule("confidential", any_of=(dictionary_pattern(["confidential", "must not be disclosed", "do not distribute", "proprietary information"]),)),
    Rule("confidential", "footer", any_of=(r"(?i)attorney.client privilege",)),
)
FILTER_RULES = (
    Rule("private", any_of=(dictionary_pattern(["family", "birthday", "barbecue", "vacation", "wedding", "kids", "football tickets"]),), none_of=(r"(?i)invoice|contract",)),
    Rule("bulk", any_of=(dictionary_pattern(["unsubscribe", "mailing list", "newsletter"]),), all_of=(r"(?i)dear (?:subscriber|member|customer)|unsubscribe",)),
)
RULES = FOCUS_RULES + FILTER_RULES


def compile_rules(rules: tuple[Rule, ...], text: str) -> Column:
    """One array column of the concepts whose rules hold, sorted; a single projection."""
    return F.array_sort(F.array_distinct(F.array_compact(F.array(*(F.when(r.column(text), F.lit(r.concept)) for r in rules)))))


def annotate(df: DataFrame, rules: tuple[Rule, ...] = RULES, text: str = "body") -> DataFrame:
    return df.withColumn("concepts", compile_rules(rules, text))


def dictionary_match(df: DataFrame, text: str, dictionaries: dict[str, list[str]], id_col: str) -> DataFrame:
    """(id, concept, hits): dictionary terms found as whole words."""
    counts = [F.struct(F.lit(c).alias("concept"), F.regexp_count(F.col(text), F.lit(dictionary_pattern(t))).alias("hits")) for c, t in sorted(dictionaries.items())]
    return df.select(id_col, F.explode(F.array(*counts)).alias("m")).select(id_col, "m.concept", "m.hits").filter("hits > 0")


def pattern_match(df: DataFrame, text: str, patterns: dict[str, str], id_col: str) -> DataFrame:
    """(id, name, found): every match of every pattern."""
    each = [F.struct(F.lit(n).alias("name"), F.regexp_extract_all(F.col(text), F.lit(p), F.lit(0)).alias("found")) for n, p in sorted(patterns.items())]
    return df.select(id_col, F.explode(F.array(*each)).alias("m")).select(id_col, "m.name", F.explode("m.found").alias("found"))


def closure(relations: tuple[tuple[str, str], ...] = IMPLIES) -> dict[str, set[str]]:
    """Everything each concept implies, followed through; at most a handful of concepts."""
    out: dict[str, set[str]] = {}
    for a, b in relations:
        out.setdefault(a, set()).add(b)
    while True:
        grown = {a: bs | {c for b in bs for c in out.get(b, ())} for a, bs in out.items()}
        if grown == out:
            return out
        out = grown


def consolidate(concepts: str | Column, mode: str = "reduce", prefer: str = "focus", implies: tuple = IMPLIES, contradicts: tuple = CONTRADICTS) -> Column:
    """Concepts after the relations: implied ones are added, of a contradicting pair the
    filter side goes (``prefer='filter'``: the focus side with what implies it), and implied
    ones are dropped (``reduce``) or stay (``expand``). ``none`` changes nothing."""
    col = F.col(concepts) if isinstance(concepts, str) else concepts
    if mode == "none":
        return F.array_sort(F.array_distinct(col))
    reach = closure(implies)
    full = col
    for a, bs in sorted(reach.items()):
        full = F.array_union(full, F.when(F.array_contains(col, a), F.array(*map(F.lit, sorted(bs)))).otherwise(F.array().cast("array<string>")))
    for a, b in contradicts:
        gone = [a] if prefer == "focus" else sorted({b} | {x for x, bs in reach.items() if b in bs})
        full = F.when(F.array_contains(full, a) & F.array_contains(full, b), F.array_except(full, F.array(*map(F.lit, gone)))).otherwise(full)
    if mode == "reduce":
        kept = full
        for a, bs in sorted(reach.items()):
            kept = F.array_except(kept, F.when(F.array_contains(full, a), F.array(*map(F.lit, sorted(bs)))).otherwise(F.array().cast("array<string>")))
        full = kept
    elif mode != "expand":
        raise ValueError("mode must be 'reduce', 'expand' or 'none'")
    return F.array_sort(F.array_distinct(full))


def semantic_groups(annotated: DataFrame, id_col: str = "msg_id") -> DataFrame:
    """(concept, id): a mail may be in several groups."""
    return annotated.select(F.explode("concepts").alias("concept"), id_col)


def review_partition(annotated: DataFrame, id_col: str = "msg_id") -> DataFrame:
    """(id, decision): review if a focus concept holds, set aside if only filter concepts do."""
    focus = F.arrays_overlap("concepts", F.array(*map(F.lit, FOCUS)))
    aside = F.arrays_overlap("concepts", F.array(*map(F.lit, FILTER)))
    return annotated.select(id_col, F.when(focus, "review").when(aside, "set_aside").otherwise("undecided").alias("decision"))
