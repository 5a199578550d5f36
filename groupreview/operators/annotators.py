"""Annotator stages: each adds columns and declares them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Words that mark four languages.
STOP_WORDS = {
    "en": ["the", "and", "of", "to", "in", "is", "that", "for", "are", "with"],
    "de": ["der", "die", "und", "das", "ist", "von", "mit", "sich", "auf", "nicht"],
    "fr": ["le", "la", "les", "des", "et", "est", "que", "dans", "une", "pour"],
    "es": ["el", "los", "las", "de", "que", "en", "es", "por", "una", "para"],
}

PATTERNS = {
    "address": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+",
    "ip": r"(?:[0-9]{1,3}\.){3}[0-9]{1,3}",
    "token": r"token = \"[0-9a-f]+\"",
}


class Pipeline:
    """Ordered annotators; each is a function of a DataFrame."""

    def __init__(self, stages: list[Callable[[DataFrame], DataFrame]]):
        self.stages = list(stages)

    def run(self, df: DataFrame) -> DataFrame:
        for stage in self.stages:
            df = df.transform(stage)
        return df


def _one_of(words: list[str]) -> Callable:
    return lambda x: x.isin(words)


def _typed(name: str) -> Callable:
    return lambda x: F.struct(F.lit(name).alias("type"), x.alias("found"))


def annotate_language(df: DataFrame, text: str = "text") -> DataFrame:
    """Adds lang_vote: the language with the most stop words; ties go to the first name,
    none gives null."""
    words = F.split(F.lower(F.col(text)), r"[^a-zà-ÿœ]+")
    scored = df.withColumn("__w", words)
    votes = [F.struct(F.size(F.filter("__w", _one_of(t))).alias("n"), F.lit(-k).alias("k"), F.lit(lang).alias("lang")) for k, (lang, t) in enumerate(sorted(STOP_WORDS.items()))]
    best = F.greatest(*votes)
    return scored.withColumn("lang_vote", F.when(best["n"] > 0, best["lang"])).drop("__w")


def annotate_patterns(df: DataFrame, text: str = "text") -> DataFrame:
    """Adds annotations: array<struct<type, found>> of pattern matches."""
    each = [F.transform(F.regexp_extract_all(F.col(text), F.lit(p), F.lit(0)), _typed(n)) for n, p in sorted(PATTERNS.items())]
    return df.withColumn("annotations", F.concat(*each))


def named_entities(df: DataFrame, names: DataFrame, text: str, id_col: str, most_names: int = 1_000_000) -> DataFrame:
    """(id, kind, name, n): dictionary names (kind, name: single or two-token) in a text.
    Tokens and token pairs are joined with the dictionary, broadcast below a checked size."""
    many = names.count()
    side = F.broadcast(names) if many <= most_names else names
    tokens = F.filter(F.split(F.col(text), r"[^A-Za-z0-9#]+"), lambda x: x != "")
    rows = df.select(id_col, tokens.alias("w"))
    pairs = F.when(F.size("w") > 1, F.zip_with(F.slice("w", F.lit(1), F.size("w") - 1), F.slice("w", F.lit(2), F.size("w") - 1), lambda a, b: F.concat(a, F.lit(" "), b))).otherwise(F.array().cast("array<string>"))
    found = rows.select(id_col, F.explode(F.concat("w", pairs)).alias("name")).join(side, "name")
    return found.groupBy(id_col, "kind", "name").agg(F.count("*").alias("n"))


def meta_fields(df: DataFrame, text: str) -> DataFrame:
    """Adds from_, to_, subject_ out of header lines at the start of a text."""
    get = lambda name: F.nullif(F.regexp_extract(F.col(text), rf"(?m)^{name}: ([^\n]*)$", 1), F.lit(""))
    return df.withColumns({"from_": get("From"), "to_": get("To"), "subject_": get("Subject")})
