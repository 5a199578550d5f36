"""Keyword, Boolean and fielded queries over an inverted index."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

_TOKEN = re.compile(r"\s*(\(|\)|AND\b|OR\b|NOT\b|[A-Za-z_]+:[^\s()]+|[^\s()]+)")


def parse(query: str) -> tuple:
    """A tree of ('and', a, b), ('or', a, b), ('not', a), ('term', t) and ('field', f, v)."""
    tokens = _TOKEN.findall(query)
    at = 0

    def peek() -> str | None:
        return tokens[at] if at < len(tokens) else None

    def take() -> str:
        nonlocal at
        at += 1
        return tokens[at - 1]

    def either() -> tuple:
        left = both()
        while peek() == "OR":
            take()
            left = ("or", left, both())
        return left

    def both() -> tuple:
        left = single()
        while peek() not in (None, ")", "OR"):
            if peek() == "AND":
                take()
            left = ("and", left, single())
        return left

    def single() -> tuple:
        if peek() is None:
            raise ValueError(f"the query {query!r} ends too early")
        t = take()
        if t == "NOT":
            return ("not", single())
        if t == "(":
            inner = either()
            if peek() != ")":
                raise ValueError(f"a bracket is open in {query!r}")
            take()
            return inner
        if t in (")", "AND", "OR"):
            raise ValueError(f"unexpected {t!r} in {query!r}")
        if ":" in t:
            name, _, value = t.partition(":")
            return ("field", name, value)
        return ("term", t.lower())

    tree = either()
    if peek() is not None:
        raise ValueError(f"unexpected {peek()!r} in {query!r}")
    return tree


def search(index: DataFrame, docs: DataFrame, query: str, id_col: str = "doc_id") -> DataFrame:
    """Ids that match, by semi and anti joins of posting lists; fields are columns of docs."""

    def run(t: tuple) -> DataFrame:
        if t[0] == "term":
            return index.filter(F.col("term") == t[1]).select(id_col).distinct()
        if t[0] == "field":
            return docs.filter(F.col(t[1]) == t[2]).select(id_col).distinct()
        if t[0] == "and":
            if t[2][0] == "not":
                return run(t[1]).join(run(t[2][1]), id_col, "left_anti")
            return run(t[1]).join(run(t[2]), id_col, "left_semi")
        if t[0] == "or":
            return run(t[1]).union(run(t[2])).distinct()
        return docs.select(id_col).distinct().join(run(t[1]), id_col, "left_anti")

    return run(parse(query))


def facets(docs: DataFrame, hits: DataFrame, field: str, id_col: str = "doc_id") -> DataFrame:
    return docs.join(hits, id_col, "left_semi").groupBy(field).agg(F.count("*").alias("n"))
