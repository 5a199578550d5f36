"""Normalized subjects."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Reply and forward prefixes of common clients, with an optional count.
PREFIX = r"^(?:\s*(?:re|fw|fwd|aw|wg|sv|tr|rv|ref)\s*(?:\[[0-9]+\])?\s*:)+"


def normalise_subject(subject: str | Column) -> Column:
    subject = F.col(subject) if isinstance(subject, str) else subject
    bare = F.regexp_replace(F.lower(F.coalesce(subject, F.lit(""))), PREFIX, "")
    return F.trim(F.regexp_replace(bare, r"[ \t\n\r]+", " "))
