"""Splitting a mail body into the mails it contains, and a mail into its parts.

Patterns keep to what Java and RE2 expressions have in common.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

_QUOTE = r"(?:> ?)*"
#: (language, client, pattern of a boundary line or block); the leading newline is shared.
BOUNDARIES = (
    ("en", "banner", r"-{2,} ?(?:Original Message|Forwarded message|Forwarded by[^\n]{0,80}) ?-{2,}[ ]*\n"),
    ("de", "banner", r"-{2,} ?(?:Urspr.{1,2}ngliche Nachricht|Weitergeleitete Nachricht) ?-{2,}[ ]*\n"),
    ("fr", "banner", r"-{2,} ?(?:Message d.origine|Message transf.r.) ?-{2,}[ ]*\n"),
    ("es", "banner", r"-{2,} ?(?:Mensaje original|Mensaje reenviado) ?-{2,}[ ]*\n"),
    ("en", "attribution", r"On [^\n]{4,120} wrote:[ ]*\n"),
    ("de", "attribution", r"Am [^\n]{4,120} schrieb[^\n]{0,60}:[ ]*\n"),
    ("fr", "attribution", r"Le [^\n]{4,120} a .crit ?:[ ]*\n"),
    ("es", "attribution", r"El [^\n]{4,120} escribi.[ ]?:[ ]*\n"),
    ("any", "rule", r"_{8,}[ ]*\n"),
)
_HEADER = r"(?:" + _QUOTE + r"(?:From|Sent|To|Cc|Date|Subject|Von|Gesendet|An|Betreff|De|Envoy.|Objet|Enviado|Para|Asunto): [^\n]*\n)"
PATTERN = r"\n" + _QUOTE + r"(?:(?:" + "|".join(p for _, _, p in BOUNDARIES) + r")" + _HEADER + r"*)"

GREETING = r"^\s*((?:Dear|Hi|Hello|Hey|Hallo|Liebe|Lieber|Bonjour|Cher|Hola|Estimado)\b[^\n]{0,60})\n"
CLOSING = r"\n((?:Thanks|Thank you|Regards|Best regards|Kind regards|Best|Cheers|Sincerely|Viele|Cordialement|Saludos)[^\n]{0,40})(?:\n|$)"
FOOTER = r"\n[ ]*(?:-{5,}|\*{5,}|_{5,})[ ]*\n"


def split_blocks(body: str | Column) -> Column:
    """array<struct<idx, header, text>>: newest first; a block's header is the boundary
    above it. Null bodies give null; an empty body is one empty block."""
    body = F.col(body) if isinstance(body, str) else body
    marked = F.regexp_replace(F.concat(F.lit("\n"), body), PATTERN, "\x1e$0\x1f")
    return F.transform(
        F.split(marked, "\x1e"),
        lambda x, i: F.struct(
            i.alias("idx"),
            F.when(i > 0, F.substring_index(x, "\x1f", 1)).alias("header"),
            F.when(i > 0, F.substring_index(x, "\x1f", -1)).otherwise(F.substring(x, F.lit(2), F.length(x))).alias("text")))


def normalise_segment(text: str | Column) -> Column:
    """Quote marks at line starts off, white space folded."""
    text = F.col(text) if isinstance(text, str) else text
    bare = F.regexp_replace(text, r"(^|\n)(?:> ?)+", "$1")
    return F.trim(F.regexp_replace(bare, r"[ \t\n\r]+", " "))


def quoted_headers(header: Column) -> Column:
    """map of the field lines of a boundary block."""
    names = F.regexp_extract_all(header, F.lit(r"\n?(?:> ?)*([A-Za-z]+): [^\n]*\n"), F.lit(1))
    values = F.regexp_extract_all(header, F.lit(r"\n?(?:> ?)*[A-Za-z]+: ([^\n]*)\n"), F.lit(1))
    return F.map_from_arrays(names, values)


def n_segments(blocks: str = "blocks") -> Column:
    """Blocks with text."""
    return F.size(F.filter(blocks, lambda b: normalise_segment(b["text"]) != ""))


def n_segments_of(body: str) -> Column:
    return F.size(F.filter(split_blocks(body), lambda b: normalise_segment(b["text"]) != ""))


def block_parts(text: Column) -> Column:
    """struct<greeting, content, closing, signature, footer> of one block."""
    footer = F.when(F.regexp_like(text, F.lit(FOOTER)), F.regexp_extract(text, r"(?s)" + FOOTER + r"(.*)$", 1)).otherwise("")
    rest = F.regexp_replace(text, r"(?s)" + FOOTER + r".*$", "")
    greeting = F.regexp_extract(rest, GREETING, 1)
    after = F.regexp_replace(rest, GREETING, "")
    closing = F.regexp_extract(after, CLOSING, 1)
    signature = F.when(closing != "", F.regexp_extract(after, r"(?s)" + CLOSING + r"(.*)$", 2)).otherwise("")
    content = F.regexp_replace(after, r"(?s)" + CLOSING + r".*$", "")
    return F.struct(greeting.alias("greeting"), F.trim(content).alias("content"), closing.alias("closing"), F.trim(signature).alias("signature"), F.trim(footer).alias("footer"))


def mail_segments(mail: DataFrame, body: str = "body", id_col: str = "msg_id") -> DataFrame:
    """(id, idx, header, segment) of every block; segments are normalised."""
    rows = mail.select(id_col, F.explode(split_blocks(body)).alias("b"))
    return rows.select(id_col, F.col("b.idx").alias("idx"), F.col("b.header").alias("header"), normalise_segment(F.col("b.text")).alias("segment"))
