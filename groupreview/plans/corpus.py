"""Derived corpora on the given tables, as SQL that Spark and DuckDB both run.

``Dialect`` holds the few spots where the two differ; every oracle starts from the same
rows as the engine.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from groupreview.session import read_table

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@dataclass(frozen=True)
class Dialect:
    name: str

    def join_rows(self, value: str, order: str) -> str:
        """Concatenate value over a group in order."""
        if self.name == "spark":
            return f"array_join(transform(array_sort(collect_list(named_struct('o', {order}, 'v', {value}))), x -> x.v), '')"
        return f"string_agg({value}, '' ORDER BY {order})"

    def replace_all(self, text: str, pattern: str, by: str) -> str:
        if self.name == "spark":
            return f"regexp_replace({text}, '{pattern}', '{by}')"
        return f"regexp_replace({text}, '{pattern}', '{by}', 'g')"

    @property
    def newline(self) -> str:
        return "char(10)" if self.name == "spark" else "chr(10)"


SPARK, DUCK = Dialect("spark"), Dialect("duck")

def _ancestors() -> str:
    """Every turn with itself and the turns above it: turn 0 starts, every third turn answers
    the one before the last, so turns with remainder 2 are answered by none."""
    place = lambda t: f"(2 * {t} + {t} % 3)"  # noqa: E731  three times the number of turns above t
    depth = f"cast(({place('m.turn')} - {place('a.turn')}) / 3 AS int)"
    return f"""SELECT m.conv_id, cast(m.turn AS int) AS turn, {depth} AS depth, cast(a.turn AS int) AS ancestor, a.text
  FROM conversations m JOIN conversations a ON a.conv_id = m.conv_id AND (a.turn = m.turn OR a.turn < m.turn AND a.turn % 3 <> 2) WHERE a.turn >= 0"""


def _parent(turn: str) -> str:
    return f"CASE WHEN {turn} = 0 THEN NULL WHEN {turn} % 3 = 0 THEN {turn} - 2 ELSE {turn} - 1 END"


def _parents() -> str:
    return f"SELECT DISTINCT turn, {_parent('turn')} AS parent FROM conversations WHERE turn > 0"


def mail_sql(d: Dialect) -> str:
    """One mail per conversation turn: its text, then its ancestors' from new to old, each
    behind a boundary in the style of the conversation's client."""
    nl = d.newline
    # the quoting prefix repeats with depth in even conversations
    text, prefix = "CASE WHEN p.conv_id % 5 = 1 THEN '[noted] ' ELSE '' END || coalesce(p.text, '')", "repeat('> ', cast(p.depth AS int))"
    body = f"CASE WHEN p.conv_id % 2 = 0 THEN {prefix} || replace({text}, {nl}, {nl} || {prefix}) ELSE {text} END"
    style = f"""CASE p.conv_id % 3
        WHEN 0 THEN {nl} || '----- Original Message -----' || {nl}
        WHEN 1 THEN {nl} || 'On 2024-01-0' || cast(1 + p.ancestor % 9 AS varchar(9)) || ' user' || cast(p.ancestor AS varchar(9)) || ' wrote:' || {nl}
        ELSE {nl} || '________________________________' || {nl} || 'From: user' || cast(p.ancestor AS varchar(9)) || '@example.com' || {nl} || 'Sent: 2024-01-01 00:0' || cast(p.ancestor % 9 AS varchar(9)) || {nl} || 'To: list@example.com' || {nl} || 'Subject: thread' || {nl} END"""
    piece = f"CASE WHEN p.depth = 0 THEN coalesce(p.text, '') ELSE {style} || {body} END"
    return f"""
WITH conv AS (SELECT conv_id, cast(turn AS int) AS turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations WHERE turn >= 0),
ancestor AS ({_ancestors()}),
piece AS (
  SELECT p.conv_id, p.turn, p.depth, {piece} AS piece FROM ancestor p
  WHERE NOT (p.conv_id % 11 = 3 AND p.turn >= 4 AND p.depth > 1)
), bodies AS (SELECT conv_id, turn, {d.join_rows('piece', 'depth')} AS body FROM piece GROUP BY conv_id, turn),
first AS (SELECT conv_id, lower(regexp_extract(text, '^[A-Za-z]{{1,3}}', 0)) AS word FROM conv WHERE turn = 0)
SELECT m.conv_id * 100000 + m.turn AS msg_id, m.conv_id * 100000 + {_parent('m.turn')} AS parent_id, m.conv_id AS thread_key, m.turn AS turn,
       CASE WHEN m.role = 'assistant' THEN 'desk' ELSE 'user' || cast(m.conv_id AS varchar(19)) END AS sender,
       CASE WHEN m.conv_id % 7 = 0 AND m.turn >= 2 THEN 'changed ' || cast(m.conv_id AS varchar(19))
            ELSE CASE WHEN m.turn = 0 THEN '' WHEN m.turn % 3 = 1 THEN 'Re: ' WHEN m.turn % 3 = 2 THEN 'FW: Re: ' ELSE 'AW: re[2]: ' END
                 || CASE WHEN coalesce(first.word, '') = '' THEN 'hello' ELSE first.word END END AS subject,
       bodies.body AS body,
       CASE WHEN (m.conv_id * 100000 + m.turn) % 4 = 0 THEN md5(cast((m.conv_id * 100000 + m.turn) % 17 AS varchar(9))) END AS attachment_hash
FROM conv m JOIN bodies ON bodies.conv_id = m.conv_id AND bodies.turn = m.turn
LEFT JOIN first ON first.conv_id = m.conv_id
"""


def gold_segment_sql() -> str:
    """What segmentation of ``mail`` must find: each mail's own text and its ancestors',
    white space folded. Starts from the conversations, not from bodies."""
    fold = "trim(regexp_replace(CASE WHEN p.depth > 0 AND p.conv_id % 5 = 1 THEN '[noted] ' ELSE '' END || p.text, '[ \\t\\n\\r]+', ' ', 'g'))"
    return f"""
SELECT p.conv_id * 100000 + p.turn AS msg_id, p.depth AS idx, {fold} AS segment
FROM ({_ancestors()}) p
WHERE NOT (p.conv_id % 11 = 3 AND p.turn >= 4 AND p.depth > 1)
"""


#: Wording of six automated messages; {k} key, {d} date, {p} price, {c} customer, {n} nation, {s} segment, {t} status, {r} priority.
TEMPLATES = (
    ("Order receipt", "Dear {c}, thank you for shopping with us. We have received order {k} placed on {d} and will send a second note once the parcel has left our warehouse. The amount of {p} has been charged to the card on file. Keep this receipt for your records and quote the order key in every question about it."),
    ("Invoice reminder", "This is a friendly reminder that the invoice for order {k}, dated {d}, is still open in our books. Please transfer the amount of {p} within ten days to avoid a late fee. If the payment of {c} has crossed this reminder on its way, please regard the matter as settled and accept our thanks."),
    ("Absence notice", "I am out of the office and will read messages only after my return on {d}. In urgent matters of the {s} segment please turn to the team in {n}, which will gladly help. Your message has been filed under number {k} and will not be forwarded. Kind regards and thank you for your patience."),
    ("Shipping notice", "Good news for {c}: the parcel with order {k} was handed to the carrier on {d} and travels with priority {r}. You can follow its way with the tracking page of the carrier, where the first entry appears within one working day. Somebody has to sign for the parcel at the door."),
    ("Claim registration", "Your claim has been registered under number {k} and is now in state {t}. An adjuster responsible for {n} will look at the documents within fifteen working days from {d} and come back to you by mail. Please do not send originals and do not register the same claim a second time."),
    ("Password change", "The password of account {c} was changed on {d} from an address in {n}. If this was you, nothing needs to be done. If you do not recognise the change, call the help desk at once, quote ticket {k}, and do not answer this message, because the mailbox that sends it is not read by anyone."),
)
TEMPLATE_ENDS = (200, 350, 470, 550, 610, 641)


def template_sql(d: Dialect, heavy: bool = False) -> str:
    """641 automated messages from six templates, filled from the orders with the lowest
    keys; light ones carry a fixed tail, so that slots are a small part."""
    slots = {"k": "cast(o_orderkey AS varchar(19))", "d": "substr(cast(o_orderdate AS varchar(29)), 1, 10)", "p": "cast(cast(o_totalprice AS decimal(18,2)) AS varchar(29))", "c": "c_name", "n": "n_name", "s": "c_mktsegment", "t": "o_orderstatus", "r": "o_orderpriority"}

    def filled(text: str) -> str:
        for name, expr in slots.items():
            text = text.replace("{" + name + "}", f"' || {expr} || '")
        return f"'{text}'"

    which = "CASE " + " ".join(f"WHEN rn <= {end} THEN {t}" for t, end in enumerate(TEMPLATE_ENDS)) + " END"
    body = "CASE template_id " + " ".join(f"WHEN {t} THEN {filled(text)}" for t, (_, text) in enumerate(TEMPLATES)) + " END"
    subject = "CASE template_id " + " ".join(f"WHEN {t} THEN '{s} ' || cast(o_orderkey AS varchar(19))" for t, (s, _) in enumerate(TEMPLATES)) + " END"
    tail = "" if heavy else f" || {d.newline} || coalesce(tail.text, '')"
    return f"""
WITH numbered AS (
  SELECT *, row_number() OVER (ORDER BY o_orderkey) AS rn
  FROM (SELECT * FROM orders ORDER BY o_orderkey LIMIT {TEMPLATE_ENDS[-1]}) o JOIN customer ON c_custkey = o_custkey JOIN nation ON n_nationkey = c_nationkey
), typed AS (SELECT *, {which} AS template_id FROM numbered),
tail AS (SELECT conv_id - 10 AS t, substr(text, 1, 600) AS text FROM conversations WHERE turn = 1 AND conv_id BETWEEN 10 AND 15)
SELECT cast(o_orderkey AS bigint) AS msg_id, template_id, {subject} AS subject, {body}{tail} AS body
FROM typed LEFT JOIN tail ON tail.t = typed.template_id
"""


def review_mail_sql(d: Dialect) -> str:
    """Automated messages with decoys: five copies of one text, and mails that quote a
    message; kind is the gold category."""
    return f"""
WITH t AS ({template_sql(d)})
SELECT msg_id, body, 1 AS n_segments, 'automated' AS kind FROM t
UNION ALL
SELECT -1000 - msg_id AS msg_id, (SELECT text FROM conversations WHERE conv_id = 20 AND turn = 0) AS body, 1 AS n_segments, 'bulk' AS kind FROM conversations c JOIN (SELECT 1 AS one) x ON true
  JOIN (SELECT conv_id * 100000 + turn AS msg_id, conv_id AS ci, turn AS ti FROM conversations) y ON y.ci = c.conv_id AND y.ti = c.turn WHERE c.conv_id < 5 AND c.turn = 0
UNION ALL
SELECT -2000 - conv_id AS msg_id, (SELECT text FROM conversations WHERE conv_id = 21 AND turn = 1) || CASE WHEN conv_id = 30 THEN '' ELSE {d.newline} || '----- Original Message -----' || {d.newline} || 'see above' END AS body,
       CASE WHEN conv_id = 30 THEN 1 ELSE 2 END AS n_segments, 'forwarded' AS kind FROM conversations WHERE conv_id BETWEEN 30 AND 33 AND turn = 0
"""


#: Sentences of the legal vocabulary, by concept.
SENTENCES = {
    "privileged": "This message is subject to attorney-client privilege and meant for counsel only.",
    "legal": "Our counsel expects the lawsuit to be heard by the court in autumn.",
    "financial": "The payment of $4,250.00 for the open invoice was sent today.",
    "intellectual_property": "The patent and the trademark filings must stay in one folder.",
    "confidential": "This information is confidential and must not be disclosed.",
    "audit": "The auditor asked for the audit trail of the last quarter.",
    "private": "My family plans a birthday weekend and a barbecue with friends.",
    "bulk": "Dear subscriber, this newsletter reaches all members of our mailing list, click here to unsubscribe.",
}


def concept_sql(d: Dialect) -> str:
    """Mails with injected concepts and their gold before and after consolidation, as
    comma-joined names in alphabetical order."""
    nl, s = d.newline, SENTENCES
    case = lambda pairs, other: "CASE " + " ".join(f"WHEN {c} THEN {v}" for c, v in pairs) + f" ELSE {other} END"
    q = lambda x: f"'{x}'"
    base = "replace(text, '-', ' ')"
    plus = lambda k: f"{base} || {nl} || '{s[k]}'"
    body = case([
        ("c % 10 = 0", f"{base} || {nl} || '----------' || {nl} || '{s['privileged']}'"),
        ("c % 20 = 11", f"{plus('legal')} || {nl} || '{s['financial']}'"), ("c % 50 = 21", f"{base} || {nl} || 'The people in robes will look into our quarrel soon.'"), ("c % 10 = 1", plus("legal")),
        ("c % 10 = 2", plus("financial")), ("c % 10 = 3", plus("intellectual_property")), ("c % 10 = 4", plus("confidential")), ("c % 10 = 5", plus("audit")), ("c % 10 = 6", plus("private")),
        ("c % 20 = 7", f"'{s['bulk']}' || {nl} || '{s['confidential']}'"), ("c % 10 = 7", f"'{s['bulk']}'"), ("c % 10 = 9", f"'Subject to attorney-client privilege games, said the band.' || {nl} || {base}")], base)
    raw = case([("c % 10 = 0", q("confidential,legal,privileged")), ("c % 20 = 11", q("financial,legal")), ("c % 10 = 1", q("legal")), ("c % 10 = 2", q("financial")), ("c % 10 = 3", q("intellectual_property,legal")), ("c % 10 = 4", q("confidential")),
                ("c % 10 = 5", q("audit")), ("c % 10 = 6", q("private")), ("c % 20 = 7", q("bulk,confidential")), ("c % 10 = 7", q("bulk"))], q(""))
    final = case([("c % 10 = 0", q("privileged")), ("c % 20 = 11", q("financial,legal")), ("c % 10 = 1", q("legal")), ("c % 10 = 2", q("financial")), ("c % 10 = 3", q("intellectual_property")), ("c % 10 = 4", q("confidential")),
                  ("c % 10 = 5", q("audit")), ("c % 10 = 6", q("private")), ("c % 20 = 7", q("confidential")), ("c % 10 = 7", q("bulk"))], q(""))
    return f"""
WITH m AS (SELECT conv_id * 100000 + turn AS msg_id, conv_id * 8 + turn AS c, coalesce(text, '') AS text FROM conversations)
SELECT msg_id, {body} AS body, {raw} AS gold_raw, {final} AS gold_final,
       CASE WHEN substr(md5(cast(msg_id AS varchar(19))), 1, 1) <= 'b' THEN 'train' ELSE 'test' END AS split
FROM m
"""


#: Wording that the rules were not written for, with its concepts; the last ones use words
#: of the rules in another sense. A line of dashes starts a footer.
UNSEEN = (
    ("confidential,legal,privileged", "----------|This note was written for our lawyers and enjoys professional secrecy."),
    ("confidential,legal,privileged", "----------|The content of this message is legally privileged."),
    ("legal", "The judge set a date for the hearing and both parties were summoned."),
    ("legal", "The plaintiff withdrew and the arbitration ended without a ruling."),
    ("financial", "We wired four thousand two hundred dollars for the outstanding bill."),
    ("financial", "USD 980 were deducted from the travel budget."),
    ("intellectual_property,legal", "The inventors signed over all rights in the new process to the firm."),
    ("intellectual_property,legal", "Please file the invention disclosure before the fair."),
    ("confidential", "Keep this between us and do not pass it on."),
    ("confidential", "Please do not distribute this draft outside the team."),
    ("", "The travel counsel of the agency recommended the coast."),
    ("", "She spoke in a confidential tone about the weather."),
    ("", "The price of the $5 sandwich in the canteen went up."),
    ("", "He wore patent leather shoes at the party."),
    ("", "----------|We feel privileged to serve you."),
)


def unseen_concept_sql(d: Dialect) -> str:
    """The mails of the test split with other wording: msg_id, body, gold_raw, split."""
    case = lambda values, other: "CASE " + " ".join(f"WHEN c % {len(UNSEEN) + 1} = {k} THEN {v}" for k, v in enumerate(values)) + f" ELSE {other} END"
    base = "replace(text, '-', ' ')"
    bodies = [f"{base} || {d.newline} || " + f" || {d.newline} || ".join(f"'{x}'" for x in text.split("|")) for _, text in UNSEEN]
    gold = ["'" + g + "'" for g, _ in UNSEEN]
    return f"""
SELECT msg_id, {case(bodies, base)} AS body, {case(gold, "''")} AS gold_raw, 'test' AS split
FROM (SELECT conv_id * 100000 + turn AS msg_id, conv_id * 8 + turn AS c, coalesce(text, '') AS text FROM conversations)
WHERE substr(md5(cast(msg_id AS varchar(19))), 1, 1) > 'b'
"""


def tags_sql() -> str:
    """A log of review tags out of the events."""
    return """
SELECT 'document' AS target_kind, event_id % (SELECT count(*) FROM documents) AS doc_id, 'reviewer' || cast(user_id % 25 AS varchar(9)) AS reviewer, event_id, ts,
       CASE WHEN event_type IN ('click', 'view') THEN 'responsive' WHEN event_type = 'purchase' THEN 'privileged' ELSE 'unresponsive' END AS tag
FROM events
"""


def over_tables(spark: SparkSession, sf_dir: str, sql: str) -> DataFrame:
    """Run portable SQL over the tables it names, without leaving views behind."""
    used = {t: read_table(spark, sf_dir, t) for t in TABLES if re.search(rf"(?<![\w.'])({t})(?![\w'])", sql)}
    for t in used:
        sql = re.sub(rf"\b(FROM|JOIN)(\s+){t}\b", rf"\1\2{{{t}}}", sql)
    return spark.sql(_escape(sql, used), **used)


def _escape(sql: str, used: dict) -> str:
    """Braces of the SQL itself are doubled; those that name a table are not."""
    for t in used:
        sql = sql.replace("{" + t + "}", f"\x00{t}\x01")
    sql = sql.replace("{", "{{").replace("}", "}}")
    return sql.replace("\x00", "{").replace("\x01", "}")


def mail(spark: SparkSession, sf_dir: str) -> DataFrame:
    return over_tables(spark, sf_dir, mail_sql(SPARK))


def template_mail(spark: SparkSession, sf_dir: str, heavy: bool = False) -> DataFrame:
    return over_tables(spark, sf_dir, template_sql(SPARK, heavy))


def review_mail(spark: SparkSession, sf_dir: str) -> DataFrame:
    return over_tables(spark, sf_dir, review_mail_sql(SPARK))


def concept_mail(spark: SparkSession, sf_dir: str) -> DataFrame:
    return over_tables(spark, sf_dir, concept_sql(SPARK))


def review_tags(spark: SparkSession, sf_dir: str) -> DataFrame:
    return over_tables(spark, sf_dir, tags_sql())
