"""Parameter studies, review-time comparison, unseen wording and the annotator pipeline,
with their SQL twins. Entries are as in ``workloads``.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from groupreview.functions import segmenting
from groupreview.functions.shingles import char_sequences
from groupreview.operators import annotators, autodetect, baselines, concepts, grouping, measures, sigindex, signatures, threads
from groupreview.plans import corpus, workloads
from groupreview.plans.corpus import DUCK, SPARK
from groupreview.plans.workloads import PAIRS_SQL, PERCENTS, Query, document_pairs, sql_groups, sql_signatures
from groupreview.session import materialize, new_path, note_table

ENTRIES: dict[str, tuple[Query, str | None]] = {}


def entry(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def keep(f: Query) -> Query:
        ENTRIES[name] = (f, sql)
        return f

    return keep


# ---- parameters of the signatures ---------------------------------------------------

#: (signatures, bits, sequence length) around the usual 10, 16, 20.
GRID = tuple((n, j, s) for n in (5, 10, 20) for j in (4, 16) for s in (10, 20, 40))


def _grid_sql(n: int, j: int, seq_len: int) -> str:
    p = 2.0**-j
    return f"""SELECT {n} AS n, {j} AS j, {seq_len} AS seq_len, pct, m, count(*) FILTER (near AND like_) AS c, count(*) FILTER (near) AS found, count(*) FILTER (like_) AS wanted,
  round(avg(abs(estimate - resemblance)), 6) AS raw_error, round(avg(abs((estimate - {p}) / {1 - p} - resemblance)), 6) AS corrected_error
FROM (SELECT *, round(estimate * {n}) >= m AS near, resemblance * 100 >= pct AS like_ FROM ({workloads._sql_star(workloads._TEMPLATE, n, j, seq_len)}), (SELECT pct, ceil(pct * {n} / 100)::INT AS m FROM (VALUES {', '.join(f'({p})' for p in PERCENTS)}) t(pct))) GROUP BY pct, m"""


@entry("parameter_study", " UNION ALL ".join(_grid_sql(*g) for g in GRID))
def parameter_study(spark, d):
    """Pairs found by at least m equal signatures against pairs whose exact resemblance
    reaches the percentage, and the error of the estimate, raw and corrected for chance."""
    mail = materialize(corpus.template_mail(spark, d), "mail")
    first = mail.groupBy("template_id").agg(F.min("msg_id").alias("a"))
    pairs = materialize(mail.join(first, "template_id").filter("a <> msg_id").select("a", F.col("msg_id").alias("b")), "pairs")
    exact = {s: materialize(signatures.exact_resemblance(pairs, char_sequences(mail, "body", s, "msg_id"), "msg_id"), "exact") for s in sorted({s for _, _, s in GRID})}
    rows = []
    for n, j, s in GRID:
        sigs = signatures.compute_signatures(mail, "body", n=n, j=j, seq_len=s, id_col="msg_id")
        both = exact[s].join(sigs.select(F.col("msg_id").alias("a"), F.col("sigs").alias("sa")), "a").join(sigs.select(F.col("msg_id").alias("b"), F.col("sigs").alias("sb")), "b")
        both = both.select(F.round("resemblance", 6).alias("resemblance"), F.round(signatures.estimate_resemblance("sa", "sb", n, j), 6).alias("estimate"), signatures.estimate_resemblance("sa", "sb", n, j, correct=True).alias("corrected"))
        levels = F.explode(F.array(*(F.struct(F.lit(p).alias("pct"), F.lit(signatures.min_match_of(p, n)).alias("m")) for p in PERCENTS)))
        both = both.withColumn("l", levels).select("*", "l.*")
        near, like = F.round(F.col("estimate") * n) >= F.col("m"), F.col("resemblance") * 100 >= F.col("pct")
        rows.append(both.groupBy("pct", "m").agg(
            F.count_if(near & like).alias("c"), F.count_if(near).alias("found"), F.count_if(like).alias("wanted"),
            F.round(F.avg(F.abs(F.col("estimate") - F.col("resemblance"))), 6).alias("raw_error"), F.round(F.avg(F.abs(F.col("corrected") - F.col("resemblance"))), 6).alias("corrected_error"),
        ).select(F.lit(n).alias("n"), F.lit(j).alias("j"), F.lit(s).alias("seq_len"), "pct", "m", "c", "found", "wanted", "raw_error", "corrected_error"))
    return reduce(DataFrame.unionByName, rows)


@entry("chance_any_positions", f"""SELECT j, m, round(log_any, 6) AS log_any, round(log10(pairs) + log_any, 6) AS log_pairs FROM (
  SELECT j::INT AS j, m::INT AS m, log10(sum(factorial(10) / factorial(k::INT) / factorial((10 - k)::INT) * pow(pow(2.0, -j), k) * pow(1 - pow(2.0, -j), 10 - k))) AS log_any
  FROM range(1, 33) t(j), range(1, 11) u(m), range(1, 11) v(k) WHERE k >= m GROUP BY ALL), ({PAIRS_SQL})""")
def chance_any_positions(spark, d):
    """Probability that any m or more of ten positions agree by chance, and the pairs of documents that do."""
    grid = spark.range(1, 33).select(F.col("id").alias("j")).join(spark.range(1, 11).select(F.col("id").alias("m")))
    terms = grid.withColumn("k", F.explode(F.sequence("m", F.lit(10).cast("long"))))
    p = F.pow(F.lit(2.0), -F.col("j"))
    choose = F.factorial(F.lit(10)) / F.factorial(F.col("k").cast("int")) / F.factorial((10 - F.col("k")).cast("int"))
    total = terms.groupBy("j", "m").agg(F.sum(choose * F.pow(p, F.col("k")) * F.pow(1 - p, 10 - F.col("k"))).alias("chance"))
    return total.crossJoin(F.broadcast(document_pairs(spark, d))).select(
        F.col("j").cast("int").alias("j"), F.col("m").cast("int").alias("m"), F.round(F.log10("chance"), 6).alias("log_any"), F.round(F.log10("pairs") + F.log10("chance"), 6).alias("log_pairs"))


# ---- groups: exact yardstick, order by date, regrouping through a stored index -------

_HEAVY = f"SELECT msg_id AS id, body AS text, template_id FROM ({corpus.template_sql(DUCK, True)})"


def _sql_exact_cover(source: str, pct: int) -> str:
    return f"""src AS ({source}), sq AS MATERIALIZED (SELECT DISTINCT id, substr(text, i, 20) AS s FROM (SELECT id, text, unnest(range(1, greatest(length(text) - 19, 1) + 1)) AS i FROM src WHERE length(text) > 0)),
sz AS (SELECT id, count(*) AS n FROM sq GROUP BY 1), cm AS (SELECT x.id AS a, y.id AS b, count(*) AS c FROM sq x JOIN sq y ON x.s = y.s AND x.id <> y.id GROUP BY 1, 2),
adj AS MATERIALIZED (SELECT a, b, c / (p.n + q.n - c) AS r FROM cm JOIN sz p ON p.id = a JOIN sz q ON q.id = b WHERE 100 * c >= {pct} * (p.n + q.n - c)),
nb AS (SELECT b AS id, list(a) AS earlier FROM adj WHERE a < b GROUP BY b),
o AS MATERIALIZED (SELECT row_number() OVER (ORDER BY src.id) AS rn, src.id, coalesce(earlier, []) AS earlier FROM src LEFT JOIN nb USING (id)),
walk AS (SELECT 0::BIGINT AS rn, []::BIGINT[] AS leaders UNION ALL SELECT o.rn, CASE WHEN len(list_intersect(o.earlier, w.leaders)) = 0 THEN list_append(w.leaders, o.id) ELSE w.leaders END FROM walk w JOIN o ON o.rn = w.rn + 1),
leader AS (SELECT unnest(leaders) AS leader_id FROM walk WHERE rn = (SELECT max(rn) FROM walk)),
members AS (SELECT leader_id, adj.b AS id, r AS resemblance FROM leader JOIN adj ON adj.a = leader_id UNION ALL SELECT leader_id, leader_id, 1.0 FROM leader)"""


def _exact_cover(pct: int) -> None:
    def f(spark, d):
        mail = materialize(corpus.template_mail(spark, d, heavy=True), "mail")
        return grouping.exact_cover_groups(mail, pct, "body", "msg_id").select("leader_id", "msg_id", F.round("resemblance", 6).alias("resemblance"))

    ENTRIES[f"exact_cover_{pct}"] = (f, f"WITH RECURSIVE {_sql_exact_cover(_HEAVY, pct)} SELECT leader_id, id AS msg_id, round(resemblance, 6) AS resemblance FROM members")


for _pct in (90, 50):
    _exact_cover(_pct)


@entry("newest_leads_50", f"""WITH RECURSIVE mail AS ({corpus.mail_sql(DUCK)}), {sql_groups('SELECT -msg_id AS id, body AS text FROM mail', 5)} SELECT -leader_id AS leader_id, -id AS msg_id, n_match FROM members""")
def newest_leads(spark, d):
    """Cover groups in order of date, newest first: mails are sent in the order of their ids."""
    mail = materialize(corpus.mail(spark, d).select("msg_id", "body"), "mail")
    sigs = signatures.compute_signatures(mail, "body", id_col="msg_id").withColumn("age", -F.col("msg_id"))
    return grouping.greedy_cover_groups(materialize(sigs, "sigs"), 5, 10, "msg_id", order_by="age")


@entry("regroup_stored_index", f"WITH {sql_signatures('SELECT doc_id AS id, text FROM documents')}, term AS (SELECT id, k, sigs[k] AS v FROM (SELECT id, sigs, unnest(range(1, 11)) AS k FROM sg)), seed AS (SELECT id AS seed_id FROM sg ORDER BY md5(id::VARCHAR), id LIMIT 20) SELECT seed_id, y.id AS doc_id, count(*) AS n_match FROM seed JOIN term x ON x.id = seed_id JOIN term y ON x.k = y.k AND x.v = y.v GROUP BY 1, 2 HAVING count(*) >= 3")
def regroup_stored_index(spark, d):
    """Viewed documents under another threshold, by one lookup in a stored bucketed index."""
    sigs = materialize(workloads.doc_signatures(spark, d), "sigs")
    name = f"groupreview_index_{uuid.uuid4().hex}"
    note_table(name)
    index = sigindex.build_signature_index(sigs, path=new_path(spark, "index"), table=name)
    viewed = sigs.filter("sigs IS NOT NULL").orderBy(F.md5(F.col("doc_id").cast("string").cast("binary")), "doc_id").limit(20)
    return sigindex.regroup(index, sigs, [r["doc_id"] for r in viewed.select("doc_id").collect()], 3)  # a stated set of seeds


@entry("at_least_where", f"WITH mail AS ({corpus.mail_sql(DUCK)}), {sql_signatures('SELECT msg_id AS id, body AS text, attachment_hash FROM mail')}, term AS (SELECT id, k, sigs[k] AS v FROM (SELECT id, sigs, unnest(range(1, 11)) AS k FROM sg)), seed AS (SELECT min(msg_id) AS seed_id FROM mail GROUP BY thread_key) SELECT seed_id, y.id AS msg_id, count(*) AS n_match FROM seed JOIN term x ON x.id = seed_id JOIN term y ON x.k = y.k AND x.v = y.v JOIN src ON src.id = y.id WHERE attachment_hash IS NOT NULL GROUP BY 1, 2 HAVING count(*) >= 3")
def at_least_where(spark, d):
    """The first mail of every thread against the mails with an attachment."""
    mail = materialize(corpus.mail(spark, d).select("msg_id", "thread_key", "body", "attachment_hash"), "mail")
    sigs = materialize(signatures.compute_signatures(mail, "body", id_col="msg_id"), "sigs")
    index = sigindex.build_signature_index(sigs, "msg_id", meta=mail.select("msg_id", "attachment_hash"))
    first = mail.groupBy("thread_key").agg(F.min("msg_id").alias("msg_id"))
    seeds = sigs.join(first, "msg_id").select(F.col("msg_id").alias("seed_id"), "sigs")
    return sigindex.at_least(index, seeds, 3, "msg_id", where=F.col("attachment_hash").isNotNull())


# ---- kinds of groups with counted segments -------------------------------------------

_COUNTED = f"""mail AS ({corpus.mail_sql(DUCK)}), sc AS (SELECT msg_id, count(*) FILTER (segment <> '') AS n_segments FROM ({workloads._GOLD}) GROUP BY 1)"""


@entry("mail_census", f"""WITH RECURSIVE {_COUNTED}, {sql_groups('SELECT msg_id AS id, body AS text, n_segments FROM mail JOIN sc USING (msg_id)', 5)},
classes AS (SELECT leader_id, count(*) AS size, count(DISTINCT sha256(coalesce(text, ''))) AS n, max(n_segments) AS most FROM members JOIN src USING (id) GROUP BY leader_id)
SELECT CASE WHEN size = 1 THEN 'single' WHEN n = 1 THEN 'bulk' WHEN most > 1 THEN 'forwarded' ELSE 'automated' END AS kind, count(*) AS n_groups, sum(size)::BIGINT AS n_docs, max(size) AS largest FROM classes GROUP BY 1""")
def mail_census(spark, d):
    """Kinds of groups of all mail; the segments of each mail are counted in its body."""
    mail = materialize(corpus.mail(spark, d).select("msg_id", "body", segmenting.n_segments_of("body").alias("n_segments")), "mail")
    return autodetect.automated_census(autodetect.automated_groups(mail)[1])


# ---- review time --------------------------------------------------------------------

_EFFORT = """SELECT '{name}' AS method, documents, units, round(documents / {rate}, 2) AS days_single, round(units / {rate}, 2) AS days_grouped FROM ({counts})"""
_RATE = measures.DOCS_PER_DAY


def _effort_sql() -> str:
    parts = {
        "near_duplicates": "SELECT count(DISTINCT id) AS documents, count(DISTINCT leader_id) AS units FROM members",
        "threads": "SELECT count(*) AS documents, count(DISTINCT thread_id) AS units FROM th",
        "concepts": f"SELECT count(*) AS documents, count(*) FILTER ({workloads._ANY(concepts.FOCUS)}) + count(DISTINCT CASE WHEN NOT ({workloads._ANY(concepts.FOCUS)}) THEN concepts END) AS units FROM ({workloads._HIT.format(gold='gold_final')})",
        "keywords": "SELECT (SELECT count(*) FROM documents) AS documents, count(DISTINCT doc_id) AS units FROM idx WHERE term IN ('license', 'rights', 'token')",
    }
    rows = " UNION ALL ".join(_EFFORT.format(name=k, rate=_RATE, counts=v) for k, v in parts.items())
    return f"WITH RECURSIVE {sql_groups(workloads._DOCS, 5)}, {workloads._KEYS}, {workloads._INDEX} {rows}"


@entry("review_study", _effort_sql())
def review_study(spark, d):
    """What reviewers open under each grouping: one document a near-duplicate group, one mail
    a thread, every mail with a focus concept and one of each other concept set, and, for
    comparison, every candidate of a keyword review."""
    near = grouping.greedy_cover_groups(materialize(workloads.doc_signatures(spark, d), "sigs"), 5, membership="partition").select("leader_id", "doc_id")
    mail = materialize(threads.build_segment_index(corpus.mail(spark, d), "exact"), "segments")
    thread = threads.all_threads(mail).select(F.col("thread_id").alias("leader_id"), F.col("msg_id").alias("doc_id"))
    marked = workloads.annotated(spark, d).withColumn("concepts", concepts.consolidate("concepts"))
    focus = F.arrays_overlap("concepts", F.array(*map(F.lit, concepts.FOCUS)))
    semantic = marked.select(F.when(focus, F.col("msg_id").cast("string")).otherwise(F.array_join("concepts", ",")).alias("leader_id"), F.col("msg_id").alias("doc_id"))
    rows = [measures.review_effort(g).withColumn("method", F.lit(name)) for name, g in (("near_duplicates", near), ("threads", thread), ("concepts", semantic))]
    table = workloads.docs(spark, d)
    hits = baselines.keyword_candidates(baselines.inverted_index(table), ["license", "rights", "token"]).agg(F.count("*").alias("units"))
    words = table.agg(F.count("*").alias("documents")).crossJoin(hits)  # one row each
    rows.append(words.select(F.lit("keywords").alias("method"), "documents", "units", (F.col("documents") / _RATE).alias("days_single"), (F.col("units") / _RATE).alias("days_grouped")))
    out = reduce(DataFrame.unionByName, rows)
    return out.select("method", "documents", "units", F.round("days_single", 2).alias("days_single"), F.round("days_grouped", 2).alias("days_grouped"))


# ---- rules in SQL, and wording they were not written for -----------------------------


def rule_sql(rule: concepts.Rule, text: str) -> str:
    """The condition of a rule, for DuckDB."""
    q = lambda p: "'" + p.replace("'", "''") + "'"
    footer = segmenting.FOOTER
    part = {
        "all": text,
        "footer": f"CASE WHEN regexp_matches({text}, {q(footer)}) THEN regexp_extract({text}, {q('(?s)' + footer + '(.*)$')}, 1) ELSE '' END",
        "body": f"regexp_replace({text}, {q('(?s)' + footer + '.*$')}, '', 'g')",
    }[rule.part]
    has = lambda p: f"regexp_matches({part}, {q(p)})"
    tests = [has(p) for p in rule.all_of]
    if rule.any_of:
        tests.append("(" + " OR ".join(map(has, rule.any_of)) + ")")
    tests += [f"NOT {has(p)}" for p in rule.none_of]
    if rule.near:
        a, b, chars = rule.near
        tests.append(has(rf"(?is)(?:{a}).{{0,{chars}}}(?:{b})|(?:{b}).{{0,{chars}}}(?:{a})"))
    return "(" + " AND ".join(tests) + ")"


def rules_sql(source: str, text: str = "body") -> str:
    """msg_id, split and the concepts whose rules hold, comma-joined."""
    each = {c: " OR ".join(rule_sql(r, text) for r in concepts.RULES if r.concept == c) for c in concepts.CONCEPTS}
    joined = ", ".join(f"CASE WHEN {test} THEN '{c}' END" for c, test in each.items())
    return f"SELECT msg_id, split, concat_ws(',', {joined}) AS concepts FROM ({source})"


@entry("concept_rule_hits", f"SELECT msg_id, concepts FROM ({rules_sql(corpus.concept_sql(DUCK))})")
def concept_rule_hits(spark, d):
    """Concepts before consolidation, against the same rules in SQL."""
    return workloads.annotated(spark, d).select("msg_id", F.array_join("concepts", ",").alias("concepts"))


_UNSEEN = corpus.unseen_concept_sql(DUCK)
#: Concepts of the published comparison.
TABLE_CONCEPTS = ("confidential", "financial", "intellectual_property", "legal", "privileged")
_IN_TABLE = ", ".join(f"'{c}'" for c in TABLE_CONCEPTS)


def unseen_mail(spark, d) -> DataFrame:
    return corpus.over_tables(spark, d, corpus.unseen_concept_sql(SPARK))


def _prf_rows(pred: DataFrame, gold: DataFrame) -> DataFrame:
    r = measures.prf_by_class(pred, gold).filter(F.col("concept").isin(*TABLE_CONCEPTS))
    return r.select("concept", "c", "n", "d", F.round("precision", 6).alias("precision"), F.round("recall", 6).alias("recall"))


_PRF = f"""x AS (SELECT concept, count(*) FILTER (p.msg_id IS NOT NULL AND g.msg_id IS NOT NULL) AS c, count(p.msg_id) AS n, count(g.msg_id) AS d FROM p FULL JOIN g USING (concept, msg_id) GROUP BY 1)
SELECT concept, c, n, d, round(c / nullif(n, 0), 6) AS precision, round(c / nullif(d, 0), 6) AS recall FROM x WHERE concept IN ({_IN_TABLE})"""


@entry("concept_prf_unseen", f"""WITH m AS ({_UNSEEN}), g AS ({workloads._EXPLODE.format(col='gold_raw', src='SELECT * FROM m')}), p AS ({workloads._EXPLODE.format(col='concepts', src=rules_sql('SELECT * FROM m'))}), {_PRF}""")
def concept_prf_unseen(spark, d):
    """Rules on paraphrases and decoys that they were not written for."""
    mail = materialize(unseen_mail(spark, d), "mail")
    pred = concepts.annotate(mail).select("msg_id", F.explode("concepts").alias("concept"))
    return _prf_rows(pred, mail.select("msg_id", workloads._split_concepts("gold_raw").alias("concept")))


_BOTH = f"SELECT msg_id, body, gold_raw, split FROM ({corpus.concept_sql(DUCK)}) WHERE split = 'train' UNION ALL SELECT msg_id, body, gold_raw, split FROM ({_UNSEEN})"


@entry("naive_bayes_prf_unseen", f"""{workloads._sql_bayes('gold_raw', _BOTH)}, p AS (SELECT m.msg_id, pr.concept FROM m CROSS JOIN pr LEFT JOIN s ON s.msg_id = m.msg_id AND s.concept = pr.concept WHERE split = 'test' AND prior + coalesce(s, 0) > 0),
g2 AS ({workloads._EXPLODE.format(col='gold_raw', src='SELECT * FROM m')}), {_PRF.replace('JOIN g USING', "JOIN (SELECT * FROM g2 WHERE split = 'test') g USING")}""")
def naive_bayes_prf_unseen(spark, d):
    """Naive Bayes, learned from the training split, on the same mail."""
    train, test = corpus.concept_mail(spark, d).filter("split = 'train'"), materialize(unseen_mail(spark, d), "mail")
    gold = train.select("msg_id", workloads._split_concepts("gold_raw").alias("concept"))
    pred = baselines.naive_bayes_one_vs_rest(materialize(train, "train"), test, gold).filter("predicted").select("msg_id", "concept")
    return _prf_rows(pred, test.select("msg_id", workloads._split_concepts("gold_raw").alias("concept")))


# ---- annotators ---------------------------------------------------------------------

_RAW = f"SELECT msg_id, sender, subject, 'From: ' || sender || chr(10) || 'To: list@example.com' || chr(10) || 'Subject: ' || subject || chr(10) || chr(10) || body AS raw FROM ({corpus.mail_sql(DUCK)})"
_VOTES = ", ".join(f"len(list_filter(w, lambda x: x IN ({', '.join(repr(x) for x in ws)}))) AS {k}" for k, ws in annotators.STOP_WORDS.items())
_FOUND = " + ".join(f"len(regexp_extract_all(raw, '{p}'))" for p in annotators.PATTERNS.values())


@entry("annotator_pipeline", f"""WITH r AS ({_RAW}), s AS (SELECT *, {_VOTES} FROM (SELECT *, regexp_split_to_array(lower(raw), '[^a-zà-ÿœ]+') AS w FROM r))
SELECT msg_id, sender AS from_, 'list@example.com' AS to_, nullif(subject, '') AS subject_, {_FOUND} AS n_annotations,
  CASE WHEN greatest(de, en, es, fr) = 0 THEN NULL WHEN de = greatest(de, en, es, fr) THEN 'de' WHEN en = greatest(de, en, es, fr) THEN 'en' WHEN es = greatest(de, en, es, fr) THEN 'es' ELSE 'fr' END AS lang_vote FROM s""")
def annotator_pipeline(spark, d):
    """Raw mail through header fields, language and patterns, one after the other."""
    raw = corpus.mail(spark, d).select("msg_id", F.concat(F.lit("From: "), "sender", F.lit("\nTo: list@example.com\nSubject: "), "subject", F.lit("\n\n"), "body").alias("raw"))
    stages = [lambda df: annotators.meta_fields(df, "raw"), lambda df: annotators.annotate_language(df, "raw"), lambda df: annotators.annotate_patterns(df, "raw")]
    done = annotators.Pipeline(stages).run(raw)
    return done.select("msg_id", "from_", "to_", "subject_", F.size("annotations").alias("n_annotations"), "lang_vote")
