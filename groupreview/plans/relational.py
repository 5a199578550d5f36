"""Relational operators around the grouping methods, one query and one SQL twin each."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from groupreview.functions.subject import normalise_subject
from groupreview.operators import extensions, joins
from groupreview.plans import corpus
from groupreview.session import read_table

ENTRIES: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str | None]] = {}


class Tables:
    """Tables of a folder by attribute."""

    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.sf_dir = spark, sf_dir

    def __getattr__(self, name: str) -> DataFrame:
        return read_table(self.spark, self.sf_dir, name)


def op(name: str, sql: str | None, f: Callable[[Tables], DataFrame]) -> None:
    ENTRIES[f"op_{name}"] = (lambda spark, sf_dir: f(Tables(spark, sf_dir)), sql)


def both(name: str, sql: str) -> None:
    """SQL that Spark and DuckDB run alike."""
    ENTRIES[f"op_{name}"] = (lambda spark, sf_dir: corpus.over_tables(spark, sf_dir, sql), sql)


c, lit = F.col, F.lit

# ---- scans, projections, filters -----------------------------------------------------
op("scan_pruned", "SELECT doc_id, lang FROM documents", lambda t: t.documents.select("doc_id", "lang"))
op("scan_pushdown", "SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_shipdate >= TIMESTAMP '1995-01-01' AND l_shipdate < TIMESTAMP '1996-01-01' AND l_quantity < 10",
   lambda t: t.lineitem.filter("l_shipdate >= TIMESTAMP_NTZ '1995-01-01' AND l_shipdate < TIMESTAMP_NTZ '1996-01-01' AND l_quantity < 10").select("l_orderkey", "l_linenumber", "l_quantity"))
op("project_expr", "SELECT l_orderkey, l_linenumber, CAST(CAST(l_extendedprice AS DECIMAL(18,2)) * (1 - CAST(l_discount AS DECIMAL(4,2))) AS DECIMAL(18,4)) AS net FROM lineitem",
   lambda t: t.lineitem.select("l_orderkey", "l_linenumber", (c("l_extendedprice").cast("decimal(18,2)") * (1 - c("l_discount").cast("decimal(4,2)"))).cast("decimal(18,4)").alias("net")))
op("project_struct", "SELECT doc_id, lang, source FROM documents", lambda t: t.documents.select(F.struct("doc_id", "lang", "source").alias("s")).select("s.*"))
op("filter_compare", "SELECT o_orderkey FROM orders WHERE o_totalprice > 150000 AND o_orderstatus <> 'F'", lambda t: t.orders.filter((c("o_totalprice") > 150000) & (c("o_orderstatus") != "F")).select("o_orderkey"))
op("filter_between", "SELECT doc_id FROM documents WHERE n_chars BETWEEN 500 AND 900", lambda t: t.documents.filter(c("n_chars").between(500, 900)).select("doc_id"))
op("filter_in", "SELECT doc_id FROM documents WHERE lang IN ('de', 'fr')", lambda t: t.documents.filter(c("lang").isin("de", "fr")).select("doc_id"))
op("filter_null_safe", "SELECT d.doc_id FROM documents d LEFT JOIN labels l USING (doc_id) WHERE l.toxic IS NOT DISTINCT FROM NULL", lambda t: t.documents.join(t.labels, "doc_id", "left").filter(c("toxic").eqNullSafe(None)).select("doc_id"))
op("filter_like", "SELECT doc_id FROM documents WHERE text LIKE '%rights reserved%'", lambda t: t.documents.filter(c("text").like("%rights reserved%")).select("doc_id"))
op("filter_regex", "SELECT doc_id FROM documents WHERE regexp_matches(text, '[A-Za-z0-9._]+@[a-z0-9.-]+')", lambda t: t.documents.filter(c("text").rlike("[A-Za-z0-9._]+@[a-z0-9.-]+")).select("doc_id"))
op("filter_array", "SELECT doc_id FROM documents WHERE list_has_any(string_split(text, ' '), ['license', 'idiot']) AND list_contains(string_split(text, ' '), 'the')",
   lambda t: t.documents.withColumn("w", F.split("text", " ")).filter(F.arrays_overlap("w", F.array(lit("license"), lit("idiot"))) & F.array_contains("w", "the")).select("doc_id"))
both("subquery_in", "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice > 200000)")
both("subquery_exists", "SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_orderstatus = 'P')")
both("subquery_scalar", "SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) * 1.5 FROM orders)")
both("subquery_correlated", "SELECT o_orderkey FROM orders o WHERE o_totalprice > (SELECT 1.2 * avg(o_totalprice) FROM orders i WHERE i.o_custkey = o.o_custkey)")

# ---- joins -------------------------------------------------------------------------------
op("join_hash_inner", "SELECT o_orderkey, c_name FROM orders JOIN customer ON o_custkey = c_custkey", lambda t: t.orders.join(t.customer.hint("shuffle_hash"), c("o_custkey") == c("c_custkey")).select("o_orderkey", "c_name"))
op("join_broadcast", "SELECT c_custkey, n_name, r_name FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey",
   lambda t: t.customer.join(F.broadcast(t.nation), c("c_nationkey") == c("n_nationkey")).join(F.broadcast(t.region), c("n_regionkey") == c("r_regionkey")).select("c_custkey", "n_name", "r_name"))  # 25 and 5 rows
op("join_sort_merge", "SELECT o_orderkey, l_linenumber, o_orderstatus FROM orders JOIN lineitem ON o_orderkey = l_orderkey", lambda t: t.orders.join(t.lineitem.hint("merge"), c("o_orderkey") == c("l_orderkey")).select("o_orderkey", "l_linenumber", "o_orderstatus"))
op("join_left", "SELECT doc_id, toxic FROM documents LEFT JOIN labels USING (doc_id)", lambda t: t.documents.join(t.labels, "doc_id", "left").select("doc_id", "toxic"))
op("join_right", "SELECT doc_id, lang FROM labels RIGHT JOIN documents USING (doc_id)", lambda t: t.labels.join(t.documents, "doc_id", "right").select("doc_id", "lang"))
op("join_full", "SELECT doc_id, lang, quality FROM documents FULL JOIN labels USING (doc_id)", lambda t: t.documents.join(t.labels, "doc_id", "full").select("doc_id", "lang", "quality"))
op("join_semi", "SELECT doc_id FROM documents SEMI JOIN labels USING (doc_id)", lambda t: t.documents.join(t.labels, "doc_id", "left_semi").select("doc_id"))
op("join_anti", "SELECT doc_id FROM documents ANTI JOIN labels USING (doc_id)", lambda t: t.documents.join(t.labels, "doc_id", "left_anti").select("doc_id"))
op("join_null_safe", "SELECT a.doc_id, b.q FROM (SELECT doc_id, toxic FROM documents LEFT JOIN labels USING (doc_id)) a JOIN (SELECT toxic, count(*) AS q FROM documents LEFT JOIN labels USING (doc_id) GROUP BY toxic) b ON a.toxic IS NOT DISTINCT FROM b.toxic",
   lambda t: joins.null_safe(t.documents.join(t.labels, "doc_id", "left").select("doc_id", "toxic")))
op("join_theta", "SELECT p_partkey, lo FROM part JOIN (VALUES (900, 1200), (1200, 1500), (1500, 2000)) b(lo, hi) ON p_retailprice >= lo AND p_retailprice < hi",
   lambda t: t.part.join(F.broadcast(t.spark.createDataFrame([(900, 1200), (1200, 1500), (1500, 2000)], "lo int, hi int")), (c("p_retailprice") >= c("lo")) & (c("p_retailprice") < c("hi"))).select("p_partkey", "lo"))  # three rows
op("join_cross", "SELECT r_name, s FROM region CROSS JOIN (SELECT DISTINCT o_orderstatus AS s FROM orders)", lambda t: t.region.select("r_name").crossJoin(F.broadcast(t.orders.select(c("o_orderstatus").alias("s")).distinct())))  # five regions, three states
op("join_range", "SELECT doc_id, band FROM documents JOIN (SELECT i AS band, i * 500 AS lo, i * 500 + 700 AS hi FROM range(0, 40) r(i)) b ON n_chars >= lo AND n_chars < hi",
   lambda t: joins.range_join(t.documents.select("doc_id", "n_chars"), t.spark.range(40).select(c("id").alias("band"), (c("id") * 500).alias("lo"), (c("id") * 500 + 700).alias("hi")), "n_chars", "lo", "hi", 500).select("doc_id", "band"))
op("join_interval", "SELECT p.event_id AS purchase, k.event_id AS click FROM events p JOIN events k ON p.user_id = k.user_id AND k.event_type = 'click' AND k.ts <= p.ts AND k.ts >= p.ts - INTERVAL 30 MINUTE WHERE p.event_type = 'purchase'",
   lambda t: joins.interval_join(t.events.filter("event_type = 'purchase'").select("user_id", c("event_id").alias("purchase"), c("ts")), t.events.filter("event_type = 'click'").select("user_id", c("event_id").alias("click"), c("ts").alias("k_ts")), "user_id", "ts", "k_ts", 1800).select("purchase", "click"))
op("join_asof", "SELECT p.event_id, (SELECT max(v.event_id) FROM events v WHERE v.event_type = 'view' AND v.user_id = p.user_id AND v.ts = (SELECT max(w.ts) FROM events w WHERE w.event_type = 'view' AND w.user_id = p.user_id AND w.ts <= p.ts)) AS view_id FROM events p WHERE p.event_type = 'purchase'",
   lambda t: joins.asof_join(t.events.filter("event_type = 'purchase'").select("user_id", "event_id", "ts"), t.events.filter("event_type = 'view'").select("user_id", c("event_id").alias("view_id"), "ts"), "user_id", "ts", "view_id").select("event_id", "view_id"))
op("join_self_posting", "SELECT a.doc_id AS x, b.doc_id AS y FROM documents a JOIN documents b ON md5(a.text) = md5(b.text) AND a.doc_id = (SELECT min(doc_id) FROM documents k WHERE md5(k.text) = md5(a.text)) AND a.doc_id < b.doc_id",
   lambda t: joins.star_pairs(t.documents.select("doc_id", F.md5(c("text").cast("binary")).alias("term"))))
op("join_lateral", "SELECT source, doc_id, n_chars FROM (SELECT *, row_number() OVER (PARTITION BY source ORDER BY n_chars DESC, doc_id) AS k FROM documents) WHERE k <= 2", lambda t: joins.longest_per_source(t.documents, 2))
op("join_skew", "SELECT lang, count(*) AS n, sum(toxic)::BIGINT AS toxic FROM documents JOIN labels USING (doc_id) GROUP BY lang",
   lambda t: joins.salted_join(t.documents.select("doc_id", "lang"), t.labels.select("doc_id", "toxic"), "doc_id", 8).groupBy("lang").agg(F.count("*").alias("n"), F.sum("toxic").alias("toxic")))

# ---- aggregates --------------------------------------------------------------------------
op("agg_hash", "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(sum(CAST(l_quantity AS DECIMAL(18,2))) AS DECIMAL(18,2)) AS qty FROM lineitem GROUP BY 1, 2",
   lambda t: t.lineitem.groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum(c("l_quantity").cast("decimal(18,2)")).cast("decimal(18,2)").alias("qty")))
op("agg_sort", "SELECT source, min(text) AS low, max(text) AS high FROM documents GROUP BY source", lambda t: t.documents.groupBy("source").agg(F.min("text").alias("low"), F.max("text").alias("high")))
op("agg_partial_final", "SELECT o_orderstatus, count(*) AS n, max(o_orderkey) AS top FROM orders GROUP BY 1", lambda t: t.orders.groupBy("o_orderstatus").agg(F.count("*").alias("n"), F.max("o_orderkey").alias("top")))
op("agg_distinct", "SELECT source, count(DISTINCT text) AS n FROM documents GROUP BY 1", lambda t: t.documents.groupBy("source").agg(F.count_distinct("text").alias("n")))
op("agg_multi_distinct", "SELECT source, count(DISTINCT text) AS texts, count(DISTINCT lang) AS langs FROM documents GROUP BY 1", lambda t: t.documents.groupBy("source").agg(F.count_distinct("text").alias("texts"), F.count_distinct("lang").alias("langs")))
op("agg_filter", "SELECT lang, count(*) FILTER (quality = 1) AS good, count(*) FILTER (toxic = 1) AS toxic FROM documents JOIN labels USING (doc_id) GROUP BY lang",
   lambda t: t.documents.join(t.labels, "doc_id").groupBy("lang").agg(F.count_if(c("quality") == 1).alias("good"), F.count_if(c("toxic") == 1).alias("toxic")))
op("agg_approx_distinct", "SELECT true AS within_tenth", lambda t: t.events.agg((F.abs(F.approx_count_distinct("user_id", 0.02) - F.count_distinct("user_id")) <= 0.1 * F.count_distinct("user_id")).alias("within_tenth")))
op("agg_percentile", "SELECT lang, quantile_cont(n_chars, 0.5) AS median, quantile_cont(n_chars, 0.9) AS p90 FROM documents GROUP BY lang", lambda t: t.documents.groupBy("lang").agg(F.percentile("n_chars", 0.5).alias("median"), F.percentile("n_chars", 0.9).alias("p90")))
op("agg_collect", "SELECT source, string_agg(DISTINCT lang, ',' ORDER BY lang) AS langs FROM documents GROUP BY source", lambda t: t.documents.groupBy("source").agg(F.array_join(F.array_sort(F.collect_set("lang")), ",").alias("langs")))
op("agg_max_by", "SELECT source, arg_max(doc_id, n_chars * 10000000 - doc_id) AS doc_id FROM documents GROUP BY source", lambda t: t.documents.groupBy("source").agg(F.max_by("doc_id", c("n_chars") * 10000000 - c("doc_id")).alias("doc_id")))
op("agg_bitwise", "SELECT lang, bit_xor(doc_id) AS x, bit_or(n_chars) AS o FROM documents GROUP BY lang", lambda t: t.documents.groupBy("lang").agg(F.bit_xor("doc_id").alias("x"), F.bit_or("n_chars").alias("o")))
op("agg_listagg", "SELECT r_name, string_agg(n_name, ';' ORDER BY n_name) AS nations FROM nation JOIN region ON n_regionkey = r_regionkey GROUP BY r_name",
   lambda t: t.nation.join(F.broadcast(t.region), c("n_regionkey") == c("r_regionkey")).groupBy("r_name").agg(F.expr("listagg(n_name, ';') WITHIN GROUP (ORDER BY n_name)").alias("nations")))
op("agg_grouping_sets", "SELECT lang, source, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang), (source), ())",
   lambda t: t.documents.groupingSets([[c("lang")], [c("source")], []], c("lang"), c("source")).agg(F.count("*").alias("n")))
op("agg_cube", "SELECT quality, toxic, count(*) AS n FROM labels GROUP BY CUBE (quality, toxic)", lambda t: t.labels.cube("quality", "toxic").agg(F.count("*").alias("n")))
op("agg_rollup", "SELECT lang, source, count(*) AS n, grouping(source)::INT AS g FROM documents GROUP BY ROLLUP (lang, source)", lambda t: t.documents.rollup("lang", "source").agg(F.count("*").alias("n"), F.grouping("source").cast("int").alias("g")))
op("agg_pivot", "SELECT date_trunc('day', ts)::DATE AS day, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'view') AS view FROM events WHERE event_type IN ('click', 'view') GROUP BY 1",
   lambda t: t.events.filter(c("event_type").isin("click", "view")).groupBy(F.to_date("ts").alias("day")).pivot("event_type", ["click", "view"]).agg(F.count("event_id")).na.fill(0, ["click", "view"]))
op("agg_unpivot", "SELECT doc_id, 'quality' AS name, quality AS value FROM labels UNION ALL SELECT doc_id, 'toxic', toxic FROM labels", lambda t: t.labels.unpivot("doc_id", ["quality", "toxic"], "name", "value"))
op("agg_having", "SELECT md5(text) AS h, count(*) AS n FROM documents GROUP BY 1 HAVING count(*) > 1", lambda t: t.documents.groupBy(F.md5(c("text").cast("binary")).alias("h")).agg(F.count("*").alias("n")).filter("n > 1"))
op("agg_stats", "SELECT round(stddev_samp(l_quantity), 4) AS sd, round(corr(l_quantity, l_extendedprice), 4) AS r FROM lineitem", lambda t: t.lineitem.agg(F.round(F.stddev_samp("l_quantity"), 4).alias("sd"), F.round(F.corr("l_quantity", "l_extendedprice"), 4).alias("r")))

# ---- windows -----------------------------------------------------------------------------
_W = "OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)"
_w = lambda: Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
_T = "OVER (PARTITION BY o_custkey ORDER BY o_orderpriority)"
_t = lambda: Window.partitionBy("o_custkey").orderBy("o_orderpriority")
for _name, _sql, _f, _win, _over in (
    ("row_number", "row_number()", lambda: F.row_number(), _w, _W), ("rank", "rank()", lambda: F.rank(), _t, _T), ("dense_rank", "dense_rank()", lambda: F.dense_rank(), _t, _T), ("ntile", "ntile(4)", lambda: F.ntile(4), _w, _W),
    ("percent_rank", "percent_rank()", lambda: F.percent_rank(), _t, _T), ("cume_dist", "cume_dist()", lambda: F.cume_dist(), _t, _T), ("nth", "nth_value(o_orderkey, 2)", lambda: F.nth_value("o_orderkey", 2), _w, _W)):
    op(f"win_{_name}", f"SELECT o_orderkey, {_sql} {_over} AS v FROM orders", lambda t, f=_f, win=_win: t.orders.select("o_orderkey", f().over(win()).alias("v")))
_e = lambda: Window.partitionBy("user_id").orderBy("ts", "event_id")
_E = "OVER (PARTITION BY user_id ORDER BY ts, event_id"
op("win_lag_lead", f"SELECT event_id, lag(event_id) {_E}) AS before, lead(event_id) {_E}) AS after FROM events", lambda t: t.events.select("event_id", F.lag("event_id").over(_e()).alias("before"), F.lead("event_id").over(_e()).alias("after")))
op("win_first_last", f"SELECT event_id, first_value(event_id) {_E} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS f, last_value(event_id) {_E} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS l FROM events",
   lambda t: t.events.select("event_id", F.first("event_id").over(_e().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("f"), F.last("event_id").over(_e().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("l")))
op("win_running", f"SELECT event_id, round(sum(value) {_E} ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), 4) AS v FROM events", lambda t: t.events.select("event_id", F.round(F.sum("value").over(_e().rowsBetween(Window.unboundedPreceding, 0)), 4).alias("v")))
op("win_moving", f"SELECT event_id, round(avg(value) {_E} ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS v FROM events", lambda t: t.events.select("event_id", F.round(F.avg("value").over(_e().rowsBetween(-2, 0)), 4).alias("v")))
op("win_range", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW) AS n FROM events",
   lambda t: t.events.select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy(F.unix_micros(c("ts").cast("timestamp"))).rangeBetween(-86_400_000_000, 0)).alias("n")))
op("win_sessionize", f"WITH g AS (SELECT event_id, user_id, ts, CASE WHEN ts - lag(ts) {_E}) <= INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events) SELECT event_id, sum(fresh) {_E} ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)::BIGINT AS session FROM g",
   lambda t: joins.sessionize(t.events.select("event_id", "user_id", "ts"), "user_id", "ts", "event_id", 1800).select("event_id", "session"))
op("win_latest_tag", f"SELECT doc_id, tag FROM (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY ts DESC, event_id DESC) AS k FROM ({corpus.tags_sql()})) WHERE k = 1",
   lambda t: corpus.review_tags(t.spark, t.sf_dir).withColumn("k", F.row_number().over(Window.partitionBy("doc_id").orderBy(c("ts").desc(), c("event_id").desc()))).filter("k = 1").select("doc_id", "tag"))

# ---- order, limits, sets -----------------------------------------------------------------
op("sort_global", "SELECT doc_id, n_chars FROM documents ORDER BY n_chars DESC, doc_id", lambda t: t.documents.select("doc_id", "n_chars").orderBy(c("n_chars").desc(), "doc_id"))
op("sort_nulls", "SELECT doc_id, toxic FROM documents LEFT JOIN labels USING (doc_id) ORDER BY toxic NULLS LAST, doc_id", lambda t: t.documents.join(t.labels, "doc_id", "left").select("doc_id", "toxic").orderBy(c("toxic").asc_nulls_last(), "doc_id"))
op("limit_offset", "SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 20 OFFSET 10", lambda t: t.orders.select("o_orderkey").orderBy("o_orderkey").offset(10).limit(20))
op("topk", "SELECT doc_id, n_chars FROM documents ORDER BY n_chars DESC, doc_id LIMIT 10", lambda t: t.documents.select("doc_id", "n_chars").orderBy(c("n_chars").desc(), "doc_id").limit(10))
op("topk_per_key", "SELECT source, doc_id FROM (SELECT *, row_number() OVER (PARTITION BY source ORDER BY n_chars DESC, doc_id) AS k FROM documents) WHERE k <= 3", lambda t: joins.longest_per_source(t.documents, 3).select("source", "doc_id"))
_A, _B = "SELECT text FROM documents WHERE lang = 'en'", "SELECT text FROM documents WHERE source IN ('src0', 'src1')"
_a = lambda t: t.documents.filter("lang = 'en'").select("text")
_b = lambda t: t.documents.filter("source IN ('src0', 'src1')").select("text")
for _name, _sql, _f in (("union", "UNION ALL", lambda t: _a(t).union(_b(t))), ("union_distinct", "UNION", lambda t: _a(t).union(_b(t)).distinct()), ("intersect", "INTERSECT", lambda t: _a(t).intersect(_b(t))),
                        ("intersect_all", "INTERSECT ALL", lambda t: _a(t).intersectAll(_b(t))), ("except", "EXCEPT", lambda t: _a(t).subtract(_b(t))), ("except_all", "EXCEPT ALL", lambda t: _a(t).exceptAll(_b(t)))):
    op(f"set_{_name}", f"SELECT md5(text) AS h FROM ({_A} {_sql} {_B})", lambda t, f=_f: f(t).select(F.md5(c("text").cast("binary")).alias("h")))
op("set_union_by_name", "SELECT doc_id, lang, NULL::INT AS toxic FROM documents UNION ALL SELECT doc_id, NULL, toxic FROM labels", lambda t: t.documents.select("doc_id", "lang").unionByName(t.labels.select("toxic", "doc_id"), allowMissingColumns=True))

# ---- functions ---------------------------------------------------------------------------
for _name, _sql, _expr, _table, _key in (
    ("str_case_trim", "upper(trim(p_name))", lambda: F.upper(F.trim("p_name")), "part", "p_partkey"),
    ("str_pad", "lpad(p_brand, 12, '*') || rpad(p_brand, 12, '-')", lambda: F.concat(F.lpad("p_brand", 12, "*"), F.rpad("p_brand", 12, "-")), "part", "p_partkey"),
    ("str_substring", "substr(text, 3, 17)", lambda: F.substring("text", 3, 17), "documents", "doc_id"),
    ("str_split", "len(string_split(text, ' '))::INT", lambda: F.size(F.split("text", " ")), "documents", "doc_id"),
    ("str_concat", "concat_ws('/', lang, source)", lambda: F.concat_ws("/", "lang", "source"), "documents", "doc_id"),
    ("str_locate", "strpos(text, 'the')::INT", lambda: F.locate("the", "text"), "documents", "doc_id"),
    ("str_replace", "md5(replace(text, 'th', 'TH'))", lambda: F.md5(F.replace(c("text"), lit("th"), lit("TH")).cast("binary")), "documents", "doc_id"),
    ("str_translate", "translate(p_type, 'AEIOU', '12345')", lambda: F.translate("p_type", "AEIOU", "12345"), "part", "p_partkey"),
    ("str_reverse", "reverse(p_name)", lambda: F.reverse("p_name"), "part", "p_partkey"),
    ("str_repeat", "repeat(p_brand, 3)", lambda: F.repeat("p_brand", 3), "part", "p_partkey"),
    ("str_regex_extract", "regexp_extract(text, '([A-Za-z]+), ([a-z]+)', 2)", lambda: F.regexp_extract("text", "([A-Za-z]+), ([a-z]+)", 2), "documents", "doc_id"),
    ("str_regex_all", "array_to_string(regexp_extract_all(text, '[0-9]{3,}'), '|')", lambda: F.array_join(F.regexp_extract_all("text", lit("[0-9]{3,}"), lit(0)), "|"), "documents", "doc_id"),
    ("str_regex_count", "len(regexp_extract_all(text, '[A-Z][a-z]+'))::INT", lambda: F.regexp_count("text", lit("[A-Z][a-z]+")), "documents", "doc_id"),
    ("str_regex_replace", "md5(regexp_replace(text, '[0-9]+', '#', 'g'))", lambda: F.md5(F.regexp_replace("text", "[0-9]+", "#").cast("binary")), "documents", "doc_id"),
    ("str_hash", "md5(text) || sha256(text)", lambda: F.concat(F.md5(c("text").cast("binary")), F.sha2(c("text").cast("binary"), 256)), "documents", "doc_id"),
    ("str_levenshtein", "levenshtein(p_name, p_type)::INT", lambda: F.levenshtein("p_name", "p_type"), "part", "p_partkey"),
    ("str_encode", "hex(encode(p_brand)) || base64(encode(p_brand))", lambda: F.concat(F.hex(F.encode("p_brand", "UTF-8")), F.base64(F.encode("p_brand", "UTF-8"))), "part", "p_partkey"),
    ("date_parts", "year(o_orderdate) * 10000 + month(o_orderdate) * 100 + day(o_orderdate)", lambda: (F.year("o_orderdate") * 10000 + F.month("o_orderdate") * 100 + F.day("o_orderdate")).cast("long"), "orders", "o_orderkey"),
    ("date_trunc", "CAST(date_trunc('month', o_orderdate) AS DATE)", lambda: F.trunc("o_orderdate", "month"), "orders", "o_orderkey"),
    ("date_diff", "date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE))::INT", lambda: F.date_diff(F.to_date("o_orderdate"), F.to_date(lit("1992-01-01"))), "orders", "o_orderkey"),
    ("date_add", "CAST(CAST(o_orderdate AS DATE) + INTERVAL 45 DAY AS DATE)", lambda: F.date_add(F.to_date("o_orderdate"), 45), "orders", "o_orderkey"),
    ("date_format", "strftime(o_orderdate, '%Y/%m/%d')", lambda: F.date_format("o_orderdate", "yyyy/MM/dd"), "orders", "o_orderkey"),
    ("date_parse", "CAST(strptime(strftime(o_orderdate, '%d-%m-%Y'), '%d-%m-%Y') AS DATE)", lambda: F.to_date(F.date_format("o_orderdate", "dd-MM-yyyy"), "dd-MM-yyyy"), "orders", "o_orderkey"),
    ("ts_epoch", "epoch_us(ts)", lambda: F.unix_micros(c("ts").cast("timestamp")), "events", "event_id"),
    ("ts_interval", "ts + INTERVAL 90 MINUTE", lambda: F.expr("ts + INTERVAL 90 MINUTES"), "events", "event_id"),
    ("math_round", "round(o_totalprice, -2) + floor(o_totalprice / 7) + ceil(o_totalprice / 11)", lambda: F.round("o_totalprice", -2) + F.floor(c("o_totalprice") / 7) + F.ceil(c("o_totalprice") / 11), "orders", "o_orderkey"),
    ("math_power_log", "round(sqrt(o_totalprice) + ln(o_totalprice) + pow(o_totalprice, 0.25), 6)", lambda: F.round(F.sqrt("o_totalprice") + F.log("o_totalprice") + F.pow("o_totalprice", lit(0.25)), 6), "orders", "o_orderkey"),
    ("math_mod", "o_orderkey % 7 + o_custkey % 11", lambda: c("o_orderkey") % 7 + c("o_custkey") % 11, "orders", "o_orderkey"),
    ("math_bits", "xor(o_orderkey & 255, o_custkey) | 1", lambda: c("o_orderkey").bitwiseAND(255).bitwiseXOR(c("o_custkey")).bitwiseOR(1), "orders", "o_orderkey"),
    ("math_try", "o_totalprice / nullif(o_orderkey % 3, 0)", lambda: F.try_divide(c("o_totalprice"), c("o_orderkey") % 3), "orders", "o_orderkey"),
    ("math_decimal", "CAST(CAST(o_totalprice AS DECIMAL(18,2)) * 3 AS DECIMAL(18,2))", lambda: (c("o_totalprice").cast("decimal(18,2)") * 3).cast("decimal(18,2)"), "orders", "o_orderkey"),
    ("json_path", "json_extract_string(props, '$.' || json_keys(props)[1])", lambda: F.element_at(F.map_values(F.from_json("props", "map<string,string>")), 1), "events", "event_id"),
    ("html_title", "regexp_extract(html, '<title>([^<]*)</title>', 1)", lambda: F.regexp_extract("html", "<title>([^<]*)</title>", 1), "pages", "page_id"),
    ("html_text", "md5(trim(regexp_replace(regexp_replace(html, '<[^>]*>', ' ', 'g'), '[ \\n]+', ' ', 'g')))", lambda: F.md5(F.trim(F.regexp_replace(F.regexp_replace("html", "<[^>]*>", " "), "[ \\n]+", " ")).cast("binary")), "pages", "page_id"),
    ("url_parts", "regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1)", lambda: F.parse_url("url", lit("HOST")), "pages", "page_id"),
    ("cond_case", "CASE WHEN n_chars < 500 THEN 'short' WHEN n_chars < 5000 THEN 'middle' ELSE 'long' END", lambda: F.when(c("n_chars") < 500, "short").when(c("n_chars") < 5000, "middle").otherwise("long"), "documents", "doc_id"),
    ("cond_greatest", "greatest(n_chars, 1000) - least(n_chars, 1000)", lambda: F.greatest("n_chars", lit(1000)) - F.least("n_chars", lit(1000)), "documents", "doc_id"),
    ("arr_transform", "array_to_string(list_transform(string_split(p_name, ' '), lambda x: upper(x)), '+')", lambda: F.array_join(F.transform(F.split("p_name", " "), lambda x: F.upper(x)), "+"), "part", "p_partkey"),
    ("arr_filter", "array_to_string(list_filter(string_split(p_name, ' '), lambda x: length(x) > 4), '+')", lambda: F.array_join(F.filter(F.split("p_name", " "), lambda x: F.length(x) > 4), "+"), "part", "p_partkey"),
    ("arr_aggregate", "round(list_sum(list_transform(embedding, lambda x: x::DOUBLE)), 5)", lambda: F.round(F.aggregate("embedding", lit(0.0), lambda a, x: a + x), 5), "embeddings", "vec_id"),
    ("arr_zip", "round(list_sum(list_transform(range(1, len(embedding)), lambda i: embedding[i]::DOUBLE * embedding[i + 1]::DOUBLE)), 5)",
     lambda: F.round(F.aggregate(F.zip_with(F.slice("embedding", lit(1), F.size("embedding") - 1), F.slice("embedding", lit(2), F.size("embedding") - 1), lambda x, y: x.cast("double") * y.cast("double")), lit(0.0), lambda a, x: a + x), 5), "embeddings", "vec_id"),
    ("arr_sets", "array_to_string(list_sort(list_distinct(string_split(p_type, ' '))), ',')", lambda: F.array_join(F.array_sort(F.array_distinct(F.split("p_type", " "))), ","), "part", "p_partkey"),
    ("arr_sort_slice", "array_to_string(list_sort(string_split(p_name, ' '))[1:2], ',')", lambda: F.array_join(F.slice(F.array_sort(F.split("p_name", " ")), 1, 2), ","), "part", "p_partkey"),
    ("arr_forall_exists", "len(list_filter(string_split(p_name, ' '), lambda x: length(x) > 2)) = len(string_split(p_name, ' ')) AND len(list_filter(string_split(p_name, ' '), lambda x: x LIKE 'b%')) > 0",
     lambda: F.forall(F.split("p_name", " "), lambda x: F.length(x) > 2) & F.exists(F.split("p_name", " "), lambda x: x.like("b%")), "part", "p_partkey"),
    ("arr_flatten", "array_to_string(flatten([string_split(p_name, ' '), string_split(p_type, ' ')]), ',')", lambda: F.array_join(F.flatten(F.array(F.split("p_name", " "), F.split("p_type", " "))), ","), "part", "p_partkey"),
    ("map_build", "p_brand || '=' || p_size", lambda: F.concat(F.element_at(F.map_keys(F.create_map("p_brand", "p_size")), 1), lit("="), F.element_at(F.map_values(F.create_map("p_brand", "p_size")), 1).cast("string")), "part", "p_partkey"),
    ("map_access", "p_size", lambda: F.try_element_at(F.map_from_arrays(F.array("p_brand"), F.array("p_size")), c("p_brand")), "part", "p_partkey"),
    ("map_filter", "CASE WHEN p_size > 20 THEN 1 ELSE 0 END", lambda: F.size(F.map_filter(F.create_map("p_brand", "p_size"), lambda k, v: v > 20)), "part", "p_partkey"),
):
    op(_name, f"SELECT {_key}, {_sql} AS v FROM {_table}", lambda t, e=_expr, tab=_table, k=_key: getattr(t, tab).select(k, e().alias("v")))
op("ts_bucket", "SELECT time_bucket(INTERVAL 15 MINUTE, ts) AS at, count(*) AS n FROM events GROUP BY 1", lambda t: t.events.groupBy(F.window(c("ts").cast("timestamp"), "15 minutes").alias("w")).agg(F.count("*").alias("n")).select(c("w.start").cast("timestamp_ntz").alias("at"), "n"))
op("cond_coalesce", "SELECT doc_id, coalesce(toxic, quality, -1) AS v FROM documents LEFT JOIN labels USING (doc_id)", lambda t: t.documents.join(t.labels, "doc_id", "left").select("doc_id", F.coalesce("toxic", "quality", lit(-1)).alias("v")))
op("arr_explode", "SELECT p_partkey, unnest(string_split(p_name, ' ')) AS w FROM part", lambda t: t.part.select("p_partkey", F.explode(F.split("p_name", " ")).alias("w")))
op("arr_posexplode", "SELECT p_partkey, i - 1 AS pos, string_split(p_name, ' ')[i] AS w FROM (SELECT *, unnest(range(1, len(string_split(p_name, ' ')) + 1)) AS i FROM part)", lambda t: t.part.select("p_partkey", F.posexplode(F.split("p_name", " ")).alias("pos", "w")))
op("vec_dot", "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 4) AS v FROM embeddings", lambda t: t.embeddings.select("vec_id", F.round(F.aggregate(F.zip_with("embedding", "embedding", lambda x, y: x.cast("double") * y.cast("double")), lit(0.0), lambda a, x: a + x), 4).alias("v")))
op("json_struct", "SELECT event_id, len(json_keys(props))::INT AS n FROM events", lambda t: t.events.select("event_id", F.size(F.from_json("props", "map<string,string>")).alias("n")))
op("json_emit", "SELECT n_nationkey, '{\"key\":' || n_nationkey || ',\"name\":\"' || n_name || '\"}' AS j FROM nation", lambda t: t.nation.select("n_nationkey", F.to_json(F.struct(c("n_nationkey").alias("key"), c("n_name").alias("name"))).alias("j")))
op("json_variant", "SELECT event_id, props IS NOT NULL AS ok FROM events", lambda t: t.events.select("event_id", F.try_parse_json("props").isNotNull().alias("ok")))
op("sample_hash_rank", "SELECT doc_id FROM documents ORDER BY md5(doc_id::VARCHAR), doc_id LIMIT 100", lambda t: t.documents.select("doc_id").orderBy(F.md5(c("doc_id").cast("string").cast("binary")), "doc_id").limit(100))
op("sample_stratified", "SELECT lang, count(*) AS n FROM documents WHERE ('0x' || substr(md5(doc_id::VARCHAR), 1, 4))::INT < CASE lang WHEN 'en' THEN 6554 ELSE 19661 END GROUP BY lang",
   lambda t: joins.stratified_sample(t.documents, "lang", {"en": 0.1}, 0.3, "doc_id").groupBy("lang").agg(F.count("*").alias("n")))
_PATHS = f"WITH RECURSIVE p AS ({corpus._parents()}), path AS (SELECT conv_id, turn, 1 AS depth FROM conversations WHERE turn = 0 UNION ALL SELECT c.conv_id, c.turn, path.depth + 1 FROM path JOIN p ON p.parent = path.turn JOIN conversations c ON c.conv_id = path.conv_id AND c.turn = p.turn) SELECT conv_id, turn, depth FROM path"


def _reply_paths(t: Tables) -> DataFrame:
    for limit in ("Level", "Row"):  # a long conversation has more levels, a large table more rows
        t.spark.conf.set(f"spark.sql.cteRecursion{limit}Limit", -1)
    return corpus.over_tables(t.spark, t.sf_dir, _PATHS)


op("cte_recursive", _PATHS, _reply_paths)


# ---- user-defined functions ---------------------------------------------------------------
_SUBJECTS = f"WITH mail AS ({corpus.mail_sql(corpus.DUCK)}) SELECT msg_id, trim(regexp_replace(regexp_replace(lower(subject), '^(?:\\s*(?:re|fw|fwd|aw|wg|sv|tr|rv|ref)\\s*(?:\\[[0-9]+\\])?\\s*:)+', ''), '[ \\t\\n\\r]+', ' ', 'g')) AS key FROM mail"
_mail = lambda t: corpus.mail(t.spark, t.sf_dir)
op("subject_builtin", _SUBJECTS, lambda t: _mail(t).select("msg_id", normalise_subject("subject").alias("key")))
op("udf_scalar", _SUBJECTS, lambda t: _mail(t).select("msg_id", extensions.subject_udf()("subject").alias("key")))
op("udf_pandas", _SUBJECTS, lambda t: _mail(t).select("msg_id", extensions.subject_pandas_udf()("subject").alias("key")))
op("udf_arrow", _SUBJECTS, lambda t: _mail(t).select("msg_id", extensions.subject_arrow_udf()("subject").alias("key")))
op("udf_iterator", _SUBJECTS, lambda t: _mail(t).select("msg_id", extensions.subject_iterator_udf()("subject").alias("key")))
op("map_in_arrow", "SELECT doc_id, octet_length(encode(text)) AS n_bytes FROM documents", lambda t: extensions.byte_lengths(t.documents))
op("apply_in_pandas", "SELECT source, doc_id, rank() OVER (PARTITION BY source ORDER BY n_chars DESC) AS r FROM documents", lambda t: extensions.rank_in_pandas(t.documents))
op("cogroup_compare", f"WITH g AS ({corpus.tags_sql()}), a AS (SELECT doc_id, min(tag) AS first FROM g WHERE reviewer < 'reviewer2' GROUP BY 1), b AS (SELECT doc_id, min(tag) AS second FROM g WHERE reviewer >= 'reviewer2' GROUP BY 1) SELECT doc_id, first, second FROM a FULL JOIN b USING (doc_id)",
   lambda t: extensions.compare_taggings(corpus.review_tags(t.spark, t.sf_dir).filter("reviewer < 'reviewer2'"), corpus.review_tags(t.spark, t.sf_dir).filter("reviewer >= 'reviewer2'")))
op("udtf_spans", "SELECT doc_id, count(*) AS n FROM (SELECT doc_id, unnest(regexp_extract_all(text, '[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\\.[A-Za-z0-9-]+)+')) FROM documents) GROUP BY doc_id", lambda t: extensions.spans_by_udtf(t.documents).groupBy("doc_id").agg(F.count("*").alias("n")))
op("udtf_segments", f"SELECT msg_id, count(*) AS n FROM ({corpus.gold_segment_sql()}) GROUP BY 1", lambda t: extensions.segments_by_udtf(_mail(t)).groupBy("msg_id").agg(F.count("*").alias("n")))
op("udaf_signature_merge", None, lambda t: extensions.merged_signatures(t.documents))
op("vec_cosine_topk", None, lambda t: extensions.cosine_topk(t.embeddings, 50, 5))
