"""Segments, concepts, threads, baselines, review, sources and streams."""

import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from groupreview.functions import segmenting
from groupreview.functions.subject import normalise_subject
from groupreview.operators import baselines, concepts, grouping, measures, review, search, sigindex, threads
from groupreview.operators.joins import range_join
from groupreview.plans import corpus, relational, workloads
from groupreview.session import read_table
from groupreview.sources import files, mbox
from groupreview.streaming import queries as streaming


def figure_index(spark):
    rows = [(i, k, ord(c), k == len(s) - 1, len(s)) for i, s in workloads.FIGURE_MAILS.items() for k, c in enumerate(reversed(s))]
    return spark.createDataFrame(rows, "msg_id long, idx int, seg_key long, is_root boolean, n_segments long")


def test_worked_thread_example(spark):
    index = figure_index(spark)
    assert {r.msg_id for r in threads.thread_of(index, [1]).collect()} == {1, 2, 3, 4, 5}
    assert {r.msg_id for r in threads.thread_of(index, [1], "any").collect()} == {1, 2, 3, 4, 5, 7}
    tree = {r.msg_id: r for r in threads.thread_tree(index, threads.all_threads(index)).collect()}
    assert {i: tree[i].parent_id for i in (1, 2, 3, 4, 5)} == {1: 5, 2: 1, 3: 4, 4: None, 5: 4}
    assert tree[6].is_virtual_root and not tree[4].is_virtual_root
    stats = {r.thread_id: (r.thread_size, r.height) for r in threads.thread_stats(threads.thread_tree(index, threads.all_threads(index))).collect()}
    assert stats[1] == (5, 4)


def test_trees_of_random_sets(spark):
    """Containment against every pair of sets, with gaps in the chains and equal sets."""
    r = np.random.default_rng(5)
    sets = {i: sorted(set(r.choice(9, r.integers(1, 7)).tolist())) for i in range(140)}
    rows = [(i, k, int(x), k == len(s) - 1, len(s)) for i, s in sets.items() for k, x in enumerate(s)]
    index = spark.createDataFrame(rows, "msg_id long, idx int, seg_key long, is_root boolean, n_segments long").cache()
    for threaded in (True, False):
        found = threads.all_threads(index).cache() if threaded else None
        group = {x.msg_id: x.thread_id for x in found.collect()} if threaded else dict.fromkeys(sets)
        got = {x.msg_id: (x.duplicate_of, x.contained) for x in threads.containment_parents(index, found).collect()}
        for i, s in sets.items():
            peers = [j for j in sets if group[j] == group[i]]
            same = min(j for j in peers if sets[j] == s)
            under = [(-len(sets[j]), j) for j in peers if set(sets[j]) < set(s)]
            assert got[i] == (same if same != i else None, min(under)[1] if under else None)
    pairs = {(x.big, x.small) for x in threads.containment_pairs(index, threads.all_threads(index)).collect()}
    root = {i: s[-1] for i, s in sets.items()}
    assert pairs == {(i, j) for i in sets for j in sets if i != j and root[i] == root[j] and set(sets[j]) <= set(sets[i])}


def test_deep_and_wide_threads_stay_linear(spark):
    """A chain of 300 mails and 3,000 replies to one root: rows grow with the segments."""
    chain = spark.range(1, 301).select(F.col("id").alias("msg_id"), F.explode(F.sequence(F.lit(1), F.col("id"))).alias("k"))
    wide = spark.range(1000, 4000).select(F.col("id").alias("msg_id"), F.explode(F.array(F.lit(1), F.col("id"))).alias("k"))
    rows = chain.unionByName(wide).select("msg_id", (-F.col("k")).cast("int").alias("idx"), F.col("k").cast("long").alias("seg_key"), (F.col("k") == 1).alias("is_root"), F.lit(1).cast("long").alias("n_segments"))
    index = rows.cache()
    tree = threads.thread_tree(index, threads.all_threads(index)).cache()
    assert {x.msg_id: x.parent_id for x in tree.collect()} == {1: None} | {i: i - 1 for i in range(2, 301)} | {i: 1 for i in range(1000, 4000)}
    assert tuple(threads.thread_stats(tree).first())[1:] == (3300, 300)


def test_near_threads_beat_subjects(spark, sf_dir):
    mail = corpus.mail(spark, "/root/testdata/sf0.01")
    gold = mail.select("msg_id", F.col("thread_key").alias("ref_id"))
    near = threads.all_threads(workloads.near_index(spark, "/root/testdata/sf0.01")).withColumnRenamed("thread_id", "leader_id")
    subject = threads.subject_threads(mail).withColumnRenamed("thread_id", "leader_id")
    scores = [measures.cluster_precision(g, gold).agg(F.sum(F.col("precision") * F.col("size")) / F.sum("size")).first()[0] for g in (near, subject)]
    assert scores[0] > 0.95 > scores[1]


@pytest.mark.parametrize("subject,key", [("Re: FW: AW: lunch", "lunch"), ("re[2]: Fwd:  Big   plan", "big plan"), ("Re:", ""), ("", ""), (None, ""), ("regarding: x", "regarding: x"), ("SV: TR: rv:ref: a", "a")])
def test_subjects(spark, subject, key):
    assert spark.createDataFrame([(subject,)], "s string").select(normalise_subject("s")).first()[0] == key


def test_block_parts(spark):
    text = "Dear Ann,\nplease see the file.\nRegards,\nBob\nSales\n----------\nsubject to attorney-client privilege"
    parts = spark.createDataFrame([(text,), ("only text",), ("",)], "t string").select(segmenting.block_parts(F.col("t")).alias("p")).select("p.*").collect()
    assert tuple(parts[0]) == ("Dear Ann,", "please see the file.", "Regards,", "Bob\nSales", "subject to attorney-client privilege")
    assert parts[1].content == "only text" and not any(parts[2])


def test_boundaries_of_other_languages(spark):
    body = "neu\n-----Ursprüngliche Nachricht-----\nVon: a@b\nBetreff: x\nalt\n\nAm 1.1.2024 schrieb Bob:\n> ganz alt\n> Le 2 mai, Ann a écrit :\n> > vieux"
    got = spark.createDataFrame([(1, body)], "msg_id long, body string").transform(segmenting.mail_segments).orderBy("idx").collect()
    assert [r.segment for r in got] == ["neu", "alt", "ganz alt", "vieux"]


def test_consolidation_laws(spark):
    held = F.array_compact(F.array(*(F.when(F.expr(f"(shiftright(id, {k}) & 1) = 1"), F.lit(c)) for k, c in enumerate(concepts.CONCEPTS))))
    df = spark.range(256).select("id", held.alias("c"))
    once = df.select("id", concepts.consolidate("c").alias("c"))
    assert once.select(concepts.consolidate("c").alias("d"), "c").filter("c <> d").isEmpty()
    rows = {r.id: r.c for r in once.collect()}
    bit = {c: 1 << k for k, c in enumerate(concepts.CONCEPTS)}
    assert rows[bit["privileged"] | bit["bulk"]] == ["privileged"]  # through the implied concept
    assert rows[bit["privileged"] | bit["legal"] | bit["confidential"]] == ["privileged"]
    assert df.select("id", concepts.consolidate("c", prefer="filter").alias("c")).filter(F.col("id") == (bit["privileged"] | bit["bulk"])).first().c == ["bulk", "legal"]


def test_mail_of_long_conversations(spark, tmp_path):
    turns = [(1, 160), (2, 40), (14, 6)]  # of conversation 14 only the two newest segments stay
    rows = [(c, t, "user", f"text {c} {t}.") for c, n in turns for t in range(n)]
    spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").write.parquet(str(tmp_path / "conversations.parquet"))
    above = lambda t: [] if t == 0 else [t - 2, *above(t - 2)] if t % 3 == 0 else [t - 1, *above(t - 1)]
    paths = {(c, t): [t, *above(t)] for c, n in turns for t in range(n)}
    mail = {(r.thread_key, r.turn): r for r in corpus.mail(spark, str(tmp_path)).collect()}
    assert mail.keys() == paths.keys()
    for (c, t), r in mail.items():
        texts = paths[c, t][:2] if c == 14 and t >= 4 else paths[c, t]
        assert r.parent_id == (None if t == 0 else c * 100000 + paths[c, t][1])
        assert [int(x) for x in re.findall(rf"text {c} (\d+)\.", r.body)] == texts
    assert {(r.conv_id, r.turn): r.depth for r in relational.ENTRIES["op_cte_recursive"][0](spark, str(tmp_path)).collect()} == {k: len(p) for k, p in paths.items()}


def test_concept_mail_keeps_whole_turns(spark, sf_dir):
    whole = {r.conv_id * 100000 + r.turn: r.text.replace("-", " ") for r in read_table(spark, sf_dir, "conversations").filter("(conv_id * 8 + turn) % 10 <> 7").collect()}
    bodies = {r.msg_id: r.body for r in corpus.concept_mail(spark, sf_dir).collect()}
    assert max(map(len, whole.values())) > 400 and all(t in bodies[i] for i, t in whole.items())


def test_rules_beat_naive_bayes_on_their_own_mail(spark, sf_dir):
    mail = corpus.concept_mail(spark, "/root/testdata/sf0.01").cache()
    gold = mail.select("msg_id", "split", F.explode(F.filter(F.split("gold_final", ","), lambda x: x != "")).alias("concept"))
    rules = concepts.annotate(mail).select("msg_id", "split", F.explode(concepts.consolidate("concepts")).alias("concept"))
    bayes = baselines.naive_bayes_one_vs_rest(mail.filter("split = 'train'"), mail.filter("split = 'test'"), gold.filter("split = 'train'").drop("split")).filter("predicted")
    of = lambda pred: measures.average(measures.prf_by_class(pred.select("msg_id", "concept"), gold.filter("split = 'test'").select("msg_id", "concept"))).first()
    assert of(rules.filter("split = 'test'")).f1 > of(bayes).f1


def test_naive_bayes_forms_agree(spark, sf_dir):
    mail = corpus.concept_mail(spark, sf_dir).cache()
    train, test = mail.filter("split = 'train'"), mail.filter("split = 'test'")
    gold = train.filter(F.contains("gold_final", F.lit("financial"))).select("msg_id", F.lit("financial").alias("concept"))
    counts = {r.msg_id: r.predicted for r in baselines.naive_bayes_one_vs_rest(train, test, gold).collect()}
    library = {r.msg_id: r.predicted for r in baselines.naive_bayes_ml(train, test, gold).collect()}
    assert sum(counts[i] == library[i] for i in library) >= 0.95 * len(library)


def test_agglomeration():
    rows = np.array([[1, 1, 1, 1], [1, 1, 1, 2], [5, 5, 5, 5], [5, 5, 5, 6], [9, 9, 9, 9]])
    for linkage in ("single", "complete", "average"):
        assert baselines.agglomerate(rows, 0.3, linkage).tolist() == [0, 0, 2, 2, 4]


def test_kmeans_finds_the_labels(spark, sf_dir):
    one = workloads.ENTRIES["kmeans_purity"][0](spark, sf_dir).first()
    df = read_table(spark, sf_dir, "embeddings")
    groups = baselines.kmeans_groups(df, max(2, df.select("label").distinct().count()))
    cells = {}
    for r in groups.join(df, "vec_id").collect():
        cells.setdefault(r.leader_id, []).append(r.label)
    assert one.purity == round(sum(max(c.count(x) for x in set(c)) for c in cells.values()) / df.count(), 6)
    assert sum(map(len, cells.values())) == df.count()


def test_cosine_searches_match_brute_force(spark, sf_dir):
    rows = read_table(spark, sf_dir, "embeddings").collect()
    ids, x = np.array([r.vec_id for r in rows]), np.array([r.embedding for r in rows], float)
    x /= np.maximum(np.linalg.norm(x, axis=1), 1e-12)[:, None]
    got = {}
    for r in relational.ENTRIES["op_vec_cosine_topk"][0](spark, sf_dir).collect():
        got.setdefault(r.query_id, []).append(r.cosine)
    assert set(got) == {int(i) for i in ids if i % 50 == 0}
    for q, found in got.items():
        every = x @ x[np.flatnonzero(ids == q)[0]]
        best = np.sort(every[ids != q])[::-1][: len(found)]
        assert len(found) == 5 and np.allclose(np.sort(found)[::-1], best, atol=1e-5)


def test_stream_index_lookup(spark, sf_dir):
    """Every arriving document finds itself and those that share nine signatures."""
    sigs = {r.doc_id: r.sigs for r in workloads.doc_signatures(spark, sf_dir).collect() if r.sigs}
    expect = {i: sum(sum(a == b for a, b in zip(s, t)) >= 9 for t in sigs.values()) for i, s in sigs.items()}
    assert {r.seed_id: r.n for r in streaming.ENTRIES["stream_index_lookup"][0](spark, sf_dir).collect()} == expect


def test_rabin_groups_are_the_plain_procedure(spark, sf_dir):
    sigs = {r.doc_id: r.sigs for r in workloads.doc_signatures(spark, sf_dir, family="rabin64", j=32).collect()}
    leaders, want = [], set()
    for i in sorted(sigs):
        if not any(sigs[i] and sigs[k] and sum(a == b for a, b in zip(sigs[i], sigs[k])) >= 5 for k in leaders):
            leaders.append(i)
    for k in leaders:
        want |= {(k, i) for i in sigs if i == k or sigs[i] and sigs[k] and sum(a == b for a, b in zip(sigs[i], sigs[k])) >= 5}
    assert {(r.leader_id, r.doc_id) for r in workloads.ENTRIES["near_duplicate_rabin64_50"][0](spark, sf_dir).collect()} == want


def test_measures_by_hand(spark):
    groups = spark.createDataFrame([(1, 1), (1, 2), (1, 3), (4, 4)], "leader_id long, msg_id long")
    ref = spark.createDataFrame([(1, "a"), (2, "a"), (3, "b"), (4, "b")], "msg_id long, ref_id string")
    assert {r.leader_id: r.precision for r in measures.cluster_precision(groups, ref).collect()} == {1: pytest.approx(1 / 3), 4: 1.0}
    r = measures.partition_agreement(groups, ref).first()
    assert (r.pair_recall, r.purity) == (0.5, 0.75) and r.adjusted_rand == pytest.approx(0.0)
    assert not measures.recovers(groups, ref).first()[0]
    scores = measures.precision_recall(spark.createDataFrame([(1, 1), (1, 2)], "q long, d long"), spark.createDataFrame([(1, 2), (1, 3), (2, 5)], "q long, d long"), ["q"], "d").orderBy("q").collect()
    assert (scores[0].precision, scores[0].recall) == (0.5, 0.5) and scores[1].precision is None


def test_search_language(spark):
    docs = spark.createDataFrame([(1, "a b", "en"), (2, "a c", "de"), (3, "b c", "en"), (4, "d", "en")], "doc_id long, text string, lang string")
    index = baselines.inverted_index(docs)
    find = lambda q: sorted(r.doc_id for r in search.search(index, docs, q).collect())
    assert find("a") == [1, 2] and find("a AND NOT c") == [1] and find("a OR d") == [1, 2, 4] and find("NOT a") == [3, 4] and find("lang:en (b OR c)") == [1, 3]
    for bad in ("", "(a", "a )", "AND a"):
        with pytest.raises(ValueError):
            search.parse(bad)


def test_assignment_is_whole_and_balanced(spark):
    groups = spark.range(2000).select((F.col("id") % 700).alias("leader_id"), F.col("id").alias("doc_id"))
    got = review.assign_groups(groups, 7)
    assert got.count() == 700 and got.select("leader_id").distinct().count() == 700
    loads = [r.n for r in got.groupBy("reviewer").agg(F.sum("size").alias("n")).collect()]
    assert len(loads) == 7 and max(loads) < 1.5 * min(loads)


def test_exports(spark, sf_dir, tmp_path):
    docs, tags = read_table(spark, sf_dir, "documents"), corpus.review_tags(spark, sf_dir)
    review.export_tagged(docs, tags, "privileged", str(tmp_path / "out"))
    expect = docs.join(review.latest_tags(tags).filter("tag = 'privileged'"), "doc_id", "left_semi")
    assert {tuple(r) for r in spark.read.parquet(str(tmp_path / "out")).collect()} == {tuple(r) for r in expect.collect()}


def test_file_sources_round_trip(spark, sf_dir, tmp_path):
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    rows = {tuple(r) for r in docs.collect()}
    files.write_json(docs, str(tmp_path / "json"))
    files.write_csv(docs, str(tmp_path / "csv"))
    docs.write.orc(str(tmp_path / "orc"))
    schema = "doc_id long, text string, lang string"
    assert {tuple(r) for r in files.read_json(spark, str(tmp_path / "json"), schema).drop(files.BAD_COLUMN).collect()} == rows
    assert {tuple(r) for r in files.read_csv(spark, str(tmp_path / "csv"), schema).drop(files.BAD_COLUMN).collect()} == rows
    assert {tuple(r) for r in files.read_orc(spark, str(tmp_path / "orc")).collect()} == rows
    (tmp_path / "bad.json").write_text('{"doc_id": 1, "text": "a", "lang": "en"}\n{"doc_id": \n')
    bad = files.read_json(spark, str(tmp_path / "bad.json"), schema).cache()
    assert bad.count() == 2 and bad.filter(F.col(files.BAD_COLUMN).isNotNull()).count() == 1
    assert files.read_json(spark, str(tmp_path / "bad.json"), schema, "DROPMALFORMED").count() == 1
    (tmp_path / "t.txt").write_text("x\ny\n")
    assert files.read_text(spark, str(tmp_path / "t.txt")).count() == 2 and files.read_text(spark, str(tmp_path / "t.txt"), whole=True).count() == 1


def test_partitioned_and_bucketed_sinks(spark, sf_dir, tmp_path):
    docs = read_table(spark, sf_dir, "documents")
    at = str(tmp_path / "by_lang")
    files.write_partitioned(docs, at, ["lang"])
    files.write_partitioned(docs.filter("lang = 'de'").limit(1), at, ["lang"])
    after = spark.read.parquet(at)
    assert after.filter("lang = 'de'").count() == 1 and after.filter("lang = 'en'").count() == docs.filter("lang = 'en'").count()
    plan = after.filter("lang = 'de'")._jdf.queryExecution().toString()
    assert "PartitionFilters: [isnotnull(lang" in plan
    a = files.write_bucketed(docs.select("doc_id", "lang"), "bucketed_docs", str(tmp_path / "b"), ["doc_id"], 4)
    b = files.write_bucketed(read_table(spark, sf_dir, "labels"), "bucketed_labels", str(tmp_path / "c"), ["doc_id"], 4)
    joined = a.hint("merge").join(b, "doc_id")
    assert "Exchange hashpartitioning" not in joined._jdf.queryExecution().executedPlan().toString()
    assert joined.count() == read_table(spark, sf_dir, "labels").count()
    for t in ("bucketed_docs", "bucketed_labels"):
        spark.sql(f"DROP TABLE {t}")


def test_mbox(spark, tmp_path):
    text = "From a@b Mon Jan 1\nFrom: Ann <a@b>\nTo: c@d\nSubject: one\nMessage-ID: <1>\n\nhello\n>From the start\n\nFrom x@y Tue\nFrom: x@y\nSubject: =?utf-8?q?zw=C3=B6lf?=\n\n\nFrom z@z Wed\n\n"
    (tmp_path / "a.mbox").write_text(text)
    (tmp_path / "b.mbox").write_text("From q@q Thu\nSubject: last\n\nx\n")
    mbox.register(spark)
    rows = spark.read.format("mbox").load(str(tmp_path)).orderBy("file", "number").collect()
    assert [r.subject for r in rows] == ["one", "zwölf", None, "last"]
    assert rows[0].body.split("\n")[:2] == ["hello", "From the start"] and rows[0].message_id == "<1>"


def test_range_join_edges(spark):
    points = spark.createDataFrame([(0,), (9,), (10,), (25,)], "v long")
    ranges = spark.createDataFrame([(1, 0, 10), (2, 10, 26), (3, 9, 11)], "r int, lo long, hi long")
    assert sorted(tuple(x) for x in range_join(points, ranges, "v", "lo", "hi", 7).select("v", "r").collect()) == [(0, 1), (9, 1), (9, 3), (10, 2), (10, 3), (25, 2)]


def test_incremental_cover_equals_batch(spark, sf_dir):
    got = {(r.leader_id, r.msg_id) for r in streaming.incremental_cover(spark, sf_dir).collect()}
    batch = grouping.greedy_cover_groups(workloads.template_signatures(spark, sf_dir), 5, 10, "msg_id", membership="partition")
    assert got == {(r.leader_id, r.msg_id) for r in batch.collect()}


def test_late_rows_are_dropped(spark):
    t = lambda s: f"2024-01-01 {s}"
    path = streaming.new_path(spark, "late")
    for rows in ([t("00:10:00"), t("00:20:00")], [t("03:00:00")], [t("03:01:00")], [t("00:15:00")], [t("06:00:00")], [t("09:00:00")]):
        spark.createDataFrame([(x,) for x in rows], "ts string").select(F.to_timestamp("ts").alias("ts")).coalesce(1).write.mode("append").parquet(path)
    stream = spark.readStream.schema("ts timestamp").option("maxFilesPerTrigger", 1).parquet(path)
    out = streaming.late_rows(stream, "30 minutes", "1 hour").collect()
    assert sorted((str(r.start), r.n) for r in out)[0] == ("2024-01-01 00:00:00", 2)


def test_custom_state(spark, sf_dir):
    mail = corpus.mail(spark, sf_dir).select("msg_id", "body")
    stream = streaming.folder_stream(spark, mail, "mail", 3, "msg_id").select("msg_id", streaming.root_key("body").alias("root")).filter("root IS NOT NULL")
    got = streaming.drain_updates(streaming.custom_thread_state(stream), "root")
    expect = {(r.thread_id, r["size"]) for r in streaming.thread_state(spark, sf_dir).collect()}
    assert {(r.thread_id, r["size"]) for r in got.collect()} == expect


def test_plans(spark, sf_dir):
    mode = spark._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted")
    explain = lambda df: df._jdf.queryExecution().explainString(mode)
    scan = explain(workloads.ENTRIES["label_counts"][0](spark, sf_dir))
    assert "ReadSchema" in scan
    from groupreview.plans import relational

    pruned = explain(relational.ENTRIES["op_scan_pruned"][0](spark, sf_dir))
    assert "ReadSchema: struct<doc_id:bigint,lang:string>" in pruned
    pushed = explain(relational.ENTRIES["op_scan_pushdown"][0](spark, sf_dir))
    assert "PushedFilters: [IsNotNull" in pushed and "LessThan(l_quantity,10" in pushed
    staged = explain(relational.ENTRIES["op_agg_partial_final"][0](spark, sf_dir))
    assert "partial_count" in staged
    allowed = {"op_join_theta", "op_join_cross", "op_subquery_scalar"}
    for name in ("op_join_range", "op_join_interval", "op_join_asof", "op_join_skew", "op_join_self_posting"):
        assert name in allowed or "NestedLoop" not in explain(relational.ENTRIES[name][0](spark, sf_dir)) and "Cartesian" not in explain(relational.ENTRIES[name][0](spark, sf_dir))


def test_all_but_one_counts_need_no_pairs(spark):
    rng = random.Random(3)
    rows = [(i, None if i % 11 == 0 else [rng.randint(0, 2) for _ in range(5)]) for i in range(300)] + [(i, [7] * 5) for i in range(300, 900)]
    sigs = spark.createDataFrame(rows, "doc_id long, sigs array<long>")
    known = [s for _, s in rows if s]
    want = {i: sum(sum(a == b for a, b in zip(s, t)) >= 4 for t in known) for i, s in rows if s}
    index = sigindex.build_count_index(sigs)
    assert {r.seed_id: r.n for r in sigindex.count_all_but_one(index, sigs.withColumnRenamed("doc_id", "seed_id")).collect()} == want
    assert index.filter("pos = -1").count() == len({tuple(s) for s in known})
