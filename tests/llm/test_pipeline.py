"""The corpus pipeline, stage by stage, against brute force."""

import pathlib

import corpus_pipeline
from groupreview.llm import suffixes, toxicity
from groupreview.llm.common import materialize, read_table, shared_dir
from tests.llm.test_operators import brute_links, brute_repeats


def test_stages_take_effect(spark, sf_dir):
    docs = read_table(spark, sf_dir, "documents")
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["toxicity", "near_duplicates", "repeated_strings", "decontamination", "pieces"]
    at = {}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = materialize(stage(spark, docs, sf_dir), name)
        assert out.columns == docs.columns
        at[name] = (docs, out)
        docs = out
    rows = lambda df: [(r.doc_id, r.text, r.lang, r.source) for r in df.collect()]
    before, after = at["toxicity"]
    scored = toxicity.toxicity(before, read_table(spark, sf_dir, "labels"))
    assert {r.doc_id for r in scored.collect() if not r.predicted} == {r[0] for r in rows(after)}
    before, after = at["near_duplicates"]
    assert {i for i, _, root in brute_links(rows(before)) if i == root} == {r[0] for r in rows(after)}
    before, after = at["repeated_strings"]
    expect = {i: n - gone for i, n, gone, _, _ in brute_repeats(rows(before))}
    assert {r[0]: len(r[1].encode()) for r in rows(after)}.keys() == expect.keys()
    assert all(expect[r[0]] - 6 <= len(r[1].encode()) <= expect[r[0]] for r in rows(after))
    items = [r.text.lower().split() for r in read_table(spark, sf_dir, "benchmark").collect()]
    grams = lambda w: {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))}
    before, after = at["decontamination"]
    items = [grams(w) for w in items if w]
    clean = set()
    for i, text, *_ in rows(before):
        own = grams(text.lower().split())
        if not any(4 * len(own & g) >= 3 * len(g) for g in items):
            clean.add(i)
    assert clean == {r[0] for r in rows(after)}
    final = corpus_pipeline.STAGES[-1][1](spark, docs, sf_dir)
    assert final.count() == docs.count() and not final.filter("not round_trip").count()


def test_empty_documents(spark, sf_dir):
    docs = read_table(spark, sf_dir, "documents").filter("false")
    for _, stage in corpus_pipeline.STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), "empty")
    assert docs.count() == 0


def test_suffix_stage_keeps_columns(spark, sf_dir):
    docs = read_table(spark, sf_dir, "documents")
    cut = suffixes.remove_repeats(docs, texts=True, keep=("lang",))
    assert {(r.doc_id, r.keep_lang) for r in cut.collect()} == {(r.doc_id, r.lang) for r in docs.collect()}


def test_rows_without_an_id_stay(spark):
    docs = spark.createDataFrame([(None, "a"), (None, "b"), (1, "c"), (2, "d")], "doc_id long, text string")
    gone = spark.createDataFrame([(None,), (1,)], "gone_id long")
    assert {r.text for r in corpus_pipeline._without(docs, gone, "null").collect()} == {"a", "b", "d"}


def test_run_leaves_one_folder(spark, sf_dir):
    fs = lambda: {p.name for p in pathlib.Path(shared_dir(spark).removeprefix("file://")).glob("groupreview-*")}
    tables, before = {t.name for t in spark.catalog.listTables()}, fs()
    out = corpus_pipeline.run(spark, sf_dir)
    assert out.count() > 50 and not out.filter("not round_trip").count()
    assert len(fs() - before) == 1 and {t.name for t in spark.catalog.listTables()} == tables
