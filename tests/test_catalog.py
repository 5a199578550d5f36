"""Registered queries against their SQL twins at the smallest size."""

import pytest
from pyspark.sql import functions as F

from groupreview import catalog
from groupreview.operators import concepts
from groupreview.plans import relational, studies, workloads
from groupreview.streaming import queries as streaming
from tests.compare import duck_rows, spark_rows

QUICK = ["near_duplicate_groups_50", "near_duplicate_rounds_50", "group_classes", "template_slots", "cluster_precision_light_j16_50", "cluster_precision_heavy_j4_10", "mail_segments", "mail_segment_counts", "quoted_headers",
         "thread_tree_near", "thread_stats_near", "thread_members", "thread_by_containment_near", "containment_pairs_near", "segment_signatures", "thread_profile", "thread_scores_50", "thread_tree", "thread_stats", "thread_of_root", "thread_of_any", "thread_prf_exact_50", "thread_prf_subject_50", "pooled_truth", "concept_hits", "concepts_consolidated", "consolidation_reduce", "consolidation_expand", "concept_prf",
         "naive_bayes_counts", "search_boolean", "tag_conflicts", "named_entities", "resemblance_pairs", "at_least_positional", "at_least_bare_values", "regroup_seed", "thread_figure", "sig_vectors", "language_votes"]


@pytest.mark.parametrize("name", sorted(n for n, (_, sql) in relational.ENTRIES.items() if sql))
def test_relational(spark, sf_dir, duck, name):
    query, sql = relational.ENTRIES[name]
    assert spark_rows(query(spark, sf_dir)) == duck_rows(duck, sql)


@pytest.mark.parametrize("name", QUICK)
def test_workload(spark, sf_dir, duck, name):
    query, sql = workloads.ENTRIES[name]
    assert spark_rows(query(spark, sf_dir)) == duck_rows(duck, sql)


@pytest.mark.parametrize("name", sorted(studies.ENTRIES))
def test_study(spark, sf_dir, duck, name):
    query, sql = studies.ENTRIES[name]
    assert spark_rows(query(spark, sf_dir)) == duck_rows(duck, sql)


@pytest.mark.parametrize("name", sorted(n for n, (_, sql) in streaming.ENTRIES.items() if sql))
def test_streaming(spark, sf_dir, duck, name):
    query, sql = streaming.ENTRIES[name]
    assert spark_rows(query(spark, sf_dir)) == duck_rows(duck, sql)


def test_contract(spark):
    import __spark_entry__ as contract

    assert contract.entry(spark).columns == ["leader_id", "doc_id", "n_match"]
    assert set(catalog.oracle_sql()) <= set(catalog.queries())
    assert set(contract.oracle_sql()) <= set(contract.queries())


def test_a_wrong_answer_fails(spark, sf_dir, duck):
    query, sql = workloads.ENTRIES["exact_groups"]
    right = query(spark, sf_dir)
    assert spark_rows(right) == duck_rows(duck, sql)
    assert spark_rows(right.withColumn("leader_id", right.leader_id + 1)) != duck_rows(duck, sql)


@pytest.mark.parametrize("name", ["chance_agreement", "chance_any_positions", "consolidation_reduce", "consolidation_expand", "consolidation_none", "thread_figure"])
def test_reads_a_given_table(spark, sf_dir, duck, name):
    query, sql = catalog.ENTRIES[name]
    rows = spark_rows(query(spark, sf_dir))
    assert rows == duck_rows(duck, sql) and rows[1]
    assert any(f"{t}" in sql for t in ("documents", "conversations"))


@pytest.mark.parametrize("mode", ["reduce", "expand", "none"])
def test_every_set_of_concepts(spark, duck, mode):
    bit = {c: f"(s >> {k}) & 1 = 1" for k, c in enumerate(concepts.CONCEPTS)}
    held = F.array_compact(F.array(*(F.when(F.expr(f"(shiftright(id, {k}) & 1) = 1"), F.lit(c)) for k, c in enumerate(concepts.CONCEPTS))))
    got = spark.range(256).select(F.col("id").alias("s"), F.array_join(concepts.consolidate(held, mode), ",").alias("concepts"))
    assert spark_rows(got) == duck_rows(duck, f"SELECT s::BIGINT AS s, {workloads._consolidated_sql(mode, bit)} AS concepts FROM range(0, 256) t(s)")
