"""Sequences, fingerprint families, signatures and cover groups."""

import hashlib
import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from groupreview.functions import fingerprint
from groupreview.functions.shingles import BLOCK, char_sequences, count_sequences
from groupreview.operators import grouping, sigindex, signatures

EDGE = {1: "", 2: None, 3: "a", 4: "x" * 19, 5: "y" * 20, 6: "abcdefghijklmnopqrstu", 7: "é😀ü" * 12, 8: "z" * 100, 9: "".join(chr(97 + i % 26) for i in range(3 * BLOCK + 7))}


@pytest.fixture(scope="module")
def edge(spark):
    return spark.createDataFrame(list(EDGE.items()), "doc_id long, text string")


def sequences(t, n=20):
    return [t[i : i + n] for i in range(max(len(t) - n, 0) + 1)] if t else []


def test_sequences(edge):
    got = {}
    for r in char_sequences(edge, "text", distinct=False).collect():
        got.setdefault(r.doc_id, []).append(r.seq)
    assert {k: sorted(v) for k, v in got.items()} == {k: sorted(sequences(t)) for k, t in EDGE.items() if t}
    assert {r.doc_id for r in char_sequences(edge, "text", short="skip").select("doc_id").collect()} == {k for k, t in EDGE.items() if t and len(t) >= 20}


def plain_signatures(t, n, j):
    if not t:
        return None
    base = [int(hashlib.md5(s.encode()).hexdigest()[:15], 16) for s in sequences(t)]
    return [min(b ^ c for b in base) & ((1 << j) - 1) for c in fingerprint.xor_constants(n)]


@pytest.mark.parametrize("n,j", [(1, 1), (10, 16), (3, 60)])
def test_xor_signatures(edge, n, j):
    got = {r.doc_id: r.sigs for r in signatures.compute_signatures(edge, n=n, j=j).collect()}
    assert got == {k: plain_signatures(t, n, j) for k, t in EDGE.items()}


@given(st.binary(min_size=1, max_size=40))
@settings(max_examples=60, deadline=None)
def test_rabin_is_long_division(data):
    table = fingerprint.rabin64([data, b"other text"], 2)
    for k, p in enumerate(fingerprint.polynomials(2)):
        assert int(table[k, 0]) == fingerprint.rabin_remainder(data, p)


def test_polynomials_are_irreducible():
    small = [p for p in range(16, 32) if fingerprint.irreducible(p)]
    products = {a for a in range(16, 32) for x in range(2, 16) if fingerprint._mod(a, x) == 0}
    assert small == [p for p in range(16, 32) if p not in products]


@pytest.mark.parametrize("family", ["rabin64", "affine64"])
def test_numpy_families_take_the_unsigned_minimum_first(edge, family):
    make = getattr(fingerprint, family)
    got = {r.doc_id: r.sigs for r in signatures.compute_signatures(edge, n=4, j=16, family=family).collect()}
    for k, t in EDGE.items():
        if not t:
            assert got[k] is None
        else:
            values = make([s.encode() for s in sequences(t)], 4)
            assert got[k] == [int(v.min()) & 0xFFFF for v in values]


def test_native_family_is_unsigned(edge, spark):
    got = {r.doc_id: r.sigs for r in signatures.compute_signatures(edge, n=3, j=64, family="native64").collect()}
    seqs = char_sequences(edge, "text", distinct=False)
    every = seqs.select("doc_id", *(F.xxhash64("seq", F.lit(i)).alias(f"v{i}") for i in range(3))).collect()
    for k, t in EDGE.items():
        if t:
            for i in range(3):
                least = min((r[f"v{i}"] % (1 << 64) for r in every if r.doc_id == k))
                assert got[k][i] % (1 << 64) == least


def test_union_has_the_minimum(edge, spark):
    a, b = "one text that is long enough to have sequences", "another text, also of a good length for it"
    df = spark.createDataFrame([(1, a), (2, b)], "doc_id long, text string")
    x, y = (r.sigs for r in signatures.compute_signatures(df, j=60).orderBy("doc_id").collect())
    both = [min(int(hashlib.md5(s.encode()).hexdigest()[:15], 16) ^ c for s in sequences(a) + sequences(b)) for c in fingerprint.xor_constants(10)]
    assert both == [min(p, q) for p, q in zip(x, y)]


def test_thresholds_and_chance():
    assert [signatures.min_match_of(p, 10) for p in (90, 70, 50, 30, 10, 1)] == [9, 7, 5, 3, 1, 1]
    with pytest.raises(ValueError):
        signatures.min_match_of(0, 10)
    assert signatures.chance_given_positions(4, 3) == 2.0**-12
    rng = np.random.default_rng(0)
    same = (rng.integers(0, 4, (40_000, 5)) == rng.integers(0, 4, (40_000, 5))).sum(axis=1)
    assert abs((same >= 2).mean() - signatures.chance_at_least(5, 2, 2)) < 0.01


def plain_cover(sigs, m, membership="overlap"):
    covered, out = set(), set()
    for i in sorted(sigs):
        if i in covered:
            continue
        near = {d for d, s in sigs.items() if sum(a == b for a, b in zip(s, sigs[i])) >= m}
        out |= {(i, d) for d in near if membership == "overlap" or d not in covered}
        covered |= near
    return out


@pytest.fixture(scope="module")
def random_sigs(spark):
    rng = random.Random(3)
    rows = {i: [rng.randint(0, 3) for _ in range(6)] for i in range(120)}
    rows |= {200 + i: rows[i] for i in range(10)}
    return rows, spark.createDataFrame(list(rows.items()), "doc_id long, sigs array<long>")


@pytest.mark.parametrize("m", [1, 2, 3, 4, 6])
@pytest.mark.parametrize("strategy", ["buckets", "rounds", "sequential"])
def test_strategies_agree_with_the_plain_procedure(random_sigs, m, strategy):
    rows, df = random_sigs
    for membership in ("overlap", "partition"):
        got = grouping.greedy_cover_groups(df, m, 6, strategy=strategy, membership=membership).collect()
        assert {(r.leader_id, r.doc_id) for r in got} == plain_cover(rows, m, membership)
        assert all(r.n_match == sum(a == b for a, b in zip(rows[r.leader_id], rows[r.doc_id])) for r in got)


def test_groups_do_not_depend_on_partitions(random_sigs):
    rows, df = random_sigs
    a = {tuple(r) for r in grouping.greedy_cover_groups(df.repartition(7), 3, 6).collect()}
    assert a == {tuple(r) for r in grouping.greedy_cover_groups(df.coalesce(1), 3, 6).collect()}
    larger = grouping.greedy_cover_groups(df, 3, 6, order_by="hash").select("doc_id").distinct().count()
    assert larger == len(rows)


def test_cover_and_overlap_triples(spark):
    df = spark.createDataFrame([(1, [1, 2, 3, 4]), (2, [1, 2, 9, 9]), (3, [8, 8, 3, 4]), (4, None)], "doc_id long, sigs array<long>")
    got = {(r.leader_id, r.doc_id) for r in grouping.greedy_cover_groups(df, 2, 4).collect()}
    assert got == {(1, 1), (1, 2), (1, 3), (4, 4)}  # 2 and 3 share nothing
    chain = spark.createDataFrame([(1, [1, 2, 0, 0]), (2, [1, 2, 3, 4]), (3, [7, 7, 3, 4])], "doc_id long, sigs array<long>")
    assert {(r.leader_id, r.doc_id) for r in grouping.greedy_cover_groups(chain, 2, 4).collect()} == {(1, 1), (1, 2), (3, 3), (3, 2)}


def test_regroup_shrinks_with_the_threshold(random_sigs):
    _, df = random_sigs
    index = sigindex.build_signature_index(df)
    before = None
    for m in range(1, 7):
        now = {r.doc_id for r in sigindex.regroup(index, df, [0], m).collect()}
        assert 0 in now and (before is None or now <= before)
        before = now


def test_bucketed_index(spark, random_sigs, tmp_path):
    _, df = random_sigs
    table = sigindex.build_signature_index(df, table="signature_index_test", path=str(tmp_path / "index"))
    assert {tuple(r) for r in table.collect()} == {tuple(r) for r in sigindex.build_signature_index(df).select(*table.columns).collect()}
    spark.sql("DROP TABLE signature_index_test")


def test_sequences_are_counted_without_a_row_each(spark):
    rows = [(1, "ab" * 300), (2, None), (3, ""), (4, "short"), (5, "é😀" + "x" * 60), (6, "a" * 30), (6, "a" * 40 + "b"), (None, "c" * 25), (None, "c" * 30), (7, "long one " * 40), (8, "y" * 20)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    want = {}
    for i, t in rows:
        if t:
            want.setdefault(i, []).extend(t[k : k + 20] for k in range(max(len(t) - 19, 1)))
    for whole in (1 << 20, 300):
        got = count_sequences(df, "text", whole=whole)
        assert {r.doc_id: (r.n_sequences, r.n_distinct) for r in got.collect()} == {i: (len(s), len(set(s))) for i, s in want.items()}
        assert got.count() == len(want)
    few = count_sequences(df.filter("doc_id = 1"), "text")
    few.collect()
    assert "MapInArrow" in few._jdf.queryExecution().executedPlan().toString()
