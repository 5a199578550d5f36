"""The corpus operators against their SQL twins, brute force and odd inputs."""

import hashlib
import json
import random
import zlib

import duckdb
import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from groupreview.llm import chat, decontamination, langid, minhash, pieces, quality_rules, registry, sharding, suffixes, textarrays, toxicity, warc
from groupreview.llm.common import read_table
from groupreview.llm.textarrays import shingle_set, text_words
from tests.compare import duck_rows, spark_rows

#: Columns that operators use inside; an input may have them too.
CLASHING = ["h", "w", "t", "s", "key", "cid", "rank", "cell", "point", "part", "chunk", "ids", "body", "score", "host_rate", "n", "copies", "gone_id"]


def documents(spark, rows):
    """(doc_id, text, lang, source) rows with clashing extra columns."""
    df = spark.createDataFrame([(i, t, g, s, None if t is None else len(t)) for i, t, g, s in rows], "doc_id long, text string, lang string, source string, n_chars long")
    return df.withColumns({c: F.lit("x") for c in CLASHING})


def odd_rows():
    r = random.Random(5)
    word = lambda: "".join(r.choice("abcdeé ñ") for _ in range(r.randint(1, 6)))
    base = " ".join(word() for _ in range(120))
    rows = [(1, None, None, None), (2, "", "en", "a"), (3, "   \n\t ", "en", None), (4, "one", "en", "a"), (5, base, "en", "a"), (6, base, "fr", "b"), (6, base, "fr", "b"),
            (None, base, "en", "a"), (None, None, None, None), (8, base[:300] + " changed words here " + base[300:], "en", "a"), (9, "x" * 5000, "en", "c"), (10, (base + " ") * 40, "en", "c"),
            (11, "a b c\nd e f\na b c\n\na b c", "en", "c"), (12, "\x0b\x0c w\x0bw w\x0cw w w", "en", "c"), (13, "é😀 ü" * 30, None, "a"), (14, base[100:400], "de", "d")]
    return rows


@pytest.fixture(scope="module")
def odd(spark):
    return documents(spark, odd_rows()).cache()


@pytest.fixture(scope="module")
def empty(spark):
    return documents(spark, [(1, "x", "en", "a")]).filter("false")


@pytest.mark.parametrize("name", sorted(registry.oracle_sql()))
def test_sql_twin(spark, sf_dir, duck, name):
    assert spark_rows(registry.queries()[name](spark, sf_dir)) == duck_rows(duck, registry.oracle_sql()[name])


def _odd_duck(rows):
    con = duckdb.connect()
    con.execute("CREATE TABLE documents(doc_id BIGINT, text VARCHAR, lang VARCHAR, source VARCHAR, n_chars BIGINT)")
    con.executemany("INSERT INTO documents VALUES (?, ?, ?, ?, 0)", rows)
    return con


def test_quality_rules_on_odd_rows(odd, empty):
    rows = [r for r in odd_rows() if r[0] is not None]
    rows = list({r[0]: r for r in rows}.values())  # the twin numbers rows by doc_id
    con = _odd_duck(rows)
    got = odd.filter("doc_id is not null").dropDuplicates(["doc_id"])
    assert spark_rows(quality_rules.apply_rules(got)) == duck_rows(con, quality_rules.ORACLE)
    assert quality_rules.apply_rules(odd).count() == len(odd_rows())
    assert quality_rules.apply_rules(empty).count() == 0


def test_bad_host_takes_its_documents_along(spark):
    good = " ".join(f"w{i}" for i in range(80))
    rows = [(i, "short", "en", "bad") for i in range(40)] + [(100, good, "en", "bad")] + [(200 + i, good, "en", f"h{i % 4}") for i in range(80)]
    kept = {r.doc_id: r.kept for r in quality_rules.apply_rules(documents(spark, rows)).collect()}
    assert not kept[100] and all(kept[200 + i] for i in range(80))


def test_repeats_whose_prefixes_clash(spark, monkeypatch):
    """With few prefix bits nearly all windows share a prefix, so whole hashes decide."""
    r = random.Random(8)
    rows = [(i, " ".join(r.choice("abcd") for _ in range(r.randint(0, 60))), "en", "a") for i in range(60)]

    def plain(t):
        w = t.split()
        g = [tuple(w[k : k + 3]) for k in range(len(w) - 2)]
        return len({k + d for k, x in enumerate(g) if g.count(x) > 1 for d in range(3)})

    for bits in (26, 61, 3):
        monkeypatch.setattr(quality_rules, "POSITION_BITS", bits)
        got = {x.doc_id: x.n_repeat_words for x in quality_rules.base_counts(documents(spark, rows)).collect()}
        assert got == {i: plain(t) for i, t, _, _ in rows}


def test_host_verdict_on_the_tables(spark, sf_dir):
    """Short and empty documents moved to a host of their own take others there along."""
    thin = "CASE WHEN n_chars < 400 OR doc_id % 25 = 0 THEN 'thin' ELSE source END"
    docs = read_table(spark, sf_dir, "documents").withColumn("source", F.expr(thin))
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * REPLACE ({thin} AS source) FROM '{sf_dir}/documents.parquet'")
    got = quality_rules.apply_rules(docs)
    assert spark_rows(got) == duck_rows(con, quality_rules.ORACLE)
    assert got.filter("NOT base_failed AND NOT kept").count() > 3


def test_ring_plan_is_the_walk_of_single_rows():
    rng = random.Random(6)
    for cells, epsilon in ((1 << 6, 0.0), (1 << 6, 0.2), (4, 0.0)):
        counts = {c: rng.randint(0, 30) for c in rng.sample(range(1 << 6), cells)}
        nodes = sharding.ring(24, cell_bits=6)
        free = sharding.capacities(sum(counts.values()), 24, epsilon)
        homes, waiting = {}, []
        for c in sorted(counts):
            at = next((k for k, n in enumerate(nodes) if n[0] >= c), 0)
            for k in range(counts[c]):
                shard = nodes[at][2]
                if free[shard]:
                    free[shard] -= 1
                    homes[c, k] = shard
                else:
                    waiting.append((c, k, at))
        for c, k, at in waiting:
            while not free[nodes[at % len(nodes)][2]]:
                at += 1
            shard = nodes[at % len(nodes)][2]
            free[shard] -= 1
            homes[c, k] = shard
        plan = sharding.plan_cells(counts, 24, cell_bits=6, epsilon=epsilon)
        assert homes == {(c, k): s for c, lo, hi, s, _ in plan for k in range(lo, hi)}


def test_one_key_for_many_rows(spark):
    rows = [(None if i % 3 else i, f"text {i}", "en", "a") for i in range(4500)] + [(9, "same", "en", "a")] * 4000
    got = sharding.assign_shards(documents(spark, rows)).collect()
    check_shards(got, len(rows))
    assert sorted((r.doc_id or 0, r.text_crc32) for r in got) == sorted((i or 0, zlib.crc32(t.encode())) for i, t, _, _ in rows)


def check_shards(rows, n, shards=24):
    assert len(rows) == n
    by = {}
    for r in rows:
        by.setdefault(r.shard, []).append(r.slot)
    counts = [len(by.get(s, [])) for s in range(shards)]
    assert max(counts) - min(counts) <= 1
    assert all(sorted(v) == list(range(len(v))) for v in by.values())


def test_sharding_balances_and_numbers(spark, odd, empty):
    got = sharding.assign_shards(odd).collect()
    check_shards(got, len(odd_rows()))
    expect = sorted((i if i is not None else -1, len((t or "").encode()) + 8, zlib.crc32((t or "").encode())) for i, t, _, _ in odd_rows())
    assert sorted((r.doc_id if r.doc_id is not None else -1, r.size, r.text_crc32) for r in got) == expect
    many = documents(spark, [(7, "same", "en", "a")] * 1000 + [(i, f"t{i}", "en", "a") for i in range(1500)])
    check_shards(sharding.assign_shards(many).collect(), 2500)
    assert sharding.assign_shards(empty).count() == 0


def test_ring_moves_little_when_it_grows():
    rng = random.Random(3)
    counts = {c: rng.randint(0, 40) for c in range(1 << 10)}

    def home(shards, epsilon):
        return {(c, k): s for c, lo, hi, s, _ in sharding.plan_cells(counts, shards, cell_bits=10, epsilon=epsilon) for k in range(lo, hi)}

    for epsilon, most in ((0.25, 0.06), (0.0, 0.14)):  # a 25th of the rows, and those that overflow
        a, b = home(24, epsilon), home(25, epsilon)
        assert a.keys() == b.keys() and len(a) == sum(counts.values())
        assert sum(a[k] != b[k] for k in a) / len(a) < most
    full = sharding.plan_cells(counts, 24, cell_bits=10)
    assert full == sorted(full, key=lambda x: full.index(x)) and sum(hi - lo for _, lo, hi, _, _ in full) == sum(counts.values())


def test_decontamination_on_odd_rows(spark, odd, empty):
    rng = random.Random(9)
    word = lambda: "".join(rng.choice("klmnop") for _ in range(5))
    item, short = " ".join(word() for _ in range(30)), "Three Little words"
    filler = " ".join(word() for _ in range(4000))
    cut = item.split()
    docs = [(1, filler + " " + item.upper() + " " + filler, "en", "a"), (2, filler, "en", "a"), (3, " ".join(cut[:24]), "en", "a"), (4, " ".join(cut[:22]), "en", "a"),
            (5, "so three little WORDS here", "en", "a"), (6, None, "en", "a"), (6, item, "en", "a"), (None, item, "en", "a"), (7, "three little", "en", "a")]
    items = spark.createDataFrame([(1, item, "q"), (2, item, "q"), (3, short, "q"), (4, None, "q"), (5, " ", "q")], "item_id long, text string, h string")
    got = sorted((r.doc_id if r.doc_id is not None else -1, r.item_ids) for r in decontamination.decontaminate(documents(spark, docs), items).collect())
    # 24 of 30 words hold 20 of 26 shingles (0.77), 22 hold 18 (0.69)
    assert got == [(-1, "1,2"), (1, "1,2"), (2, ""), (3, "1,2"), (4, ""), (5, "3"), (6, "1,2"), (6, "1,2"), (7, "")]
    assert decontamination.decontaminate(empty, items).count() == 0
    assert not decontamination.decontaminate(odd, items.filter("false")).filter("contaminated").count()


def test_preferences(spark):
    turns = spark.createDataFrame(
        [(0, 0, "user", "hi"), (0, 1, "assistant", "a"), (0, 2, "user", None), (0, 3, "assistant", "b"), (1, 0, "user", "x"), (1, 1, "assistant", "y"), (1, 2, None, "z"), (1, 3, "assistant", "other"), (4, 0, "user", "alone"), (None, 0, "user", "n")],
        "conv_id long, turn long, role string, text string").withColumn("pair_id", F.lit(1))
    rows = {r.conv_id: r for r in chat.preference_query(turns).collect()}
    r = rows[0]
    assert r.n_prefix == 2 and r.prompt == "<|user|>\nhi<|end|>\n<|assistant|>\na<|end|>\n"
    assert r.chosen_completion == "<|user|>\n<|end|>\n<|assistant|>\nb<|end|>\n" and r.rejected_completion == "<||>\nz<|end|>\n<|assistant|>\nother<|end|>\n"
    for text, spans, said in ((r.chosen_completion, r.chosen_trained, "b"), (r.rejected_completion, r.rejected_trained, "other")):
        (a, b), = [map(int, x.split("-")) for x in spans.split(",")]
        assert text[a:b] == said + "<|end|>"
    assert rows[4].chosen_completion == rows[4].rejected_completion == "" and None in rows
    assert chat.preference_query(turns.filter("false")).count() == 0


def brute_links(rows):
    sets = [set(shingle_set(w).tolist()) for w in text_words([(t or "").encode() for _, t, _, _ in rows])]
    parent = {i: i for i, *_ in rows if i is not None}

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    live = [(r[0], s) for r, s in zip(rows, sets) if s and r[0] is not None]
    for k, (i, a) in enumerate(live):
        for j, b in live[:k]:
            if 100 * len(a & b) >= 75 * len(a | b):
                x, y = sorted((root(i), root(j)))
                parent[y] = x
    return sorted((-1 if i is None else i, len(s), None if i is None else root(i)) for (i, *_), s in zip(rows, sets))


def near_copies(n, seed=4):
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(4))
    rows, base = [], [word() for _ in range(150)]
    for i in range(n):
        copy = list(base)
        for _ in range(rng.choice([0, 1, 2, 3, 4, 6, 8, 12])):
            copy[rng.randrange(150)] = word()
        rows.append((1000 + i, " ".join(copy), "en", "a"))
    return rows


@pytest.mark.parametrize("rows", [odd_rows(), near_copies(150), near_copies(1500, seed=6)], ids=["odd", "near", "many"])
def test_near_duplicates_match_all_pairs(spark, empty, rows):
    got = minhash.near_duplicates(documents(spark, rows)).collect()
    assert sorted((-1 if r.doc_id is None else r.doc_id, r.n_shingles, r.component_id) for r in got) == brute_links(rows)
    assert all(r.kept == (r.doc_id is None or r.doc_id == r.component_id) for r in got)
    assert minhash.near_duplicates(empty).count() == 0


def family(n, shared, pool, seed=9):
    """n texts of a common start of words and passages drawn from a pool: nearly, but seldom quite, linked."""
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(5))
    base = " ".join(word() for _ in range(shared))
    passages = [" ".join(word() for _ in range(10)) for _ in range(pool)]
    return [(10 + i, " ".join([base, *rng.sample(passages, 5)]), "en", "a") for i in range(n)]


@pytest.mark.parametrize("shared", [90, 115, 140])
def test_prefixes_find_the_links_of_a_family_of_texts(spark, monkeypatch, shared):
    monkeypatch.setattr(minhash, "LEAST_HOT", 8)
    rows, asked = family(400, shared, 40), []
    meeting = minhash._meeting
    monkeypatch.setattr(minhash, "_meeting", lambda *a: asked.append(meeting(*a)) or asked[-1])
    got = minhash.near_duplicates(documents(spark, rows)).collect()
    assert sorted((r.doc_id, r.n_shingles, r.component_id) for r in got) == brute_links(rows)
    assert len(asked) == 2 and asked[1].count() < 400 * 40  # of 79,800 pairs


def test_hot_keys_are_dealt_and_joined_whole(spark):
    rows = spark.range(5000).select((F.col("id") % 3000 % 2000 % 1500 * (F.col("id") > 2500).cast("long")).alias("key"), F.col("id").alias("by"))
    table = spark.range(1500).select(F.col("id").alias("key"), (F.col("id") * 7).alias("v"))
    hot = minhash._hot_keys(rows.groupBy("key").agg(F.count("*").alias("c")))
    assert 0 in dict(hot) and dict(hot)[0] > 30 and sum(parts for _, parts in hot) <= 2 * minhash.HOT_SHARE
    plain = sorted(map(tuple, rows.join(table, "key").collect()))
    assert sorted(map(tuple, minhash._dealt_join(rows, table, "key", "by", hot).select("key", "by", "v").collect())) == plain
    assert minhash._dealt_join(rows, table.select("key"), "key", "by", hot, "left_semi").count() == len(plain)


def test_registers_agree_as_often_as_resemblance_says():
    rng = np.random.default_rng(1)
    for size, shared in ((6, 4), (80, 60), (4000, 3000)):
        share = []
        for _ in range(60):
            v = rng.integers(0, 2**63, 2 * size - shared, dtype=np.uint64)
            share.append((minhash.registers(np.sort(v[:size])) == minhash.registers(np.sort(v[-size:]))).mean())
        assert abs(np.mean(share) - shared / (2 * size - shared)) < 0.03
    assert 0 < minhash.collision_rate(1000, 1000) < 0.01


def brute_repeats(rows):
    last = 1 << 62
    first = {}
    data = [(last if i is None else i, (t or "").encode()) for i, t, _, _ in rows]
    for i, t in data:
        for j in range(len(t) - 49):
            first[t[j : j + 50]] = min(i, first.get(t[j : j + 50], i))
    out = []
    for i, t in data:
        gone = bytearray(len(t))
        for j in range(len(t) - 49):
            if first[t[j : j + 50]] < i:
                gone[j : j + 50] = b"\1" * 50
        kept = bytes(c for c, g in zip(t, gone) if not g)
        spans = sum(1 for j, g in enumerate(gone) if g and (not j or not gone[j - 1]))
        out.append((-1 if i == last else i, len(t), sum(gone), spans, hashlib.sha256(kept).hexdigest()))
    return sorted(out)


def cut(spark, rows, parts=3, limits=suffixes.Limits()):
    got = suffixes.remove_repeats(documents(spark, rows).repartition(parts), limits=limits).collect()
    return sorted((-1 if r.doc_id is None else r.doc_id, *r[1:]) for r in got)


SMALL = suffixes.Limits(chunk=700, chunk_rows=4, block=300, sort=200)
ALL_HOT = suffixes.Limits(chunk=700, block=1 << 12, hot=0)


@pytest.mark.parametrize("rows", [odd_rows(), near_copies(60)], ids=["odd", "near"])
@pytest.mark.parametrize("limits", [suffixes.Limits(), SMALL, ALL_HOT], ids=["whole", "small", "hot"])
def test_suffixes_match_brute_force(spark, rows, limits):
    assert cut(spark, rows, 5, limits) == brute_repeats(rows)


def test_suffixes_of_nothing(spark, empty):
    assert suffixes.remove_repeats(empty).count() == 0
    rows = [(i, "", "en", "a") for i in range(3000)] + [(5000, None, "en", "a")]
    assert cut(spark, rows, 2, suffixes.Limits(chunk_rows=100)) == brute_repeats(rows)


def test_hot_separator(spark):
    """One separator between different texts in every document: one anchor with all windows."""
    r = random.Random(9)
    side = lambda: "".join(r.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(26))
    rows = [(i, side() + "=" * 24 + side(), "en", "a") for i in range(4000)]
    rows += [(10_000 + i, side() + rows[i][1][20:], "en", "a") for i in range(0, 4000, 10)]
    want = brute_repeats(rows)
    assert sum(x[2] > 0 for x in want) == 400
    assert cut(spark, rows, 4, suffixes.Limits(hot=500)) == want == cut(spark, rows, 4)


def test_chunks_of_a_task_share_a_bucket(spark):
    found = [next(suffixes._chunk_numbers(p, 37)) for p in range(50)] + [c for _, c in zip(range(9), suffixes._chunk_numbers(60, 7))]
    assert len(set(found)) == 59
    x = np.array([0, 1, 7 << 40, (5 << 40) + 123456789], np.uint64)
    spark_says = spark.createDataFrame([(int(v),) for v in x], "c long").select(F.hash("c").alias("h")).collect()
    assert suffixes.bucket_hash(x).tolist() == [r.h for r in spark_says]


def test_cover_ranks_sort_suffixes():
    rng = random.Random(1)
    for _ in range(150):
        s = [rng.randint(1, 3) for _ in range(rng.randint(0, 90))]
        order = sorted(range(len(s)), key=lambda i: s[i:])
        assert np.argsort(suffixes.cover_ranks(np.array(s, np.int64), 1, 10**6), kind="stable").tolist() == order


def test_an_anchor_with_many_contexts():
    rng = np.random.default_rng(3)
    n, side, anchor = 50_000, suffixes.SPAN - suffixes.ANCHOR, b"one anchor in every text"
    assert len(anchor) == suffixes.ANCHOR
    before, after = rng.integers(97, 123, (n, side), np.uint8), rng.integers(97, 123, (n, side), np.uint8)
    after[n // 2 :] = after[: n // 2]  # the last strings of a window stand in another one too
    texts = [a.tobytes() + anchor + b.tobytes() for a, b in zip(before, after)]
    least = rng.permutation(n)
    owners, begin, many = suffixes.least_owners(texts, least, np.zeros(n, np.uint64))
    first = {}
    for t, d in zip(texts, least.tolist()):
        for k in range(len(t) - suffixes.SPAN + 1):
            x = t[k : k + suffixes.SPAN]
            first[x] = min(d, first.get(x, d))
    assert owners.tolist() == [first[t[k : k + suffixes.SPAN]] for t, m in zip(texts, many.tolist()) for k in range(m)]


def test_wide_ranks_sort_suffixes():
    rng = random.Random(2)
    for _ in range(20):
        s = [rng.choice([1, 2, 1 << 21, (1 << 32) - 1]) for _ in range(rng.randint(0, 60))]
        order = sorted(range(len(s)), key=lambda i: s[i:])
        assert np.argsort(suffixes.cover_ranks(np.array(s, np.int64), 1, 10**6), kind="stable").tolist() == order
    with pytest.raises(OverflowError):
        suffixes.cover_ranks(np.full(9, 1 << 32, np.int64), 1)


@pytest.fixture(scope="module")
def vocab():
    return pieces.load_vocabulary()


def cheapest(vocab, text):
    best = [(0, [])] + [None] * len(text)
    for i in range(1, len(text) + 1):
        for j in range(max(0, i - vocab.longest), i):
            known = vocab.costs.get(text[j:i])
            if known:
                cost, ids = known[0], [known[1]]
            elif i - j == 1:
                raw = text[j].encode()
                cost, ids = vocab.byte_cost * len(raw), [vocab.byte_ids[b] for b in raw]
            else:
                continue
            if best[i] is None or best[j][0] + cost < best[i][0]:
                best[i] = (best[j][0] + cost, best[j][1] + ids)
    return best[-1][1]


def test_streaming_viterbi_is_the_cheapest_path(vocab):
    rng = random.Random(2)
    encoder, decoder = pieces.Encoder(vocab), pieces.Decoder(vocab.spelled)
    texts = ["", " ", "  a  b ", "▁x ▁", "é😀\n\t日本", "a" * 200] + ["".join(rng.choice("the of and ß▁é.,x  ") for _ in range(rng.randint(1, 120))) for _ in range(80)]
    for t in texts:
        ids = encoder.encode(t)
        assert decoder.decode(ids).decode() == t
        if t:
            assert ids.tolist() == cheapest(vocab, " " + t)
            assert [i for run in pieces.encode_stream(vocab, [" ", *t]) for i in run] == ids.tolist()


def test_stream_window_is_bounded(vocab):
    rng = random.Random(4)
    text = "".join(rng.choice("theofandßé.,x") for _ in range(60_000))  # no space to commit at
    stream, ids, widest = pieces.Stream(vocab), [], 0
    for at in range(0, len(text), 50):
        ids += stream.feed(text[at : at + 50])
        widest = max(widest, len(stream.text))
    ids += stream.feed("", True)
    assert widest < 50 + 8 * vocab.longest
    assert pieces.Decoder(vocab.spelled).bytes.size and b"".join(vocab.spelled[i] for i in ids).decode() == text
    assert ids[:200] == cheapest(vocab, text[:2000])[:200]


def test_lanes_are_the_stream(vocab):
    rng = random.Random(6)
    words = [" ", " a", " " + "b" * 48, " é😀\n\t日本"] + ["".join([" ", *(rng.choice("theofandßé.,\n😀x") for _ in range(rng.randint(1, 40)))]) for _ in range(3000)]
    stream = [np.array([i for run in pieces.encode_stream(vocab, [w]) for i in run], np.int32).tobytes() for w in words]
    assert pieces.Lanes(vocab).run(words) == stream


def test_known_words_are_bounded(vocab, monkeypatch):
    monkeypatch.setattr(pieces, "CACHE", 50)
    monkeypatch.setattr(pieces, "GROUP", 100)
    encoder, rng = pieces.Encoder(vocab), random.Random(8)
    texts = [" ".join("".join(rng.choice("theofan") for _ in range(rng.randint(1, 6))) for _ in range(20)) for _ in range(300)]
    for text, ids in zip(texts, encoder.encode_all(texts)):
        assert ids.tolist() == [i for run in pieces.encode_stream(vocab, [" ", text]) for i in run]
    assert len(encoder.known) + len(encoder.older) < 2 * (50 + 100)


def test_a_worker_forgets_what_other_operators_kept():
    batch = pa.RecordBatch.from_arrays([pa.array([1, 2])], ["x"])
    textarrays.kept("pieces")["words"] = 1
    list(textarrays.slices(iter([batch]), owner="pieces"))
    assert textarrays.kept("pieces") == {"words": 1}
    list(textarrays.slices(iter([batch])))
    assert textarrays.kept("pieces") == {}


def test_pieces_round_trip(spark, odd, empty):
    rows = pieces.encode_documents(odd)
    assert not rows.filter("not round_trip").count() and rows.count() == len(odd_rows())
    back = pieces.decode_documents(rows)
    assert sorted((r.doc_id or 0, r.text) for r in back.collect()) == sorted((i or 0, t or "") for i, t, _, _ in odd_rows())
    assert pieces.encode_documents(empty).count() == 0


def test_language_network_learns_and_gradients_hold():
    net, rng = langid.new_network(["a", "b", "c"], 3), np.random.default_rng(0)
    x, y = rng.integers(0, 256, (6, 5)), np.array([0, 1, 2, 1, 0])
    x[4:, 2] = langid.PAD
    mask = x != langid.PAD
    loss = lambda: -(np.log(langid._probabilities(net, x)[0][:, y, np.arange(5)]) * mask).sum() / mask.sum()
    p, (_, _, ahead, back) = langid._probabilities(net, x, True)
    p[:, y, np.arange(5)] -= 1
    p *= mask[:, None, :] / mask.sum()
    for way, seq, kept, part, side in ((net.ways[0], x, ahead, p, net.out[:, :3]), (net.ways[1], x[::-1], back, p[::-1], net.out[:, 3:])):
        g = langid._back(way, seq, kept, np.matmul(side.T[None], part))
        for at, grad in ((way.states, g.states), (way.bias, g.bias)):
            old = at[1, 0]
            at[1, 0] = old + 1e-2
            up = loss()
            at[1, 0] = old - 1e-2
            down = loss()
            at[1, 0] = old
            assert abs((up - down) / 2e-2 - grad[1, 0]) < 2e-4


def test_language_held_out_accuracy(spark, sf_dir, odd, empty):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    net = langid.fit(docs)
    judged = langid.predict(docs, net).join(docs.select("doc_id", "lang"), "doc_id").filter("held_out")
    right, n = judged.agg(F.count_if(F.col("lang") == F.col("lang_pred")), F.count("*")).first()
    assert right / n > 0.95
    got = {r.doc_id: r for r in langid.predict(odd, net).collect() if r.doc_id}
    assert [got[i].lang_pred for i in (1, 2, 3)] == ["und"] * 3 and got[1].score == 0
    assert all(0 <= r.score <= 1 for r in got.values())
    assert langid.identify(empty).count() == 0 and langid.predict(odd, None).filter("lang_pred <> 'und'").count() == 0
    spans = langid.label_spans(docs.limit(5), net).join(docs, "doc_id").select("spans", F.octet_length("text").alias("n")).collect()
    assert all(r.spans[0].start == 0 and r.spans[-1].end == r.n for r in spans)


def test_toxicity_held_out(spark, odd, empty):
    at = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{at}/documents.parquet"), spark.read.parquet(f"{at}/labels.parquet")
    model = toxicity.fit(docs, labels)
    judged = toxicity.score(docs, model).join(labels, "doc_id").filter("held_out")
    r = judged.agg(F.count_if(F.expr("predicted = 1 and toxic = 1")).alias("tp"), F.count_if(F.expr("predicted = 1")).alias("p"), F.count_if(F.expr("toxic = 1")).alias("t")).first()
    assert r.tp / r.p > 0.9 and r.tp / r.t > 0.8
    assert toxicity.score(odd, model).count() == len(odd_rows())
    assert toxicity.toxicity(empty, labels).count() == 0
    assert toxicity.toxicity(odd, labels.filter("false")).filter("score <> 0").count() == 0


def test_stretched_words_count_at_every_length():
    letters = "abcdefghij"
    words = ["".join(letters[int(d)] for d in f"{k:05}") for k in range(60_000)]
    stretched = sum(len(w) > 4 and w[-1] == w[-2] == w[-3] for w in words)
    at = toxicity.FEATURES.index("stretched")
    assert stretched and toxicity.features(" ".join(words).encode())[at] == stretched / len(words)


def test_samples_stay_bounded_where_ids_repeat(spark):
    texts = ["you idiot scum", "a fine day for a walk in the park"]
    rows = [(i % 40, texts[i % 2] + f" {i}", "xy"[i % 2], "a") for i in range(4000)]
    rows += [(100 + i, "etwas anderes hier", f"l{i}", "b") for i in range(900)]
    docs = documents(spark, rows).cache()
    net = langid.fit(docs, epochs=1)
    assert len(net.langs) == langid.LANGUAGES and {"x", "y"} <= set(net.langs)
    labels = spark.createDataFrame([(i, i % 2 ^ 1) for i in range(40)], "doc_id long, toxic int")
    scored = {r.doc_id: r.predicted for r in toxicity.toxicity(docs, labels).filter("doc_id < 40").collect()}
    assert scored == {i: i % 2 ^ 1 for i in range(40)}


def test_trees_and_isotonic():
    rng = np.random.default_rng(0)
    x = rng.random((600, 3))
    y = ((x[:, 0] > 0.5) ^ (x[:, 1] > 0.5)).astype(float)
    trees = toxicity.grow(x, y, np.ones(600))
    assert ((trees.margin(x) > 0) == y).mean() > 0.97
    m, p = toxicity.isotonic(np.array([1.0, 2, 3, 4, 5]), np.array([0.0, 1, 0, 1, 1]), np.ones(5))
    assert p.tolist() == [0, 0.5, 1] and m.tolist() == [1, 2.5, 4.5]
    assert toxicity.features(b"you are a m0r0n, IDIOT!!")[toxicity.FEATURES.index("obfuscated")] == 1


def test_warc_round_trip_and_lookup(spark):
    pages = spark.createDataFrame(
        [(1, "http://b.example.com/x?q=2&a=1", "<p>é</p>"), (2, "http://a.example.com/", "same"), (3, None, "same"), (4, "http://a.example.com/", None), (5, "not a url", ""), (None, "http://z.org", "solo"), (2, "http://a.example.com/", "same"), (7, "http://[bad", "\r\n\r\nWARC/1.1")],
        "page_id long, url string, html string").withColumns({c: F.lit("x") for c in ("key", "last", "sha", "size", "payload", "tie")})
    root, directory = warc.build(pages)
    rows = warc.read_archives(root, directory).collect()
    assert len(rows) == 8
    got = {r.page_id: r for r in rows}
    for i, text in ((1, "<p>é</p>"), (3, "same"), (5, ""), (7, "\r\n\r\nWARC/1.1")):
        assert bytes(got[i].payload) == text.encode() and got[i].record_type == "response" and got[i].payload_bytes == len(text.encode()) and got[i].payload_digest == warc.digest(text.encode())
    assert got[2].record_type == "revisit" and got[2].refers_to == 3 and got[2].payload_bytes == 4
    assert got[4].record_type == "revisit" and got[4].refers_to == 5
    top = warc.top_directory(directory)
    found = warc.lookup(root, top, "http://a.example.com/")
    assert sorted(x["warc-record-id"] for x in found) == ["<urn:page:2>", "<urn:page:2>", "<urn:page:4>"]
    assert not warc.lookup(root, top, "http://nothing.example.com/")
    by_index = warc.round_trip(pages).collect()
    assert sorted(str(tuple(r)) for r in by_index) == sorted(str((r.page_id, r.payload_bytes, r.payload_digest, r.record_type, r.refers_to)) for r in rows)
    assert warc.round_trip(pages.filter("false")).count() == 0
    assert warc.url_key("HTTPS://WWW.Example.com:443/A?b=2&a=1") == "com,example,www)/a?a=1&b=2"


def test_warc_lookups_over_many_blocks(spark):
    """One URL with many captures over several blocks and files, and large payloads."""
    big = "large page " * 300_000
    rows = [(i, "http://hot.example.com/", f"body {i % 700}") for i in range(3000)] + [(10_000 + i, f"http://h{i}.example.com/p", f"own {i}") for i in range(1500)] + [(20_000 + i, "http://big.example.com/", big + str(i)) for i in range(4)]
    rows += [(5, "http://hot.example.com/", "body 5")] * 40
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(6)
    root, directory = warc.build(pages)
    assert directory.agg(F.sum("blocks")).first()[0] >= len(rows) / warc.BLOCK_LINES and directory.count() > 1
    top = warc.top_directory(directory)
    assert len(warc.lookup(root, top, "http://hot.example.com/")) == 3040
    assert [len(x["payload"]) for x in warc.lookup(root, top, "http://big.example.com/")] == [len(big) + 1] * 4
    assert [x["payload"] for x in warc.lookup(root, top, "http://h77.example.com/p")] == [b"own 77"]
    got = [tuple(r) for r in warc.round_trip(pages).collect()]
    last = {}
    for i, _, t in rows:
        last[t] = max(i, last.get(t, i))
    want = [(i, len(t), warc.digest(t.encode()), "response" if last[t] == i else "revisit", None if last[t] == i else last[t]) for i, _, t in rows]
    assert sorted(map(str, got)) == sorted(map(str, want))


def test_whole_results(spark, sf_dir):
    """Each query returns a row per row of its table."""
    of = {"op2": ("conversations", "conv_id"), "op8": ("pages", "page_id")}
    for name, query in registry.queries().items():
        table, key = of.get(name.split("_")[0], ("documents", "doc_id"))
        expect = spark.read.parquet(f"{sf_dir}/{table}.parquet").select(key).distinct().count()
        assert query(spark, sf_dir).select(key).distinct().count() == expect, name
    assert json.dumps(sorted(registry.queries()))
