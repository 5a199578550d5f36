"""Cover groups: an uncovered document in order leads a group of all documents that share
at least m of its signatures.

The leaders are the first maximal independent set, in order, of the graph "at least m
equal signatures". ``buckets`` finds them without pairs: every m positions with their
values are a key; documents share a key exactly if they share m signatures, so a bucket
is a clique. A document leads as soon as it is first in all its buckets; members of a
leader's buckets are covered. Equal vectors are collapsed first and documents with fewer
than m shared positions are set aside as groups of one, so hot templates cost one row a
key and task. ``rounds`` does the same over verified pairs, for many signatures;
``sequential`` runs one index query per group on the driver and is for small data.
"""

from __future__ import annotations

from itertools import combinations
from math import comb

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from groupreview.functions.shingles import char_sequences
from groupreview.operators.signatures import equal_positions
from groupreview.session import materialize

#: Keys of a document up to which subsets are used.
MOST_KEYS = 300


def plan_candidates(n: int, m: int) -> str:
    """Strategy by the number of keys a document would have."""
    if not 1 <= m <= n:
        raise ValueError(f"m must lie in 1..{n}")
    return "buckets" if comb(n, m) <= MOST_KEYS else "rounds"


def subset_keys(n: int, m: int, sigs: str = "sigs") -> Column:
    """An array with a 64-bit key for every m of n positions and their values."""
    subsets = F.array(*(F.array(*map(F.lit, s)) for s in combinations(range(n), m)))
    return F.transform(subsets, lambda s: F.xxhash64(s, F.transform(s, lambda i: F.get(F.col(sigs), i))))


def _rank(sigs: DataFrame, order_by: str, id_col: str) -> Column:
    if order_by == "id":
        return F.col(id_col)
    if order_by == "hash":
        return F.xxhash64(F.col(id_col))
    if order_by in sigs.columns:
        return F.col(order_by)
    raise ValueError("order_by must be 'id', 'hash' or a column of the signatures, as a date")


def greedy_cover_groups(sigs: DataFrame, m: int, n: int = 10, id_col: str = "doc_id", strategy: str | None = None, membership: str = "overlap", order_by: str = "id") -> DataFrame:
    """Rows (leader_id, id, n_match) of the groups of ``sigs`` (id, sigs).

    ``overlap`` lists a document in the group of every leader near it, ``partition`` in its
    first leader's only. Documents without signatures lead a group of their own. Documents
    are taken in order of their id, a hash of it, or another column of sigs, as a date.
    """
    strategy = strategy or plan_candidates(n, m)
    if strategy == "sequential":
        return _sequential(sigs, m, n, id_col, membership, order_by)
    docs = sigs.select(F.col(id_col).alias("id"), "sigs", _rank(sigs, order_by, id_col).alias("rank"))
    has = docs.filter(F.col("sigs").isNotNull())
    # equal vectors have equal neighbours: their first document stands for all
    vectors = has.groupBy("sigs").agg(F.min(F.struct("rank", "id")).alias("first"))
    vectors = materialize(vectors.select(F.col("first.id").alias("rep"), F.col("first.rank").alias("rank"), "sigs"), "vectors")
    if strategy == "buckets":
        leaders, links = _leaders_by_buckets(vectors, m, n)
    elif strategy == "rounds":
        leaders, links = _leaders_by_pairs(vectors, m, n)
    else:
        raise ValueError(f"unknown strategy {strategy!r}")
    if membership == "partition":
        links = links.groupBy("rep").agg(F.min(F.struct("leader_rank", "leader", "n_match")).alias("g")).select("rep", "g.leader", "g.n_match")
    members = has.join(vectors.select("sigs", "rep"), "sigs").select("id", "rep")
    grouped = members.join(links.select("rep", "leader", "n_match"), "rep").select(F.col("leader").alias("leader_id"), F.col("id").alias(id_col), "n_match")
    alone = docs.filter(F.col("sigs").isNull()).select(F.col("id").alias("leader_id"), F.col("id").alias(id_col), F.lit(0).alias("n_match"))
    return grouped.unionByName(alone)


def _leaders_by_buckets(vectors: DataFrame, m: int, n: int) -> tuple[DataFrame, DataFrame]:
    terms = vectors.select("rep", F.posexplode("sigs").alias("pos", "value"))
    often = terms.groupBy("pos", "value").agg(F.count("*").alias("c")).filter("c > 1")
    near = terms.join(often, ["pos", "value"]).groupBy("rep").agg(F.count("*").alias("shared")).filter(F.col("shared") >= m).select("rep")
    dense = vectors.join(near, "rep", "left_semi")
    keys = dense.select("rep", "rank", F.explode(subset_keys(n, m)).alias("key"))
    busy = keys.groupBy("key").agg(F.count("*").alias("c")).filter("c > 1").select("key")
    keys = materialize(keys.join(busy, "key", "left_semi"), "keys")
    open_keys, leaders = keys, None
    while True:
        first = open_keys.groupBy("key").agg(F.min(F.struct("rank", "rep")).alias("first"))
        with_first = open_keys.join(first, "key")
        led = with_first.groupBy("rep", "rank").agg(F.bool_and(F.col("first.rep") == F.col("rep")).alias("leads")).filter("leads").select("rep", "rank")
        led = materialize(led, "leaders")
        leaders = led if leaders is None else leaders.unionByName(led)
        covered_keys = open_keys.join(led.select("rep"), "rep", "left_semi").select("key").distinct()
        covered = open_keys.join(covered_keys, "key", "left_semi").select("rep").distinct()
        open_keys = materialize(open_keys.join(covered, "rep", "left_anti"), "open")
        if open_keys.isEmpty():
            break
    isolated = vectors.join(keys.select("rep").distinct(), "rep", "left_anti").select("rep", "rank")
    lead_keys = keys.join(leaders.select(F.col("rep").alias("leader")), F.col("rep") == F.col("leader"), "left_semi").select("key", F.col("rep").alias("leader"), F.col("rank").alias("leader_rank"))
    pairs = keys.join(lead_keys, "key").select("rep", "leader", "leader_rank").distinct()
    mine, theirs = vectors.select("rep", "sigs"), vectors.select(F.col("rep").alias("leader"), F.col("sigs").alias("leader_sigs"))
    links = pairs.join(mine, "rep").join(theirs, "leader").select("rep", "leader", "leader_rank", equal_positions("sigs", "leader_sigs").alias("n_match"))
    links = links.filter(F.col("n_match") >= m)  # equal keys of unequal values do not count
    alone = isolated.select("rep", F.col("rep").alias("leader"), F.col("rank").alias("leader_rank"), F.lit(n).alias("n_match"))
    return leaders.unionByName(isolated), materialize(links.unionByName(alone), "groups")


def pairs_at_least(vectors: DataFrame, m: int, n: int) -> DataFrame:
    """Pairs (a, b) of vectors with at least m equal signatures: of n - m + 1 bands of
    positions one must agree fully; the count is verified."""
    k = n - m + 1
    bands = [[i for i in range(n) if i % k == b] for b in range(k)]
    keyed = vectors.select("rep", "rank", "sigs", F.explode(F.array(*(F.xxhash64(F.lit(b), *(F.get("sigs", i) for i in band)) for b, band in enumerate(bands)))).alias("key"))
    other = keyed.select("key", F.col("rep").alias("b"), F.col("rank").alias("rank_b"), F.col("sigs").alias("sigs_b"))
    near = keyed.join(other, "key").filter(F.struct("rank", "rep") < F.struct("rank_b", "b")).filter(equal_positions("sigs", "sigs_b") >= m)
    return near.select(F.col("rep").alias("a"), F.col("rank").alias("rank_a"), "b", "rank_b", equal_positions("sigs", "sigs_b").alias("n_match")).distinct()


def _leaders_by_pairs(vectors: DataFrame, m: int, n: int) -> tuple[DataFrame, DataFrame]:
    return _leaders_of(vectors, materialize(pairs_at_least(vectors, m, n), "pairs"), F.lit(n))


def _leaders_of(vectors: DataFrame, pairs: DataFrame, own_match: Column) -> tuple[DataFrame, DataFrame]:
    """Leaders and links of the graph of pairs (a, rank_a, b, rank_b, n_match), a before b."""
    undecided, leaders = vectors.select("rep", "rank"), None
    while True:
        live = pairs.join(undecided.select(F.col("rep").alias("a")), "a", "left_semi").join(undecided.select(F.col("rep").alias("b")), "b", "left_semi")
        led = materialize(undecided.join(live.select(F.col("b").alias("rep")).distinct(), "rep", "left_anti"), "leaders")
        leaders = led if leaders is None else leaders.unionByName(led)
        gone = led.select("rep").unionByName(live.join(led.select(F.col("rep").alias("a")), "a", "left_semi").select(F.col("b").alias("rep")))
        undecided = materialize(undecided.join(gone.distinct(), "rep", "left_anti"), "open")
        if undecided.isEmpty():
            break
    both = pairs.select("a", "rank_a", "b", "n_match").unionByName(pairs.select(F.col("b").alias("a"), F.col("rank_b").alias("rank_a"), F.col("a").alias("b"), "n_match"))
    links = both.join(leaders.select(F.col("rep").alias("a")), "a", "left_semi").select(F.col("b").alias("rep"), F.col("a").alias("leader"), F.col("rank_a").alias("leader_rank"), "n_match")
    own = leaders.select("rep", F.col("rep").alias("leader"), F.col("rank").alias("leader_rank"), own_match.alias("n_match"))
    return leaders, materialize(links.unionByName(own), "groups")


def _sequential(sigs: DataFrame, m: int, n: int, id_col: str, membership: str, order_by: str, most: int = 100_000) -> DataFrame:
    rows = sigs.select(id_col, "sigs", _rank(sigs, order_by, id_col).alias("rank")).limit(most + 1).collect()
    if len(rows) > most:
        raise ValueError(f"the sequential strategy is for at most {most} documents")
    rows.sort(key=lambda r: (r["rank"], r[id_col]))
    posting: dict[tuple, list] = {}
    for r in rows:
        for k, v in enumerate(r["sigs"] or []):
            posting.setdefault((k, v), []).append(r[id_col])
    covered, out = set(), []
    for r in rows:
        if r[id_col] in covered:
            continue
        count: dict = {}
        for k, v in enumerate(r["sigs"] or []):
            for d in posting[k, v]:
                count[d] = count.get(d, 0) + 1
        found = {d: c for d, c in count.items() if c >= m} or {r[id_col]: 0}
        for d, c in found.items():
            if membership == "overlap" or d not in covered:
                out.append((r[id_col], d, c))
        covered |= found.keys()
    kind = sigs.schema[id_col].dataType.simpleString()
    return sigs.sparkSession.createDataFrame(out, f"leader_id {kind}, {id_col} {kind}, n_match int")


def exact_cover_groups(df: DataFrame, pct: int, text: str = "text", id_col: str = "doc_id", seq_len: int = 20, most: int = 20_000) -> DataFrame:
    """(leader_id, id, resemblance): cover groups in id order by exact resemblance of at least
    pct percent. The yardstick for signatures: it counts every pair with a common sequence
    and refuses more than ``most`` documents."""
    docs = df.select(F.col(id_col).alias("rep"), F.col(id_col).alias("rank"), text)
    if docs.count() > most:
        raise ValueError(f"exact groups compare all pairs: more than {most} documents")
    seqs = materialize(char_sequences(docs, text, seq_len, "rep"), "sequences")
    sizes = seqs.groupBy("rep").agg(F.count("*").alias("n"))
    other = seqs.select(F.col("rep").alias("b"), "seq")
    common = seqs.join(other, "seq").filter("rep < b").groupBy(F.col("rep").alias("a"), "b").agg(F.count("*").alias("c"))
    sized = common.join(sizes.select(F.col("rep").alias("a"), F.col("n").alias("na")), "a").join(sizes.select(F.col("rep").alias("b"), F.col("n").alias("nb")), "b")
    all_of = F.col("na") + F.col("nb") - F.col("c")
    pairs = sized.filter(100 * F.col("c") >= pct * all_of).select("a", F.col("a").alias("rank_a"), "b", F.col("b").alias("rank_b"), (F.col("c") / all_of).alias("n_match"))
    _, links = _leaders_of(docs.select("rep", "rank"), materialize(pairs, "pairs"), F.lit(1.0))
    return links.select(F.col("leader").alias("leader_id"), F.col("rep").alias(id_col), F.col("n_match").alias("resemblance"))


def exact_groups(df: DataFrame, cols: list[str], id_col: str = "doc_id") -> DataFrame:
    """(leader_id, id): groups of equal content by hash."""
    hashed = df.select(id_col, content_hash(cols).alias("content_hash"))
    first = hashed.groupBy("content_hash").agg(F.min(id_col).alias("leader_id"))
    return hashed.join(first, "content_hash").select("leader_id", id_col)


def content_hash(cols: list[str]) -> Column:
    return F.sha2(F.concat_ws("\x1f", *(F.coalesce(F.col(c), F.lit("")) for c in cols)).cast("binary"), 256)


def component_groups(pairs: DataFrame) -> DataFrame:
    """(id, leader_id): connected components of pairs (a, b), by the smallest id reachable."""
    edges = pairs.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).filter("u <> v").distinct()
    edges, seen = materialize(edges, "edges"), None
    while True:
        mark = edges.agg(F.count("*").alias("n"), F.sum(F.pmod(F.xxhash64("u", "v"), F.lit(1 << 31))).alias("h")).first()
        if seen == mark or not mark["n"]:
            return edges.select(F.col("u").alias("id"), F.col("v").alias("leader_id"))
        seen = mark
        both = edges.unionAll(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        large = both.join(least, "u").filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").unionAll(least.select("u", F.col("m").alias("v")))
        edges = materialize(small.distinct(), "edges")
