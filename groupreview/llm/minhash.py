"""Near-duplicate detection with HyperMinHash registers.

Each text becomes the set of its five-word shingles. A sketch has 128 registers;
a shingle falls into one bucket and the smallest value of a bucket is kept in
floating form: the count of leading zeros and nine mantissa bits. A bucket that
stays empty takes the smallest value of a hash of its own over all shingles, so
every register of two texts agrees with the probability of their resemblance,
however short they are. Four registers are 64 bits, one band.

Texts with equal sets are one class. Classes that share a band are candidates:
every member of a bucket with the bucket's first and last member. A bucket inside one
component costs a row per member. In buckets where components still meet, members leave
that cannot have a further link: the shingles that occur in another component bound what
they can share. The members left are candidates where they share one of their rarest
shingles (prefix filtering: the order by frequency and the place of the shingle bound what
can follow): first with the most central member of each component, then with any member of
another one. No bucket is expanded into its pairs. Candidates leave whose digests by hash
class differ in more classes than a linked pair has shingles of its own; those whose
collision-corrected estimate is within five deviations of the threshold are verified on
full shingle sets; the estimate only drops pairs. A pair at the threshold misses all 32
bands with probability 5e-6. Hot buckets, hubs and shingles are dealt over salted copies of
the row that they meet.

Defined cases: null, empty and blank texts have no shingles and are linked with
nothing; a null doc_id is linked with nothing, has a null component and is kept; rows
with equal doc_id are one document; an empty table gives an empty result; other
columns of the input are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import bound_batches, materialize
from .textarrays import as_bytes, list_column, mix, shingle_set, slices, text_words

REGISTERS, MANTISSA, BAND = 128, 9, 4
SHINGLE, PERCENT, SIGMAS = 5, 75, 5.0
#: Ids up to which a list of them is broadcast (8 bytes each).
BROADCAST_IDS = 1_000_000
#: Digests with their components that are broadcast (some 100 bytes each); more are joined.
BROADCAST_ROOTS = 200_000
#: A key of more than one row in HOT_SHARE (so never more than HOT_SHARE keys), and of more than
#: LEAST_HOT rows, is dealt over several tasks.
HOT_SHARE, LEAST_HOT = 1000, 64
CLASSES = 256
_BUCKET_BITS = 7
_REST = 64 - _BUCKET_BITS
_SALTS = mix(np.arange(1, REGISTERS + 1, dtype=np.uint64) << np.uint64(32))


def _floating(value: np.ndarray, bits: int) -> np.ndarray:
    """Leading zeros (six bits) and mantissa of values below 2**bits."""
    value = np.maximum(value, np.uint64(1))
    length = np.floor(np.log2(value.astype(np.float64))).astype(np.int64) + 1
    length -= (value >> (length - 1).astype(np.uint64)) == 0  # float rounding at powers of two
    shift = length - 1 - MANTISSA
    m = np.where(shift >= 0, value >> np.maximum(shift, 0).astype(np.uint64), value << np.maximum(-shift, 0).astype(np.uint64))
    m &= np.uint64((1 << MANTISSA) - 1)
    return (((bits - length).astype(np.uint64) << np.uint64(MANTISSA)) | m).astype(np.uint16)


def registers(shingles: np.ndarray) -> np.ndarray:
    """128 registers of 16 bits of a non-empty set of 64-bit hashes."""
    g = np.sort(mix(shingles + np.uint64(0x632BE59BD9B4E019)))
    edges = np.arange(REGISTERS, dtype=np.uint64) << np.uint64(_REST)
    at = np.minimum(np.searchsorted(g, edges), len(g) - 1)
    first = g[at]
    filled = (first >> np.uint64(_REST)) == np.arange(REGISTERS, dtype=np.uint64)
    out = _floating(first & np.uint64((1 << _REST) - 1), _REST)
    if not filled.all():
        own = np.flatnonzero(~filled)
        least = np.empty(len(own), np.uint64)
        step = max(1, (1 << 18) // len(shingles))
        for k in range(0, len(own), step):
            least[k : k + step] = mix(shingles[None, :] ^ _SALTS[own[k : k + step], None]).min(axis=1)
        out[own] = _floating(least >> np.uint64(_BUCKET_BITS), _REST) | np.uint16(1 << 15)
    return out


def collision_rate(a: int, b: int) -> float:
    """Chance that registers of disjoint sets of sizes a and b agree in a bucket."""
    zeros = np.arange(40)
    low = 2.0 ** -(zeros + 1)
    cut = low[:, None] * (1 + np.arange((1 << MANTISSA) + 1) / (1 << MANTISSA))

    def mass(n: float) -> np.ndarray:
        keep = np.exp(max(n, 1) * np.log1p(-np.minimum(cut, 1 - 1e-15)))
        return keep[:, :-1] - keep[:, 1:]

    return float((mass(a / REGISTERS) * mass(b / REGISTERS)).sum())


#: Equal sizes collide most; the rate hardly depends on the size.
COLLISION = collision_rate(100 * REGISTERS, 100 * REGISTERS)


def class_digests(shingles: np.ndarray) -> np.ndarray:
    """A byte for each of CLASSES classes of the sorted hashes. Classes whose bytes differ
    hold a shingle that only one of two sets has."""
    out = np.zeros(CLASSES, np.uint8)
    which = (shingles >> np.uint64(56)).astype(np.int64)
    at = np.flatnonzero(np.concatenate([[True], which[1:] != which[:-1]]))
    out[which[at]] = np.bitwise_xor.reduceat(mix(shingles), at).astype(np.uint8)
    return out.view(np.uint64)


def _sketch_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches):
        sizes, low, high, sketches, classes = [], [], [], [], []
        for words in text_words(as_bytes(batch.column(1))):
            s = shingle_set(words, SHINGLE)
            sizes.append(len(s))
            low.append(mix(s ^ np.uint64(0xA5A5)).sum(dtype=np.uint64) if len(s) else np.uint64(0))
            high.append(np.bitwise_xor.reduce(mix(s ^ np.uint64(0x5A5A00))) if len(s) else np.uint64(0))
            sketches.append(registers(s).view(np.uint64) if len(s) else np.empty(0, np.uint64))
            classes.append(class_digests(s) if len(s) else np.empty(0, np.uint64))
        as_long = lambda x: pa.array(np.array(x, np.uint64).view(np.int64))
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), pa.array(sizes, pa.int64()), as_long(low), as_long(high), list_column(sketches, pa.int64()), list_column(classes, pa.int64())],
            ["doc_id", "n_shingles", "set_lo", "set_hi", "sketch", "classes"])


def sketch(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, set_lo and set_hi (128-bit digest of the set), sketch (32 bands as
    longs), classes (a byte of digest for each of 256 hash classes, as longs)."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(
        _sketch_batches, "doc_id long, n_shingles long, set_lo long, set_hi long, sketch array<long>, classes array<long>")


def _set_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches):
        sets = [shingle_set(w, SHINGLE) for w in text_words(as_bytes(batch.column(1)))]
        yield pa.RecordBatch.from_arrays([batch.column(0), list_column(sets, pa.int64())], ["id", "s"])


def estimate(a: str, b: str) -> Column:
    """Collision-corrected resemblance of two sketches."""
    equal = "+".join(f"cast((shiftright(p ^ q, {16 * k}) & 65535) = 0 AS int)" for k in range(4))
    share = F.expr(f"aggregate(zip_with({a}, {b}, (p, q) -> {equal}), 0, (x, y) -> x + y)") / REGISTERS
    return (share - COLLISION) / (1 - COLLISION)


LEAST_ESTIMATE = PERCENT / 100 - SIGMAS * (PERCENT / 100 * (1 - PERCENT / 100) / REGISTERS) ** 0.5


def components(edges: DataFrame) -> DataFrame:
    """node, label (smallest reachable id) of all nodes of edges (u, v).

    Alternates large-star and small-star contraction until nothing changes; a hub
    costs a row per neighbour and its minimum is combined before the shuffle.
    """
    edges = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).filter("u <> v").distinct()
    edges, seen = materialize(edges, "edges"), None
    while True:
        mark = edges.agg(F.count("*").alias("n"), F.sum(F.pmod(F.xxhash64("u", "v"), F.lit(1 << 31))).alias("h")).first()
        if seen == mark or not mark["n"]:
            break
        seen = mark
        both = edges.unionAll(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        large = both.join(least, "u").filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").unionAll(least.select("u", F.col("m").alias("v")))
        edges = materialize(small.distinct(), "edges")
    return edges.select(F.col("u").alias("node"), F.col("v").alias("label"))


def _hot_keys(counts: DataFrame, total: int | None = None) -> list[tuple[int, int]]:
    """Keys of more than one row in HOT_SHARE, by counts (key, c), with the parts they are dealt
    over: one for each such share. There are at most HOT_SHARE keys and twice as many parts."""
    total = counts.agg(F.sum("c")).first()[0] or 0 if total is None else total
    rows = counts.filter((F.col("c") * HOT_SHARE > total) & (F.col("c") > LEAST_HOT)).collect()
    return [(key, min(-(-c * HOT_SHARE // total), -(-c // LEAST_HOT))) for key, c in rows]


def _dealt_join(rows: DataFrame, table: DataFrame, key: str, by: str, hot: list[tuple[int, int]], how: str = "inner") -> DataFrame:
    """rows.join(table, key, how) for a table with a row per key: the rows of hot keys are dealt
    over copies of the key's row by another column."""
    if not hot:
        return rows.join(table, key, how)
    parts = F.broadcast(rows.sparkSession.createDataFrame(hot, f"{key} long, copies long"))
    salted = rows.join(parts, key, "left").withColumn("salt", F.coalesce(F.pmod(F.xxhash64(by), "copies"), F.lit(0))).drop("copies")
    copied = table.join(parts, key, "left").withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.coalesce("copies", F.lit(1)) - 1))).drop("copies")
    return salted.join(copied, [key, "salt"], how).drop("salt")


def _shingle_sets(docs: DataFrame, ids: DataFrame, most: int) -> DataFrame:
    """id, s: the shingle sets of the documents named in ids (at most ``most`` of them)."""
    ids = F.broadcast(ids.distinct()) if most <= BROADCAST_IDS else ids.distinct()
    texts = docs.select(F.col("doc_id").cast("long").alias("id"), "text").join(ids, "id", "left_semi")
    return materialize(texts.mapInArrow(_set_batches, "id long, s array<long>"), "sets")


def _beside(pairs: DataFrame, table: DataFrame, **columns: str) -> DataFrame:
    """Stored pairs (x, y) with columns of table (id, ...) for either side, named <name>x and <name>y."""
    total, joined = pairs.count(), pairs
    for side, other in (("x", "y"), ("y", "x")):
        hot = _hot_keys(pairs.groupBy(side).agg(F.count("*").alias("c")), total)
        named = table.select(F.col("id").alias(side), *(F.col(c).alias(name + side) for name, c in columns.items()))
        joined = _dealt_join(joined, named, side, other, hot)
    return joined


def _verified(pairs: DataFrame, reps: DataFrame, docs: DataFrame, sets: DataFrame | None = None) -> DataFrame:
    """Of candidate pairs (x, y), those linked by their full shingle sets, as (u, v)."""
    near = _beside(materialize(pairs, "pairs"), reps.withColumnRenamed("cid", "id"), a="sketch", f="classes", n="n")
    apart = f"{100 + PERCENT} * {_unequal('fx', 'fy')} <= {100 - PERCENT} * (nx + ny)"
    near = materialize(near.filter(apart).filter(estimate("ax", "ay") >= LEAST_ESTIMATE).select("x", "y"), "near")
    if sets is None:
        sets = _shingle_sets(docs, near.select(F.col("x").alias("id")).unionAll(near.select("y")), 2 * near.count())
    joined = _beside(near, sets, s="s").withColumn("both", F.size(F.array_intersect("sx", "sy")))
    linked = joined.filter(100 * F.col("both") >= PERCENT * (F.size("sx") + F.size("sy") - F.col("both")))
    return materialize(linked.select(F.col("x").alias("u"), F.col("y").alias("v")).distinct(), "links")


def _ordered(pairs: DataFrame) -> DataFrame:
    return pairs.filter("x <> y").select(F.least("x", "y").alias("x"), F.greatest("x", "y").alias("y")).distinct()


def _parts(members: DataFrame, edges: DataFrame) -> DataFrame:
    """members (key, cid, ...) with the component each cid is in so far, as part; only keys
    in which components still meet."""
    labels = components(edges).select(F.col("node").alias("cid"), "label")
    named = members.drop("part").join(labels, "cid", "left").withColumn("part", F.coalesce("label", "cid")).drop("label")
    stats = named.groupBy("key").agg(F.min("part").alias("p"), F.max("part").alias("q"), F.count("*").alias("c"))
    mixed = materialize(stats.filter("p < q").select("key", "c"), "mixed")
    return materialize(_dealt_join(named, mixed.select("key"), "key", "cid", _hot_keys(mixed), "left_semi"), "parts")


#: |x & y| >= PERCENT / (100 + PERCENT) * (|x| + |y|) says the same as the resemblance.
_CAN_LINK = f"{100 + PERCENT} * {{common}} >= {PERCENT} * ({{a}} + {{b}})"


def _profiles(members: DataFrame, sets: DataFrame) -> DataFrame:
    """id, n (size of the set), c (how many of its shingles occur in another component of
    members: no more can be shared with a document there), prefix: the rarest of those, as
    many as can hold the first shingle in common with a linked document.

    Shingles are ordered by their frequency and hash, those of one component before all
    others. A linked document shares at least PERCENT of the larger set, so the first
    shingle in common has that many from itself on.
    """
    parts = members.select(F.col("cid").alias("id"), "part").distinct()
    each = sets.join(parts, "id").select("id", "part", F.size("s").cast("long").alias("n"), F.explode("s").alias("h"))
    stats = each.groupBy("h").agg(F.min("part").alias("p"), F.max("part").alias("q"), F.count("*").alias("c"))
    meet = materialize(stats.filter("p < q").select("h", "c"), "meet")
    met = _dealt_join(each.drop("part"), meet.withColumnRenamed("c", "f"), "h", "id", _hot_keys(meet))
    found = met.groupBy("id").agg(F.first("n").alias("n"), F.sort_array(F.collect_list(F.struct("f", "h"))).alias("order"))
    found = found.withColumn("c", F.size("order").cast("long")).filter(f"100 * c >= {PERCENT} * n")
    prefix = f"transform(slice(order, 1, cast(c - ceil({PERCENT} * n / 100) + 1 AS int)), o -> o.h)"
    return materialize(found.select("id", "n", "c", F.expr(prefix).alias("prefix")), "profiles")


def _possible(members: DataFrame, profiles: DataFrame) -> DataFrame:
    """Members whose shared shingles suffice for a link with the smallest of their bucket,
    in buckets where components still meet. A partner has at least PERCENT of their size."""
    members = members.join(profiles.select(F.col("id").alias("cid"), "n", "c"), "cid")
    stats = members.groupBy("key").agg(F.min("n").alias("least"), F.min("part").alias("p"), F.max("part").alias("q"), F.count("*").alias("many"))
    stats = materialize(stats.filter("p < q").select("key", "least", "many"), "mixed")
    hot = _hot_keys(stats.select("key", F.col("many").alias("c")))
    members = _dealt_join(members, stats.select("key", "least"), "key", "cid", hot)
    members = members.filter(_CAN_LINK.format(common="c", a="n", b=f"greatest(least, cast(ceil({PERCENT} * n / 100) AS bigint))")).drop("least")
    return materialize(members, "possible")


def _unequal(a: str, b: str) -> str:
    """Number of unequal bytes of two digests: no more than the shingles of one set only."""
    lanes = " + ".join(f"cast((shiftright(p ^ q, {8 * k}) & 255) <> 0 AS int)" for k in range(8))
    return f"aggregate(zip_with({a}, {b}, (p, q) -> {lanes}), 0, (x, y) -> x + y)"


def _meeting(profiles: DataFrame, members: DataFrame, centres: DataFrame | None) -> DataFrame:
    """Pairs (x, y) of documents of different components that share a shingle of their
    prefixes after which enough is left for a link; with centres (id), one of them is a centre.

    ``rest`` counts the shingles from this one on. The smaller set of a linked pair shares
    2 * PERCENT in 100 + PERCENT of itself, so its prefix is the shorter one: a shingle is in
    it only if hardly any of the set is rarer.
    """
    parts = members.select(F.col("cid").alias("id"), "part").distinct()
    rows = profiles.join(parts, "id").select("id", "part", "n", "c", F.posexplode("prefix").alias("at", "h")).withColumn("rest", F.expr("c - at")).drop("c", "at")

    def pairs(longer: DataFrame, shorter: DataFrame) -> DataFrame:
        shorter = shorter.filter(_CAN_LINK.format(common="rest", a="n", b="n"))
        shorter = shorter.select("h", F.col("id").alias("y"), F.col("part").alias("other"), F.col("n").alias("m"), F.col("rest").alias("left"))
        both = longer.join(shorter, "h").filter("part <> other AND n >= m").filter(_CAN_LINK.format(common="least(rest, left)", a="n", b="m"))
        return both.select(F.col("id").alias("x"), "y")

    if centres is None:
        return _ordered(pairs(rows, rows))
    chosen = rows.join(centres, "id", "left_semi")
    return _ordered(pairs(rows, chosen).unionAll(pairs(chosen, rows)))


def link_classes(docs: DataFrame, reps: DataFrame) -> DataFrame:
    """node, label over the class representatives ``reps`` (cid, n, sketch, classes)."""
    bands = reps.select("cid", F.posexplode("sketch").alias("band", "value")).select("cid", F.xxhash64("band", "value").alias("key"))
    shared = bands.groupBy("key").agg(F.min("cid").alias("a"), F.max("cid").alias("z"), F.count("*").alias("c"))
    shared = materialize(shared.filter("a < z"), "shared")
    members = materialize(_dealt_join(bands, shared.drop("c"), "key", "cid", _hot_keys(shared.select("key", "c"))), "members")
    edges = _verified(_ordered(members.select(F.col("cid").alias("x"), F.explode(F.array("a", "z")).alias("y"))), reps, docs)
    members = _parts(members.select("key", "cid"), edges)
    ids = materialize(members.select(F.col("cid").alias("id")).distinct(), "ids")
    sets = _shingle_sets(docs, ids, ids.count())
    profiles = _profiles(members, sets)
    members = _possible(members, profiles)
    # of components with several members the one that shares most stands for all at first
    centres = members.groupBy("key", "part").agg(F.max_by("cid", F.col("c") / F.col("n")).alias("id"), F.count("*").alias("many"))
    edges = edges.unionAll(_verified(_meeting(profiles, members, centres.filter("many > 1").select("id").distinct()), reps, docs, sets))
    members = _parts(members, edges)
    return components(edges.unionAll(_verified(_meeting(profiles, members, None), reps, docs, sets)))


def near_duplicates(docs: DataFrame) -> DataFrame:
    """Per row: doc_id, n_shingles, component_id, kept."""
    bound_batches(docs.sparkSession)
    sketched = materialize(sketch(docs), "sketches")
    full = sketched.filter("n_shingles > 0 AND doc_id IS NOT NULL")
    digest = ["n_shingles", "set_lo", "set_hi"]
    classes = materialize(full.groupBy(*digest).agg(F.min("doc_id").alias("cid"), F.count("*").alias("many")), "classes")
    # by doc_id and digest, so that copies do not meet on one key
    named = classes.select(*digest, F.col("cid").alias("doc_id"))
    reps = full.join(named, ["doc_id", *digest], "left_semi").dropDuplicates(["doc_id", *digest])
    reps = materialize(reps.select(F.col("doc_id").alias("cid"), F.col("n_shingles").alias("n"), "sketch", "classes"), "reps")
    labels = link_classes(docs, reps)
    # only copies and linked classes have something to tell their documents
    roots = classes.join(labels.withColumnRenamed("node", "cid"), "cid", "left").filter("many > 1 OR label IS NOT NULL")
    roots = materialize(roots.select(*digest, F.coalesce("label", "cid").alias("root")), "roots")
    if roots.count() <= BROADCAST_ROOTS:
        roots = F.broadcast(roots)
    has = sketched.select("doc_id", *digest).filter("n_shingles > 0 AND doc_id IS NOT NULL").join(roots, digest, "left")
    has = has.select("doc_id", "n_shingles", F.coalesce("root", "doc_id").alias("component_id"))
    # blank rows meet nothing, and rows without an id have no component
    rest = sketched.filter("n_shingles = 0 OR doc_id IS NULL").select("doc_id", "n_shingles", F.when(F.col("n_shingles") == 0, F.col("doc_id")).alias("component_id"))
    return has.unionByName(rest).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


ORACLE = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w
  FROM documents
), g AS (
  SELECT DISTINCT doc_id, array_to_string(w[i:i + least(5, len(w)) - 1], ' ') AS s
  FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 4, 1) + 1)) AS i FROM w WHERE len(w) > 0)
), n AS (SELECT doc_id, count(*) AS n FROM g GROUP BY doc_id
), few AS (SELECT s FROM g GROUP BY s HAVING count(*) > 1
), shared AS (
  SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM (SELECT * FROM g SEMI JOIN few USING (s)) a JOIN g b ON a.s = b.s AND a.doc_id <> b.doc_id GROUP BY 1, 2
), links AS MATERIALIZED (
  SELECT x, y FROM shared JOIN n a ON a.doc_id = x JOIN n b ON b.doc_id = y WHERE 100 * c >= 75 * (a.n + b.n - c)
), reach AS (
  SELECT doc_id, doc_id AS r FROM n
  UNION
  SELECT links.x, reach.r FROM reach JOIN links ON links.y = reach.doc_id
), least AS (SELECT doc_id, min(r) AS component_id FROM reach GROUP BY doc_id)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, coalesce(component_id, d.doc_id) AS component_id, coalesce(component_id, d.doc_id) = d.doc_id AS kept
FROM documents d LEFT JOIN n USING (doc_id) LEFT JOIN least USING (doc_id)
"""
