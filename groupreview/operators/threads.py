"""Conversation threads from segment signatures."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from groupreview.functions.segmenting import mail_segments
from groupreview.functions.subject import normalise_subject
from groupreview.operators.grouping import component_groups, greedy_cover_groups
from groupreview.operators.signatures import compute_signatures
from groupreview.session import materialize

SEG_MIN_MATCH = 5


def segment_keys(segments: DataFrame, mode: str = "near", n: int = 10, j: int = 32, seg_min_match: int = SEG_MIN_MATCH, min_segment_chars: int = 0, id_col: str = "msg_id") -> DataFrame:
    """(id, idx, seg_key) of non-empty segments (id, idx, segment).

    ``exact``: equal texts have equal keys. ``near``: distinct texts are grouped by a
    partition cover on their signatures. A key is the struct (id, idx) of the earliest segment.
    """
    rows = segments.filter(F.length("segment") > max(0, min_segment_chars - 1))
    distinct = rows.groupBy("segment").agg(F.min(F.struct(F.col(id_col).alias("id"), "idx")).alias("seg_id"))
    if mode == "near":
        distinct = materialize(distinct, "segments")
        sigs = compute_signatures(distinct, "segment", n=n, j=j, id_col="seg_id")
        groups = greedy_cover_groups(sigs, seg_min_match, n, "seg_id", membership="partition")
        distinct = distinct.join(groups.select("seg_id", F.col("leader_id").alias("seg_key")), "seg_id").select("segment", "seg_key")
    elif mode == "exact":
        distinct = distinct.withColumnRenamed("seg_id", "seg_key")
    else:
        raise ValueError("mode must be 'near' or 'exact'")
    return rows.join(distinct, "segment").select(id_col, "idx", "seg_key")


def build_segment_index(mail: DataFrame, mode: str = "near", id_col: str = "msg_id", **options) -> DataFrame:
    """(id, idx, seg_key, is_root, n_segments): the root is the last non-empty segment."""
    keys = segment_keys(mail_segments(mail, id_col=id_col), mode, id_col=id_col, **options)
    return with_roots(keys, id_col)


def with_roots(keys: DataFrame, id_col: str = "msg_id") -> DataFrame:
    stats = keys.groupBy(id_col).agg(F.max("idx").alias("last"), F.count("*").alias("n_segments"))
    return keys.join(stats, id_col).select(id_col, "idx", "seg_key", (F.col("idx") == F.col("last")).alias("is_root"), "n_segments")


def thread_of(index: DataFrame, msg_ids: list[int], match: str = "root", id_col: str = "msg_id") -> DataFrame:
    """(query_id, id) of mails that have the queried mail's root segment, as their root
    (``root``) or anywhere (``any``). msg_ids is a stated set of queries."""
    seeds = index.filter("is_root").filter(F.col(id_col).isin(msg_ids)).select(F.col(id_col).alias("query_id"), "seg_key")
    rows = index.filter("is_root") if match == "root" else index
    return rows.join(seeds, "seg_key").select("query_id", id_col).distinct()


def all_threads(index: DataFrame, id_col: str = "msg_id") -> DataFrame:
    """(thread_id, id): thread_id is the smallest mail id with that root segment."""
    roots = index.filter("is_root").select(id_col, "seg_key")
    first = roots.groupBy("seg_key").agg(F.min(id_col).alias("thread_id"))
    return roots.join(first, "seg_key").select("thread_id", id_col)


def segment_sets(index: DataFrame, threads: DataFrame | None = None, id_col: str = "msg_id") -> DataFrame:
    """(thread_id, id, keys, n, digest): the distinct segments of each mail in order and a
    digest that does not depend on order; without threads all mails are in one (null)."""
    sets = index.groupBy(id_col).agg(F.sort_array(F.collect_set("seg_key")).alias("keys"))  # of one mail
    if threads is None:
        sets = sets.withColumn("thread_id", F.lit(None).cast(index.schema[id_col].dataType))
    else:
        sets = sets.join(threads, id_col)
    digest = F.aggregate("keys", F.lit(0).cast("long"), lambda a, k: a.bitwiseXOR(F.xxhash64(k)))
    return sets.select("thread_id", id_col, "keys", F.size("keys").cast("long").alias("n"), digest.alias("digest"))


def _anchors(sets: DataFrame, name: str) -> DataFrame:
    """(thread_id, anchor, name, keys): each set under the segment that fewest sets of the
    thread hold. Whatever contains the set holds its anchor, so a join on anchors meets every
    containment, and not every two mails of a thread at their common root."""
    each = sets.select("thread_id", name, F.explode("keys").alias("anchor"))
    often = each.groupBy("thread_id", "anchor").agg(F.count("*").alias("c"))
    each = each.withColumnRenamed("thread_id", "t").withColumnRenamed("anchor", "a")
    rare = each.join(often, F.col("t").eqNullSafe(F.col("thread_id")) & (F.col("a") == F.col("anchor"))).groupBy(name).agg(F.min(F.struct("c", "anchor")).alias("rare"))
    return sets.select("thread_id", name, "keys").join(rare, name).select("thread_id", F.col("rare.anchor").alias("anchor"), name, "keys")


def _same_thread(left: DataFrame, right: DataFrame, *keys: str, how: str = "inner") -> DataFrame:
    """A join on thread_id, null with null, and keys; columns of the right side come second."""
    right = right.select(F.col("thread_id").alias("_thread"), *(F.col(k).alias(f"_{k}") for k in keys), *(c for c in right.columns if c not in ("thread_id", *keys)))
    on = F.col("thread_id").eqNullSafe(F.col("_thread"))
    for k in keys:
        on = on & (F.col(k) == F.col(f"_{k}"))
    return left.join(right, on, how).drop("_thread", *(f"_{k}" for k in keys))


def containment_pairs(index: DataFrame, threads: DataFrame, id_col: str = "msg_id") -> DataFrame:
    """(thread_id, big, small, big_n, small_n): mails of one thread of which big has all
    segments of small. The answer is as long as a thread is deep for each of its mails;
    ``containment_parents`` finds the tree without it."""
    sets = materialize(segment_sets(index, threads, id_col), "sets")
    small = _anchors(sets.withColumnRenamed(id_col, "small"), "small").withColumnRenamed("keys", "small_keys")
    big = sets.select("thread_id", F.col(id_col).alias("big"), F.col("keys").alias("big_keys"), F.explode("keys").alias("anchor"))
    both = _same_thread(big, small, "anchor").filter("big <> small AND size(small_keys) <= size(big_keys) AND size(array_except(small_keys, big_keys)) = 0")
    return both.select("thread_id", "big", "small", F.size("big_keys").cast("long").alias("big_n"), F.size("small_keys").cast("long").alias("small_n"))


def containment_parents(index: DataFrame, threads: DataFrame | None = None, id_col: str = "msg_id") -> DataFrame:
    """(thread_id, id, n_segments, duplicate_of, contained): the earliest mail with the same
    segments, if it is another, and the mail with the most segments among those with fewer
    that are all contained, ties to the smallest id; null where there is none.

    Equal sets are one class. A class drops one segment at a time and looks its digest up, a
    row per segment; only classes without such a parent, whose chain has a gap, are joined
    with the anchors of others.
    """
    sets = materialize(segment_sets(index, threads, id_col), "sets")
    classes = materialize(sets.groupBy("thread_id", "n", "digest", "keys").agg(F.min(id_col).alias("first")), "classes")
    less = classes.filter("n > 1").select("thread_id", F.col("first").alias("big"), F.col("keys").alias("big_keys"), (F.col("n") - 1).alias("n"), "digest", F.explode("keys").alias("k"))
    less = less.withColumn("digest", F.col("digest").bitwiseXOR(F.xxhash64("k"))).drop("k")
    contains = "size(array_except(small_keys, big_keys)) = 0"
    small = classes.select("thread_id", "n", "digest", F.col("first").alias("small"), F.col("keys").alias("small_keys"))
    direct = _same_thread(less, small, "n", "digest").filter(contains).groupBy("big").agg(F.min("small").alias("contained"))
    direct = materialize(direct, "direct")
    gaps = classes.filter("n > 2").join(direct.select(F.col("big").alias("first")), "first", "left_anti")
    big = gaps.select("thread_id", F.col("first").alias("big"), F.col("keys").alias("big_keys"), F.explode("keys").alias("anchor"))
    under = _anchors(classes.withColumnRenamed("first", "small"), "small").withColumnRenamed("keys", "small_keys")
    apart = _same_thread(big, under, "anchor").filter(f"size(small_keys) < size(big_keys) AND {contains}")
    apart = apart.groupBy("big").agg(F.max(F.struct(F.size("small_keys").alias("n"), (-F.col("small")).alias("neg"))).alias("best")).select("big", (-F.col("best.neg")).alias("contained"))
    found = direct.unionByName(apart).withColumnRenamed("big", "first")
    of_class = classes.join(found, "first", "left").select("thread_id", "digest", "keys", "first", "contained")
    nodes = _same_thread(sets, of_class, "digest", "keys")
    return nodes.select("thread_id", id_col, F.col("n").alias("n_segments"), F.when(F.col("first") != F.col(id_col), F.col("first")).alias("duplicate_of"), "contained")


def thread_tree(index: DataFrame, threads: DataFrame, id_col: str = "msg_id") -> DataFrame:
    """(thread_id, id, parent_id, n_segments, duplicate_of, is_virtual_root).

    The parent is the contained mail with the most segments among those with fewer;
    equal segment sets hang below their earliest mail as duplicates; mails without a
    parent hang below the earliest single-segment mail, or below a virtual root (null).
    """
    nodes = containment_parents(index, threads, id_col)
    root = nodes.filter("n_segments = 1").groupBy("thread_id").agg(F.min(id_col).alias("root_id"))
    nodes = nodes.join(root, "thread_id", "left")
    parent = F.coalesce("duplicate_of", "contained", F.when(F.col(id_col) != F.col("root_id"), F.col("root_id")))
    return nodes.select("thread_id", id_col, parent.alias("parent_id"), "n_segments", "duplicate_of", (parent.isNull() & F.col("root_id").isNull()).alias("is_virtual_root"))


def climb(edges: DataFrame, id_col: str = "msg_id") -> DataFrame:
    """(id, top, level) of a forest (id, parent_id): the root above each node and the nodes
    on the path to it. Every round doubles the step, so rounds grow with the logarithm of
    the depth."""
    here = edges.select(id_col, F.coalesce("parent_id", id_col).alias("up"), F.col("parent_id").isNotNull().cast("int").alias("steps"))
    here = materialize(here, "climb")
    done = here.filter("steps = 0")
    live = here.filter("steps > 0")
    while not live.isEmpty():
        above = here.select(F.col(id_col).alias("up"), F.col("up").alias("next"), F.col("steps").alias("more"))
        here = materialize(here.join(above, "up").select(id_col, F.col("next").alias("up"), (F.col("steps") + F.col("more")).alias("steps"), (F.col("more") > 0).alias("moved")), "climb")
        live, here, done = here.filter("moved"), here.drop("moved"), here
    return done.select(id_col, F.col("up").alias("top"), (F.col("steps") + 1).alias("level"))


def thread_stats(tree: DataFrame, id_col: str = "msg_id") -> DataFrame:
    """(thread_id, thread_size, height): height counts mails on the longest reply path."""
    edges = materialize(tree.select("thread_id", id_col, "parent_id"), "tree")
    levels = edges.select("thread_id", id_col).join(climb(edges, id_col), id_col)
    return levels.groupBy("thread_id").agg(F.count("*").alias("thread_size"), F.max("level").alias("height"))


def thread_profile(threads: DataFrame, mail: DataFrame, sent_at: str = "sent_at", sender: str = "sender", id_col: str = "msg_id") -> DataFrame:
    """(thread_id, thread_size, participants, first_sent, last_sent, span_minutes)."""
    rows = threads.join(mail.select(id_col, F.col(sender).alias("who"), F.col(sent_at).alias("at")), id_col)
    people = rows.groupBy("thread_id", "who").agg(F.count("*").alias("c"), F.min("at").alias("a"), F.max("at").alias("z"))  # partial: a hot thread arrives as one row per person
    out = people.groupBy("thread_id").agg(F.sum("c").alias("thread_size"), F.count("who").alias("participants"), F.min("a").alias("first_sent"), F.max("z").alias("last_sent"))
    minutes = F.timestamp_diff("MINUTE", F.col("first_sent"), F.col("last_sent"))
    return out.withColumn("span_minutes", minutes)


def thread_by_containment(index: DataFrame, id_col: str = "msg_id") -> DataFrame:
    """(id, leader_id): threads built by containment alone, without a root query. Every mail
    joins the mail it hangs below: the earliest with the same segments, else the largest of
    which it has all segments; mails that contain no other start a thread."""
    nodes = containment_parents(index, None, id_col)
    forest = climb(nodes.select(id_col, F.coalesce("duplicate_of", "contained").alias("parent_id")), id_col)
    return forest.select(id_col, F.col("top").alias("leader_id"))


def threads_sharing_a_root(index: DataFrame, id_col: str = "msg_id") -> DataFrame:
    """(id, leader_id): threads as components of 'shares the root segment anywhere'."""
    roots = index.filter("is_root").select("seg_key", F.col(id_col).alias("owner")).groupBy("seg_key").agg(F.min("owner").alias("a"))
    pairs = index.select("seg_key", F.col(id_col).alias("b")).join(roots, "seg_key").select("a", "b").filter("a <> b").distinct()
    found = component_groups(pairs)
    return index.select(id_col).distinct().join(found.withColumnRenamed("id", id_col), id_col, "left").select(id_col, F.coalesce("leader_id", id_col).alias("leader_id"))


def subject_threads(mail: DataFrame, id_col: str = "msg_id") -> DataFrame:
    """(thread_id, id) of mails with one normalized subject; an empty subject is alone."""
    keyed = mail.select(id_col, normalise_subject("subject").alias("key"))
    first = keyed.filter("key <> ''").groupBy("key").agg(F.min(id_col).alias("thread_id"))
    return keyed.join(first, "key", "left").select(F.coalesce("thread_id", id_col).alias("thread_id"), id_col)


def answers_for(threads: DataFrame, seeds: DataFrame, id_col: str = "msg_id") -> DataFrame:
    """(query_id, id): the thread of each seed (query_id)."""
    of = threads.select("thread_id", F.col(id_col).alias("query_id")).join(seeds, "query_id")
    return threads.join(of, "thread_id").select("query_id", id_col)


def hash_ranked_seeds(mail: DataFrame, k: int, id_col: str = "msg_id") -> DataFrame:
    """The k mails with the smallest md5 of their id: a sampling operator."""
    return mail.select(F.col(id_col).alias("query_id")).orderBy(F.md5(F.col(id_col).cast("string").cast("binary")), id_col).limit(k)


def latest_in_thread(mail: DataFrame, threads: DataFrame, id_col: str = "msg_id") -> DataFrame:
    """The newest mail of each thread, which usually quotes all others."""
    w = Window.partitionBy("thread_id").orderBy(F.col(id_col).desc())
    return threads.join(mail, id_col).withColumn("k", F.row_number().over(w)).filter("k = 1").drop("k")
