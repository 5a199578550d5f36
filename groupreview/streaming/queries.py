"""Structured Streaming forms of the methods. Each drains what has arrived
(``availableNow``) and returns what its sink holds, so it can be compared with batch."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from groupreview.functions.segmenting import normalise_segment, split_blocks
from groupreview.operators.grouping import greedy_cover_groups
from groupreview.operators.sigindex import at_least, build_count_index, build_signature_index, count_all_but_one
from groupreview.operators.signatures import compute_signatures
from groupreview.plans import corpus
from groupreview.session import materialize, new_path, read_table, spread

ENTRIES: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str | None]] = {}


def entry(name: str, sql: str | None = None):
    def keep(f):
        ENTRIES[f"stream_{name}"] = (f, sql)
        return f

    return keep


def table_stream(spark: SparkSession, sf_dir: str, name: str, files_per_batch: int = 1) -> DataFrame:
    """A table as a stream of its files: a folder of parts, or one file of the folder."""
    path = f"{sf_dir}/{name}.parquet"
    stored = spark.read.parquet(path)
    stream = spark.readStream.schema(stored.schema).option("maxFilesPerTrigger", files_per_batch)
    if all(f.endswith(f"/{name}.parquet") for f in stored.inputFiles()):
        return stream.option("pathGlobFilter", f"{name}.parquet").parquet(sf_dir)
    return stream.parquet(path)


def folder_stream(spark: SparkSession, df: DataFrame, tag: str, files: int, by: str) -> DataFrame:
    """df written as files in the order of ``by`` and read as a stream, a file a batch."""
    path = new_path(spark, tag)
    parts = materialize(df.repartitionByRange(files, by).sortWithinPartitions(by).withColumn("arrival", F.spark_partition_id()), f"{tag}-parts")
    for k in range(files):  # arrivals are ordered by the time of their file
        parts.filter(F.col("arrival") == k).drop("arrival").coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(path)


def drain(stream: DataFrame, tag: str, mode: str = "append") -> DataFrame:
    """Run to the end; append goes to an exactly-once file sink, other modes keep the last
    state of every batch's output."""
    spark, at = stream.sparkSession, new_path(stream.sparkSession, tag)
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", f"{at}/out").option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{at}/out")
    q = (stream.writeStream.outputMode(mode).option("checkpointLocation", f"{at}/state").trigger(availableNow=True)
         .foreachBatch(lambda df, _: df.write.mode("overwrite").parquet(f"{at}/out")).start())
    q.awaitTermination()
    return spark.read.parquet(f"{at}/out")


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table_stream(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))


_ntz = lambda c: F.col(c).cast("timestamp_ntz")


@entry("tumbling", "SELECT time_bucket(INTERVAL 1 HOUR, ts) AS at, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def tumbling(spark, d):
    agg = events(spark, d).groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(F.count("*").alias("n"))
    return drain(agg, "tumbling", "complete").select(_ntz("w.start").alias("at"), "event_type", "n")


@entry("sliding", "SELECT start, count(*) AS n FROM (SELECT time_bucket(INTERVAL 30 MINUTE, ts) AS start FROM events UNION ALL SELECT time_bucket(INTERVAL 30 MINUTE, ts) - INTERVAL 30 MINUTE FROM events) GROUP BY 1")
def sliding(spark, d):
    agg = events(spark, d).groupBy(F.window("ts", "1 hour", "30 minutes").alias("w")).agg(F.count("*").alias("n"))
    return drain(agg, "sliding", "complete").select(_ntz("w.start").alias("start"), "n")


@entry("session", "WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events), s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts RANGE UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, k")
def session(spark, d):
    agg = events(spark, d).groupBy(F.session_window("ts", "30 minutes").alias("w"), "user_id").agg(F.count("*").alias("n"))
    return drain(agg, "session", "complete").select("user_id", _ntz("w.start").alias("start"), "n")


@entry("deduplicated", "SELECT DISTINCT user_id, event_type FROM events")
def deduplicated(spark, d):
    return drain(events(spark, d).select("user_id", "event_type").dropDuplicates(["user_id", "event_type"]), "dedup")


@entry("repeated_arrivals", "SELECT event_id FROM events")
def repeated_arrivals(spark, d):
    """Every 41st event arrives twice; the second one is dropped inside the watermark."""
    once = read_table(spark, d, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"))
    twice = once.unionAll(once.filter("event_id % 41 = 0"))
    stream = folder_stream(spark, twice, "arrivals", 4, "ts")
    return drain(stream.withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["event_id"]), "arrivals").select("event_id")


@entry("interval_join", "SELECT p.event_id AS purchase, k.event_id AS click FROM events p JOIN events k ON p.user_id = k.user_id AND k.event_type = 'click' AND k.ts <= p.ts AND k.ts >= p.ts - INTERVAL 30 MINUTE WHERE p.event_type = 'purchase'")
def interval_join(spark, d):
    p = events(spark, d).filter("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), F.col("user_id").alias("pu"), F.col("ts").alias("pts")).withWatermark("pts", "2 hours")
    k = events(spark, d).filter("event_type = 'click'").select(F.col("event_id").alias("click"), F.col("user_id").alias("ku"), F.col("ts").alias("kts")).withWatermark("kts", "2 hours")
    return drain(p.join(k, F.expr("pu = ku AND kts <= pts AND kts >= pts - INTERVAL 30 MINUTES")), "interval").select("purchase", "click")


@entry("static_join", "SELECT doc_id, lang, toxic FROM documents JOIN labels USING (doc_id)")
def static_join(spark, d):
    return drain(table_stream(spark, d, "documents").select("doc_id", "lang").join(read_table(spark, d, "labels").select("doc_id", "toxic"), "doc_id"), "static")


@entry("exactly_once", "SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def exactly_once(spark, d):
    """The query is stopped and started again on one checkpoint; no event counts twice."""
    at = new_path(spark, "once")
    for _ in range(2):
        q = events(spark, d).select("event_id", "event_type").writeStream.format("parquet").option("path", f"{at}/out").option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start()
        q.awaitTermination()
    return spark.read.parquet(f"{at}/out").groupBy("event_type").agg(F.count("*").alias("n"))


@entry("thread_state", f"WITH g AS ({corpus.gold_segment_sql()}), r AS (SELECT msg_id, arg_max(segment, idx) AS root FROM g WHERE segment <> '' GROUP BY 1) SELECT min(msg_id) AS thread_id, count(*) AS size FROM r GROUP BY root")
def thread_state(spark, d):
    """Threads as running state by root segment: the root is in every mail, so late roots
    and any order of arrival give the same threads."""
    mail = corpus.mail(spark, d).select("msg_id", "body")
    stream = folder_stream(spark, mail, "mail", 6, "msg_id").withColumn("root", root_key("body"))
    agg = stream.filter("root IS NOT NULL").groupBy("root").agg(F.min("msg_id").alias("thread_id"), F.count("*").alias("size"))
    return drain(agg, "threads", "complete").select("thread_id", "size")


def root_key(body: str):
    """Digest of the last non-empty segment of a body."""
    texts = F.filter(F.transform(split_blocks(body), lambda b: normalise_segment(b["text"])), lambda x: x != "")
    return F.md5(F.try_element_at(texts, F.lit(-1)).cast("binary"))


def custom_thread_state(mail: DataFrame, timeout_ms: int | None = None) -> DataFrame:
    """(root, thread_id, size) after every batch of a stream (msg_id, root), from a custom
    state. With timeout_ms it is dropped when a thread has been still that long; such a
    stream runs on, as it must look at the clock."""

    def f(key, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        least, size = state.get if state.exists else (None, 0)
        for pdf in parts:
            low = int(pdf["msg_id"].min())
            least, size = low if least is None else min(least, low), size + len(pdf)
        state.update((least, size))
        if timeout_ms is not None:
            state.setTimeoutDuration(timeout_ms)
        yield pd.DataFrame({"root": [key[0]], "thread_id": [least], "size": [size]})

    return mail.groupBy("root").applyInPandasWithState(f, "root string, thread_id long, size long", "least long, size long", "update", "NoTimeout" if timeout_ms is None else "ProcessingTimeTimeout")


@entry("index_lookup")
def index_lookup(spark, d):
    """Arriving documents against a stored signature index: how many share nine of ten
    signatures. A batch takes 32 files, where the table has so many."""
    index = materialize(build_count_index(compute_signatures(spread(read_table(spark, d, "documents")).select("doc_id", "text"))), "index")
    at = new_path(spark, "lookup")

    def batch(df: DataFrame, number: int) -> None:
        sigs = compute_signatures(spread(df.select("doc_id", "text")))
        seeds = materialize(sigs.filter("sigs IS NOT NULL").select(F.col("doc_id").alias("seed_id"), "sigs"), "seeds")
        count_all_but_one(index, seeds).write.mode("overwrite").parquet(f"{at}/out/batch={number}")

    q = table_stream(spark, d, "documents", 32).writeStream.option("checkpointLocation", f"{at}/state").trigger(availableNow=True).foreachBatch(batch).start()
    q.awaitTermination()
    return spark.read.parquet(f"{at}/out").select("seed_id", "n")


@entry("incremental_cover")
def incremental_cover(spark, d):
    """Groups that grow with arrivals in id order: equal to the batch partition."""
    mail = corpus.template_mail(spark, d).select("msg_id", "body")
    return cover_stream(folder_stream(spark, mail, "mail", 4, "msg_id"), 5)


def cover_stream(stream: DataFrame, m: int, n: int = 10) -> DataFrame:
    """(leader_id, msg_id) of a stream (msg_id, body). A mail joins the earliest stored leader
    with m equal signatures; the others are covered among themselves and bring new leaders."""
    spark, at = stream.sparkSession, new_path(stream.sparkSession, "cover")

    def batch(df: DataFrame, number: int) -> None:
        sigs = materialize(compute_signatures(df, "body", n=n, id_col="msg_id"), "sigs")
        rest, joined = sigs, None
        if number:
            # one index of all leaders, a folder a batch; a repeated batch writes its folder
            # anew and sees only those before it
            index = spark.read.parquet(f"{at}/index").filter(F.col("batch") < number).drop("batch").withColumnRenamed("msg_id", "leader_id")
            hits = at_least(index, sigs.filter("sigs IS NOT NULL").select(F.col("msg_id").alias("seed_id"), "sigs"), m, "leader_id")
            joined = materialize(hits.groupBy("seed_id").agg(F.min("leader_id").alias("leader_id")).select("leader_id", F.col("seed_id").alias("msg_id")), "joined")
            rest = sigs.join(joined, "msg_id", "left_anti")
        own = materialize(greedy_cover_groups(rest, m, n, "msg_id", membership="partition").select("leader_id", "msg_id"), "own")
        build_signature_index(sigs.join(own.filter("leader_id = msg_id"), "msg_id", "left_semi"), "msg_id").write.mode("overwrite").parquet(f"{at}/index/batch={number}")
        (own if joined is None else own.unionByName(joined)).write.mode("overwrite").parquet(f"{at}/members/batch={number}")

    q = stream.writeStream.option("checkpointLocation", f"{at}/state").trigger(availableNow=True).foreachBatch(batch).start()
    q.awaitTermination()
    return spark.read.parquet(f"{at}/members").select("leader_id", "msg_id")


def late_rows(stream: DataFrame, delay: str, width: str) -> DataFrame:
    """Windowed counts in append mode: rows later than the watermark are dropped."""
    agg = stream.withWatermark("ts", delay).groupBy(F.window("ts", width).alias("w")).agg(F.count("*").alias("n"))
    return drain(agg.select(F.col("w.start").alias("start"), "n"), "late")


def drain_updates(stream: DataFrame, key: str) -> DataFrame:
    """The newest row of each key that an update-mode stream put out."""
    spark, at = stream.sparkSession, new_path(stream.sparkSession, "updates")
    q = (stream.writeStream.outputMode("update").option("checkpointLocation", f"{at}/state").trigger(availableNow=True)
         .foreachBatch(lambda df, k: df.withColumn("batch", F.lit(k)).write.mode("append").parquet(f"{at}/out")).start())
    q.awaitTermination()
    rest = [c for c in stream.columns if c != key]
    newest = spark.read.parquet(f"{at}/out").groupBy(key).agg(F.max(F.struct("batch", *rest)).alias("r"))
    return newest.select(key, *(F.col(f"r.{c}") for c in rest))
