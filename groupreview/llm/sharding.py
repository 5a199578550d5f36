"""Sharding on a consistent-hash ring with virtual nodes and bounded loads, in
DataFrame functions only.

The ring is cut into ``2**cell_bits`` cells. Virtual nodes sit at points derived
from their shard and number; a row's point comes from its doc_id. A row belongs
to the shard of the next virtual node clockwise; rows beyond the shard's capacity
continue clockwise to the next shard with room. The plan of who goes where needs
only the row count of each cell, so the driver sees a table of fixed size.

Capacities with ``epsilon=0`` are the exact quotas floor or ceil(rows / shards):
counts are then at most one apart, whatever the keys. A larger epsilon gives
ceil((1 + epsilon) rows / shards) and moves fewer rows when a shard is added.

Defined cases: a null doc_id has the point of the word null; a null text has no
bytes and the checksum of the empty text; repeated rows take slots of their own;
an empty table gives an empty result; other columns of the input are ignored.
"""

from __future__ import annotations

import hashlib
import json
from bisect import bisect_left

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

from .common import materialize

SHARDS, VNODES, CELL_BITS = 24, 64, 14
#: A cell with more than this share of all rows (1 / HOT_CELLS, and of a million) is hot.
HOT_CELLS, HOT_PARTS = 512, 256
#: Copies of a row that are numbered at a time.
STEP = 1 << 14


def ring(shards: int, vnodes: int = VNODES, cell_bits: int = CELL_BITS) -> list[tuple[int, int, int]]:
    """(cell, point, shard) of all virtual nodes in clockwise order."""
    nodes = []
    for shard in range(shards):
        for v in range(vnodes):
            point = int.from_bytes(hashlib.sha256(f"shard {shard} node {v}".encode()).digest()[:8])
            nodes.append((point >> (64 - cell_bits), point, shard))
    return sorted(nodes)


def capacities(rows: int, shards: int, epsilon: float = 0.0) -> list[int]:
    if epsilon <= 0:
        return [rows // shards + (s < rows % shards) for s in range(shards)]
    return [-int(-(1 + epsilon) * rows // shards)] * shards


def plan_cells(counts: dict[int, int], shards: int, vnodes: int = VNODES, cell_bits: int = CELL_BITS, epsilon: float = 0.0) -> list[tuple[int, int, int, int, int]]:
    """Segments (cell, lo, hi, shard, slot of lo): ranks lo to hi - 1 of the cell go there.

    Each cell first fills its home shard; what is left walks on clockwise.
    """
    nodes = ring(shards, vnodes, cell_bits)
    cells = [c for c, _, _ in nodes]
    free, used = capacities(sum(counts.values()), shards, epsilon), [0] * shards
    segments, over = [], []

    def put(cell: int, lo: int, n: int, shard: int) -> int:
        n = min(n, free[shard] - used[shard])
        if n > 0:
            segments.append((cell, lo, lo + n, shard, used[shard]))
            used[shard] += n
        return max(n, 0)

    for cell in sorted(counts):
        at = bisect_left(cells, cell)
        took = put(cell, 0, counts[cell], nodes[at % len(nodes)][2])
        if took < counts[cell]:
            over.append((cell, took, at + 1))
    for cell, lo, at in over:
        while lo < counts[cell]:
            lo += put(cell, lo, counts[cell] - lo, nodes[at % len(nodes)][2])
            at += 1
    return segments


def assign_shards(docs: DataFrame, shards: int = SHARDS, vnodes: int = VNODES, cell_bits: int = CELL_BITS, epsilon: float = 0.0) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard of every row.

    Equal rows of one input partition are counted before the shuffle, so a key that
    repeats in a third of all rows arrives as one row per partition.
    """
    spark = docs.sparkSession
    raw = F.encode(F.coalesce(F.col("text"), F.lit("")), "UTF-8")
    rows = docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        (F.octet_length(raw) + 8).cast("long").alias("size"),
        F.crc32(raw).alias("text_crc32"),
        F.spark_partition_id().alias("part"),
    )
    rows = rows.groupBy("doc_id", "size", "text_crc32", "part").agg(F.count("*").alias("copies"))
    rows = rows.withColumn("point", F.xxhash64(F.coalesce(F.col("doc_id").cast("string"), F.lit("null"))))
    rows = materialize(rows.withColumn("cell", F.shiftrightunsigned("point", 64 - cell_bits).cast("int")), "rows")
    counts = {r["cell"]: r["n"] for r in rows.groupBy("cell").agg(F.sum("copies").alias("n")).collect()}  # at most 2**cell_bits rows
    segments = plan_cells(counts, shards, vnodes, cell_bits, epsilon)
    hot = sorted(c for c, n in counts.items() if n * HOT_CELLS > max(sum(counts.values()), 1 << 20))  # fewer than HOT_CELLS
    piece = F.when(F.col("cell").isin(hot), F.pmod(F.xxhash64("point", "doc_id", "size", "text_crc32", "part"), F.lit(HOT_PARTS)).cast("int")).otherwise(0) if hot else F.lit(0)
    rows = rows.withColumn("piece", piece)
    before = Window.partitionBy("cell", "piece").orderBy("point", "doc_id", "size", "text_crc32", "part").rowsBetween(Window.unboundedPreceding, -1)
    ranked = rows.withColumn("first", F.coalesce(F.sum("copies").over(before), F.lit(0)))
    if hot:
        held = rows.filter(F.col("cell").isin(hot)).groupBy("cell", "piece").agg(F.sum("copies").alias("n"))  # at most HOT_CELLS * HOT_PARTS rows
        offset = held.select(F.col("cell").alias("oc"), F.col("piece").alias("op"), F.coalesce(F.sum("n").over(Window.partitionBy("cell").orderBy("piece").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("offset"))
        ranked = ranked.join(F.broadcast(offset), (F.col("cell") == F.col("oc")) & (F.col("piece") == F.col("op")), "left").withColumn("first", F.col("first") + F.coalesce("offset", F.lit(0)))
    last = F.col("first") + F.col("copies") - 1
    ranked = ranked.withColumn("last", last).withColumn("from", F.explode(F.sequence(F.col("first"), F.col("last"), F.lit(STEP).cast("long"))))
    ranked = ranked.withColumn("rank", F.explode(F.sequence(F.col("from"), F.least(F.col("from") + STEP - 1, F.col("last")))))
    plan = spark.range(1, numPartitions=1).select(F.inline(F.from_json(
        F.lit(json.dumps([dict(zip("clhsb", x)) for x in segments])), "array<struct<c:int,l:bigint,h:bigint,s:int,b:bigint>>")))
    placed = ranked.join(  # the plan has one row per cell and a few per shard: bounded by cell_bits
        F.broadcast(plan), (F.col("cell") == F.col("c")) & (F.col("rank") >= F.col("l")) & (F.col("rank") < F.col("h")))
    return placed.select(
        "doc_id", "size", "text_crc32", F.lit("rows").alias("law"), F.col("s").alias("shard"),
        (F.col("b") + F.col("rank") - F.col("l")).alias("slot"), F.lit(None).cast("int").alias("grown_shard"),
    )
