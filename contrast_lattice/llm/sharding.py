"""Minimax contiguous partition of atomic document groups into shards of near equal bytes.

Documents with equal texts are one atomic group. Groups are put in a fixed order (bytes
descending, then text digest); the least feasible shard capacity is found by binary search with a
greedy check, and the sequence is cut there. Because groups of one size are interchangeable in
that order, the search needs only the histogram *group bytes -> number of groups*: with T bytes
overall it has at most sqrt(2 T) entries, so it is the one thing that reaches the driver.

Defined cases: null text is a group of its own, 0 bytes plus the fixed overhead; empty tables give
no rows; repeated rows and repeated ids are separate documents of one group; columns of the input
with clashing names are never touched, since only id and text are read.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import materialize, table

#: Bytes added to every document for its framing.
OVERHEAD = 16


def greedy_shards(sizes: np.ndarray, counts: np.ndarray, capacity: int) -> int:
    """Shards that a greedy walk over runs of equal groups needs at ``capacity``."""
    shards, room = 1, capacity
    for size, count in zip(sizes.tolist(), counts.tolist()):
        if size > capacity:
            return 1 << 62
        fit = room // size if size else count
        if fit >= count:
            room -= count * size
            continue
        count -= fit
        per = capacity // size
        more = -(-count // per)
        shards += more
        room = capacity - (count - (more - 1) * per) * size
    return shards


def least_capacity(sizes: np.ndarray, counts: np.ndarray, shards: int) -> int:
    """Smallest capacity at which the ordered groups fit ``shards`` contiguous shards."""
    if not len(sizes):
        return 0
    total = int((sizes * counts).sum())
    low, high = max(int(sizes.max()), -(-total // shards)), total
    while low < high:
        mid = (low + high) // 2
        if greedy_shards(sizes, counts, mid) <= shards:
            high = mid
        else:
            low = mid + 1
    return low


def cut_points(sizes: np.ndarray, counts: np.ndarray, shards: int) -> list[tuple[int, int, int]]:
    """Cuts as (shard, index of the size run, groups of that run taken), at the least capacity.

    Within the capacity a shard also stops at its fair share of what is left, which keeps the last
    shards from running empty; if that made the last one overflow, the plain greedy cuts are used.
    """
    capacity = least_capacity(sizes, counts, shards)
    for fair in (True, False):
        cuts, shard, load, left = [], 0, 0, int((sizes * counts).sum())
        start_left = left
        for run, (size, count) in enumerate(zip(sizes.tolist(), counts.tolist())):
            while count:
                room = capacity - load
                if fair:
                    target = -(-start_left // (shards - shard)) if shard < shards else capacity
                    room = min(room, max(0, target - load + size // 2)) if shard < shards - 1 else room
                take = min(count, room // size if size else count)
                if take == 0 and load == 0 and shard < shards:
                    take = 1
                if take:
                    cuts.append((shard, run, take))
                    load += take * size
                    left -= take * size
                    count -= take
                if count:
                    shard, load, start_left = shard + 1, 0, left
        if shard < shards and load <= capacity:
            return cuts
    return cuts


def assign_shards(docs: DataFrame, shards: int = 40, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: id, size, text_crc32, digest, shard. Equal texts share a shard."""
    text = F.col(text_col)
    narrow = docs.select(
        F.col(id_col),
        (F.coalesce(F.octet_length(text), F.lit(0)).cast("long") + OVERHEAD).alias("size"),
        F.crc32(F.coalesce(text, F.lit("")).cast("binary")).alias("text_crc32"),
        F.coalesce(F.md5(text.cast("binary")), F.lit("none")).alias("digest"),
    )
    narrow = materialize(narrow, "sharding-sizes")
    groups = narrow.groupBy("digest").agg(F.sum("size").alias("bytes"))
    groups = materialize(groups, "sharding-groups")
    histogram = sorted(((r["bytes"], r["n"]) for r in groups.groupBy("bytes").agg(F.count("*").alias("n")).collect()), reverse=True)
    sizes, counts = np.array([h[0] for h in histogram], dtype=np.int64), np.array([h[1] for h in histogram], dtype=np.int64)
    cuts = cut_points(sizes, counts, shards)
    # runs that lie in one shard need no ranking; of the others (fewer than shards) groups are ranked
    by_run: dict[int, list[tuple[int, int]]] = {}
    for shard, run, take in cuts:
        by_run.setdefault(run, []).append((shard, take))
    whole = [(int(sizes[run]), parts[0][0]) for run, parts in by_run.items() if len(parts) == 1]
    spread = {int(sizes[run]): parts for run, parts in by_run.items() if len(parts) > 1}
    # maximal stretches of sizes with one shard become half-open ranges, at most two per shard
    bounds: list[tuple[int, int, int]] = []
    for size, shard in whole:
        if bounds and bounds[-1][2] == shard:
            bounds[-1] = (size, bounds[-1][1], shard)
        else:
            bounds.append((size, size, shard))
    choice = F.lit(None).cast("int")
    for low, high, shard in bounds:
        choice = F.when(F.col("bytes").between(low, high), F.lit(shard)).otherwise(choice)
    placed = groups.select("digest", "bytes", choice.alias("shard"))
    if spread:
        crowd = groups.where(F.col("bytes").isin(*spread)).withColumn("bucket", F.substring("digest", 1, 3))
        # rank inside a size: offset of the bucket (first digits of the digest) + place in the bucket
        per_bucket = crowd.groupBy("bytes", "bucket").agg(F.count("*").alias("n"))
        before = per_bucket.withColumn("before", F.sum("n").over(Window.partitionBy("bytes").orderBy("bucket")) - F.col("n")).drop("n")
        place = F.row_number().over(Window.partitionBy("bytes", "bucket").orderBy("digest"))
        ranked = crowd.withColumn("place", place).join(before, ["bytes", "bucket"]).withColumn("rank", F.col("before") + F.col("place"))
        shard = F.lit(None).cast("int")
        for size, parts in spread.items():
            end = sum(take for _, take in parts)
            for target, take in reversed(parts):  # the first branch tested is that of the first shard
                shard = F.when((F.col("bytes") == size) & (F.col("rank") <= end), F.lit(target)).otherwise(shard)
                end -= take
        placed = placed.where(~F.col("bytes").isin(*spread)).unionByName(ranked.select("digest", "bytes", shard.alias("shard")))
    return narrow.join(placed.select("digest", "shard"), "digest").select(id_col, "size", "text_crc32", "digest", "shard")


def number_slots(assigned: DataFrame, by: str = "shard", slot: str = "slot", order: tuple[str, ...] = ("size", "doc_id"), width: int = 16) -> DataFrame:
    """Gapless numbers from 0 inside each value of ``by``.

    The rows are first written, so that each has a fixed block; counts per block give offsets, and
    rows are ranked only inside (value, block). No value is ever gathered in one task.
    """
    fixed = materialize(assigned.withColumn("_block", F.struct(F.spark_partition_id().alias("p"), (F.monotonically_increasing_id() % width).alias("r"))), "slots")
    counts = fixed.groupBy(by, "_block").agg(F.count("*").alias("_n"))
    offsets = counts.withColumn("_before", F.coalesce(F.sum("_n").over(Window.partitionBy(by).orderBy("_block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).drop("_n")
    place = F.row_number().over(Window.partitionBy(by, "_block").orderBy(*order)) - 1
    return fixed.withColumn("_place", place).join(offsets, [by, "_block"]).withColumn(slot, F.col("_before") + F.col("_place")).drop("_block", "_place", "_before")


def op1_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents in 40 shards of near equal bytes, equal texts together."""
    assigned = assign_shards(table(spark, sf_dir, "documents"))
    return number_slots(assigned).select(
        "doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), F.col("shard").cast("int").alias("shard"), F.col("slot").cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard")
    )
