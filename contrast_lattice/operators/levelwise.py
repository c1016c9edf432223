"""Level-wise generator mining as DataFrame iteration over vertical bitmap words.

Level k+1 joins generators of level k that share all but their last item, keeps those candidates
all of whose immediate subsets are generators (counted by an equi-join), ANDs the words of the two
parents and counts by chunk. Only an emptiness test visits the driver per level.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import checkpoint
from .encode import Encoded, to_words
from .kernel import BitRows


def _counted(words: DataFrame, weights: DataFrame) -> DataFrame:
    """(items, s_pos, s_neg) from the words of itemsets: the weights of the set bits, summed."""
    bit = lambda w, i: F.getbit(w, i).cast("long")
    total = lambda side: F.aggregate(F.transform(side, lambda x, i: x * bit(F.col("word"), i)), F.lit(0).cast("long"), lambda a, b: a + b)
    return words.join(weights, "chunk").groupBy("items").agg(F.sum(total("pos")).alias("s_pos"), F.sum(total("neg")).alias("s_neg"))


#: Candidates of a level that a scan takes at once; a level of more is counted in several scans.
SCAN_CANDIDATES = 200_000


def scan_counts(wtx: DataFrame, candidates: DataFrame, n_items: int) -> DataFrame:
    """(items, s_pos, s_neg, least) of candidates by scans of the rows.

    Candidates are broadcast, at most ``SCAN_CANDIDATES`` at a time; each task counts them over its rows, whose
    bitmaps it builds batch by batch, and only the counts are shuffled.
    """
    spark = wtx.sparkSession
    parts = -(-candidates.count() // SCAN_CANDIDATES)
    found = []
    for part in range(parts):
        rows = candidates.where(F.pmod(F.xxhash64("items"), F.lit(parts)) == part).select("items").toArrow().column("items").combine_chunks()
        if not len(rows):
            continue
        size = len(rows[0])
        shared = spark.sparkContext.broadcast(np.asarray(rows.flatten()).reshape(-1, size))

        def kernel(batches: Iterable[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            wanted = shared.value
            total = np.zeros((len(wanted), 2), dtype=np.int64)
            for batch in batches:
                held = batch.column(0)
                flat, sizes = np.asarray(held.flatten()), np.diff(np.asarray(held.offsets))
                bits = BitRows.of(flat, sizes, np.asarray(batch.column(1)), np.asarray(batch.column(2)), n_items)
                for a in range(0, len(wanted), 4096):
                    covers = np.bitwise_and.reduce(bits.words[wanted[a : a + 4096]], axis=1)
                    total[a : a + 4096] += np.stack(bits.counts(covers), axis=1)
            some = np.flatnonzero(total.any(axis=1))
            items = pa.array(wanted[some].tolist(), pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays([items, pa.array(total[some, 0]), pa.array(total[some, 1])], names=["items", "s_pos", "s_neg"])

        found.append(wtx.select("items", "w_pos", "w_neg").mapInArrow(kernel, "items array<int>, s_pos bigint, s_neg bigint"))
    if not found:
        return candidates.select("items", F.lit(0).cast("long").alias("s_pos"), F.lit(0).cast("long").alias("s_neg"), "least")
    counted = reduce(DataFrame.unionByName, found).groupBy("items").agg(F.sum("s_pos").alias("s_pos"), F.sum("s_neg").alias("s_neg"))
    return counted.join(candidates.select("items", "least"), "items")


def levelwise_generators(enc: Encoded, max_len: int | None = None, scan: bool = False) -> DataFrame:
    """(items, s_pos, s_neg) of all frequent generators, the empty set included.

    Candidates are counted on bitmap words that grow with them or, with ``scan``, by scans of the rows.
    """
    spark = enc.wtx.sparkSession
    empty = spark.createDataFrame([([], enc.n_pos, enc.n_neg)] if enc.n >= enc.ms else [], "items array<int>, s_pos bigint, s_neg bigint")
    words, weights = to_words(enc.wtx)
    words = checkpoint(words.select(F.array("iid").alias("items"), "chunk", "word"), "level-words")
    weights = checkpoint(weights, "level-weights")
    level = checkpoint(_counted(words, weights).where((F.col("s_pos") + F.col("s_neg") >= enc.ms) & (F.col("s_pos") + F.col("s_neg") < enc.n)), "level")
    levels, size = [empty, level], 1
    while (max_len is None or size < max_len) and level.limit(1).count():
        size += 1
        keyed = level.select("items", F.slice("items", 1, size - 2).alias("prefix"), F.element_at("items", -1).alias("last")) if size > 2 else level.select("items", F.array().cast("array<int>").alias("prefix"), F.element_at("items", -1).alias("last"))
        x, y = keyed.alias("x"), keyed.alias("y")
        pairs = x.join(y, (F.col("x.prefix") == F.col("y.prefix")) & (F.col("x.last") < F.col("y.last"))).select(F.col("x.items").alias("left"), F.col("y.items").alias("right"), F.array_append("x.items", F.col("y.last")).alias("items"))
        # all immediate subsets are generators, and the least of their supports bounds the candidate
        subs = pairs.select("left", "right", "items", F.explode(F.transform("items", lambda i: F.array_remove(F.col("items"), i))).alias("sub"))
        known = level.select(F.col("items").alias("sub"), (F.col("s_pos") + F.col("s_neg")).alias("t"))
        candidates = checkpoint(subs.join(known, "sub").groupBy("left", "right", "items").agg(F.count("*").alias("k"), F.min("t").alias("least")).where(F.col("k") == size).drop("k"), "candidates")
        if scan:
            counted = scan_counts(enc.wtx, candidates, len(enc.tokens))
            level = checkpoint(counted.where((F.col("s_pos") + F.col("s_neg") >= enc.ms) & (F.col("s_pos") + F.col("s_neg") < F.col("least"))).drop("least"), "level")
            levels.append(level)
            continue
        a, b = words.select(F.col("items").alias("left"), "chunk", F.col("word").alias("wa")), words.select(F.col("items").alias("right"), "chunk", F.col("word").alias("wb"))
        grown = candidates.join(a, "left").join(b, ["right", "chunk"]).select("items", "chunk", F.col("wa").bitwiseAND(F.col("wb")).alias("word"), "least").where("word <> 0")
        grown = checkpoint(grown, "level-words")
        counted = _counted(grown, weights).join(candidates.select("items", "least"), "items")
        level = checkpoint(counted.where((F.col("s_pos") + F.col("s_neg") >= enc.ms) & (F.col("s_pos") + F.col("s_neg") < F.col("least"))).drop("least"), "level")
        words = checkpoint(grown.drop("least").join(level.select("items"), "items", "left_semi"), "level-words")
        levels.append(level)
    return reduce(DataFrame.unionByName, levels)


def apriori_violations(generators: DataFrame) -> DataFrame:
    """Immediate subsets of generators that are not generators themselves: none, if all is well."""
    subs = generators.where(F.size("items") > 0).select(F.explode(F.transform("items", lambda i: F.array_remove(F.col("items"), i))).alias("items")).distinct()
    return subs.join(generators, "items", "left_anti")
