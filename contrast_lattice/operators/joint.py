"""Equivalence classes: generators with their closures, gathered by closed pattern."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..session import checkpoint
from .brute import closed_only, coded_cube, cube_itemsets, frequent_itemsets, generators_only
from .encode import Encoded, encode
from .levelwise import levelwise_generators
from .parallel import fits_broadcast, parallel_generators

STRATEGIES = ("auto", "cube", "masks", "levelwise", "levelwise_scan", "sharded", "search_parallel")


def closure_of(patterns: DataFrame, enc: Encoded, how: str = "intersect") -> DataFrame:
    """Adds ``closed``: the items common to all rows that hold the pattern.

    ``intersect`` ANDs 64-item words over the covering rows; ``count`` keeps the items whose weight
    under the pattern equals the pattern's own. Rows meet patterns on the pattern's rarest item.
    """
    keyed = patterns.withColumn("_key", F.when(F.size("items") > 0, F.element_at("items", 1)).otherwise(F.lit(-1)))
    rows = enc.wtx.select(F.explode(F.array_append("items", F.lit(-1))).alias("_key"), F.col("items").alias("_row"), "w_pos", "w_neg")
    covering = keyed.join(rows, "_key").where(F.size(F.array_except("items", "_row")) == 0).drop("_key")
    columns = [c for c in patterns.columns if c != "closed"]
    if how == "count":
        weight = lambda x: F.col(f"{x}_pos") + F.col(f"{x}_neg")
        counted = covering.select(*columns, (weight("w") if enc.least_pos is None else F.col("w_pos")).alias("_w"), F.explode("_row").alias("_i")).groupBy(*columns, "_i").agg(F.sum("_w").alias("_w"))
        kept = counted.where(F.col("_w") == (weight("s") if enc.least_pos is None else F.col("s_pos"))).groupBy(*columns).agg(F.array_sort(F.collect_list("_i")).alias("closed"))
        # the empty set has no item of its own: its closure may be empty
        bare = patterns.where(F.size("items") == 0).select(*columns, F.array().cast("array<int>").alias("closed"))
        return kept.unionByName(bare.join(kept.select("items"), "items", "left_anti"))
    words = max(1, -(-len(enc.tokens) // 63))

    def word_of(w: int) -> Column:
        mine = F.filter("_row", lambda i: F.floor(i / 63) == w)
        return F.aggregate(mine, F.lit(0).cast("long"), lambda acc, i: acc.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("long"), (i % 63).cast("int"))))

    def items_of(w: int) -> Column:
        held = F.transform(F.sequence(F.lit(0), F.lit(62)), lambda i: F.when(F.getbit(F.col(f"_b{w}"), i) == 1, i + 63 * w))
        return F.array_compact(held)

    met = covering.select(*columns, *[word_of(w).alias(f"_b{w}") for w in range(words)]).groupBy(*columns).agg(*[F.bit_and(f"_b{w}").alias(f"_b{w}") for w in range(words)])
    return met.select(*columns, F.array_sort(F.concat(*[items_of(w) for w in range(words)])).alias("closed"))


def choose(enc: Encoded) -> str:
    """Bitmaps that fit a broadcast are searched in parallel; larger ones with short rows are grouped whole."""
    if fits_broadcast(enc):
        return "search_parallel"
    longest = enc.wtx.agg(F.coalesce(F.max(F.size("items")), F.lit(0))).first()[0]
    return "masks" if longest <= 8 else "sharded"


def _empty_class(enc: Encoded, closed: bool = True) -> DataFrame:
    # items in every transaction were set aside, but some may be in every positive one
    closed_ = [] if enc.least_pos is None else [i for i, (p, _) in enumerate(enc.supports) if p == enc.n_pos]
    rows = [([], closed_, enc.n_pos, enc.n_neg)] if enc.n >= enc.ms and enc.n_pos >= (enc.least_pos or 0) else []
    return enc.wtx.sparkSession.createDataFrame(rows, "items array<int>, closed array<int>, s_pos bigint, s_neg bigint")


def coded_generators(enc: Encoded, strategy: str = "auto", joint: bool = False, max_len: int | None = None) -> DataFrame:
    """(items, closed, s_pos, s_neg) of the frequent generators in ranks."""
    strategy = choose(enc) if strategy == "auto" else strategy
    if strategy in ("cube", "masks"):
        found = generators_only(checkpoint(coded_cube(enc) if strategy == "cube" else frequent_itemsets(enc), "itemsets"))
        found = found.where(F.size("items") <= max_len) if max_len is not None else found
    elif strategy in ("levelwise", "levelwise_scan"):
        found = levelwise_generators(enc, max_len, scan=strategy == "levelwise_scan")
    else:
        return parallel_generators(enc, strategy, joint, max_len).unionByName(_empty_class(enc))
    if not joint:
        return found.withColumn("closed", F.array().cast("array<int>"))
    return closure_of(checkpoint(found, "generators"), enc, how="count")


def assemble(coded: DataFrame, enc: Encoded) -> DataFrame:
    """(closed, generators, s_pos, s_neg) in tokens, universal items added to every closed pattern."""
    grouped = coded.groupBy("closed").agg(F.collect_set("items").alias("g"), F.first("s_pos").alias("s_pos"), F.first("s_neg").alias("s_neg"))
    universal = F.array(*[F.lit(t) for t in enc.universal]) if enc.universal else F.array().cast("array<string>")
    generators = F.array_sort(F.transform("g", lambda g: enc.decode(g)))
    return grouped.select(F.array_sort(F.concat(enc.decode("closed"), universal)).alias("closed"), generators.alias("generators"), "s_pos", "s_neg")


def mine_classes(tx: DataFrame, ms: float, strategy: str = "auto", max_len: int | None = None, enc: Encoded | None = None) -> DataFrame:
    """All frequent equivalence classes in one run: generators together with their closed pattern."""
    enc = enc or encode(tx, ms)
    return assemble(coded_generators(enc, strategy, joint=True, max_len=max_len), enc)


def mine_generators(tx: DataFrame, ms: float, strategy: str = "auto", max_len: int | None = None, enc: Encoded | None = None) -> DataFrame:
    """(generator, s_pos, s_neg) in tokens, without closures."""
    enc = enc or encode(tx, ms)
    return coded_generators(enc, strategy, max_len=max_len).select(enc.decode("items").alias("generator"), "s_pos", "s_neg")


__all__ = ["STRATEGIES", "assemble", "choose", "closed_only", "closure_of", "coded_generators", "cube_itemsets", "mine_classes", "mine_generators"]
