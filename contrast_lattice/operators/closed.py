"""Closed-pattern baselines, the two-run approach and its matching step, and maximal patterns."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.measures import passes
from ..session import checkpoint
from .encode import Encoded, encode
from .joint import _empty_class, assemble, closure_of, coded_generators
from .parallel import SPLIT_ROWS, fits_broadcast, run_broadcast, run_shards


def coded_closed(enc: Encoded, strategy: str = "auto", split_rows: int = SPLIT_ROWS) -> DataFrame:
    """(closed, s_pos, s_neg) in ranks by closure extension inside conditional tables.

    Only closed sets are visited, each once, in the search of its rarest item; there is no work on
    generators and no finishing join.
    """
    strategy = _searched(enc, strategy)
    run = run_shards(enc, "closed", split_rows=split_rows) if strategy == "sharded" else run_broadcast(enc, "closed")
    return run.select("closed", "s_pos", "s_neg").unionByName(_empty_class(enc).select("closed", "s_pos", "s_neg"))


def _searched(enc: Encoded, strategy: str) -> str:
    """Closed sets are searched: over broadcast bitmaps where those fit, else in shards."""
    if strategy in ("sharded", "search_parallel"):
        return strategy
    return "search_parallel" if fits_broadcast(enc) else "sharded"


def _tokens(coded: DataFrame, enc: Encoded) -> DataFrame:
    universal = F.array(*[F.lit(t) for t in enc.universal]) if enc.universal else F.array().cast("array<string>")
    return coded.select(F.array_sort(F.concat(enc.decode("closed"), universal)).alias("closed"), "s_pos", "s_neg")


def baseline_closed_conditional(tx: DataFrame, ms: float, strategy: str = "auto", enc: Encoded | None = None) -> DataFrame:
    """Closed baseline A: (closed, s_pos, s_neg) in tokens."""
    enc = enc or encode(tx, ms)
    return _tokens(coded_closed(enc, strategy), enc)


def baseline_closed_projection(tx: DataFrame, ms: float, enc: Encoded | None = None, strategy: str = "auto", split_rows: int = SPLIT_ROWS) -> DataFrame:
    """Closed baseline B: projections from the most frequent item down, items of equal support merged.

    What a projection cannot see (items before its first) is settled at the end: sets with a
    superset of equal supports are dropped.
    """
    enc = enc or encode(tx, ms)
    run = run_shards(enc, "projected", split_rows=split_rows) if _searched(enc, strategy) == "sharded" else run_broadcast(enc, "projected")
    found = checkpoint(run.select("closed", "s_pos", "s_neg").distinct(), "projected")
    x, y = found.alias("x"), found.alias("y")
    inside = (F.size("x.closed") < F.size("y.closed")) & (F.size(F.array_except("x.closed", "y.closed")) == 0)
    kept = x.join(y, (F.col("x.s_pos") == F.col("y.s_pos")) & (F.col("x.s_neg") == F.col("y.s_neg")) & inside, "left_anti")
    return _tokens(kept.unionByName(_empty_class(enc).select("closed", "s_pos", "s_neg")), enc)


def baseline_levelwise(tx: DataFrame, ms: float, enc: Encoded | None = None) -> DataFrame:
    """Level-wise baseline: generators level by level, closures by intersection afterwards."""
    enc = enc or encode(tx, ms)
    found = checkpoint(coded_generators(enc, "levelwise").drop("closed"), "generators")
    return assemble(closure_of(found, enc, how="intersect"), enc)


def maximal_frequent(closed: DataFrame) -> DataFrame:
    """Closed patterns without a frequent strict superset.

    A superset holds the pattern's first item, which keys the join; the empty pattern is maximal
    only on its own.
    """
    keyed = closed.withColumn("_k", F.try_element_at("closed", F.lit(1)))
    wide = closed.select(F.explode("closed").alias("_k"), F.col("closed").alias("_c"))
    bigger = keyed.join(wide, "_k").where((F.size("_c") > F.size("closed")) & (F.size(F.array_except("closed", "_c")) == 0)).select("closed").distinct()
    rest = closed.where(F.size("closed") > 0).join(bigger, "closed", "left_anti")
    if not closed.where(F.size("closed") > 0).limit(1).count():
        return closed
    return rest


def baseline_maximal(tx: DataFrame, ms: float, enc: Encoded | None = None) -> DataFrame:
    enc = enc or encode(tx, ms)
    return maximal_frequent(checkpoint(_tokens(coded_closed(enc), enc), "closed"))


def matching_cost(generators: DataFrame, closed: DataFrame) -> DataFrame:
    """(counter, value): patterns of both runs, generator sizes, and the pairs that matching compares by either key."""
    per = lambda df, n: df.groupBy("s_pos", "s_neg").agg(F.count("*").alias(n))
    by_support = per(generators, "g").join(per(closed, "c"), ["s_pos", "s_neg"]).agg(F.sum(F.col("g") * F.col("c")).alias("v"))
    rarest = F.when(F.size("items") > 0, F.element_at("items", 1)).otherwise(F.lit(-1))
    left = generators.groupBy("s_pos", "s_neg", rarest.alias("_k")).agg(F.count("*").alias("g"))
    right = closed.withColumn("_k", F.explode(F.array_append("closed", F.lit(-1)))).groupBy("s_pos", "s_neg", "_k").agg(F.count("*").alias("c"))
    by_item = left.join(right, ["s_pos", "s_neg", "_k"]).agg(F.sum(F.col("g") * F.col("c")).alias("v"))
    named = lambda df, name: df.select(F.lit(name).alias("counter"), F.coalesce(F.col("v"), F.lit(0)).cast("bigint").alias("value"))
    parts = [
        named(generators.agg(F.count("*").alias("v")), "generators"),
        named(closed.agg(F.count("*").alias("v")), "closed"),
        named(generators.agg(F.max(F.size("items")).alias("v")), "levels"),
        named(by_support, "pairs_by_support"),
        named(by_item, "pairs_by_support_and_item"),
    ]
    return reduce(DataFrame.unionByName, parts)


def match_bounds(generators: DataFrame, closed: DataFrame, how: str = "support_item", prefilter: Column | None = None, hint: str | None = None) -> DataFrame:
    """(items, closed, s_pos, s_neg): every generator with its closed pattern, in ranks.

    A generator belongs to the closed pattern of equal supports that holds it. ``support`` joins on
    supports alone; ``support_item`` also on the generator's rarest item; ``fingerprint`` on a
    ``cover`` column that both sides carry, with containment checked afterwards. ``prefilter`` is
    a condition on (s_pos, s_neg) put on both sides below the join; ``hint`` names the join strategy
    (``merge``, ``shuffle_hash``), which is left to the optimizer otherwise.
    """
    if hint is not None:
        closed = closed.hint(hint)
    if prefilter is not None:
        generators, closed = generators.where(prefilter), closed.where(prefilter)
    left = generators.drop("closed")
    inside = F.size(F.array_except("items", "closed")) == 0
    if how == "support":
        return left.join(closed, ["s_pos", "s_neg"]).where(inside).select("items", "closed", "s_pos", "s_neg")
    if how == "fingerprint":
        return left.join(closed.drop("s_pos", "s_neg"), "cover").where(inside).select("items", "closed", "s_pos", "s_neg")
    keyed = left.withColumn("_k", F.when(F.size("items") > 0, F.element_at("items", 1)).otherwise(F.lit(-1)))
    wide = closed.withColumn("_k", F.explode(F.array_append("closed", F.lit(-1))))
    return keyed.join(wide, ["s_pos", "s_neg", "_k"]).where(inside).select("items", "closed", "s_pos", "s_neg")


def with_cover(patterns: DataFrame, enc: Encoded, items: str) -> DataFrame:
    """Adds ``cover``: number of covering rows and two sums of row hashes, equal for equal covers."""
    keyed = patterns.withColumn("_key", F.when(F.size(items) > 0, F.element_at(items, 1)).otherwise(F.lit(-1)))
    rows = enc.wtx.select(F.explode(F.array_append("items", F.lit(-1))).alias("_key"), F.col("items").alias("_row"))
    met = keyed.join(rows, "_key").where(F.size(F.array_except(items, "_row")) == 0)
    h = lambda salt: F.sum(F.xxhash64("_row", F.lit(salt)).cast("decimal(38,0)"))
    return met.groupBy(*patterns.columns).agg(F.struct(F.count("*").alias("n"), h(1).alias("a"), h(2).alias("b")).alias("cover"))


def mine_classes_separately(tx: DataFrame, ms: float, strategy: str = "auto", how: str = "support_item", or_min: float | None = None, rr_min: float | None = None, prefilter: bool = False, enc: Encoded | None = None, hint: str | None = None) -> DataFrame:
    """The two-run approach: closed patterns and generators apart, then matched.

    With ``prefilter`` the measure's threshold is put below the match, which all members of a class
    pass or fail together.
    """
    enc = enc or encode(tx, ms)
    closed = checkpoint(coded_closed(enc, strategy), "closed")
    generators = checkpoint(coded_generators(enc, strategy), "generators")
    if how == "fingerprint":
        closed, generators = with_cover(closed, enc, "closed"), with_cover(generators.drop("closed"), enc, "items")
    test = passes(F.col("s_pos"), F.col("s_neg"), F.lit(enc.n_pos) - F.col("s_pos"), F.lit(enc.n_neg) - F.col("s_neg"), or_min, rr_min) if prefilter else None
    return assemble(match_bounds(generators, closed, how, test, hint), enc)
