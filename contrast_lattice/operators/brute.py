"""Every frequent itemset, by grouping all subsets of rows: the reference that miners are held against."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import checkpoint
from .encode import Encoded, absolute

#: Longest row for which all subsets are written out.
MAX_ITEMS = 16


def frequent_itemsets(enc: Encoded) -> DataFrame:
    """(items, s_pos, s_neg) of all itemsets with enough support.

    Rows of up to ``MAX_ITEMS`` items have all their subsets grouped; where one is longer, itemsets are extended item by item.
    """
    longest = enc.wtx.agg(F.max(F.size("items"))).first()[0] or 0
    if longest > MAX_ITEMS:
        return _by_extension(enc)
    subset = F.transform(F.sequence(F.lit(0), F.call_function("shiftleft", F.lit(1), F.size("items")) - 1), lambda mask: F.filter("items", lambda x, i: F.call_function("shiftright", mask, i).bitwiseAND(F.lit(1)) == 1))
    each = enc.wtx.select(F.explode(subset).alias("items"), "w_pos", "w_neg")
    return each.groupBy("items").agg(F.sum("w_pos").alias("s_pos"), F.sum("w_neg").alias("s_neg")).where(F.col("s_pos") + F.col("s_neg") >= enc.ms)


def _by_extension(enc: Encoded) -> DataFrame:
    """The same for rows of any length: each frequent itemset with every later item of the rows that hold it, level by level.

    What extends an itemset without enough support has none either, so nothing is left out.
    """
    enough = F.col("s_pos") + F.col("s_neg") >= enc.ms
    sums = [F.sum("w_pos").alias("s_pos"), F.sum("w_neg").alias("s_neg")]
    none = F.array().cast("array<int>")
    found = enc.wtx.agg(*sums).where(enough).select(none.alias("items"), "s_pos", "s_neg")
    held = enc.wtx.select(none.alias("items"), F.array_sort("items").alias("rest"), "w_pos", "w_neg")
    while True:
        each = held.select("items", "rest", "w_pos", "w_neg", F.posexplode("rest").alias("at", "item"))
        grown = each.select(F.array_append("items", F.col("item")).alias("items"), F.slice("rest", F.col("at") + 2, F.size("rest")).alias("rest"), "w_pos", "w_neg")
        level = checkpoint(grown.groupBy("items").agg(*sums).where(enough), "extended")
        if not level.limit(1).count():
            return found
        found = found.unionByName(level)
        held = checkpoint(grown.where(F.size("rest") > 0).join(level.select("items"), "items", "left_semi"), "holding")


def cube_itemsets(wide: DataFrame, ms: float) -> DataFrame:
    """The same from the wide form, as one CUBE: (pattern tokens, s_pos, s_neg). For at most 8 attributes.

    A null value is no item; its groups are told from 'attribute not used' by the grouping flags.
    """
    attrs = [c for c in wide.columns if c not in ("tid", "y")]
    if len(attrs) > 8:
        raise ValueError("a cube over more than 8 attributes outgrows generated code; use frequent_itemsets")
    rows = wide.where("y is not null")
    at_least = absolute(ms, rows.count())
    cubed = rows.cube(*attrs).agg(F.count_if("y").alias("s_pos"), F.count_if(~F.col("y")).alias("s_neg"), *[F.grouping(a).alias(f"g_{a}") for a in attrs])
    no_null = reduce(lambda x, y: x & y, [(F.col(f"g_{a}") == 1) | F.col(a).isNotNull() for a in attrs])
    pattern = F.array_sort(F.array_compact(F.array(*attrs)))
    return cubed.where(no_null & (F.col("s_pos") + F.col("s_neg") >= at_least)).select(pattern.alias("pattern"), "s_pos", "s_neg")


#: Most attributes of a cube; beyond that generated code grows too long.
MAX_ATTRIBUTES = 8


def attributes(enc: Encoded) -> list[list[int]]:
    """Items dealt to attributes: two that meet in some row never share one. Items of most company go first."""
    pairs = enc.wtx.select(F.explode("items").alias("a"), "items").select("a", F.explode("items").alias("b")).where("a < b").distinct().collect()
    met: dict[int, set[int]] = {i: set() for i in range(len(enc.tokens))}
    for r in pairs:
        met[r["a"]].add(r["b"])
        met[r["b"]].add(r["a"])
    dealt: list[list[int]] = []
    for i in sorted(met, key=lambda x: (-len(met[x]), x)):
        home = next((d for d in dealt if not met[i].intersection(d)), None)
        if home is None:
            dealt.append(home := [])
        home.append(i)
    return dealt


def coded_cube(enc: Encoded) -> DataFrame:
    """(items, s_pos, s_neg) of all frequent itemsets from one CUBE over attributes of items that exclude one another."""
    dealt = attributes(enc)
    if len(dealt) > MAX_ATTRIBUTES:
        raise ValueError(f"items make {len(dealt)} attributes, and a cube takes {MAX_ATTRIBUTES}; use strategy='masks'")
    if not dealt:
        return enc.wtx.agg(F.sum("w_pos").alias("s_pos"), F.sum("w_neg").alias("s_neg")).where(F.col("s_pos") + F.col("s_neg") >= enc.ms).select(F.array().cast("array<int>").alias("items"), "s_pos", "s_neg")
    names = [f"a{i}" for i in range(len(dealt))]
    wide = enc.wtx.select(*[F.try_element_at(F.array_intersect("items", F.array(*[F.lit(x) for x in d])), F.lit(1)).alias(n) for n, d in zip(names, dealt)], "w_pos", "w_neg")
    cubed = wide.cube(*names).agg(F.sum("w_pos").alias("s_pos"), F.sum("w_neg").alias("s_neg"), *[F.grouping(n).alias(f"g_{n}") for n in names])
    no_null = reduce(lambda x, y: x & y, [(F.col(f"g_{n}") == 1) | F.col(n).isNotNull() for n in names])
    return cubed.where(no_null & (F.col("s_pos") + F.col("s_neg") >= enc.ms)).select(F.array_sort(F.array_compact(F.array(*names))).alias("items"), "s_pos", "s_neg")


def _without_one(patterns: DataFrame, items: str) -> DataFrame:
    """Each pattern with each of its immediate subsets."""
    one = F.explode(F.transform(items, lambda x: F.array_remove(F.col(items), x)))
    return patterns.select(items, (F.col("s_pos") + F.col("s_neg")).alias("s"), one.alias("sub"))


def generators_only(patterns: DataFrame, items: str = "items") -> DataFrame:
    """Patterns without an immediate subset of equal support."""
    subs = _without_one(patterns, items)
    size = patterns.select(F.col(items).alias("sub"), (F.col("s_pos") + F.col("s_neg")).alias("t"))
    plain = subs.join(size, "sub").where("s = t").select(items).distinct()
    return patterns.join(plain, items, "left_anti")


def closed_only(patterns: DataFrame, items: str = "items") -> DataFrame:
    """Patterns without an immediate superset of equal support."""
    subs = _without_one(patterns, items).select(F.col("sub").alias(items), "s").distinct()
    mine = patterns.withColumn("s", F.col("s_pos") + F.col("s_neg"))
    return mine.join(subs, [items, "s"], "left_anti").drop("s")
