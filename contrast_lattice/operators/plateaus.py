"""Plateaus, borders and slices: convex spaces of patterns given by their bounds.

Patterns are sorted token arrays. A border is the antichain of least patterns (left) and that of
greatest ones (right); it stands for every pattern between two of them.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf
from pyspark.sql.types import ArrayType, StringType, StructField, StructType

from ..functions.measures import passes


def _subset(a: Column, b: Column) -> Column:
    return F.size(F.array_except(a, b)) == 0


def minimal_of(patterns: Column) -> Column:
    """Members of an array of patterns without a strict subset in it."""
    return F.array_sort(F.array_distinct(F.filter(patterns, lambda p: ~F.exists(patterns, lambda o: (F.size(o) < F.size(p)) & _subset(o, p)))))


def maximal_of(patterns: Column) -> Column:
    return F.array_sort(F.array_distinct(F.filter(patterns, lambda p: ~F.exists(patterns, lambda o: (F.size(o) > F.size(p)) & _subset(p, o)))))


def minimal(df: DataFrame, pattern: str, by: list[str]) -> DataFrame:
    """Rows without a strict subset among rows of the same ``by``: distributed, keyed on an item of the superset."""
    small = df.select(*by, F.col(pattern).alias("_s")).distinct().withColumn("_k", F.coalesce(F.try_element_at("_s", F.lit(1)), F.lit("")))
    big = df.withColumn("_k", F.explode(F.array_append(F.col(pattern), F.lit(""))))
    covered = big.join(small, [*by, "_k"]).where((F.size("_s") < F.size(pattern)) & _subset(F.col("_s"), F.col(pattern))).select(*by, pattern).distinct()
    return df.join(covered, [*by, pattern], "left_anti")


def maximal(df: DataFrame, pattern: str, by: list[str]) -> DataFrame:
    """Rows without a strict superset among rows of the same ``by``."""
    small = df.withColumn("_k", F.coalesce(F.try_element_at(pattern, F.lit(1)), F.lit("")))
    big = df.select(*by, F.col(pattern).alias("_b")).distinct().withColumn("_k", F.explode(F.array_append("_b", F.lit(""))))
    covered = small.join(big, [*by, "_k"]).where((F.size("_b") > F.size(pattern)) & _subset(F.col(pattern), F.col("_b"))).select(*by, pattern).distinct()
    return df.join(covered, [*by, pattern], "left_anti")


def plateaus(classes: DataFrame) -> DataFrame:
    """(support, n_classes, n_generators, left, right): the itemsets of one support, by their bounds."""
    s = F.col("s_pos") + F.col("s_neg")
    return classes.groupBy(s.alias("support")).agg(F.count("*").alias("n_classes"), F.sum(F.size("generators")).alias("n_generators"), F.array_sort(F.flatten(F.collect_list("generators"))).alias("left"), F.array_sort(F.collect_list("closed")).alias("right"))


def decompose(classes: DataFrame) -> DataFrame:
    """(support, pattern): every frequent itemset in its plateau, rebuilt from class borders."""
    border = classes.select((F.col("s_pos") + F.col("s_neg")).alias("support"), F.col("generators").alias("left"), F.array("closed").alias("right"))
    return expand_border(border, ["support"])


def slice_space(patterns: DataFrame, n: int, n_pos: int, n_neg: int, or_min: float | None = None, rr_min: float | None = None) -> DataFrame:
    """The patterns with exactly n positives that meet the thresholds."""
    test = passes(F.col("s_pos"), F.col("s_neg"), F.lit(n_pos) - F.col("s_pos"), F.lit(n_neg) - F.col("s_neg"), or_min, rr_min)
    return patterns.where((F.col("s_pos") == n) & test)


def slice_borders(contrast: DataFrame, merge: bool = True) -> DataFrame:
    """(n, left, right) of each positive support among classes that already passed their thresholds.

    Class bounds together need not be antichains (a generator of one class may hold one of another
    class of the same slice); ``merge`` reduces them to the slice's true border.
    """
    live = contrast.where(F.col("s_pos") >= 1)
    lefts = live.select(F.col("s_pos").alias("n"), F.explode("generators").alias("p")).distinct()
    rights = live.select(F.col("s_pos").alias("n"), F.col("closed").alias("p")).distinct()
    if merge:
        lefts, rights = minimal(lefts, "p", ["n"]), maximal(rights, "p", ["n"])
    left = lefts.groupBy("n").agg(F.array_sort(F.collect_list("p")).alias("left"))
    right = rights.groupBy("n").agg(F.array_sort(F.collect_list("p")).alias("right"))
    return left.join(right, "n")


@udtf(returnType=StructType([StructField("pattern", ArrayType(StringType()))]))
class BetweenBounds:
    """Every pattern that holds a left and lies in a right; an error where there are more than ``most`` of them."""

    def eval(self, left: list, right: list, most: int | None) -> Iterator[tuple]:
        seen: set[tuple] = set()
        for top in right or []:
            for low in left or []:
                if not set(low) <= set(top):
                    continue
                free = sorted(set(top) - set(low))
                for mask in range(1 << len(free)):
                    p = tuple(sorted([*low, *(x for i, x in enumerate(free) if mask >> i & 1)]))
                    if p not in seen:
                        if most is not None and len(seen) >= most:
                            raise ValueError(f"a border stands for more than {most} patterns; raise the limit or leave it out")
                        seen.add(p)
                        yield (list(p),)


def expand_border(border: DataFrame, keep: list[str], limit: int | None = None) -> DataFrame:
    """``keep`` columns with each pattern of the border. A row of more than ``limit`` patterns, if given, is an error, never cut."""
    border.createOrReplaceTempView("_border")
    spark = border.sparkSession
    spark.udtf.register("between_bounds", BetweenBounds)
    names = ", ".join(f"b.`{k}`" for k in keep)
    return spark.sql(f"SELECT {names}{', ' if names else ''}p.pattern FROM _border b, LATERAL between_bounds(b.left, b.right, {'CAST(NULL AS INT)' if limit is None else int(limit)}) p").distinct()


def locate(patterns: DataFrame, classes: DataFrame) -> DataFrame:
    """The class of each pattern (a ``pattern`` column), found between its bounds, without the data."""
    keyed = patterns.withColumn("_k", F.coalesce(F.try_element_at("pattern", F.lit(1)), F.lit("")))
    wide = classes.withColumn("_k", F.explode(F.array_append("closed", F.lit(""))))
    met = keyed.join(wide, "_k").where(_subset(F.col("pattern"), F.col("closed")) & F.exists("generators", lambda g: _subset(g, F.col("pattern"))))
    return met.drop("_k")


def intersect_spaces(a: DataFrame, b: DataFrame) -> DataFrame:
    """Border of the intersection of two spaces given by (n, left, right): joins of lefts, meets of rights."""
    both = a.alias("a").join(b.alias("b"), "n")
    join = F.flatten(F.transform("a.left", lambda x: F.transform("b.left", lambda y: F.array_sort(F.array_union(x, y)))))
    meet = F.flatten(F.transform("a.right", lambda x: F.transform("b.right", lambda y: F.array_sort(F.array_intersect(x, y)))))
    pairs = both.select("n", join.alias("l"), meet.alias("r"))
    # a join above no meet, or a meet below no join, bounds nothing
    lefts = F.filter("l", lambda x: F.exists("r", lambda y: _subset(x, y)))
    rights = F.filter("r", lambda y: F.exists("l", lambda x: _subset(x, y)))
    kept = pairs.select("n", lefts.alias("l"), rights.alias("r")).where(F.size("l") > 0)
    return kept.select("n", minimal_of(F.col("l")).alias("left"), maximal_of(F.col("r")).alias("right"))


def convexity_violations(space: DataFrame) -> DataFrame:
    """(low, middle, high): patterns of a finite space with one between them that is missing from it.

    For tests: cubic in the space. ``middle`` ranges over patterns one item above ``low``.
    """
    x, y = space.select(F.col("pattern").alias("low")), space.select(F.col("pattern").alias("high"))
    pairs = x.join(y, (F.size("low") < F.size("high")) & _subset(F.col("low"), F.col("high")))
    steps = pairs.select("low", "high", F.explode(F.transform(F.array_except("high", "low"), lambda i: F.array_sort(F.array_append(F.col("low"), i)))).alias("middle"))
    inside = steps.where(F.size("middle") < F.size("high"))
    return inside.join(space.select(F.col("pattern").alias("middle")), "middle", "left_anti").select("low", "middle", "high").distinct()


def filter_tids(tx: DataFrame, patterns: DataFrame) -> DataFrame:
    """(pattern, tid): the transactions that hold each pattern."""
    keyed = patterns.select("pattern").distinct().withColumn("_k", F.coalesce(F.try_element_at("pattern", F.lit(1)), F.lit("")))
    rows = tx.withColumn("_k", F.explode(F.array_append("items", F.lit(""))))
    return rows.join(keyed, "_k").where(_subset(F.col("pattern"), F.col("items"))).select("pattern", "tid").distinct()


def class_fingerprint(tx: DataFrame, patterns: DataFrame) -> DataFrame:
    """(pattern, n, a, b): number of covering transactions and two hash sums over their distinct rows; equal for
    equivalent patterns. Ids play no part, so null or repeated ones do no harm."""
    rows = tx.select(F.array_sort(F.array_distinct(F.coalesce("items", F.array().cast("array<string>")))).alias("items")).groupBy("items").agg(F.count("*").alias("w"))
    keyed = patterns.select("pattern").distinct().withColumn("_k", F.coalesce(F.try_element_at("pattern", F.lit(1)), F.lit("")))
    met = rows.withColumn("_k", F.explode(F.array_append("items", F.lit("")))).join(keyed, "_k").where(_subset(F.col("pattern"), F.col("items")))
    h = lambda salt: F.sum(F.xxhash64("items", F.lit(salt)).cast("decimal(38,0)"))
    return met.groupBy("pattern").agg(F.sum("w").alias("n"), h(1).alias("a"), h(2).alias("b"))


def class_borders(tx: DataFrame, patterns: DataFrame) -> DataFrame:
    """(generators, closed, n) of the classes that the given patterns form."""
    keyed = class_fingerprint(tx, patterns)
    grouped = keyed.groupBy("n", "a", "b").agg(F.collect_set("pattern").alias("ps"))
    return grouped.select(minimal_of(F.col("ps")).alias("generators"), maximal_of(F.col("ps"))[0].alias("closed"), "n")
