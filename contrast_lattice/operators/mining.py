"""Contrast mining: equivalence classes that pass thresholds on odds ratio, relative risk and chi-square."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.measures import passes, with_measures
from .closed import baseline_levelwise, mine_classes_separately
from .encode import Encoded, encode
from .joint import mine_classes
from .plateaus import slice_borders

APPROACHES = ("joint", "two_run", "levelwise")


def class_filter(classes: DataFrame, n_pos: int, n_neg: int, or_min: float | None = None, rr_min: float | None = None, chi2_min: float | None = None) -> DataFrame:
    """Classes with their 2x2 tables and measures, those that pass every given threshold."""
    rated = with_measures(classes, F.lit(n_pos).cast("bigint"), F.lit(n_neg).cast("bigint"))
    return rated.where(passes("ed", "en", "ud", "un", or_min, rr_min, chi2_min))


def mine_contrast(tx: DataFrame, ms: float, or_min: float | None = None, rr_min: float | None = None, chi2_min: float | None = None, approach: str = "joint", strategy: str = "auto", max_len: int | None = None, include_empty: bool = True, by: str | None = None, enc: Encoded | None = None) -> DataFrame:
    """Qualifying classes: closed, generators, supports, cells and measures.

    ``joint`` mines both bounds in one run, ``two_run`` mines them apart and matches them with the
    threshold below the match, ``levelwise`` closes level-wise generators afterwards. ``by`` names
    a column of ``tx`` whose few values are mined one at a time; ``functions.sql.mine_segments`` mines many
    small segments at once.
    """
    if by is not None:
        values = sorted((r[0] for r in tx.select(by).distinct().collect()), key=str)
        if not values:  # no value: the classes of an empty table, of which there are none
            return mine_contrast(tx.drop(by), ms, or_min, rr_min, chi2_min, approach, strategy, max_len, include_empty).withColumn(by, F.lit(None).cast(tx.schema[by].dataType))
        parts = [mine_contrast(tx.where(F.col(by).eqNullSafe(F.lit(v))).drop(by), ms, or_min, rr_min, chi2_min, approach, strategy, max_len, include_empty).withColumn(by, F.lit(v)) for v in values]
        out = parts[0]
        for p in parts[1:]:
            out = out.unionByName(p)
        return out
    enc = enc or encode(tx, ms)
    if approach == "joint":
        classes = mine_classes(tx, ms, strategy, max_len, enc)
    elif approach == "two_run":
        classes = mine_classes_separately(tx, ms, strategy, or_min=or_min, rr_min=rr_min, prefilter=or_min is not None or rr_min is not None, enc=enc)
    elif approach == "levelwise":
        classes = baseline_levelwise(tx, ms, enc)
    else:
        raise ValueError(f"approach must be one of {APPROACHES}")
    found = class_filter(classes, enc.n_pos, enc.n_neg, or_min, rr_min, chi2_min)
    return found if include_empty else found.where(F.size("closed") > 0)


def mine_odds_ratio(tx: DataFrame, ms: float, k: float, approach: str = "joint", strategy: str = "auto", **more) -> DataFrame:
    return mine_contrast(tx, ms, or_min=k, approach=approach, strategy=strategy, **more)


def mine_relative_risk(tx: DataFrame, ms: float, k: float, approach: str = "joint", strategy: str = "auto", **more) -> DataFrame:
    return mine_contrast(tx, ms, rr_min=k, approach=approach, strategy=strategy, **more)


def contrast_borders(tx: DataFrame, ms: float, or_min: float | None = None, rr_min: float | None = None, merge: bool = True, **more) -> DataFrame:
    """(n, left, right): the border of the qualifying space at each positive support."""
    return slice_borders(mine_contrast(tx, ms, or_min, rr_min, **more), merge)


def evaluate_patterns(tx: DataFrame, patterns: DataFrame) -> DataFrame:
    """Supports and measures of given patterns (a ``pattern`` column), without mining.

    Patterns meet transactions on one of their items, so nothing is compared all with all; the
    empty pattern meets every transaction.
    """
    tx = tx.where("y is not null").select("y", F.coalesce("items", F.array().cast("array<string>")).alias("items"))
    whole = tx.agg(F.count_if("y").alias("p"), F.count_if(~F.col("y")).alias("n")).first()
    given = patterns.select(F.array_sort(F.array_distinct("pattern")).alias("pattern")).distinct()
    keyed = given.withColumn("_k", F.try_element_at("pattern", F.lit(1)))
    rows = tx.select("y", "items", F.explode(F.array_distinct("items")).alias("_k"))
    met = keyed.where("_k is not null").join(rows, "_k").where(F.size(F.array_except("pattern", "items")) == 0)
    counted = met.groupBy("pattern").agg(F.count_if("y").alias("s_pos"), F.count_if(~F.col("y")).alias("s_neg"))
    out = given.join(counted, "pattern", "left").select("pattern", *[F.when(F.size("pattern") == 0, F.lit(t)).otherwise(F.coalesce(s, F.lit(0))).cast("bigint").alias(s) for s, t in (("s_pos", whole["p"]), ("s_neg", whole["n"]))])
    return with_measures(out, F.lit(whole["p"]).cast("bigint"), F.lit(whole["n"]).cast("bigint"))


def top_contrast(contrast: DataFrame, by: str, k: int) -> DataFrame:
    """The k best classes by a measure; nulls last, ties by closed pattern."""
    return contrast.orderBy(F.col(by).desc_nulls_last(), F.array_join("closed", "|")).limit(k)


def count_bounds(contrast: DataFrame) -> DataFrame:
    """Number of qualifying closed patterns and of their generators."""
    return contrast.agg(F.count("*").alias("n_closed"), F.coalesce(F.sum(F.size("generators")), F.lit(0)).cast("bigint").alias("n_generators"))


def rank_in_plateau(contrast: DataFrame, by: str = "odds_ratio") -> DataFrame:
    """Classes ranked by a measure among those of equal positive support."""
    w = Window.partitionBy("s_pos").orderBy(F.col(by).desc_nulls_last())
    return contrast.withColumn("rank", F.rank().over(w)).withColumn("dense_rank", F.dense_rank().over(w))


def plateau_profile(classes: DataFrame) -> DataFrame:
    """Per support: classes, gap to the next lower support, and classes so far from the top."""
    per = classes.groupBy((F.col("s_pos") + F.col("s_neg")).alias("support")).agg(F.count("*").alias("n_classes"))
    w = Window.orderBy(F.desc("support"))  # one row for each support level
    return per.select("support", "n_classes", (F.col("support") - F.lead("support").over(w)).alias("gap"), F.sum("n_classes").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("running"))


def constrained(contrast: DataFrame, holds: str | None = None, lacks: str | None = None, length: tuple[int, int] | None = None, support: tuple[int, int] | None = None) -> DataFrame:
    """Classes by what their closed pattern holds, its length and its support."""
    test: Column = F.lit(True)
    if holds is not None:
        test &= F.array_contains("closed", holds)
    if lacks is not None:
        test &= ~F.array_contains("closed", lacks)
    if length is not None:
        test &= F.size("closed").between(*length)
    if support is not None:
        test &= (F.col("s_pos") + F.col("s_neg")).between(*support)
    return contrast.where(test)


def patterns_common(a: DataFrame, b: DataFrame) -> DataFrame:
    """Closed patterns that qualify in both minings."""
    return a.select("closed").intersect(b.select("closed"))


def patterns_exclusive(a: DataFrame, b: DataFrame) -> DataFrame:
    """Closed patterns of the first mining that the second lacks."""
    return a.select("closed").exceptAll(b.select("closed"))


def cohort_study(tx: DataFrame, ms: float, rr_min: float, **more) -> DataFrame:
    """Prospective design: all subjects, relative risk."""
    return mine_relative_risk(tx, ms, rr_min, **more)


def case_control_study(tx: DataFrame, ms: float, or_min: float, controls_per_case: int = 1, match_on: Column | None = None, **more) -> DataFrame:
    """Retrospective design: all cases, a fixed number of matched controls, odds ratio."""
    from ..sources.itemize import case_control

    return mine_odds_ratio(case_control(tx, controls_per_case, match_on), ms, or_min, **more)


def branch_bound(ed: int, ms: int, h: int, negatives: int) -> float:
    """Largest odds ratio that a frequent superset of a pattern with ed < ms positives can have."""
    en = ms - ed
    if en > negatives:
        return 0.0
    if h == ed or en == 0:
        return math.inf
    return ed * (negatives - en) / ((h - ed) * en)
