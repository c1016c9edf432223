"""Measures of a 2x2 table as Column functions.

``ed``/``en`` count exposed positives/negatives, ``ud``/``un`` unexposed ones. A positive numerator
over zero is infinite; zero over zero is null, and null passes no threshold. Counts are never
multiplied as integers: exact tests run in decimals, everything else in doubles.
"""

from __future__ import annotations

import math
from fractions import Fraction

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

#: Critical values of the chi-square distribution with one degree of freedom.
CRITICAL = {0.1: 2.7055, 0.05: 3.8415, 0.01: 6.6349, 0.001: 10.8276}
INFINITY = float("inf")


def _c(x) -> Column:
    return F.col(x) if isinstance(x, str) else x if isinstance(x, Column) else F.lit(x)


def _d(x) -> Column:
    return _c(x).cast("double")


def _wide(x) -> Column:
    return _c(x).cast("decimal(19,0)")


def ratio(num: Column, den: Column) -> Column:
    """num / den with the conventions above."""
    return F.when(den != 0, num / den).when(num > 0, F.lit(INFINITY))


def cells(s_pos, s_neg, n_pos, n_neg) -> Column:
    """The 2x2 table from the two supports and the two class totals."""
    return F.struct(_c(s_pos).alias("ed"), _c(s_neg).alias("en"), (_c(n_pos) - _c(s_pos)).alias("ud"), (_c(n_neg) - _c(s_neg)).alias("un"))


def risk_exposed(ed, en) -> Column:
    return ratio(_d(ed), _d(ed) + _d(en))


def risk_unexposed(ud, un) -> Column:
    return ratio(_d(ud), _d(ud) + _d(un))


def relative_risk(ed, en, ud, un) -> Column:
    """Risk of the exposed over risk of the unexposed."""
    return F.when((_d(ed) + _d(en) != 0) & (_d(ud) + _d(un) != 0), ratio(_d(ed) * (_d(ud) + _d(un)), _d(ud) * (_d(ed) + _d(en))))


def odds_ratio(ed, en, ud, un) -> Column:
    return ratio(_d(ed) * _d(un), _d(en) * _d(ud))


def yule_q(ed, en, ud, un) -> Column:
    """The odds ratio moved to [-1, 1]: an infinite one becomes 1."""
    a, b = _d(ed) * _d(un), _d(en) * _d(ud)
    return F.when(a + b != 0, (a - b) / (a + b))


def yule_y(ed, en, ud, un) -> Column:
    a, b = F.sqrt(_d(ed) * _d(un)), F.sqrt(_d(en) * _d(ud))
    return F.when(a + b != 0, (a - b) / (a + b))


def chi_square(ed, en, ud, un) -> Column:
    """One degree of freedom, no continuity correction; null where a margin is empty."""
    a, b, c, d = _d(ed), _d(en), _d(ud), _d(un)
    margins = (a + b) * (c + d) * (a + c) * (b + d)
    return F.when(margins != 0, F.pow(a * d - b * c, F.lit(2.0)) * (a + b + c + d) / margins)


def growth_rate(ed, en, ud, un) -> Column:
    """Relative support among positives over relative support among negatives."""
    a, b, c, d = _d(ed), _d(en), _d(ud), _d(un)
    return F.when((a + c != 0) & (b + d != 0), ratio(a * (b + d), b * (a + c)))


def significant(chi2, alpha: float = 0.05) -> Column:
    """Whether independence is rejected at one of the tabled levels."""
    return _c(chi2) >= F.lit(CRITICAL[alpha])


@F.pandas_udf(DoubleType())
def p_value(chi2: pd.Series) -> pd.Series:
    """Upper tail of the chi-square distribution with one degree of freedom."""
    return chi2.map(lambda x: None if x is None or math.isnan(x) else math.erfc(math.sqrt(x / 2)))


def _at_least(left: Column, right: Column, k: float) -> Column:
    """left >= k * right for products of counts, in whole numbers: k is a fraction of two integers."""
    f = Fraction(str(k))
    wide = lambda c, by: c.cast("decimal(38,0)") * F.lit(by).cast("decimal(38,0)")
    return wide(left, f.denominator) >= wide(right, f.numerator)


def passes_odds_ratio(ed, en, ud, un, k: float) -> Column:
    """odds ratio >= k, exactly; 0/0 does not pass."""
    left, right = _wide(ed) * _wide(un), _wide(en) * _wide(ud)
    return ((left != 0) | (right != 0)) & _at_least(left, right, k)


def passes_relative_risk(ed, en, ud, un, k: float) -> Column:
    exposed, unexposed = _wide(ed) + _wide(en), _wide(ud) + _wide(un)
    left, right = _wide(ed) * unexposed, _wide(ud) * exposed
    return (exposed != 0) & (unexposed != 0) & ((left != 0) | (right != 0)) & _at_least(left, right, k)


def passes(ed, en, ud, un, or_min: float | None = None, rr_min: float | None = None, chi2_min: float | None = None) -> Column:
    """Conjunction of the thresholds that are given; with none, everything passes."""
    test = F.lit(True)
    if or_min is not None:
        test &= passes_odds_ratio(ed, en, ud, un, or_min)
    if rr_min is not None:
        test &= passes_relative_risk(ed, en, ud, un, rr_min)
    if chi2_min is not None:
        test &= F.coalesce(chi_square(ed, en, ud, un) >= F.lit(float(chi2_min)), F.lit(False))
    return F.coalesce(test, F.lit(False))


def max_en_for_or(n: int, h: int, negatives: int, k: float) -> int:
    """Most exposed negatives at which a pattern with n of h positives still has odds ratio >= k; -1 for none."""
    if not 0 < n <= h or negatives <= 0:
        return -1
    if n == h:
        return negatives - 1
    return _floor_ratio(n * negatives, k, h - n, n)


def max_en_for_rr(n: int, h: int, negatives: int, k: float) -> int:
    """The same for the relative risk."""
    if not 0 < n <= h:
        return -1
    if n == h:
        return negatives - 1
    f = Fraction(str(k))
    top = n * (h - n + negatives) - f * n * (h - n)
    if top < 0:
        return -1
    return min(negatives, math.floor(top / (f * (h - n) + n)))


def _floor_ratio(top: int, k: float, rest: int, n: int) -> int:
    return math.floor(Fraction(top) / (Fraction(str(k)) * rest + n))


def with_measures(df, n_pos, n_neg, s_pos: str = "s_pos", s_neg: str = "s_neg"):
    """Adds the four cells and every measure to rows that carry the two supports."""
    t = [_c(s_pos), _c(s_neg), _c(n_pos) - _c(s_pos), _c(n_neg) - _c(s_neg)]
    return df.withColumns(
        dict(zip(("ed", "en", "ud", "un"), t)) | {"odds_ratio": odds_ratio(*t), "relative_risk": relative_risk(*t), "chi2": chi_square(*t), "yule_q": yule_q(*t), "yule_y": yule_y(*t), "growth_rate": growth_rate(*t)}
    )
