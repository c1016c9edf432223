import math

import pytest
from pyspark.sql import functions as F

from contrast_lattice.functions import measures as m

CELLS = [(4, 2, 0, 2), (2, 2, 2, 2), (2, 1, 2, 3), (4, 4, 0, 0), (0, 3, 4, 1), (3, 0, 1, 4), (0, 0, 4, 4), (5, 0, 0, 0), (0, 4, 0, 4)]


def reference(a, b, c, d):
    div = lambda x, y: x / y if y else math.inf if x else None
    rr = None if a + b == 0 or c + d == 0 else div(a * (c + d), c * (a + b))
    gr = None if a + c == 0 or b + d == 0 else div(a * (b + d), b * (a + c))
    margins = (a + b) * (c + d) * (a + c) * (b + d)
    q = (a * d - b * c) / (a * d + b * c) if a * d + b * c else None
    r, s = math.sqrt(a * d), math.sqrt(b * c)
    return {"odds_ratio": div(a * d, b * c), "relative_risk": rr, "chi2": (a * d - b * c) ** 2 * (a + b + c + d) / margins if margins else None, "yule_q": q, "yule_y": (r - s) / (r + s) if r + s else None, "growth_rate": gr}


def test_all_measures_on_edge_cells(spark):
    df = spark.createDataFrame([(i, a, b, a + c, b + d) for i, (a, b, c, d) in enumerate(CELLS)], "i int, s_pos bigint, s_neg bigint, np bigint, nn bigint")
    for r in m.with_measures(df, F.col("np"), F.col("nn")).collect():
        for name, want in reference(*CELLS[r["i"]]).items():
            assert r[name] is None if want is None else r[name] == pytest.approx(want), (CELLS[r["i"]], name)


def test_worked_values(spark):
    df = spark.createDataFrame([(4, 2), (2, 2), (2, 1)], "s_pos bigint, s_neg bigint")
    rows = m.with_measures(df, F.lit(4), F.lit(4)).collect()
    assert [r["odds_ratio"] for r in rows] == [math.inf, 1.0, 3.0]
    assert [r["relative_risk"] for r in rows] == pytest.approx([math.inf, 1.0, 5 / 3])
    assert [r["chi2"] for r in rows] == pytest.approx([8 / 3, 0, 8 / 15])


def test_thresholds_and_limits_agree_on_a_grid(spark):
    rows = [(n, en, h, g) for h in range(1, 6) for g in range(1, 6) for n in range(0, h + 1) for en in range(0, g + 1)]
    df = spark.createDataFrame(rows, "n bigint, en bigint, h bigint, g bigint")
    t = [F.col("n"), F.col("en"), F.col("h") - F.col("n"), F.col("g") - F.col("en")]
    for k in (0.5, 1.0, 1.7, 2.5, 10):
        got = df.select("*", m.passes(*t, or_min=k).alias("o"), m.passes(*t, rr_min=k).alias("r")).collect()
        for x in got:
            want = reference(x["n"], x["en"], x["h"] - x["n"], x["g"] - x["en"])
            assert x["o"] == (want["odds_ratio"] is not None and want["odds_ratio"] >= k - 1e-12)
            assert x["r"] == (want["relative_risk"] is not None and want["relative_risk"] >= k - 1e-12)
            if x["n"] > 0:
                assert x["o"] == (x["en"] <= m.max_en_for_or(x["n"], x["h"], x["g"], k))
                assert x["r"] == (x["en"] <= m.max_en_for_rr(x["n"], x["h"], x["g"], k))


def test_large_counts_do_not_overflow(spark):
    big = 10**12
    df = spark.createDataFrame([(big, big)], "s_pos bigint, s_neg bigint")
    r = m.with_measures(df, F.lit(2 * big), F.lit(3 * big)).where(m.passes("ed", "en", "ud", "un", or_min=2.0)).collect()
    assert r[0]["odds_ratio"] == pytest.approx(2.0)


def test_p_value_and_significance(spark):
    df = spark.createDataFrame([(3.8415,), (0.0,), (None,)], "chi2 double")
    r = df.select(m.p_value("chi2").alias("p"), m.significant("chi2", 0.05).alias("s")).collect()
    assert r[0]["p"] == pytest.approx(0.05, abs=1e-4) and r[0]["s"] and r[1]["p"] == 1.0 and r[2]["p"] is None


def test_symmetries_of_the_odds_ratio(spark):
    df = spark.createDataFrame([(a, b, c, d) for a, b, c, d in CELLS if a and b and c and d], "a bigint, b bigint, c bigint, d bigint")
    r = df.select(m.odds_ratio("a", "b", "c", "d").alias("x"), m.odds_ratio("d", "c", "b", "a").alias("y"), m.odds_ratio(F.col("a") * 3, F.col("b") * 3, "c", "d").alias("z")).collect()
    assert all(x["x"] == pytest.approx(x["y"]) == pytest.approx(x["z"]) for x in r)
