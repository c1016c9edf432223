import random

import pytest
from pyspark.sql import functions as F

from contrast_lattice.operators import closed as C
from contrast_lattice.operators import mining as M
from contrast_lattice.operators.brute import closed_only, cube_itemsets, frequent_itemsets, generators_only
from contrast_lattice.operators.direct import brute_classes, positive_first_borders
from contrast_lattice.operators.encode import absolute, encode
from contrast_lattice.operators.joint import closure_of, mine_classes, mine_generators
from contrast_lattice.operators.levelwise import apriori_violations, levelwise_generators
from contrast_lattice.operators.parallel import parallel_generators
from contrast_lattice.plans.workloads import WORKED

STRATEGIES = ("masks", "levelwise", "sharded", "search_parallel")


def frame(spark, rows):
    return spark.createDataFrame([(i, y, sorted(items)) for i, (y, items) in enumerate(rows)], "tid bigint, y boolean, items array<string>")


def gathered(classes):
    return {frozenset(r["closed"]): (sorted(map(sorted, r["generators"])), r["s_pos"], r["s_neg"]) for r in classes.collect()}


def wanted(rows, ms):
    return {c: (sorted(map(sorted, g)), p, n) for c, (g, p, n) in brute_classes(rows, ms).items()}


def table(seed, items=6, n=24):
    """Random rows with an empty one, a duplicated column and, on some seeds, a constant one."""
    r = random.Random(seed)
    rows = []
    for _ in range(n):
        x = {f"i{j}" for j in range(items) if r.random() < 0.5}
        x = x | {"copy"} if "i0" in x else x
        rows.append((r.random() < 0.5, x | ({"all"} if seed % 2 else set())))
    return rows if seed % 2 else [*rows, (True, set())]


def test_worked_example(spark, sf):
    tx = WORKED.tx(spark, sf)
    want = {frozenset(): ([[]], 4, 4), frozenset("A"): ([["A"]], 4, 2), frozenset("AB"): ([["B"]], 2, 2), frozenset("ABC"): ([["C"]], 2, 1)}
    for strategy in STRATEGIES:
        assert gathered(mine_classes(tx, 2, strategy)) == want
    found = M.mine_odds_ratio(tx, 2, 2)
    assert gathered(found).keys() == {frozenset("A"), frozenset("ABC")}
    counts = M.count_bounds(found).first()
    assert (counts["n_closed"], counts["n_generators"]) == (2, 2)


@pytest.mark.parametrize("seed", [1, 2])
def test_strategies_and_approaches_equal_the_power_set(spark, seed):
    rows = table(seed)
    tx = frame(spark, rows)
    want = wanted(rows, 3)
    for strategy in STRATEGIES:
        assert gathered(mine_classes(tx, 3, strategy)) == want, strategy
    for how in ("support", "support_item", "fingerprint"):
        assert gathered(C.mine_classes_separately(tx, 3, how=how)) == want, how
    assert gathered(C.baseline_levelwise(tx, 3)) == want
    for miner in (C.baseline_closed_conditional, C.baseline_closed_projection):
        assert {frozenset(r["closed"]) for r in miner(tx, 3).collect()} == want.keys()
    tops = {frozenset(r["closed"]) for r in C.baseline_maximal(tx, 3).collect()}
    assert tops == {c for c in want if not any(c < o for o in want)}


def test_heavy_shards_dealt_by_two_items(spark):
    rows = table(4, items=7, n=40)
    tx = frame(spark, rows)
    enc = encode(tx, 3)
    found = parallel_generators(enc, "sharded", True, split_rows=5).select(enc.decode("items").alias("g"), "s_pos", "s_neg").collect()
    want = {tuple(g) for gens, _, _ in wanted(rows, 3).values() for g in gens if g}
    assert {tuple(r["g"]) for r in found} == want and len(found) == len(want)


def test_no_strategy_needs_whole_shards(spark, monkeypatch):
    """With tiny limits every miner splits its shards, again and again, and none raises or differs."""
    from contrast_lattice.operators import parallel

    rows = table(4, items=7, n=40)
    tx = frame(spark, rows)
    enc = encode(tx, 3)
    want = wanted(rows, 3)
    for split in (1, 3, 1000):
        assert {frozenset(r["closed"]) for r in C._tokens(C.coded_closed(enc, "sharded", split), enc).collect()} == want.keys()
        assert {frozenset(r["closed"]) for r in C.baseline_closed_projection(tx, 3, enc, "sharded", split).collect()} == want.keys()
    monkeypatch.setattr(parallel, "BROADCAST_BYTES", 0)
    assert gathered(mine_classes(tx, 3)) == want and gathered(C.mine_classes_separately(tx, 3)) == want
    assert {frozenset(r["closed"]) for r in C.baseline_closed_projection(tx, 3).collect()} == want.keys()
    with pytest.raises(ValueError):
        mine_classes(tx, 3, "search_parallel").count()


def test_long_dictionaries_recode_without_a_join(spark, monkeypatch):
    from contrast_lattice.operators import encode as E

    tx = frame(spark, table(5))
    plain = gathered(mine_classes(tx, 3))
    monkeypatch.setattr(E, "LITERAL_ITEMS", 0)
    assert gathered(mine_classes(tx, 3)) == plain
    monkeypatch.setattr(E, "DICTIONARY_BYTES", 0)
    assert gathered(mine_classes(tx, 3)) == plain


def test_positive_first_needs_no_ids(spark):
    """Null and repeated ids change nothing: rows count by their weights."""
    tx = frame(spark, table(10, items=5))
    show = lambda df: {r["n"]: (sorted(map(sorted, r["left"])), sorted(map(sorted, r["right"]))) for r in df.collect()}
    for ids in (F.lit(None).cast("bigint"), F.col("tid") % 3):
        odd = tx.withColumn("tid", ids)
        for limits in ({"or_min": 1.2}, {"rr_min": 1.3}):
            assert show(positive_first_borders(odd, 4, n_min=1, **limits)) == show(M.contrast_borders(tx, 4, **limits)) != {}


def test_grouped_mining_of_nothing(spark):
    nothing = spark.createDataFrame([], "tid bigint, y boolean, items array<string>, part int")
    found = M.mine_contrast(nothing, 0.1, by="part")
    assert found.count() == 0 and "part" in found.columns


def test_closures_both_ways_and_generator_family(spark):
    tx = frame(spark, table(6))
    enc = encode(tx, 3)
    gens = levelwise_generators(enc)
    assert not apriori_violations(gens).count()
    by = [{tuple(r["items"]): tuple(r["closed"]) for r in closure_of(gens, enc, how=how).collect()} for how in ("intersect", "count")]
    assert by[0] == by[1] and len(by[0]) == gens.count()
    every = frequent_itemsets(enc)
    assert {tuple(r["items"]) for r in generators_only(every).collect()} == set(by[0])
    assert {tuple(r["items"]) for r in closed_only(every).collect()} == set(by[0].values())


def test_edges(spark):
    one_class = [(True, {"a", "b"}), (True, {"a"}), (True, {"b"})]
    tx = frame(spark, one_class)
    assert gathered(mine_classes(tx, 1)) == wanted(one_class, 1)
    assert M.mine_odds_ratio(tx, 1, 2).count() == 0  # no negatives: 0/0 does not pass
    assert mine_classes(tx, 9).count() == 0
    single = [(False, {"x"})]
    assert gathered(mine_classes(frame(spark, single), 1)) == {frozenset("x"): ([[]], 0, 1)}
    nothing = spark.createDataFrame([], "tid bigint, y boolean, items array<string>")
    assert mine_classes(nothing, 0.1).count() == 0
    odd = spark.createDataFrame([(1, True, ["a", "a"]), (2, None, ["a"]), (3, False, None), (4, True, ["a"])], "tid bigint, y boolean, items array<string>")
    assert gathered(mine_classes(odd, 1)) == {frozenset(): ([[]], 2, 1), frozenset("a"): ([["a"]], 2, 0)}
    assert absolute(0.1, 25) == 3 and absolute(7, 25) == 7


def test_length_limit_and_segments(spark, sf):
    tx = frame(spark, table(8))
    full = {tuple(r["generator"]) for r in mine_generators(tx, 3).collect()}
    for strategy in STRATEGIES:
        assert {tuple(r["generator"]) for r in mine_generators(tx, 3, strategy, max_len=2).collect()} == {g for g in full if len(g) <= 2}
    by = M.mine_contrast(tx.withColumn("half", F.col("tid") % 2), 3, by="half")
    assert {r["half"] for r in by.select("half").distinct().collect()} == {0, 1}


def test_cube_equals_subsets(spark, sf):
    wide = WORKED.make(spark, sf)
    cube = {tuple(r["pattern"]): (r["s_pos"], r["s_neg"]) for r in cube_itemsets(wide, 1).collect()}
    enc = encode(WORKED.tx(spark, sf), 1)
    masks = {tuple(r["p"]): (r["s_pos"], r["s_neg"]) for r in frequent_itemsets(enc).select(enc.decode("items").alias("p"), "s_pos", "s_neg").collect()}
    assert cube == masks


def test_itemsets_of_long_rows(spark, monkeypatch):
    """A row of more items than have their subsets written out is no error, and extension finds what subsets do."""
    from contrast_lattice.operators import brute

    long = (True, {f"i{j:02d}" for j in range(20)})
    rows = [*table(5, items=6, n=40), long]
    show = lambda enc: {tuple(r["p"]): (r["s_pos"], r["s_neg"]) for r in frequent_itemsets(enc).select(enc.decode("items").alias("p"), "s_pos", "s_neg").collect()}
    short = encode(frame(spark, rows), 4)
    want = show(short)
    monkeypatch.setattr(brute, "MAX_ITEMS", 0)
    assert show(short) == want and () in want and max(map(len, want)) > 2
    monkeypatch.undo()
    singles = [(j % 2 == 0, {f"i{j % 20:02d}"}) for j in range(80)]
    assert show(encode(frame(spark, [*singles, long]), 4)) == {(): (41, 40), **{(f"i{j:02d}",): (5, 0) if j % 2 == 0 else (1, 4) for j in range(20)}}


@pytest.mark.parametrize("limits", [{"or_min": 1.5}, {"rr_min": 1.3}, {"or_min": 1.2, "rr_min": 1.4}])
def test_routes_give_one_border(spark, limits):
    tx = frame(spark, table(10, items=5))
    show = lambda df: {r["n"]: (sorted(map(sorted, r["left"])), sorted(map(sorted, r["right"]))) for r in df.collect()}
    by_filter = show(M.contrast_borders(tx, 4, **limits))
    assert show(positive_first_borders(tx, 4, n_min=1, **limits)) == by_filter  # also below the overall threshold
    direct = show(positive_first_borders(tx, 4, **limits))
    assert direct == {n: b for n, b in by_filter.items() if n >= 4}


def test_prefilter_loses_nothing(spark):
    tx = frame(spark, table(3))
    plain = gathered(M.mine_contrast(tx, 3, or_min=1.5))
    assert gathered(M.mine_contrast(tx, 3, or_min=1.5, approach="two_run")) == plain
    assert gathered(M.mine_contrast(tx, 3, or_min=1.5, approach="levelwise")) == plain


def test_branch_bound_is_an_upper_bound():
    assert M.branch_bound(1, 5, 10, 3) == 0.0
    for ed in range(0, 4):
        for en in range(5 - ed, 9):
            h, g = 6, 8
            ratio = ed * (g - en) / ((h - ed) * en)
            assert ratio <= M.branch_bound(ed, 5, h, g) + 1e-9


def test_evaluate_and_study_designs(spark):
    tx = frame(spark, table(2))
    given = spark.createDataFrame([(["i0"],), ([],), (["missing"],), (["i1", "i0"],)], "pattern array<string>")
    got = {tuple(r["pattern"]): (r["s_pos"], r["s_neg"]) for r in M.evaluate_patterns(tx, given).collect()}
    rows = [(r["y"], set(r["items"])) for r in tx.collect()]
    for p, counts in got.items():
        assert counts == tuple(sum(1 for y, x in rows if y is side and set(p) <= x) for side in (True, False))
    assert M.cohort_study(tx, 3, 1.1).columns == M.case_control_study(tx, 3, 1.1, 1).columns
