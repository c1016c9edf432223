import pytest
from pyspark.sql import functions as F

from contrast_lattice.functions.measures import passes
from contrast_lattice.operators import plateaus as P
from contrast_lattice.operators.brute import frequent_itemsets
from contrast_lattice.operators.encode import encode
from contrast_lattice.operators.joint import mine_classes
from contrast_lattice.plans.queries import convexity_violations_fig2
from test_miners import frame, table


@pytest.fixture(scope="module")
def space(spark):
    tx = frame(spark, table(5, items=5))
    enc = encode(tx, 3)
    universal = F.array(*[F.lit(t) for t in enc.universal])
    every = frequent_itemsets(enc)
    # a constant item may or may not be in a pattern
    both = every.select(enc.decode("items").alias("pattern"), "s_pos", "s_neg").unionByName(every.select(F.array_sort(F.concat(enc.decode("items"), universal)).alias("pattern"), "s_pos", "s_neg")).distinct()
    return tx, enc, both, mine_classes(tx, 3, enc=enc)


def show(df, *cols):
    return {tuple(tuple(r[c]) if isinstance(r[c], list) else r[c] for c in cols) for r in df.collect()}


def test_plateaus_cover_the_space_once(space):
    _, _, every, classes = space
    want = {(r["s_pos"] + r["s_neg"], tuple(r["pattern"])) for r in every.collect()}
    found = P.decompose(classes)
    assert show(found, "support", "pattern") == want and found.count() == len(want)
    per = {r["support"]: (r["n_classes"], r["n_generators"]) for r in P.plateaus(classes).collect()}
    assert sum(c for c, _ in per.values()) == classes.count()


def test_locating_patterns_without_data(space):
    _, _, every, classes = space
    met = P.locate(every.select("pattern"), classes)
    assert show(met, "pattern", "s_pos", "s_neg") == show(every, "pattern", "s_pos", "s_neg") and met.count() == every.count()


def test_slices_are_convex_and_the_whole_is_not(spark, sf, space):
    _, enc, every, _ = space
    for n in sorted({r["s_pos"] for r in every.collect()} - {0}):
        for limits in ({"or_min": 1.2}, {"rr_min": 1.2}, {"or_min": 1.2, "rr_min": 1.1}):
            assert not P.convexity_violations(P.slice_space(every, n, enc.n_pos, enc.n_neg, **limits)).count()
    assert show(convexity_violations_fig2(spark, sf), "low", "middle", "high") == {("A", "A|B", "A|B|C")}


def test_borders_rebuild_their_slices(space):
    _, enc, every, classes = space
    t = [F.col("s_pos"), F.col("s_neg"), enc.n_pos - F.col("s_pos"), enc.n_neg - F.col("s_neg")]
    border = P.slice_borders(classes.where(passes(*t, or_min=1.2)))
    rebuilt = P.expand_border(border, ["n"])
    assert show(rebuilt, "n", "pattern") == show(every.where(passes(*t, or_min=1.2) & (F.col("s_pos") > 0)), "s_pos", "pattern")


def test_expansion_is_guarded(spark):
    border = spark.createDataFrame([(1, [[]], [[str(i) for i in range(12)]])], "n int, left array<array<string>>, right array<array<string>>")
    assert P.expand_border(border, ["n"]).count() == 4096 == P.expand_border(border, ["n"], limit=4096).count()
    with pytest.raises(Exception, match="more than 10 patterns"):  # never a part in silence
        P.expand_border(border, ["n"], limit=10).count()


def test_intersection_of_spaces(spark):
    schema = "n int, left array<array<string>>, right array<array<string>>"
    a = spark.createDataFrame([(1, [["a"]], [["a", "b", "c"]])], schema)
    b = spark.createDataFrame([(1, [["b"], ["c"]], [["a", "b"], ["b", "c", "d"]])], schema)
    got = show(P.expand_border(P.intersect_spaces(a, b), ["n"]), "pattern")
    spaces = [show(P.expand_border(x, ["n"]), "pattern") for x in (a, b)]
    assert got == spaces[0] & spaces[1] and got


def test_minimal_and_maximal_agree_with_arrays(spark):
    ps = [["a"], ["a", "b"], ["b"], [], ["b", "c"], ["c", "d"]]
    df = spark.createDataFrame([(1, p) for p in ps], "n int, p array<string>")
    arrays = spark.createDataFrame([(ps,)], "ps array<array<string>>").select(P.minimal_of(F.col("ps")).alias("lo"), P.maximal_of(F.col("ps")).alias("hi")).first()
    assert show(P.minimal(df, "p", ["n"]), "p") == {(tuple(x),) for x in arrays["lo"]} == {((),)}
    assert show(P.maximal(df, "p", ["n"]), "p") == {(tuple(x),) for x in arrays["hi"]}


def test_fingerprints_give_the_classes(space):
    tx, _, every, classes = space
    got = {(tuple(r["closed"]), tuple(map(tuple, r["generators"]))) for r in P.class_borders(tx, every.select("pattern")).collect()}
    assert got == {(tuple(r["closed"]), tuple(map(tuple, r["generators"]))) for r in classes.collect()}
