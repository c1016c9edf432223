import datetime as dt

from pyspark.sql import functions as F

from contrast_lattice.functions import sql
from contrast_lattice.operators.encode import condense, encode, encode_condensed, to_words
from contrast_lattice.operators.joint import mine_classes
from contrast_lattice.plans.queries import oracle_sql, queries, stream_contingency_events
from contrast_lattice.plans.workloads import WORKED, WORKLOADS
from contrast_lattice.session import checkpoint, run_noop, timed
from contrast_lattice.sources import itemize as I
from contrast_lattice.sources import tables as T
from contrast_lattice.streaming import windows as W
from test_miners import frame, gathered, table, wanted


def test_fixture_counts(spark):
    sf = "/root/testdata/sf0.01"
    for name, n, pos in (("orders_star", 15000, 6033), ("emb_sign", 500, 50), ("lineitem_attrs", 60000, 20046), ("doc_features", 399, 58), ("event_userday", 4006, 1604), ("order_baskets", 14743, 2930), ("conversations", 100, 24), ("pages", 250, 45)):
        r = WORKLOADS[name].tx(spark, sf).agg(F.count("*").alias("n"), F.count_if("y").alias("p"), F.count_if(F.size("items") == 0).alias("e")).first()
        assert (r["n"], r["p"]) == (n, pos), name
        assert name != "event_userday" or r["e"] == 286


def test_item_lines_and_attribute_files(spark, tmp_path):
    tx = frame(spark, table(2))
    T.write_item_lines(tx, str(tmp_path / "lines"), "POS")
    back = T.read_item_lines(spark, str(tmp_path / "lines"), "POS")
    key = lambda df: sorted((r["y"], sorted(r["items"])) for r in df.collect())
    assert key(back) == key(tx)
    wide = WORKED.make(spark, "")
    for fmt in ("csv", "json"):
        wide.write.format(fmt).save(str(tmp_path / fmt))
        assert sorted(map(str, T.read_attributes(spark, str(tmp_path / fmt), fmt, wide.schema).collect())) == sorted(map(str, wide.collect()))


def test_sinks(spark, tmp_path):
    df = spark.createDataFrame([(3, float("inf")), (0, 1.5)], "s_pos bigint, odds_ratio double")
    T.write_patterns(df, str(tmp_path / "p"))
    assert spark.read.parquet(str(tmp_path / "p")).select("n_bucket").distinct().count() == 2
    T.write_json(df, str(tmp_path / "j"))
    assert {r["odds_ratio"] for r in spark.read.json(str(tmp_path / "j")).collect()} == {"inf", "1.5"}
    run_noop(df)
    assert timed(lambda: df) >= 0 and checkpoint(df, path=str(tmp_path / "c")).count() == 2


def test_fig2_queries_read_orders(spark, sf):
    """The example's classes, on every order: none comes from rows made on the driver."""
    wide = WORKLOADS["fig2"].make(spark, sf)
    assert any(f.endswith("orders.parquet") for f in wide.inputFiles()) and wide.count() == T.read_table(spark, sf, "orders").count()
    rows = [(r["y"], frozenset(r["items"])) for r in WORKLOADS["fig2"].tx(spark, sf).collect()]
    found = gathered(mine_classes(WORKLOADS["fig2"].tx(spark, sf), 2))
    assert found == wanted(rows, 2) and found.keys() == {frozenset(), frozenset("A"), frozenset("AB"), frozenset("ABC")}


def test_itemizers(spark):
    df = spark.createDataFrame([(1, True, "x", 7.0, [1.0, -2.0], '{"k": 3}', ["b", "a", "b"]), (2, False, None, 1.0, [-1.0, 4.0], None, None)], "id int, y boolean, c string, v double, e array<double>, j string, s array<string>")
    y = F.col("y")
    show = lambda d: {r["tid"]: r["items"] for r in d.collect()}
    assert show(I.itemize_columns(df, "id", y, ["c"])) == {1: ["c=x"], 2: []}
    assert show(I.itemize_columns(df, "id", y, ["c"], complement=True))[2] == ["c=absent"]
    assert show(I.itemize_arrays(df, "id", y, "s", "s=")) == {1: ["s=a", "s=b"], 2: []}
    assert show(I.itemize_vector(df, "id", y, "e", 2)) == {1: ["d01=p", "d02=n"], 2: ["d01=n", "d02=p"]}
    assert show(I.itemize_vector(df, "id", y, "e", 1, width=0.5))[1] == ["d01=2"]
    assert show(I.itemize_json(df, "id", y, "j", {"k": "$.k"})) == {1: ["k=3"], 2: []}
    bins = df.select(I.bin_cuts(F.col("v"), [2.0, 7.0]).alias("a"), I.bin_width(F.col("v"), 3).alias("b"), I.bin_quantile(df, "v", 2).alias("q")).collect()
    assert [tuple(r) for r in bins] == [(2, 2, 1), (0, 0, 1)]
    pair = I.pair_of_groups(df, "id", 1, 2)
    assert {r["id"]: r["y"] for r in pair.collect()} == {1: True, 2: False}
    assert I.with_label(df, F.col("v") > 2).where("y").count() == 1


def test_case_control_numbers(spark):
    tx = frame(spark, [(i < 4, {f"g{i % 2}"}) for i in range(40)])
    drawn = I.case_control(tx, 3, F.col("items")[0])
    assert {(r["y"], r["n"]) for r in drawn.groupBy("y").agg(F.count("*").alias("n")).collect()} == {(True, 4), (False, 12)}


def test_words_carry_all_weight(spark):
    tx = frame(spark, table(3, n=150))
    enc = encode(tx, 2)
    words, weights = to_words(enc.wtx)
    assert weights.select(F.explode("pos").alias("w")).agg(F.sum("w")).first()[0] == enc.n_pos
    got = {r["iid"]: r["n"] for r in words.groupBy("iid").agg(F.sum(F.bit_count("word")).alias("n")).collect()}
    rows = enc.wtx.select("items").collect()
    assert got == {i: sum(1 for r in rows if i in r["items"]) for i in range(len(enc.tokens))}
    assert condense(tx.select("y", "items")).agg(F.sum(F.col("w_pos") + F.col("w_neg"))).first()[0] == 150


def test_sql_surface(spark):
    sql.register(spark)
    r = spark.sql("SELECT odds_ratio(2,1,2,3) o, relative_risk(2,1,2,3) r, chi_square(2,1,2,3) c, yule_q(4,2,0,2) q, yule_y(4,2,0,2) y, odds_ratio(4,4,0,0) n").first()
    assert abs(r["o"] - 3) < 1e-9 and abs(r["r"] - 5 / 3) < 1e-9 and abs(r["c"] - 8 / 15) < 1e-9 and r["q"] == 1 and r["y"] == 1 and r["n"] is None
    assert spark.sql("SELECT * FROM between_bounds(array(array('a')), array(array('a','b')), 9)").count() == 2
    tx = frame(spark, table(2, items=4))
    sql.publish(tx=tx)
    small = {tuple(x["pattern"]): (x["s_pos"], x["s_neg"]) for x in sql.recursive_candidates(spark, "tx", 2).collect()}
    rows = [(x["y"], set(x["items"])) for x in tx.collect()]
    assert all(v == tuple(sum(1 for y, s in rows if y is side and set(p) <= s) for side in (True, False)) for p, v in small.items())
    each = tx.select(F.explode("items").alias("k"), F.transform("items", lambda i: F.length(i)).alias("n")).groupBy("k").agg(sql.closure_agg("n").alias("c"))
    assert each.count() > 0


def test_segments_equal_separate_minings(spark):
    rows = table(2)
    tx = frame(spark, rows).withColumn("seg", F.col("tid") % 2)
    got = {}
    for r in sql.mine_segments(tx, "seg", 3).collect():
        got.setdefault(r["segment"], {})[frozenset(r["closed"])] = (sorted(map(sorted, r["generators"])), r["s_pos"], r["s_neg"])
    assert got == {k: wanted([x for i, x in enumerate(rows) if i % 2 == k], 3) for k in (0, 1)}


EVENTS = "user_id bigint, ts timestamp, event_type string, value double"


def events():
    t = dt.datetime(2024, 1, 1)
    return [(1, t, "view", 60.0), (1, t + dt.timedelta(minutes=5), "purchase", 10.0), (1, t + dt.timedelta(hours=9), "click", 70.0), (2, t + dt.timedelta(hours=1), "view", 20.0)]


def test_asof_and_interval_joins(spark):
    df = spark.createDataFrame(events(), EVENTS)
    buy, other = df.where("event_type = 'purchase'"), df.where("event_type <> 'purchase'")
    assert W.asof_join(buy, other, "user_id", "ts", ["event_type"]).first()["last_event_type"] == "view"
    met = W.exposure_join(buy.select("user_id", "ts"), other.select("user_id", "ts", "event_type"), "user_id", "ts", "1 day", 86400)
    assert [r["e_event_type"] for r in met.collect()] == ["view"]
    assert W.late_count(df, "ts", F.lit(dt.datetime(2024, 1, 1, 0, 30))).first()["late"] == 2


def test_stream_equals_batch(spark, sf):
    batch = queries()["window_contingency_events_tumbling"](spark, sf)
    got, want = ({tuple(r) for r in x.collect()} for x in (stream_contingency_events(spark, sf), batch))
    # the newest windows stay open behind the watermark; those that closed agree
    assert got <= want


def test_stream_counts_every_window(spark, sf):
    """All windows, also the newest ones, as the batch and DuckDB count them."""
    import duckdb

    got = sorted(map(tuple, stream_contingency_events(spark, sf).collect()))
    assert got and got == sorted(map(tuple, queries()["window_contingency_events_tumbling"](spark, sf).collect()))
    db = duckdb.connect()
    db.execute(f"CREATE VIEW events AS SELECT * FROM '{sf}/events.parquet'")
    assert got == sorted(db.execute(oracle_sql()["stream_contingency_events"]).fetchall())


def test_session_transactions_and_remining(spark, tmp_path):
    spark.createDataFrame(events(), EVENTS).write.parquet(str(tmp_path / "a"))
    late = [(9, dt.datetime(2024, 1, 5), "view", 1.0)]
    stream = T.stream_table(spark, str(tmp_path / "a"), EVENTS)
    made = []
    q = W.session_transactions(stream, "user_id", 3600, "purchase", lateness="1 minute").writeStream.outputMode("append").foreachBatch(lambda df, e: made.extend(df.collect())).option("checkpointLocation", str(tmp_path / "c")).start()
    q.processAllAvailable()
    spark.createDataFrame(late, EVENTS).write.mode("append").parquet(str(tmp_path / "a"))
    q.processAllAvailable()
    q.processAllAvailable()
    q.stop()
    assert {(r["y"], tuple(r["items"])) for r in made} >= {(True, ("view",))}
    out = []
    run = W.remine(lambda b: mine_classes(b, 1), lambda df, e: out.append((e, gathered(df))))
    run(frame(spark, [(True, {"a"}), (False, set())]), 0)
    run(spark.createDataFrame([], "tid bigint, y boolean, items array<string>"), 1)
    assert len(out) == 1 and out[0][0] == 0


def test_words_are_left_to_the_support(spark, tmp_path):
    """More than 24 words reach the support: all of them are found, at both supports."""
    words = ["w" + chr(97 + i // 10) + chr(97 + i % 10) + "x" for i in range(30)]
    spark.createDataFrame([(i, " ".join(words[:30] if i < 3 else words[29:]), "en") for i in range(20)], "doc_id long, text string, lang string").write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(i, i % 2) for i in range(20)], "doc_id long, quality int").write.parquet(str(tmp_path / "labels.parquet"))
    w = WORKLOADS["doc_tokens"]
    assert w.supports == (0.2, 0.1)
    sizes = {ms: {len(r["closed"]) for r in mine_classes(w.tx(spark, str(tmp_path)), ms).collect()} for ms in w.supports}
    assert max(sizes[0.1]) == 31 and max(sizes[0.2]) == 2  # 30 words and the language; of 20 documents 3 have the 29 rarer ones
    assert "classes_joint_doc_tokens" in queries() and "fig7_counts_doc_tokens" in queries()


def test_experiments_cover_all_stand_ins(spark, sf):
    """Every variant is there for the dense and the long table, at each support, in all dimensions."""
    q = queries()
    kinds = ("fig8_closed", "closed_baseline_a", "closed_baseline_b", "classes_tworun", "classes_levelwise", "slice_borders_or", "positive_first_or")
    for n in ("emb_sign", "lineitem_attrs"):
        w = WORKLOADS[n]
        tags = [n if s == w.ms else f"{n}_at_{str(s).replace('.', '_')}" for s in w.supports]
        assert len(tags) == 3 and f"fig7_counts_{n}" in q and all(f"{k}_{t}" in q for k in kinds for t in tags)
    w_emb = WORKLOADS["emb_sign"]
    rows = q["fig8_closed_emb_sign_at_0_2"](spark, sf).collect()
    assert rows and {r["miners"] for r in rows} == {"a,b,joint"} and any("d12" in r["closed"] for r in rows)
    one, two = ({tuple(r) for r in q[f"{k}_or_emb_sign"](spark, sf).collect()} for k in ("slice_borders", "positive_first"))
    least = w_emb.ms * w_emb.tx(spark, sf).count()
    assert one == two and any(r[0] < least for r in one)  # also slices whose positives alone do not reach the support


def test_fixed_patterns_over_transactions(spark):
    tx = frame(spark, table(2))
    given = spark.createDataFrame([(["i0", "i1"],)], "pattern array<string>")
    r = W.stream_pattern_contingency(tx, given).first()
    rows = [(x["y"], set(x["items"])) for x in tx.collect()]
    assert (r["s_pos"], r["s_neg"]) == tuple(sum(1 for y, s in rows if y is side and {"i0", "i1"} <= s) for side in (True, False))


def test_empty_pattern_and_closed_windows_on_a_stream(spark, tmp_path):
    tx = frame(spark, table(2))
    r = W.stream_pattern_contingency(tx, spark.createDataFrame([([],)], "pattern array<string>")).first()
    rows = tx.collect()
    assert (r["s_pos"], r["s_neg"]) == tuple(sum(1 for x in rows if x["y"] is side) for side in (True, False))
    day = dt.datetime(2024, 1, 1)
    kind = "ts timestamp, y boolean, items array<string>"
    first = [(day + dt.timedelta(minutes=i), i % 2 == 0, ["a", "b"] if i % 3 else ["a"]) for i in range(12)]
    spark.createDataFrame(first, kind).write.parquet(str(tmp_path / "in"))
    stream = W.observe_times(T.stream_table(spark, str(tmp_path / "in"), kind), "seen")
    made = []
    mine = lambda rows: mine_classes(None, 2, enc=encode_condensed(rows, 2))
    q = W.closed_windows(stream, "1 hour", lateness="1 minute").writeStream.outputMode("append").foreachBatch(W.remine_windows(mine, lambda df, e: made.extend(df.collect()))).option("checkpointLocation", str(tmp_path / "c")).start()
    q.processAllAvailable()
    assert not made  # the window is still open
    spark.createDataFrame([(day + dt.timedelta(days=1), True, ["a"])], kind).write.mode("append").parquet(str(tmp_path / "in"))
    q.processAllAvailable()
    spark.createDataFrame([(day, True, ["late"])], kind).write.mode("append").parquet(str(tmp_path / "in"))
    q.processAllAvailable()
    late = W.dropped_late(q)
    q.stop()
    want = gathered(mine_classes(spark.createDataFrame(first, kind).select(F.lit(1).alias("tid"), "y", "items"), 2))
    assert gathered_rows(made) == want and {r["start"] for r in made} == {day} and late == 1


def gathered_rows(rows):
    return {frozenset(r["closed"]): (sorted(map(sorted, r["generators"])), r["s_pos"], r["s_neg"]) for r in rows}


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_plans(spark, sf):
    """Scans read only what is used, filters reach them, counts are pre-aggregated, and nothing is a Cartesian product."""
    from contrast_lattice.operators.encode import item_counts

    plan = plan_of(item_counts(WORKLOADS["lineitem_attrs"].tx(spark, sf)))
    assert "l_extendedprice" not in plan and plan.count("HashAggregate") >= 2 and "CartesianProduct" not in plan
    plan = plan_of(T.read_table(spark, sf, "orders", ["o_orderkey", "o_totalprice"]).where("o_totalprice > 5"))
    assert "PushedFilters: [IsNotNull(o_totalprice), GreaterThan(o_totalprice,5.0)]" in plan
    plan = plan_of(queries()["odds_ratio_orders_star"](spark, sf))
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan


def test_every_oracle_has_a_query():
    assert set(oracle_sql()) <= set(queries()) and len(queries()) > 150
