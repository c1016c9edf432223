"""Registered queries of the miners and the SQL that checks them.

Patterns leave as canonical text: sorted tokens joined by a bar, generators joined by ' ; '.
Infinite measures leave as null with a flag beside them.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.measures import CRITICAL, passes, risk_exposed, risk_unexposed, significant, with_measures
from ..operators import closed as C
from ..operators import mining as M
from ..operators import plateaus as P
from ..operators.brute import closed_only, cube_itemsets, frequent_itemsets, generators_only
from ..operators.direct import positive_first_borders
from ..operators.encode import condense, encode, pattern_text
from ..operators.joint import coded_generators, mine_classes, mine_generators
from ..session import checkpoint
from ..sources.tables import read_table
from ..streaming.windows import asof_join, exposure_join, session_contingency, stream_item_contingency
from . import oracles as O
from .workloads import WORKLOADS, Workload

Query = Callable[[SparkSession, str], DataFrame]
_QUERIES: dict[str, Query] = {}
_SQL: dict[str, str] = {}


def _add(name: str, query: Query, sql: str | None = None) -> None:
    _QUERIES[name] = query
    if sql is not None:
        _SQL[name] = sql


def _generators_text(c: str = "generators") -> Column:
    return F.array_join(F.array_sort(F.transform(c, lambda g: F.array_join(g, "|"))), " ; ")


def _class_columns() -> list[Column]:
    return [F.array_join("closed", "|").alias("closed"), _generators_text().alias("generators"), F.col("s_pos"), F.col("s_neg")]


def _finite(name: str) -> list[Column]:
    c = F.col(name)
    infinite = F.coalesce(c == float("inf"), F.lit(False))
    return [F.when(~infinite, F.round(c, 6)).alias(name), infinite.alias(f"{name}_infinite")]


def _measure_columns() -> list[Column]:
    return [*_finite("odds_ratio"), *_finite("relative_risk"), F.round("chi2", 6).alias("chi2"), F.round("yule_q", 6).alias("yule_q"), F.round("yule_y", 6).alias("yule_y"), *_finite("growth_rate")]


class _Closed:
    """The columns of a closed pattern, made when a session is there."""

    def __iter__(self):
        return iter([F.array_join("closed", "|").alias("closed"), F.col("s_pos"), F.col("s_neg")])


def _border_columns() -> list[Column]:
    text = lambda c: F.array_join(F.array_sort(F.transform(c, lambda p: F.array_join(p, "|"))), " ; ")
    return [F.col("n"), text("left").alias("lefts"), text("right").alias("rights")]


_RANKED_CLASSES = f"SELECT {O.CLASS_COLUMNS}"


def _mining(w: Workload, full: bool, only: tuple[str, ...] = ()) -> None:
    """Queries of one workload; ``full`` adds every variant to the core ones, ``only`` leaves those named so."""

    def add(name: str, query: Query, sql: str | None = None) -> None:
        if not only or name.startswith(only):
            _add(name, query, sql if w.sql else None)

    n, ms, k = w.name, w.ms, w.ratio
    classes = O.classes(w, ms)
    rated = classes + O.rated("cls")
    ratio = min(k, 1.5) if k >= 1.5 else 1.05

    def single(s, d):
        tx = w.tx(s, d)
        whole = tx.agg(F.count_if("y").alias("p"), F.count_if(~F.col("y")).alias("q")).first()
        each = tx.select("y", F.explode("items").alias("item")).groupBy("item").agg(F.count_if("y").alias("s_pos"), F.count_if(~F.col("y")).alias("s_neg"))
        return with_measures(each, F.lit(whole["p"]).cast("bigint"), F.lit(whole["q"]).cast("bigint"))

    single_sql = f"WITH {O.transactions(w)}, items AS (SELECT item, count(*) FILTER (WHERE y) AS sp, count(*) FILTER (WHERE NOT y) AS sn FROM (SELECT y, unnest(items) AS item FROM tx) GROUP BY item)"
    add(f"item_contingency_{n}", lambda s, d: single(s, d).select("item", "ed", "en", "ud", "un"), single_sql + " SELECT item, sp AS ed, sn AS en, np - sp AS ud, nn - sn AS un FROM items, tot")
    add(f"measures_{n}", lambda s, d: single(s, d).select("item", *_measure_columns(), F.round(risk_exposed("ed", "en"), 6).alias("risk_exposed"), F.round(risk_unexposed("ud", "un"), 6).alias("risk_unexposed")),
         single_sql + O.rated("items") + f" SELECT item, {O.MEASURE_COLUMNS}, round(ed/(ed+en), 6) AS risk_exposed, CASE WHEN ud+un <> 0 THEN round(ud/(ud+un), 6) END AS risk_unexposed FROM rated")
    add(f"classes_joint_{n}", lambda s, d: mine_classes(w.tx(s, d), ms).select(*_class_columns()), classes + f" {_RANKED_CLASSES} FROM cls")
    rated_sql = rated + f" SELECT {O.CLASS_COLUMNS}, {O.MEASURE_COLUMNS} FROM rated WHERE "
    add(f"odds_ratio_{n}", lambda s, d: M.mine_odds_ratio(w.tx(s, d), ms, k).select(*_class_columns(), *_measure_columns()), rated_sql + O.passing(or_min=k))
    add(f"relative_risk_{n}", lambda s, d: M.mine_relative_risk(w.tx(s, d), ms, ratio).select(*_class_columns(), *_measure_columns()), rated_sql + O.passing(rr_min=ratio))
    closed_sql = classes + " SELECT array_to_string(p, '|') AS closed, sp AS s_pos, sn AS s_neg FROM closed"
    closed_columns = _Closed()
    add(f"closed_baseline_a_{n}", lambda s, d: C.baseline_closed_conditional(w.tx(s, d), ms).select(*closed_columns), closed_sql)
    if not full:
        return
    add(f"closed_baseline_b_{n}", lambda s, d: C.baseline_closed_projection(w.tx(s, d), ms).select(*closed_columns), closed_sql)
    add(f"classes_tworun_{n}", lambda s, d: C.mine_classes_separately(w.tx(s, d), ms).select(*_class_columns()), classes + f" {_RANKED_CLASSES} FROM cls")
    add(f"classes_levelwise_{n}", lambda s, d: C.baseline_levelwise(w.tx(s, d), ms).select(*_class_columns()), classes + f" {_RANKED_CLASSES} FROM cls")
    add(f"classes_sharded_{n}", lambda s, d: mine_classes(w.tx(s, d), ms, "sharded").select(*_class_columns()), classes + f" {_RANKED_CLASSES} FROM cls")
    add(f"classes_search_parallel_{n}", lambda s, d: mine_classes(w.tx(s, d), ms, "search_parallel").select(*_class_columns()), classes + f" {_RANKED_CLASSES} FROM cls")
    for how in ("support", "fingerprint"):
        add(f"classes_tworun_{how}_{n}", lambda s, d, how=how: C.mine_classes_separately(w.tx(s, d), ms, how=how).select(*_class_columns()), classes + f" {_RANKED_CLASSES} FROM cls")
    for hint in ("merge", "shuffle_hash"):
        add(f"classes_tworun_{hint}_{n}", lambda s, d, hint=hint: C.mine_classes_separately(w.tx(s, d), ms, hint=hint).select(*_class_columns()), classes + f" {_RANKED_CLASSES} FROM cls")
    for strategy in ("cube", "masks", "levelwise_scan"):
        if strategy != "cube" or (w.attrs is not None and w.attrs <= 8):
            add(f"classes_{strategy}_{n}", lambda s, d, strategy=strategy: mine_classes(w.tx(s, d), ms, strategy).select(*_class_columns()), classes + f" {_RANKED_CLASSES} FROM cls")
    small = 64  # rows of a shard, so that even small tables split theirs
    add(f"closed_baseline_a_split_{n}", lambda s, d: C._tokens(C.coded_closed(enc := encode(w.tx(s, d), ms), "sharded", split_rows=small), enc).select(*closed_columns), closed_sql)
    add(f"closed_baseline_b_split_{n}", lambda s, d: C.baseline_closed_projection(w.tx(s, d), ms, strategy="sharded", split_rows=small).select(*closed_columns), closed_sql)

    def cost(s, d):
        enc = encode(w.tx(s, d), ms)
        return C.matching_cost(checkpoint(coded_generators(enc), "generators"), checkpoint(C.coded_closed(enc), "closed"))

    add(f"cost_counters_{n}", cost, classes + O.MATCHING_COST)
    add(f"odds_ratio_tworun_{n}", lambda s, d: M.mine_odds_ratio(w.tx(s, d), ms, k, approach="two_run").select(*_class_columns(), *_measure_columns()), rated_sql + O.passing(or_min=k))

    def itemsets(s, d):
        if w.attrs is not None and w.attrs <= 8:
            return cube_itemsets(w.make(s, d), ms).select(F.array_join("pattern", "|").alias("pattern"), "s_pos", "s_neg")
        enc = encode(w.tx(s, d), ms)
        return frequent_itemsets(enc).select(pattern_text(enc.decode("items")).alias("pattern"), "s_pos", "s_neg")

    add(f"frequent_itemsets_{n}", itemsets, O.frequent(w, ms) + " SELECT array_to_string(p, '|') AS pattern, sp AS s_pos, sn AS s_neg FROM freq")
    add(f"generators_{n}", lambda s, d: mine_generators(w.tx(s, d), ms).select(F.array_join("generator", "|").alias("generator"), "s_pos", "s_neg"), classes + " SELECT array_to_string(p, '|') AS generator, sp AS s_pos, sn AS s_neg FROM gens")

    def brute(only):
        def run(s, d):
            enc = encode(w.tx(s, d), ms)
            universal = F.array(*[F.lit(t) for t in enc.universal]) if enc.universal and only is closed_only else F.array().cast("array<string>")
            return only(checkpoint(frequent_itemsets(enc), "itemsets")).select(pattern_text(F.concat(enc.decode("items"), universal)).alias("pattern"), "s_pos", "s_neg")

        return run

    add(f"closed_{n}", brute(closed_only), classes + " SELECT array_to_string(p, '|') AS pattern, sp AS s_pos, sn AS s_neg FROM closed")
    add(f"generators_brute_{n}", brute(generators_only), classes + " SELECT array_to_string(p, '|') AS pattern, sp AS s_pos, sn AS s_neg FROM gens")
    add(f"maximal_{n}", lambda s, d: C.baseline_maximal(w.tx(s, d), ms).select(*closed_columns), classes + " SELECT array_to_string(p, '|') AS closed, sp AS s_pos, sn AS s_neg FROM closed a WHERE NOT EXISTS (SELECT 1 FROM closed b WHERE len(b.p) > len(a.p) AND list_has_all(b.p, a.p))")
    add(f"or_and_rr_{n}", lambda s, d: M.mine_contrast(w.tx(s, d), ms, or_min=k, rr_min=ratio).select(*_class_columns(), *_measure_columns()), rated_sql + O.passing(or_min=k, rr_min=ratio))
    if n != "fig2":  # three items in four kinds of rows: one level would say little
        add(f"chi2_significant_{n}", lambda s, d: M.mine_contrast(w.tx(s, d), ms).where(significant("chi2", 0.05)).select(*_class_columns(), F.round("chi2", 6).alias("chi2")), rated + f" SELECT {O.CLASS_COLUMNS}, round(chi, 6) AS chi2 FROM rated WHERE chi >= {CRITICAL[0.05]}")
    add(f"plateaus_{n}", lambda s, d: P.plateaus(mine_classes(w.tx(s, d), ms)).select("support", "n_classes", F.col("n_generators").cast("bigint").alias("n_generators"), _generators_text("left").alias("lefts"), _generators_text("right").alias("rights")),
         classes + " SELECT sp + sn AS support, count(*) AS n_classes, CAST(sum(k) AS BIGINT) AS n_generators, array_to_string(list_sort(flatten(list(gens))), ' ; ') AS lefts, array_to_string(list_sort(list(array_to_string(closed, '|'))), ' ; ') AS rights FROM cls GROUP BY sp + sn")
    for tag, limits in (("or", {"or_min": k}), ("rr", {"rr_min": ratio}), ("both", {"or_min": k, "rr_min": ratio})):
        add(f"slice_borders_{tag}_{n}", lambda s, d, limits=limits: M.contrast_borders(w.tx(s, d), ms, **limits).select(*_border_columns()), O.borders(w, ms, **limits))
        add(f"positive_first_{tag}_{n}", lambda s, d, limits=limits: positive_first_borders(w.tx(s, d), ms, n_min=1, **limits).select(*_border_columns()), O.borders(w, ms, **limits))

    def expanded(s, d):
        found = checkpoint(M.contrast_borders(w.tx(s, d), ms, or_min=k), "borders")
        return P.expand_border(found, ["n"]).select("n", F.array_join("pattern", "|").alias("pattern"))

    add(f"expand_border_{n}", expanded, O.frequent(w, ms) + O.rated("freq") + f" SELECT sp AS n, array_to_string(p, '|') AS pattern FROM rated WHERE sp >= 1 AND {O.passing(or_min=k)}")
    add(f"decompose_{n}", lambda s, d: P.decompose(checkpoint(mine_classes(w.tx(s, d), ms), "classes")).select("support", F.array_join("pattern", "|").alias("pattern")), O.frequent(w, ms) + " SELECT sp + sn AS support, array_to_string(p, '|') AS pattern FROM freq")
    add(f"top_contrast_{n}", lambda s, d: M.top_contrast(M.mine_contrast(w.tx(s, d), ms), "odds_ratio", 10).select(*_class_columns(), *_finite("odds_ratio")), rated + f" SELECT {O.CLASS_COLUMNS}, {O.finite('oratio', 'odds_ratio')} FROM (SELECT * FROM rated ORDER BY oratio DESC NULLS LAST, array_to_string(rated.closed, '|') LIMIT 10) rated")

    def evaluated(s, d):
        tx = w.tx(s, d)
        pairs = tx.select(F.explode("items").alias("i")).distinct().select(F.array("i").alias("pattern")).unionByName(tx.select(F.slice("items", 1, 2).alias("pattern")).distinct())
        return M.evaluate_patterns(tx, pairs).select(F.array_join("pattern", "|").alias("pattern"), "s_pos", "s_neg", *_measure_columns())

    add(f"evaluate_patterns_{n}", evaluated, f"WITH {O.transactions(w)}, pat AS (SELECT [i] AS p FROM (SELECT unnest(items) AS i FROM tx) UNION SELECT items[1:2] AS p FROM tx), ev AS (SELECT p, CAST(coalesce(sum(wp), 0) AS BIGINT) AS sp, CAST(coalesce(sum(wn), 0) AS BIGINT) AS sn FROM pat LEFT JOIN cond ON list_has_all(items, p) GROUP BY p)" + O.rated("ev") + f" SELECT array_to_string(p, '|') AS pattern, sp AS s_pos, sn AS s_neg, {O.MEASURE_COLUMNS} FROM rated")
    add(f"condensed_{n}", lambda s, d: condense(w.tx(s, d).select("y", "items")).select(F.array_join("items", "|").alias("items"), "w_pos", "w_neg"), f"WITH {O.transactions(w)} SELECT array_to_string(items, '|') AS items, wp AS w_pos, wn AS w_neg FROM cond")
    add(f"pivot_contingency_{n}", lambda s, d: w.tx(s, d).select("y", F.explode("items").alias("item")).groupBy("item").pivot("y", [True, False]).count().select("item", F.coalesce("true", F.lit(0)).alias("n_true"), F.coalesce("false", F.lit(0)).alias("n_false")), single_sql + " SELECT item, sp AS n_true, sn AS n_false FROM items")
    add(f"item_profile_{n}", lambda s, d: w.tx(s, d).select("y", F.explode("items").alias("item")).groupBy("y").agg(F.count_distinct("item").alias("n_items"), F.count("*").alias("n_cells")), f"WITH {O.transactions(w)} SELECT y, count(DISTINCT item) AS n_items, count(*) AS n_cells FROM (SELECT y, unnest(items) AS item FROM tx) GROUP BY y")
    add(f"plateau_rank_{n}", lambda s, d: M.rank_in_plateau(M.mine_contrast(w.tx(s, d), ms)).select(F.array_join("closed", "|").alias("closed"), "s_pos", F.col("rank").cast("bigint").alias("rank"), F.col("dense_rank").cast("bigint").alias("dense_rank")),
         rated + " SELECT array_to_string(closed, '|') AS closed, sp AS s_pos, rank() OVER v AS rank, dense_rank() OVER v AS dense_rank FROM rated WINDOW v AS (PARTITION BY sp ORDER BY oratio DESC NULLS LAST)")
    add(f"plateau_profile_{n}", lambda s, d: M.plateau_profile(mine_classes(w.tx(s, d), ms)), classes + " SELECT support, n_classes, support - lead(support) OVER v AS gap, CAST(sum(n_classes) OVER (ORDER BY support DESC ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS BIGINT) AS running FROM (SELECT sp + sn AS support, count(*) AS n_classes FROM cls GROUP BY sp + sn) WINDOW v AS (ORDER BY support DESC)")
    add(f"constrained_patterns_{n}", lambda s, d: M.constrained(M.mine_contrast(w.tx(s, d), ms), length=(1, 3)).select(*_class_columns()), classes + f" {_RANKED_CLASSES} FROM cls WHERE len(cls.closed) BETWEEN 1 AND 3")

    def fig7(s, d):
        parts = []
        for support in w.supports:
            found = checkpoint(M.mine_contrast(w.tx(s, d), support), "contrast")
            for bound in (2.5, 5.0, 10.0):
                hit = found.where(passes("ed", "en", "ud", "un", or_min=bound))
                parts.append(M.count_bounds(hit).select(F.lit(float(support)).alias("support"), F.lit(bound).alias("or_min"), "n_closed", "n_generators"))
        out = parts[0]
        for p in parts[1:]:
            out = out.unionByName(p)
        return out

    sql = []
    for i, support in enumerate(w.supports):
        body = O.classes(w, support) + O.rated("cls")
        for bound in (2.5, 5.0, 10.0):
            sql.append(f"SELECT * FROM ({body} SELECT CAST({support} AS DOUBLE) AS support, CAST({bound} AS DOUBLE) AS or_min, count(*) AS n_closed, CAST(coalesce(sum(k), 0) AS BIGINT) AS n_generators FROM rated WHERE {O.passing(or_min=bound)}) t{i}_{int(bound)}")
    add(f"fig7_counts_{n}", fig7, " UNION ALL ".join(sql))

    def fig8(s, d):
        tx = w.tx(s, d)
        enc = encode(tx, ms)
        a, b = C.baseline_closed_conditional(tx, ms, enc=enc), C.baseline_closed_projection(tx, ms, enc=enc)
        j = mine_classes(tx, ms, enc=enc).select("closed", "s_pos", "s_neg")
        tagged = [x.select(F.array_join("closed", "|").alias("closed"), "s_pos", "s_neg", F.lit(t).alias("miner")) for t, x in (("a", a), ("b", b), ("joint", j))]
        return tagged[0].unionByName(tagged[1]).unionByName(tagged[2]).groupBy("closed", "s_pos", "s_neg").agg(F.array_join(F.array_sort(F.collect_set("miner")), ",").alias("miners"))

    add(f"fig8_closed_{n}", fig8, classes + " SELECT array_to_string(p, '|') AS closed, sp AS s_pos, sn AS s_neg, 'a,b,joint' AS miners FROM closed")


_EXPERIMENT = ("fig8_closed_", "closed_baseline_b_", "classes_tworun_", "classes_levelwise_", "slice_borders_", "positive_first_", "cost_counters_")
_CORE = ("item_contingency_", "measures_", "classes_joint_", "odds_ratio_", "relative_risk_", "closed_baseline_a_")
_VARIANTS = (*_EXPERIMENT, "fig7_counts_", "classes_sharded_", "maximal_", "or_and_rr_", "generators_", "plateaus_")
for _w in WORKLOADS.values():
    if _w.name in ("fig2", "orders_star", "emb_sign8", "doc_features"):
        _mining(_w, full=True)
    elif _w.name in ("order_baskets", "event_userday", "orders_signal", "lineitem_signal"):
        _mining(_w, full=True, only=(*_CORE, *_VARIANTS))
    else:
        _mining(_w, full=False)
for _w in (WORKLOADS["emb_sign"], WORKLOADS["lineitem_attrs"]):
    for _support in _w.supports:  # at the middle one by the plain name; without SQL in 12 dimensions, whose time was not measured
        _own = _support == _w.ms
        _tag = _w.name if _own else f"{_w.name}_at_{str(_support).replace('.', '_')}"
        _mining(replace(_w, name=_tag, ms=_support, sql=_w.sql if _w.attrs <= 8 or _support >= 0.1 else None), full=True, only=(_VARIANTS if _own and _w.attrs <= 8 else _EXPERIMENT) if _own else (*_EXPERIMENT, "closed_baseline_a_"))
_mining(replace(WORKLOADS["emb_sign"], sql=None), full=True, only=("fig7_counts_",))
_mining(WORKLOADS["doc_tokens"], full=True, only=("fig7_counts",))


def _common(kind: str) -> Query:
    def run(s, d):
        low, toxic = WORKLOADS["doc_features"], WORKLOADS["doc_features_toxic"]
        a, b = (M.mine_odds_ratio(w.tx(s, d), w.ms, 1.2) for w in (low, toxic))
        found = M.patterns_common(a, b) if kind == "common" else M.patterns_exclusive(a, b)
        return found.select(F.array_join("closed", "|").alias("closed"))

    return run


def _two_sql(op: str) -> str:
    halves = [f"SELECT * FROM ({O.classes(w, w.ms)}{O.rated('cls')} SELECT array_to_string(closed, '|') AS closed FROM rated WHERE {O.passing(or_min=1.2)}) t{i}" for i, w in enumerate((WORKLOADS["doc_features"], WORKLOADS["doc_features_toxic"]))]
    return f" {op} ".join(halves)


_add("patterns_common_doc_features", _common("common"), _two_sql("INTERSECT"))
_add("patterns_exclusive_doc_features", _common("exclusive"), _two_sql("EXCEPT"))


def convexity_violations_fig2(s: SparkSession, d: str) -> DataFrame:
    """The unsliced space OR >= 2 of orders in the form of the example is not convex: low and high belong, the middle does not."""
    enc = encode(WORKLOADS["fig2"].tx(s, d), 2)
    space = frequent_itemsets(enc).select(enc.decode("items").alias("pattern"), "s_pos", "s_neg").where(passes(F.col("s_pos"), F.col("s_neg"), enc.n_pos - F.col("s_pos"), enc.n_neg - F.col("s_neg"), or_min=2))
    return P.convexity_violations(space).select(*[F.array_join(c, "|").alias(c) for c in ("low", "middle", "high")])


_add("convexity_violations_fig2", convexity_violations_fig2, O.frequent(WORKLOADS["fig2"], 2) + O.rated("freq") + f", sp_ AS (SELECT p FROM rated WHERE {O.passing(or_min=2)}), allp AS (SELECT p FROM freq) SELECT array_to_string(a.p, '|') AS low, array_to_string(m.p, '|') AS middle, array_to_string(b.p, '|') AS high FROM sp_ a, allp m, sp_ b WHERE list_has_all(m.p, a.p) AND list_has_all(b.p, m.p) AND len(m.p) = len(a.p) + 1 AND len(m.p) < len(b.p) AND m.p NOT IN (SELECT p FROM sp_)")


def benchmark_overlap(s: SparkSession, d: str) -> DataFrame:
    """2x2 table and measures of holding a 40-character window of a benchmark text, among labelled documents.

    Windows meet documents by equality on every 40-character window of the text, not by a search
    of each text for each window.
    """
    docs = read_table(s, d, "documents", ["doc_id", "text"]).join(read_table(s, d, "labels", ["doc_id", "quality"]), "doc_id").where("quality is not null")
    windows = lambda c: F.transform(F.sequence(F.lit(1), F.greatest(F.length(c) - 39, F.lit(1))), lambda i: F.xxhash64(F.substring(c, i, F.lit(40))))
    given = read_table(s, d, "benchmark", ["text"]).where(F.length("text") >= 40).select(F.explode(windows(F.col("text"))).alias("h")).distinct()
    seen = docs.where(F.length("text") >= 40).select("doc_id", F.explode(F.array_distinct(windows(F.col("text")))).alias("h")).join(given, "h", "left_semi").select("doc_id").distinct().withColumn("bench", F.lit("bench"))
    tx = docs.join(seen, "doc_id", "left").select(F.col("doc_id").alias("tid"), (F.col("quality") == 0).alias("y"), F.array_compact(F.array("bench")).alias("items"))
    patterns = s.createDataFrame([(["bench"],)], "pattern array<string>")
    return M.evaluate_patterns(tx, patterns).select(F.array_join("pattern", "|").alias("pattern"), "s_pos", "s_neg", *_measure_columns())


_add("benchmark_overlap", benchmark_overlap, "WITH win AS (SELECT DISTINCT substring(text, i, 40) AS w FROM benchmark, LATERAL (SELECT unnest(range(1, length(text) - 38)) AS i) WHERE length(text) >= 40), docs AS (SELECT d.doc_id, text, quality = 0 AS y FROM documents d JOIN labels l ON d.doc_id = l.doc_id WHERE quality IS NOT NULL), hit AS (SELECT DISTINCT doc_id FROM (SELECT doc_id, substring(text, i, 40) AS w FROM docs, LATERAL (SELECT unnest(range(1, length(text) - 38)) AS i) WHERE length(text) >= 40) JOIN win USING (w)), tot AS (SELECT count(*) AS n, count(*) FILTER (WHERE y) AS np, count(*) FILTER (WHERE NOT y) AS nn FROM docs), ev AS (SELECT ['bench'] AS p, count(*) FILTER (WHERE y) AS sp, count(*) FILTER (WHERE NOT y) AS sn FROM docs JOIN hit USING (doc_id))" + O.rated("ev") + f" SELECT array_to_string(p, '|') AS pattern, sp AS s_pos, sn AS s_neg, {O.MEASURE_COLUMNS} FROM rated")

_EVENTS = ["event_id", "ts", "user_id", "event_type", "value"]


def _events(s: SparkSession, d: str) -> DataFrame:
    return read_table(s, d, "events", _EVENTS).withColumn("ts", F.col("ts").cast("timestamp"))


def _window_query(length: str, slide: str | None) -> Query:
    def run(s, d):
        found = stream_item_contingency(_events(s, d), F.col("event_type"), F.col("value") > 50, length, slide)
        return found.select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "item", "s_pos", "s_neg")

    return run


_TUMBLING_SQL = "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type AS item, count(*) FILTER (WHERE value > 50) AS s_pos, count(*) FILTER (WHERE NOT value > 50) AS s_neg FROM events GROUP BY ALL"
_add("window_contingency_events_tumbling", _window_query("1 day", None), _TUMBLING_SQL)
_add("window_contingency_events_sliding", _window_query("1 day", "6 hours"), "SELECT strftime(time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01') - k * INTERVAL 6 HOUR, '%Y-%m-%d %H:%M:%S') AS start, event_type AS item, count(*) FILTER (WHERE value > 50) AS s_pos, count(*) FILTER (WHERE NOT value > 50) AS s_neg FROM events, range(4) r(k) GROUP BY ALL")
_add(
    "window_contingency_events_session",
    lambda s, d: session_contingency(_events(s, d), "user_id", F.col("value") > 50, "2 hours").select("user_id", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), F.date_format("end", "yyyy-MM-dd HH:mm:ss").alias("end"), "s_pos", "s_neg"),
    "WITH g AS (SELECT *, CASE WHEN ts - lag(ts) OVER v < INTERVAL 2 HOUR THEN 0 ELSE 1 END AS new FROM events WINDOW v AS (PARTITION BY user_id ORDER BY ts)), n AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS sess FROM g) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, strftime(max(ts) + INTERVAL 2 HOUR, '%Y-%m-%d %H:%M:%S') AS \"end\", count(*) FILTER (WHERE value > 50) AS s_pos, count(*) FILTER (WHERE NOT value > 50) AS s_neg FROM n GROUP BY user_id, sess",
)


def cohort_asof_events(s: SparkSession, d: str) -> DataFrame:
    """Kinds of the last other event before each purchase, counted."""
    e = _events(s, d)
    before = asof_join(e.where("event_type = 'purchase'").select("user_id", "ts", "event_id"), e.where("event_type <> 'purchase'"), "user_id", "ts", ["event_type"])
    return before.groupBy(F.coalesce("last_event_type", F.lit("none")).alias("before")).agg(F.count("*").alias("n"))


# of several events at one time the greatest kind could come last in either engine, so times are compared with kinds that are unique per time
_add("cohort_asof_events", cohort_asof_events, "SELECT coalesce(o.event_type, 'none') AS before, count(*) AS n FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type <> 'purchase') o ON p.user_id = o.user_id AND p.ts > o.ts GROUP BY 1")


def cohort_interval_events(s: SparkSession, d: str) -> DataFrame:
    """Purchases by the kinds of events within the day before them."""
    e = _events(s, d)
    met = exposure_join(e.where("event_type = 'purchase'").select("user_id", "ts", "event_id"), e.where("event_type <> 'purchase'").select("user_id", "ts", "event_type"), "user_id", "ts", "1 day", 86400)
    return met.groupBy(F.col("e_event_type").alias("exposure")).agg(F.count("*").alias("n_pairs"), F.count_distinct("o_event_id").alias("n_outcomes"))


_add("cohort_interval_events", cohort_interval_events, "SELECT e.event_type AS exposure, count(*) AS n_pairs, count(DISTINCT o.event_id) AS n_outcomes FROM events o JOIN events e ON o.user_id = e.user_id AND o.event_type = 'purchase' AND e.event_type <> 'purchase' AND e.ts <= o.ts AND e.ts > o.ts - INTERVAL 1 DAY GROUP BY 1")
_add(
    "rollup_contingency_orders",
    lambda s, d: WORKLOADS["orders_star"].make(s, d).rollup("a4", "a1").agg(F.count_if("y").alias("s_pos"), F.count_if(~F.col("y")).alias("s_neg"), F.grouping_id().cast("bigint").alias("level")).select("a4", "a1", "s_pos", "s_neg", "level"),
    f"SELECT a4, a1, count(*) FILTER (WHERE y) AS s_pos, count(*) FILTER (WHERE NOT y) AS s_neg, CAST(grouping(a4, a1) AS BIGINT) AS level FROM ({WORKLOADS['orders_star'].sql}) GROUP BY ROLLUP (a4, a1)",
)
_add(
    "segments_orders_star",
    lambda s, d: _segments(s, d),
    " UNION ALL ".join(f"SELECT * FROM ({O.classes(w, 0.05)} SELECT '{seg}' AS segment, {O.CLASS_COLUMNS} FROM cls) t{i}" for i, (seg, w) in enumerate((f"reg={r}", Workload("x", WORKLOADS["orders_star"].make, f"SELECT tid, y, a1, a6 AS a2, a7 AS a3 FROM ({WORKLOADS['orders_star'].sql}) WHERE a4 = 'reg={r}'", 3, 0.05, (), 1)) for r in ("AFRICA", "AMERICA", "ASIA", "EUROPE", "MIDDLE EAST"))),
)


def _segments(s: SparkSession, d: str) -> DataFrame:
    """Classes of orders within each region, one small miner per region."""
    from ..functions.sql import mine_segments

    wide = WORKLOADS["orders_star"].make(s, d)
    tx = wide.select(F.col("a4").alias("segment"), "y", F.array_sort(F.array_distinct(F.array_compact(F.array("a1", "a6", "a7")))).alias("items"))
    return mine_segments(tx, "segment", 0.05).select("segment", *_class_columns())


def case_control_doc_features(s: SparkSession, d: str) -> DataFrame:
    """All low-quality documents against two controls each of their language, drawn in the order of a hash, by odds ratio."""
    language = F.try_element_at(F.filter("items", lambda i: F.startswith(i, F.lit("lang="))), F.lit(1))
    return M.case_control_study(WORKLOADS["doc_features"].tx(s, d), 0.05, 2.0, 2, language).select(*_class_columns(), *_measure_columns())


_drawn = replace(WORKLOADS["doc_features"], sql=f"SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY a2, y ORDER BY md5(CAST(tid AS VARCHAR)), tid) AS place, count(*) FILTER (WHERE y) OVER (PARTITION BY a2) AS cases FROM ({WORKLOADS['doc_features'].sql}) WHERE y IS NOT NULL) WHERE y OR place <= 2 * cases")
_add("case_control_doc_features", case_control_doc_features, O.classes(_drawn, 0.05) + O.rated("cls") + f" SELECT {O.CLASS_COLUMNS}, {O.MEASURE_COLUMNS} FROM rated WHERE {O.passing(or_min=2.0)}")


def p_values_doc_features(s: SparkSession, d: str) -> DataFrame:
    """Upper tail probabilities of the classes of labelled documents; the SQL has them as the mean of a smooth integrand."""
    from ..functions.measures import p_value

    w = WORKLOADS["doc_features"]
    return M.mine_contrast(w.tx(s, d), w.ms).select(*_class_columns(), F.round(p_value("chi2"), 9).alias("p_value"))


_add("p_values_doc_features", p_values_doc_features, O.classes(WORKLOADS["doc_features"], WORKLOADS["doc_features"].ms) + O.rated("cls") + f" SELECT {O.CLASS_COLUMNS}, round(list_sum(list_transform(range(0, 400), lambda i: exp(-chi / 2 / power(sin((i + 0.5) * pi() / 800), 2)))) / 400, 9) AS p_value FROM rated")
_add(
    "grouping_sets_orders",
    lambda s, d: WORKLOADS["orders_star"].make(s, d).groupingSets([["a4", "a1"], ["a6"], []], "a4", "a1", "a6").agg(F.count_if("y").alias("s_pos"), F.count_if(~F.col("y")).alias("s_neg"), F.grouping_id().cast("bigint").alias("level")).select("a4", "a1", "a6", "s_pos", "s_neg", "level"),
    f"SELECT a4, a1, a6, count(*) FILTER (WHERE y) AS s_pos, count(*) FILTER (WHERE NOT y) AS s_neg, CAST(grouping(a4, a1, a6) AS BIGINT) AS level FROM ({WORKLOADS['orders_star'].sql}) GROUP BY GROUPING SETS ((a4, a1), (a6), ())",
)
_add(
    "approximate_item_profile_orders_star",
    lambda s, d: WORKLOADS["orders_star"].tx(s, d).select("y", F.explode("items").alias("item")).groupBy("y").agg(F.count_distinct("item").alias("n_items"), F.approx_count_distinct("item", 0.02).alias("_a")).select("y", "n_items", (F.abs(F.col("_a") - F.col("n_items")) <= 0.1 * F.col("n_items")).alias("within_tenth")),
    f"WITH {O.transactions(WORKLOADS['orders_star'])} SELECT y, count(DISTINCT item) AS n_items, true AS within_tenth FROM (SELECT y, unnest(items) AS item FROM tx) GROUP BY y",
)


def stream_contingency_events(s: SparkSession, d: str) -> DataFrame:
    """The tumbling counts as a stream that is drained into a folder, every window of it.

    Windows that are open when the stream ends count too, so each batch writes the complete counts
    over those of the batch before; no row is late in this mode. State is one row per window and item.
    """
    from ..session import scratch_dir
    import uuid

    base = f"{scratch_dir(s)}/stream-{uuid.uuid4().hex}"
    schema = read_table(s, d, "events").schema
    stream = s.readStream.schema(schema).parquet(f"{d}/events.parquet" if not d.endswith(".parquet") else d) if _is_folder(s, f"{d}/events.parquet") else None
    if stream is None:  # a stream reads folders: one file is first copied into one
        read_table(s, d, "events").write.parquet(f"{base}/in")
        stream = s.readStream.schema(schema).parquet(f"{base}/in")
    counted = stream_item_contingency(stream.withColumn("ts", F.col("ts").cast("timestamp")), F.col("event_type"), F.col("value") > 50, "1 day", lateness="40 days")
    s.createDataFrame([], counted.schema).write.parquet(f"{base}/out")  # a stream without files runs no batch
    write = lambda batch, epoch: batch.write.mode("overwrite").parquet(f"{base}/out")
    q = counted.writeStream.outputMode("complete").foreachBatch(write).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return s.read.schema(counted.schema).parquet(f"{base}/out").select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "item", "s_pos", "s_neg")


def _is_folder(s: SparkSession, path: str) -> bool:
    jvm = s.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(s.sparkContext._jsc.hadoopConfiguration()).getFileStatus(p).isDirectory()


_add("stream_contingency_events", stream_contingency_events, _TUMBLING_SQL)


def queries() -> dict[str, Query]:
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(_SQL)
