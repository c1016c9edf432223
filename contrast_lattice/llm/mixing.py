"""Soft-membership mixing: document rates whose expected domain token totals meet target weights.

A Gaussian naive Bayes classifier, fitted on the labelled table by plain aggregates, gives every
document posteriors over the domains. Rates r >= 0 then minimise

    sum over domains k of (A_k - T_k)^2 / (2 N_k),   A_k = sum over documents d of r_d t_d p_dk

with t the tokens, N the natural totals and T the targets, by projected gradient steps in the
metric that weighs documents by their tokens (there a unit step is safe). Documents whose posteriors
agree to 1/``GRID`` share a rate, so a step is one aggregate over at most GRID^(domains - 1) cells, whatever
the corpus. A cell's rate after any number of steps is a function of its posteriors and of the residual
vectors so far, so nothing but those vectors is kept between steps. Documents that are of the first
domain by ``WHOLE`` or more are held at rate 1; the others meet the targets around them.

Rates become copies by systematic rounding: documents of one domain and like size are put in a row, and
a document's copies are the whole numbers that the running sum of rates passes at it, from some
start. Of ``STARTS`` starts the rows of each size take one that brings all totals near to those of the rates.
Copies differ from the rate by less than one. Rows are of bounded length, so no key meets in one task.

Only DataFrame functions are used. Defined cases: null and empty texts have no tokens and a rate
all the same; without labels every document is of the first domain and keeps rate 1; domains
without labelled rows get no posterior; rows of equal id and text have equal rates and copies; an
empty table gives no rows; extra columns of any name pass through ``resampled``. Texts of any length are
only counted, not split.
"""

from __future__ import annotations

import logging
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import bounded_sample, fresh_name, materialize, table

#: Domains of the labelled table, with their share of the mixture.
TARGETS = {"clean": 0.90, "toxic": 0.04, "low": 0.06}
#: Labelled rows whose words are counted for the lexicon, and its size.
LEXICON_ROWS, LEXICON_WORDS = 3000, 24
#: Posteriors of a cell agree to one part in so many; share of the first domain from which a document is kept whole; documents of one row of the rounding; starts tried.
GRID, WHOLE, ROW_DOCUMENTS, STARTS = 64, 0.9, 20_000, 64
_log = logging.getLogger(__name__)
_WORDS = "[^\\x20\\x09-\\x0D]+"


def domain_of(labels: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """(id, domain) of the labelled rows: low quality first, then toxicity, else clean."""
    named = F.when(F.col("quality") == 0, "low").when(F.col("toxic") == 1, "toxic").when(F.col("quality") == 1, "clean")
    known = labels.where(F.col(id_col).isNotNull()).select(id_col, named.alias("domain")).where("domain is not null")
    return known.groupBy(id_col).agg(F.min("domain").alias("domain"))


def toxic_lexicon(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", rows: int = LEXICON_ROWS, words: int = LEXICON_WORDS) -> list[str]:
    """Words that mark toxic documents, from a bounded sample of labelled rows (the highest smoothed log odds)."""
    marks = labels.where(F.col("toxic").isin(0, 1) & F.col(id_col).isNotNull()).groupBy(id_col).agg(F.max("toxic").alias("_toxic"))
    sample = bounded_sample(marks.where("_toxic = 1"), rows // 2, id_col).unionByName(bounded_sample(marks.where("_toxic = 0"), rows // 2, id_col))
    text = F.lower(F.coalesce(F.col(text_col), F.lit("")))
    used = docs.select(id_col, text_col).join(F.broadcast(sample), id_col)
    each = used.select("_toxic", F.explode(F.array_distinct(F.regexp_extract_all(text, F.lit("[a-z]{4,}"), 0))).alias("word"))
    seen = each.groupBy("word").agg(F.sum("_toxic").alias("a"), F.sum(1 - F.col("_toxic")).alias("b")).where("a >= 3")
    odds = F.log((F.col("a") + 0.5) / (F.col("b") + 0.5))
    return [r["word"] for r in seen.where("a > 8 * b").orderBy(odds.desc(), F.col("a").desc(), "word").limit(words).collect()]


def row_key(id_col: str, text_col: str) -> Column:
    return F.xxhash64(F.col(id_col), F.col(text_col))


def document_features(docs: DataFrame, lexicon: list[str], id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, key of the row, tokens, f): word count and the transformed rates that the classifier reads."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    pattern = "\\b(?:" + "|".join(lexicon) + ")\\b" if lexicon else "(?!)"
    counted = docs.select(
        F.col(id_col),
        row_key(id_col, text_col).alias("_key"),
        F.regexp_count(text, F.lit(_WORDS)).cast("double").alias("w"),
        F.length(text).cast("double").alias("c"),
        F.regexp_count(text, F.lit("[#*$%&|<>!]")).cast("double").alias("s"),
        F.regexp_count(text, F.lit("[A-Z]{2}")).cast("double").alias("u"),
        (F.regexp_count(F.lower(text), F.lit(pattern)) if lexicon else F.lit(0)).cast("double").alias("x"),
    )
    rate = lambda a, b: F.sqrt(F.col(a) / F.greatest(F.col(b), F.lit(1.0)))
    features = F.array(rate("s", "w"), rate("u", "w"), F.least(F.col("x"), F.lit(3.0)), F.log1p("w"), F.col("c") / F.greatest(F.col("w"), F.lit(1.0)))
    return counted.select(id_col, "_key", F.col("w").cast("long").alias("tokens"), features.alias("f"))


N_FEATURES = 5


def with_posteriors(features: DataFrame, domains: DataFrame, names: list[str], id_col: str = "doc_id", ridge: float = 1e-2) -> DataFrame:
    """Adds ``p``: posteriors over ``names``, in their order."""
    x = [F.col("f")[i] for i in range(N_FEATURES)]
    known = features.join(domains, id_col)
    stats = known.groupBy("domain").agg(F.count("*").alias("n"), *[F.avg(v).alias(f"m{i}") for i, v in enumerate(x)], *[F.coalesce(F.var_pop(v), F.lit(0.0)).alias(f"v{i}") for i, v in enumerate(x)]).collect()
    by_name = {r["domain"]: r for r in stats}
    total = sum(r["n"] for r in stats)
    if not total:
        return features.withColumn("p", F.array(*[F.lit(float(i == 0)) for i in range(len(names))]))
    logs: list[Column] = []
    for name in names:
        r = by_name.get(name)
        if r is None:
            logs.append(F.lit(float("-inf")))
            continue
        terms = [F.lit(0.0) + F.log(F.lit(r["n"] / total))]
        for i, v in enumerate(x):
            var = r[f"v{i}"] + ridge
            terms.append(-F.pow(v - r[f"m{i}"], 2) / (2 * var) - 0.5 * F.log(F.lit(var)))
        logs.append(reduce(lambda a, b: a + b, terms))
    scored = features.withColumn("_l", F.array(*logs))
    shifted = F.transform("_l", lambda v: F.exp(v - F.array_max("_l")))
    scored = scored.withColumn("_e", shifted)
    return scored.withColumn("p", F.transform("_e", lambda v: v / F.aggregate("_e", F.lit(0.0), lambda a, b: a + b))).drop("_l", "_e")


def rate_after(residuals: list[list[float]], whole: float | None = None) -> Column:
    """The rate that the steps with these residual vectors give a document with posteriors ``p``; 1 from ``whole`` of the first domain on."""
    if not residuals:
        return F.lit(1.0)
    steps = F.array(*[F.array(*[F.lit(float(v)) for v in e]) for e in residuals])
    size = len(residuals[0])
    free = F.aggregate(steps, F.lit(1.0), lambda r, e: F.greatest(F.lit(0.0), r - reduce(lambda a, b: a + b, [e[k] * F.col("p")[k] for k in range(size)])))
    return free if whole is None else F.when(F.col("p")[0] >= whole, F.lit(1.0)).otherwise(free)


def cells_of(documents: DataFrame, size: int) -> DataFrame:
    """(cell, tokens, p): documents whose posteriors agree to 1/GRID as one, with their mean posteriors by tokens."""
    means = F.array(*[F.coalesce(F.sum(F.col("p")[k] * F.col("tokens")) / F.nullif(F.sum("tokens"), F.lit(0)), F.avg(F.col("p")[k])) for k in range(size)])
    return documents.groupBy(cell().alias("cell")).agg(F.sum("tokens").alias("tokens"), means.alias("p"))


def cell() -> Column:
    return F.transform("p", lambda v: F.round(v * GRID).cast("int"))


def fit_rates(documents: DataFrame, weights: list[float], rounds: int = 100, tolerance: float = 1e-4, whole: float | None = None) -> tuple[list[list[float]], list[float], list[float]]:
    """Residual vectors of the steps, the targets and the natural totals.

    The first domain is kept whole and sets the size of the mixture; where it has no tokens, the
    scarcest other one does. Domains over their share of that size are thinned to it, scarcer ones
    keep all they have, and what they lack is logged: to lower the others to the share of a scarce
    domain would give up nearly all of the corpus. Steps end when the totals are within ``tolerance`` of
    the targets, or move no more; what is missed then is logged.
    """
    size = len(weights)
    sums = [F.coalesce(F.sum(F.col("tokens") * F.col("p")[k]), F.lit(0.0)) for k in range(size)]
    natural = [float(v) for v in documents.agg(*sums).first()]
    live = [k for k in range(size) if natural[k] > 0 and weights[k] > 0]
    if not live:
        return [], [0.0] * size, natural
    share = sum(weights[k] for k in live)
    budget = natural[0] * share / weights[0] if 0 in live else min(natural[k] * share / weights[k] for k in live)
    wanted = [budget * weights[k] / share if k in live else 0.0 for k in range(size)]
    targets = [min(w, n) for w, n in zip(wanted, natural)]
    for k in live:
        if targets[k] < wanted[k] * (1 - tolerance):
            _log.warning("domain %d of the mixture has %.0f of the %.0f tokens of its share", k, targets[k], wanted[k])
    residuals: list[list[float]] = []
    reached = natural
    for _ in range(rounds):
        gap = [(a - t) / n if n > 0 else 0.0 for a, t, n in zip(reached, targets, natural)]
        still = residuals and max(abs(a - b) for a, b in zip(gap, residuals[-1])) < tolerance / 20
        if max(abs(g) for g in gap) < tolerance or still:
            break
        residuals.append(gap)
        rate = rate_after(residuals, whole)
        reached = [float(v) for v in documents.withColumn("_r", rate).agg(*[F.coalesce(F.sum(F.col("_r") * F.col("tokens") * F.col("p")[k]), F.lit(0.0)) for k in range(size)]).first()]
    missed = [k for k in range(size) if abs(reached[k] - targets[k]) > 10 * tolerance * max(natural[k], 1e-9)]
    if missed:
        _log.warning("rates miss the targets of domains %s: %s tokens of %s", missed, [round(reached[k]) for k in missed], [round(targets[k]) for k in missed])
    return residuals, targets, natural


def best_starts(errors: dict[tuple, list[list[float]]], totals: list[float]) -> dict[tuple, int]:
    """For the rows of each size and domain the start that leaves the least relative error in all domains, large sizes first."""
    chosen = dict.fromkeys(sorted(errors, reverse=True), 0)
    worst = lambda trial: max(abs(sum(errors[d][i][k] for d, i in trial.items())) / t for k, t in enumerate(totals))
    for _ in range(4):
        for d in chosen:
            chosen[d] = min(range(len(errors[d])), key=lambda i: worst(chosen | {d: i}))
    return chosen


def rounded(rated: DataFrame) -> DataFrame:
    """(_key, copies) of every row key of (_key, tokens, p, rate), by systematic rounding."""
    keys = rated.groupBy("_key").agg(F.min("tokens").alias("tokens"), F.min("rate").alias("rate"), F.min("p").alias("p"))
    keys = keys.withColumn("_dom", F.array_position("p", F.array_max("p"))).withColumn("_size", F.floor(2 * F.log2(F.col("tokens") + 1)))
    split = keys.where("rate <> floor(rate)")
    # one row for each domain and size: their number is fixed
    counts = split.groupBy("_dom", "_size").agg(F.ceil(F.count("*") / ROW_DOCUMENTS).alias("_rows"))
    dealt = split.join(F.broadcast(counts), ["_dom", "_size"]).withColumn("_row", F.pmod("_key", "_rows"))
    row = Window.partitionBy("_dom", "_size", "_row").orderBy("tokens", "_key")
    # rows of one domain and size differ in their start by a hash, and move on by the same step
    own = F.pmod(F.xxhash64("_dom", "_size", "_row"), F.lit(STARTS)) / float(STARTS)
    summed = dealt.withColumn("_to", F.sum("rate").over(row.rowsBetween(Window.unboundedPreceding, 0)) + own)
    placed = materialize(summed.withColumn("_from", F.coalesce(F.lag("_to").over(row), own)), "mixing-rows")
    passed = lambda step: F.floor(F.col("_to") + step) - F.floor(F.col("_from") + step)
    size = len(rated.select("p").first()[0]) if split.limit(1).count() else 0
    sums = [F.sum((passed(i / STARTS) - F.col("rate")) * F.col("tokens") * F.col("p")[k]).alias(f"e{i}_{k}") for i in range(STARTS) for k in range(size)]
    errors = {(r["_size"], r["_dom"]): [[r[f"e{i}_{k}"] for k in range(size)] for i in range(STARTS)] for r in placed.groupBy("_dom", "_size").agg(*sums).collect()} if size else {}
    totals = [float(v) or 1.0 for v in rated.agg(*[F.coalesce(F.sum(F.col("rate") * F.col("tokens") * F.col("p")[k]), F.lit(0.0)) for k in range(size)]).first()] if size else []
    step = best_starts(errors, totals)
    known = F.create_map(*[F.lit(x) for (size, dom), i in step.items() for x in (f"{size} {dom}", i / STARTS)]) if step else None
    at = F.lit(0.0) if known is None else F.element_at(known, F.concat_ws(" ", "_size", "_dom"))
    drawn = placed.select("_key", passed(at).cast("int").alias("copies"))
    return drawn.unionByName(keys.where("rate = floor(rate)").select("_key", F.col("rate").cast("int").alias("copies")))


def mix(docs: DataFrame, labels: DataFrame, targets: dict[str, float] | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, tokens, p_<domain>..., rate, copies) of every document."""
    names = list(targets or TARGETS)
    rated, copies = _decided(docs, labels, targets or TARGETS, id_col, text_col)
    out = rated.join(copies, "_key")
    return out.select(id_col, "tokens", *[F.col("p")[k].alias(f"p_{n}") for k, n in enumerate(names)], "rate", "copies")


def _decided(docs: DataFrame, labels: DataFrame, targets: dict[str, float], id_col: str, text_col: str) -> tuple[DataFrame, DataFrame]:
    """Rates of all rows, and (_key, copies) of all row keys."""
    names = list(targets)
    lexicon = toxic_lexicon(docs, labels, id_col, text_col)
    features = materialize(document_features(docs, lexicon, id_col, text_col), "mixing-features")
    documents = materialize(with_posteriors(features, domain_of(labels, id_col), names, id_col), "mixing-posteriors")
    cells = materialize(cells_of(documents, len(names)), "mixing-cells")
    residuals, _, _ = fit_rates(cells, [targets[n] for n in names], whole=WHOLE)
    rates = cells.select("cell", rate_after(residuals, WHOLE).alias("rate"))  # at most GRID^(domains - 1) rows
    rated = materialize(documents.withColumn("cell", cell()).join(F.broadcast(rates), "cell").drop("cell"), "mixing-rates")
    return rated, materialize(rounded(rated), "mixing-copies")


def resampled(docs: DataFrame, labels: DataFrame, targets: dict[str, float] | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs``, each as many times as its copies say."""
    _, copies = _decided(docs, labels, targets or TARGETS, id_col, text_col)
    key, n, copy = fresh_name(docs, "key"), fresh_name(docs, "copies"), fresh_name(docs, "copy")
    changed = copies.where("copies <> 1").select(F.col("_key").alias(key), F.col("copies").alias(n))
    dealt = docs.withColumn(key, row_key(id_col, text_col)).join(changed, key, "left").withColumn(n, F.coalesce(n, F.lit(1))).where(F.col(n) > 0)
    return dealt.withColumn(copy, F.explode(F.sequence(F.lit(1), n))).select(*[F.col(f"`{c}`") for c in docs.columns])


def op8_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Domain posteriors, rate and copies of every document."""
    return mix(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
