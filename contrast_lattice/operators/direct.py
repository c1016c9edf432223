"""The positive-first route: borders of each slice from the positive half, without mining the whole.

Classes of the positive half give, for each positive support n, intervals of patterns that all have
n positives. Odds ratio and relative risk fall as exposed negatives rise, so a threshold is a limit
on them. A class lives if its closed pattern, which has the fewest, meets the limit; its least
qualifying patterns are found by growing its generators one item at a time until they meet it.

Everything runs on the condensed rows and their weights, so ids of transactions play no part. A
negative row meets a class once, on the rarest item of the first of its generators that the row
holds, and is summed as its projection on the closed pattern before anything is gathered. The class
of the empty set meets every row; its projections are summed without a join.
"""

from __future__ import annotations

from dataclasses import replace
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.measures import max_en_for_or, max_en_for_rr
from ..session import checkpoint
from .encode import Encoded, encode
from .joint import coded_generators
from .parallel import fits_broadcast
from .plateaus import maximal, minimal


def en_limit(n: int, h: int, negatives: int, or_min: float | None, rr_min: float | None) -> int:
    """Most exposed negatives that both thresholds allow at n positives."""
    limits = [negatives]
    if or_min is not None:
        limits.append(max_en_for_or(n, h, negatives, or_min))
    if rr_min is not None:
        limits.append(max_en_for_rr(n, h, negatives, rr_min))
    return min(limits)


def push_left(width: int, lefts: list[int], rows: np.ndarray, weights: np.ndarray, limit: int, least: int) -> tuple[list[int], list[int]]:
    """Least patterns of an interval with at most ``limit`` negatives, and greatest with at least ``least``.

    Patterns and rows are bit masks over the ``width`` items of the closed pattern, which is the full mask.
    """
    closed = (1 << width) - 1
    known: dict[int, int] = {}

    def negatives(p: int) -> int:
        if p not in known:
            known[p] = int(weights[(rows & p) == p].sum())
        return known[p]

    bits = [1 << i for i in range(width)]
    if negatives(closed) > limit:
        return [], []
    final: list[int] = []
    frontier = set(lefts)
    while frontier:
        good = [p for p in frontier if negatives(p) <= limit]
        final += good
        grown = {p | i for p in frontier.difference(good) for i in bits if not p & i}
        frontier = {p for p in grown if not any(f & p == f for f in final)}
    final = [p for p in final if not any(f != p and f & p == f for f in final)]
    if negatives(closed) >= least:
        return final, [closed]
    # below the overall support threshold at the top: walk down to the greatest frequent patterns
    tops: list[int] = []
    level = {closed}
    while level:
        tops += [p for p in level if negatives(p) >= least]
        below = {p ^ i for p in level.difference(tops) for i in bits if p & i}
        level = {p for p in below if any(f & p == f for f in final) and not any(p & t == p for t in tops)}
    return [f for f in final if any(f & t == f for t in tops)], tops


def _projections(classes: DataFrame, enc: Encoded) -> DataFrame:
    """(cid, row, w): negatives by their projection on the closed pattern of each class that they hold a generator of."""
    negatives = enc.wtx.where("w_neg > 0").select("items", "w_neg")
    bare = classes.where(F.size("generators") == 1).where(F.size(F.element_at("generators", 1)) == 0).select("cid", "closed").first()
    keyed = classes.select("cid", "closed", "generators", F.explode(F.array_distinct(F.array_compact(F.transform("generators", lambda g: F.try_element_at(g, F.lit(1)))))).alias("_k"))
    rows = negatives.withColumn("_k", F.explode("items"))
    held = F.filter("generators", lambda g: F.size(F.array_except(g, F.col("items"))) == 0)
    met = rows.join(keyed, "_k").withColumn("_g", held).where((F.size("_g") > 0) & (F.element_at(F.try_element_at("_g", F.lit(1)), 1) == F.col("_k")))
    met = met.select("cid", F.array_intersect("closed", "items").alias("row"), "w_neg")
    if bare is not None:
        top = F.array(*[F.lit(i) for i in bare["closed"]]) if bare["closed"] else F.array().cast("array<int>")
        met = met.unionByName(negatives.select(F.lit(bare["cid"]).alias("cid"), F.array_intersect(top, F.col("items")).alias("row"), "w_neg"))
    return met.groupBy("cid", "row").agg(F.sum("w_neg").alias("w"))


def positive_first_borders(tx: DataFrame, ms: float, or_min: float | None = None, rr_min: float | None = None, n: int | None = None, n_min: int | None = None, strategy: str = "auto", enc: Encoded | None = None) -> DataFrame:
    """(n, left, right) of the qualifying space for the positive support n, or for all from ``n_min`` (default ms) up."""
    enc = enc or encode(tx, ms)
    at_least = max(1, n if n is not None else n_min if n_min is not None else enc.ms)
    if at_least >= enc.ms:  # enough positives are support enough: the negatives need not be read
        half = enc.wtx.where("w_pos > 0").select("items", "w_pos", F.lit(0).cast("bigint").alias("w_neg"))
        mined = replace(enc, wtx=half, supports=[(p, 0) for p, _ in enc.supports], n_neg=0, ms=at_least, least_pos=at_least)
    else:  # below the support threshold the negatives cut off what is rare in all
        mined = replace(enc, least_pos=at_least)
    found = coded_generators(mined, strategy if strategy != "auto" or fits_broadcast(enc) else "sharded", joint=True)
    found = found.where(F.col("s_pos") == n if n is not None else F.col("s_pos") >= at_least)
    grouped = found.groupBy("closed").agg(F.array_sort(F.collect_set("items")).alias("generators"), F.first("s_pos").alias("n"))
    classes = checkpoint(grouped.withColumn("cid", F.xxhash64("closed")), "positive-classes")
    seen = checkpoint(_projections(classes, enc), "projections")
    h, negatives, whole = enc.n_pos, enc.n_neg, enc.ms

    def kernel(left: pa.Table, right: pa.Table) -> pa.Table:
        out: list[tuple] = []
        for closed, gens, k in zip(left.column("closed").to_pylist(), left.column("generators").to_pylist(), left.column("n").to_pylist()):
            limit = en_limit(k, h, negatives, or_min, rr_min)
            if limit < 0:
                continue
            place = {item: i for i, item in enumerate(closed)}
            mask = lambda p: sum(1 << place[i] for i in p)
            rows = np.array([mask(r) for r in right.column("row").to_pylist()], dtype=np.int64 if len(closed) < 63 else object)
            weights = np.asarray(right.column("w").to_pylist(), dtype=np.int64)
            lefts, rights = push_left(len(closed), [mask(g) for g in gens], rows, weights, limit, max(0, whole - k))
            items = lambda m: [x for i, x in enumerate(closed) if m >> i & 1]
            out += [(k, "l", items(p)) for p in lefts] + [(k, "r", items(p)) for p in rights]
        return pa.table({"n": pa.array([o[0] for o in out], pa.int64()), "side": pa.array([o[1] for o in out], pa.string()), "p": pa.array([o[2] for o in out], pa.list_(pa.int32()))})

    pushed = checkpoint(classes.groupBy("cid").cogroup(seen.groupBy("cid")).applyInArrow(kernel, "n bigint, side string, p array<int>").distinct(), "pushed")
    universal = F.array(*[F.lit(t) for t in enc.universal]) if enc.universal else F.array().cast("array<string>")
    lefts = pushed.where("side = 'l'").select("n", enc.decode("p").alias("p"))
    rights = pushed.where("side = 'r'").select("n", F.array_sort(F.concat(enc.decode("p"), universal)).alias("p"))
    left = minimal(lefts, "p", ["n"]).groupBy("n").agg(F.array_sort(F.collect_list("p")).alias("left"))
    right = maximal(rights, "p", ["n"]).groupBy("n").agg(F.array_sort(F.collect_list("p")).alias("right"))
    return left.join(right, "n")


def power_set(items: list[str]):
    """All subsets, for tests and small references."""
    return (frozenset(c) for k in range(len(items) + 1) for c in combinations(items, k))


def brute_classes(rows: list[tuple[bool, set]], ms: int) -> dict[frozenset, tuple[list[frozenset], int, int]]:
    """Closed pattern -> (generators, positives, negatives), by the power set of the items: for property tests."""
    items = sorted(set().union(*(r for _, r in rows))) if rows else []
    by_cover: dict[bytes, list[frozenset]] = {}
    for p in power_set(items):
        cover = np.array([p <= r for _, r in rows], dtype=bool)
        if cover.sum() >= ms:
            by_cover.setdefault(cover.tobytes(), []).append(p)
    out = {}
    for key, ps in by_cover.items():
        cover = np.frombuffer(key, dtype=bool)
        gens = [p for p in ps if not any(q < p for q in ps)]
        pos = sum(1 for c, (y, _) in zip(cover, rows) if c and y)
        out[max(ps, key=len)] = (gens, pos, int(cover.sum()) - pos)
    return out
