"""Connected components of link tables by alternating star contractions, on DataFrames."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialize

#: Links that one task joins at once; more are first brought to stars in rounds.
ONE_TASK = 250_000


def _forest(rows: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Replaces the links of one partition by stars around the least node of each local component."""
    parent: dict[int, int] = {}

    def root(x: int) -> int:
        top = x
        while parent.setdefault(top, top) != top:
            top = parent[top]
        while parent[x] != top:
            parent[x], x = top, parent[x]
        return top

    for batch in rows:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            a, b = root(a), root(b)
            if a != b:
                parent[max(a, b)] = min(a, b)
        if len(parent) > 2_000_000:  # links seen so far leave as stars, and memory stays bounded
            yield _stars(parent, root)
            parent.clear()
    yield _stars(parent, root)


def _stars(parent: dict[int, int], root) -> pa.RecordBatch:
    pairs = [(x, r) for x in list(parent) if (r := root(x)) != x]
    made = np.array(pairs, dtype=np.int64).reshape(-1, 2)
    return pa.RecordBatch.from_arrays([pa.array(made[:, 0]), pa.array(made[:, 1])], names=["a", "b"])


def _stamp(links: DataFrame) -> tuple:
    return tuple(links.agg(F.count("*"), F.bit_xor(F.xxhash64("a", "b")), F.sum(F.pmod(F.xxhash64("b", "a"), F.lit(1 << 30)))).first())


def connected_components(links: DataFrame) -> DataFrame:
    """(node, root) of every node of ``links`` (two long columns); root is the least node reachable.

    Each round sends every node's larger neighbours, then its smaller ones, to the least node next
    to it, until nothing changes; the links end as stars. Groups are only ever aggregated, never gathered.
    Once no more than ``ONE_TASK`` links are left, one task joins them, without rounds: each round is some
    jobs, whose plans and code stay in the driver's memory.
    """
    a, b = links.columns
    edges = links.where(F.col(a) != F.col(b)).select(F.greatest(a, b).alias("a"), F.least(a, b).alias("b")).mapInArrow(_forest, "a long, b long").distinct()
    edges = materialize(edges, "links")
    before = _stamp(edges)
    while before[0] > ONE_TASK:  # every round but the last replaces a link by one to a lesser node, so this ends
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("m"))
        large = both.join(least, "a").where(F.col("b") > F.col("a")).select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a").select("b", "m").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        edges = materialize(small.unionByName(low.select("a", F.col("m").alias("b"))).distinct(), "links")
        now = _stamp(edges)
        if now == before:
            break
        before = now
    else:
        edges = materialize(edges.coalesce(1).mapInArrow(_forest, "a long, b long"), "links")
    return edges.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(edges.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())
