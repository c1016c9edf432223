"""Generators, closures and closed sets by independent searches, one for each prefix of items.

``sharded`` sends each row to a shard of each of its items, and splits a shard of more than
``split_rows`` rows by a further item until it fits; ``broadcast`` ships packed bitmaps once, whose
bytes are checked, and spreads the searches of all pairs of items. A pattern belongs to its rarest
items (least ranks): X = Y + {a} is a generator exactly when Y is a generator of the rows that hold a,
and X has strictly less support than Y. The first test is local. The second is one equi-join of
candidates on Y: a true generator finds its partner, because every subset of a generator is one and
hence a candidate of its own shard. In a shard of several items all of them are looked up; the
patterns that are the prefixes of shards too large to search are counted and closed by joins.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import checkpoint
from .encode import Encoded
from .kernel import BitRows, closed_child, closed_sets, generators, projected_sets

#: Bytes of packed bitmaps up to which they are broadcast, and of condensed rows up to which the driver packs them.
BROADCAST_BYTES, COLLECT_BYTES = 64 << 20, 256 << 20
#: Rows of a shard from which it is split by one more item.
SPLIT_ROWS = 200_000

_FOUND = "prefix array<int>, items array<int>, closed array<int>, s_pos bigint, s_neg bigint"


def _table(rows: list[tuple]) -> pa.Table:
    ints = pa.list_(pa.int32())
    kinds = (("prefix", ints), ("items", ints), ("closed", ints), ("s_pos", pa.int64()), ("s_neg", pa.int64()))
    return pa.table({name: pa.array([r[i] for r in rows], kind) for i, (name, kind) in enumerate(kinds)})


def _search(rows: BitRows, prefix: tuple[int, ...], items: np.ndarray, ms: int, what: str, max_len: int | None, alone: bool = False, least_pos: int | None = None) -> list[tuple]:
    """Results of one prefix; ``items`` are the global ranks of the local items, in rank order. With ``alone`` the
    prefix itself is meant, and what goes beyond it is searched elsewhere."""
    place = {int(i): k for k, i in enumerate(items)}
    local = [place[p] for p in prefix]
    base = rows.cover(local)
    if what == "closed":
        return [(list(prefix), [], items[c].tolist(), p, q) for c, p, q in closed_sets(rows, local, base, ms, alone)]
    if what == "projected":
        return [(list(prefix), [], sorted(items[list(c)].tolist()), p, q) for c, p, q in projected_sets(rows, local, base, ms, alone)]
    p, q = rows.counts(base[None])
    if p[0] + q[0] < ms or p[0] < (least_pos or 0):
        return []
    only = rows.every if least_pos is None else rows.positives()
    later = [] if alone else list(range(local[-1] + 1, len(items)))
    limit = None if max_len is None else max_len - len(prefix)
    out: list[tuple] = []
    if limit is not None and limit < 0:
        return out
    for found, sp, sn, cover in generators(rows, base, later, ms, limit, least_pos):
        closed = items[rows.closure(cover & only)].tolist() if what == "joint" else []
        out.append((list(prefix), [*prefix, *items[list(found)].tolist()], closed, sp, sn))
    return out


def _shards(enc: Encoded, split_rows: int, falling: bool = False) -> tuple[DataFrame, DataFrame]:
    """(prefix, items, w_pos, w_neg): copies of rows by their prefix of items, none of more than ``split_rows`` rows;
    and (prefix, s_pos, s_neg) of the prefixes that were split. Prefixes below the support threshold are dropped.

    Prefixes rise in rank, or fall with ``falling``. Rows are distinct, so every split makes shards smaller.
    """
    after = (lambda x: x < F.element_at("prefix", -1)) if falling else (lambda x: x > F.element_at("prefix", -1))
    live = enc.wtx.select(F.explode("items").alias("a"), "items", "w_pos", "w_neg").select(F.array("a").alias("prefix"), "items", "w_pos", "w_neg")
    fit: list[DataFrame] = []
    split: list[DataFrame] = []
    while True:
        sizes = live.groupBy("prefix").agg(F.count("*").alias("rows"), F.sum("w_pos").alias("s_pos"), F.sum("w_neg").alias("s_neg"))
        sizes = checkpoint(sizes.where((F.col("s_pos") + F.col("s_neg") >= enc.ms) & (F.col("s_pos") >= (enc.least_pos or 0))), "shard-sizes")
        large = sizes.where(F.col("rows") > split_rows)
        fit.append(live.join(sizes.where(F.col("rows") <= split_rows).select("prefix"), "prefix", "left_semi"))
        split.append(large.select("prefix", "s_pos", "s_neg"))
        if not large.limit(1).count():
            return reduce(DataFrame.unionByName, fit), reduce(DataFrame.unionByName, split)
        deeper = live.join(large.select("prefix"), "prefix", "left_semi").withColumn("b", F.explode(F.filter("items", after)))
        live = checkpoint(deeper.select(F.array_append("prefix", F.col("b")).alias("prefix"), "items", "w_pos", "w_neg"), "shard-split")


def run_shards(enc: Encoded, what: str, max_len: int | None = None, split_rows: int = SPLIT_ROWS) -> DataFrame:
    ms, least_pos = enc.ms, enc.least_pos
    rows, split = _shards(enc, split_rows, falling=what == "projected")

    def kernel(group: pa.Table) -> pa.Table:
        held = group.column("items").combine_chunks()
        flat, sizes = np.asarray(held.flatten()).astype(np.int64), np.diff(np.asarray(held.offsets))
        items = np.unique(flat)
        bits = BitRows.of(np.searchsorted(items, flat), sizes, np.asarray(group.column("w_pos")), np.asarray(group.column("w_neg")), len(items))
        return _table(_search(bits, tuple(group.column("prefix")[0].as_py()), items, ms, what, max_len, least_pos=least_pos))

    found = rows.groupBy("prefix").applyInArrow(kernel, _FOUND)
    if not split.limit(1).count():
        return found
    return found.unionByName(_split_prefixes(split, enc, what, max_len))


def _split_prefixes(split: DataFrame, enc: Encoded, what: str, max_len: int | None) -> DataFrame:
    """The results that prefixes of split shards are by themselves, closed by counting over joins."""
    from .joint import closure_of

    rows = split.withColumn("items", F.array_sort("prefix")).where(F.lit(True) if max_len is None else F.size("prefix") <= max_len)
    none = F.array().cast("array<int>")
    if what == "generators":
        return rows.select("prefix", "items", none.alias("closed"), "s_pos", "s_neg")
    if what == "projected":
        return rows.select("prefix", none.alias("items"), F.col("items").alias("closed"), "s_pos", "s_neg")
    closed = closure_of(rows, enc, how="count")
    if what == "joint":
        return closed.select("prefix", "items", "closed", "s_pos", "s_neg")
    # a closed set of more items has a longer prefix and is found there
    return closed.where(F.col("closed") == F.col("items")).select("prefix", none.alias("items"), "closed", "s_pos", "s_neg")


def fits_broadcast(enc: Encoded) -> bool:
    """Whether the packed bitmaps may be broadcast, and the rows that they are made of collected, by their bytes."""
    shape = enc.wtx.agg(F.count("*").alias("rows"), F.coalesce(F.sum(F.size("items")), F.lit(0)).alias("cells")).first()
    digits = 2 * max(enc.n, 1).bit_length()
    return (len(enc.tokens) + digits) * (-(-shape["rows"] // 64)) * 8 <= BROADCAST_BYTES and 4 * shape["cells"] + 20 * shape["rows"] <= COLLECT_BYTES


def run_broadcast(enc: Encoded, what: str, max_len: int | None = None) -> DataFrame:
    """The same over broadcast bitmaps, whose size is checked first: one search for each pair of items."""
    spark = enc.wtx.sparkSession
    if not fits_broadcast(enc):
        raise ValueError("packed bitmaps are too large to broadcast; use strategy='sharded'")
    table = enc.wtx.orderBy("items").toArrow()
    held = table.column("items").combine_chunks()
    packed = BitRows.of(np.asarray(held.flatten()), np.diff(np.asarray(held.offsets)), np.asarray(table.column("w_pos")), np.asarray(table.column("w_neg")), len(enc.tokens))
    shared = spark.sparkContext.broadcast(packed.parts())
    ms, m, least_pos = enc.ms, len(enc.tokens), enc.least_pos

    def one(bits: BitRows, a: int, b: int) -> list[tuple]:
        """Results whose two rarest items are a < b; of a alone where a = b. Projections start from the more frequent one."""
        every = np.arange(m)
        if what == "closed":
            if a == b:
                return _search(bits, (a,), every, ms, what, max_len, alone=True)
            return [([a, b], [], c.tolist(), p, q) for c, p, q in closed_child(bits, a, b, ms)]
        prefix = (a,) if a == b else (b, a) if what == "projected" else (a, b)
        found = _search(bits, prefix, every, ms, what, max_len, a == b, least_pos)
        if what == "projected":
            return found
        for gone in range(len(prefix)):  # supports without one of the prefix items are at hand
            wider = [tuple(int(x[0]) for x in bits.counts(bits.cover(f[1][:gone] + f[1][gone + 1 :])[None])) for f in found]
            found = [f for f, (p, q) in zip(found, wider) if (f[3] < p if least_pos is not None else f[3] + f[4] < p + q)]
        return found

    def kernel(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits = None
        for batch in batches:
            bits = bits or BitRows(*shared.value)
            rows: list[tuple] = []
            for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                rows += one(bits, a, b)
                if len(rows) >= 20_000:
                    yield from _table(rows).to_batches()
                    rows = []
            yield from _table(rows).to_batches()

    parallel = max(1, min(m, 4 * spark.sparkContext.defaultParallelism))
    pairs = spark.range(0, m * m).select(F.expr(f"cast(id div {max(m, 1)} as int)").alias("a"), (F.col("id") % max(m, 1)).cast("int").alias("b")).where("a <= b")
    return pairs.repartition(parallel, "a", "b").mapInArrow(kernel, _FOUND)


def _looked_up(found: DataFrame, enc: Encoded) -> DataFrame:
    """Candidates with strictly less support than without each of their prefix items."""
    spark = enc.wtx.sparkSession
    half = enc.least_pos is not None
    told = F.col("s_pos") if half else F.col("s_pos") + F.col("s_neg")
    whole = spark.createDataFrame([([], enc.n_pos if half else enc.n)], "rest array<int>, t bigint")
    # single items come from the dictionary: shards dealt by two items do not see them
    singles = spark.createDataFrame([([i], p if half else p + q) for i, (p, q) in enumerate(enc.supports)], "rest array<int>, t bigint")
    known = found.where(F.size("items") > 1).select(F.col("items").alias("rest"), told.alias("t")).unionByName(singles).unionByName(whole).dropDuplicates(["rest"])
    each = found.select("prefix", "items", "s_pos", "s_neg", F.explode(F.transform("prefix", lambda p: F.array_remove(F.col("items"), p))).alias("rest"))
    ok = each.join(known, "rest").where(told < F.col("t")).groupBy("items").agg(F.count("*").alias("hits"))
    return found.join(ok, "items").where(F.col("hits") == F.size("prefix")).drop("hits")


def parallel_generators(enc: Encoded, strategy: str, joint: bool, max_len: int | None = None, split_rows: int = SPLIT_ROWS) -> DataFrame:
    """(items, closed, s_pos, s_neg) of all frequent generators but the empty one; closed is empty unless ``joint``."""
    what = "joint" if joint else "generators"
    if strategy == "search_parallel":
        found = run_broadcast(enc, what, max_len)
    else:
        found = _looked_up(checkpoint(run_shards(enc, what, max_len, split_rows), "shard-results"), enc)
    return found.select("items", "closed", "s_pos", "s_neg")
