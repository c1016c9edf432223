"""From transactions to the condensed, rank-coded form that every miner reads.

Items below the support threshold are dropped first: no frequent pattern or closure can hold one.
Items that are in every transaction are set aside; they belong to every closure and to no
generator. The rest get ranks by rising support (ties by token), and equal transactions become one
row with a positive and a negative weight.
"""

from __future__ import annotations

import math
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..session import checkpoint

#: Token that counts the transactions themselves; no item may be this.
_ALL = "\u0000"
#: Items up to which the dictionary is part of the plan, and characters up to which it is broadcast; beyond, it is joined.
LITERAL_ITEMS, DICTIONARY_BYTES = 256, 32 << 20


@dataclass
class Encoded:
    wtx: DataFrame  # items ARRAY<INT>, w_pos BIGINT, w_neg BIGINT
    tokens: list[str]  # token of each rank
    supports: list[tuple[int, int]]  # (s_pos, s_neg) of each rank
    universal: list[str]
    n_pos: int
    n_neg: int
    ms: int
    #: If given, patterns are told apart by their positives alone, of which they need as many; ``ms`` still holds for all.
    least_pos: int | None = None

    @property
    def n(self) -> int:
        return self.n_pos + self.n_neg

    def decode(self, items: str | Column) -> Column:
        """Sorted tokens of a rank array."""
        c = F.col(items) if isinstance(items, str) else items
        if not self.tokens:
            return F.array().cast("array<string>")
        table = F.array(*[F.lit(t) for t in self.tokens]) if len(self.tokens) <= LITERAL_ITEMS else None
        if table is None:
            table = F.split(F.lit(_ALL.join(self.tokens)), _ALL)
        return F.array_sort(F.transform(c, lambda i: F.element_at(table, i + 1)))


def item_counts(tx: DataFrame) -> DataFrame:
    """(token, s, s_pos) of every item, and of the transactions themselves under the reserved token."""
    each = tx.where("y is not null").select("y", F.explode(F.array_append(F.array_distinct(F.coalesce("items", F.array().cast("array<string>"))), F.lit(_ALL))).alias("token"))
    return each.groupBy("token").agg(F.count("*").alias("s"), F.count_if("y").alias("s_pos"))


def absolute(ms: float, n: int) -> int:
    """A fraction below 1 of n transactions, rounded up; counts stay; at least 1."""
    return max(1, math.ceil(ms * n - 1e-9) if 0 < ms < 1 else int(ms))


def item_dictionary(counts: DataFrame, ms: int, n: int) -> DataFrame:
    """(iid, token, s, s_pos, universal) of the frequent items, rarest first."""
    from pyspark.sql import Window

    frequent = counts.where((F.col("token") != _ALL) & (F.col("s") >= ms)).withColumn("universal", F.col("s") == n)
    return frequent.withColumn("iid", (F.row_number().over(Window.partitionBy("universal").orderBy("s", "token")) - 1).cast("int")).select("iid", "token", "s", "s_pos", "universal")


def recode(tx: DataFrame, tokens: list[str], carry: list[str] | None = None) -> DataFrame:
    """(y, items ARRAY<INT>, carried columns) with unknown tokens dropped, ranks rising. A short dictionary is part of the
    plan, a longer one is broadcast and hashed in each task; only one beyond ``DICTIONARY_BYTES`` takes rows apart and joins."""
    carry = carry or []
    tx = tx.where("y is not null").select("y", *carry, F.array_distinct(F.coalesce("items", F.array().cast("array<string>"))).alias("items"))
    if not tokens:
        return tx.select("y", *carry, F.array().cast("array<int>").alias("items"))
    coded = lambda known: F.array_sort(F.array_compact(F.transform("items", lambda t: F.try_element_at(known, t)))).alias("items")
    if len(tokens) <= LITERAL_ITEMS:
        known = F.create_map(*[x for i, t in enumerate(tokens) for x in (F.lit(t), F.lit(i))])
        return tx.select("y", *carry, coded(known))
    if sum(map(len, tokens)) <= DICTIONARY_BYTES:
        shared = tx.sparkSession.sparkContext.broadcast(tokens)

        def kernel(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            known = pa.array(shared.value, pa.string())
            for batch in batches:
                held = batch.column(batch.num_columns - 1)
                ids = np.asarray(pc.fill_null(pc.index_in(held.flatten(), known), -1))
                owner = np.repeat(np.arange(len(held)), np.diff(np.asarray(held.offsets)))
                owner, ids = owner[ids >= 0], ids[ids >= 0].astype(np.int32)
                order = np.lexsort((ids, owner))
                ends = np.searchsorted(owner, np.arange(len(held) + 1)).astype(np.int32)
                yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.ListArray.from_arrays(pa.array(ends), pa.array(ids[order]))], names=batch.schema.names)

        types = ", ".join(f"{c} {tx.schema[c].dataType.simpleString()}" for c in ["y", *carry])
        return tx.select("y", *carry, "items").mapInArrow(kernel, f"{types}, items array<int>")
    dictionary = tx.sparkSession.createDataFrame([(t, i) for i, t in enumerate(tokens)], "token string, iid int")
    rows = tx.withColumn("r", F.monotonically_increasing_id())
    flat = rows.select("r", "y", *carry, F.explode_outer("items").alias("token")).join(dictionary, "token", "left")
    return flat.groupBy("r", "y", *carry).agg(F.array_sort(F.collect_list("iid")).alias("items")).select("y", *carry, "items")


def condense(coded: DataFrame) -> DataFrame:
    """Equal transactions as one row with their number in either class."""
    return coded.groupBy("items").agg(F.count_if("y").alias("w_pos"), F.count_if(~F.col("y")).alias("w_neg"))


def encode(tx: DataFrame, ms: float, keep: bool = True) -> Encoded:
    """Two scans of the transactions: item counts, then recoding and condensation (``keep`` writes the latter)."""
    return _encoded(checkpoint(item_counts(tx), "items"), ms, lambda tokens: condense(recode(tx, tokens)), keep)


def _encoded(counts: DataFrame, ms: float, condensed, keep: bool = True) -> Encoded:
    whole = counts.where(F.col("token") == _ALL).first()
    n, n_pos = (whole["s"], whole["s_pos"]) if whole else (0, 0)
    at_least = absolute(ms, n)
    rows = item_dictionary(counts, at_least, n).collect() if n else []
    ranked = sorted((r["iid"], r["token"], r["s_pos"], r["s"] - r["s_pos"]) for r in rows if not r["universal"])
    tokens = [r[1] for r in ranked]
    wtx = condensed(tokens)
    return Encoded(checkpoint(wtx, "condensed") if keep else wtx, tokens, [(r[2], r[3]) for r in ranked], sorted(r["token"] for r in rows if r["universal"]), n_pos, n - n_pos, at_least)


def encode_condensed(rows: DataFrame, ms: float) -> Encoded:
    """The same from condensed token rows (items, w_pos, w_neg), such as the windows of a stream."""
    weight = F.col("w_pos") + F.col("w_neg")
    each = rows.select(F.explode(F.array_append("items", F.lit(_ALL))).alias("token"), weight.alias("w"), "w_pos")
    counts = checkpoint(each.groupBy("token").agg(F.sum("w").alias("s"), F.sum("w_pos").alias("s_pos")), "items")
    return _encoded(counts, ms, lambda tokens: _summed(recode(rows.withColumn("y", F.lit(True)), tokens, ["w_pos", "w_neg"])))


def _summed(coded: DataFrame) -> DataFrame:
    return coded.groupBy("items").agg(F.sum("w_pos").alias("w_pos"), F.sum("w_neg").alias("w_neg"))


def to_words(wtx: DataFrame, chunk_rows: int = 63) -> tuple[DataFrame, DataFrame]:
    """Vertical form: (iid, chunk, word) bitmaps of rows, and (chunk, pos, neg) weights of each bit.

    Rows are numbered by a hash order inside hash chunks, never by partition, so a task that runs
    again numbers them alike. Weights are arrays by bit place.
    """
    from pyspark.sql import Window

    rows = wtx.count()
    chunks = max(1, -(-rows // (chunk_rows // 2)))
    dealt = wtx.withColumn("c", F.pmod(F.xxhash64("items"), F.lit(chunks)))
    dealt = dealt.withColumn("k", F.row_number().over(Window.partitionBy("c").orderBy("items")) - 1)
    numbered = dealt.select((F.col("c") * 64 + F.floor(F.col("k") / chunk_rows)).cast("long").alias("chunk"), (F.col("k") % chunk_rows).cast("int").alias("bit"), "items", "w_pos", "w_neg")
    one = F.call_function("shiftleft", F.lit(1).cast("long"), F.col("bit"))
    words = numbered.select("chunk", "bit", F.explode("items").alias("iid")).groupBy("iid", "chunk").agg(F.bit_or(one).alias("word"))
    weights = numbered.groupBy("chunk").agg(F.map_from_entries(F.collect_list(F.struct("bit", "w_pos"))).alias("p"), F.map_from_entries(F.collect_list(F.struct("bit", "w_neg"))).alias("q"), F.bit_or(one).alias("all_word"))
    at = lambda m: F.transform(F.sequence(F.lit(0), F.lit(chunk_rows - 1)), lambda i: F.coalesce(F.try_element_at(m, i), F.lit(0).cast("long")))
    return words, weights.select("chunk", at(F.col("p")).alias("pos"), at(F.col("q")).alias("neg"), "all_word")


def pattern_text(c: str | Column) -> Column:
    """Canonical text of a token pattern: sorted tokens joined by a bar."""
    return F.array_join(F.array_sort(F.col(c) if isinstance(c, str) else c), "|")
