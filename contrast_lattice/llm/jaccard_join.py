"""N-gram Jaccard join: rare-first prefix filtering, then length, positional and suffix filters.

A document's set holds the hashes of its distinct 5-word shingles. Documents with equal sets are
one node. All shingles stand in one global order, rare first: a sketch of ``2 ** SLOT_BITS`` counters,
added up over all tasks, gives every shingle the frequency class of its slot, and hashes order the
shingles of one class. Any order that is the same for all sets gives the same links, so a slot that
several shingles share costs work and never a link. Linked sets share a shingle within the first
``n - ceil(0.8 n) + 1`` of that order; only those prefixes are shuffled, packed by shingle bucket.
Inside a shingle's group the length and positional filters thin the pairs; a histogram of each set
over hash classes bounds what two sets can share (the suffix filter); what is left is verified once
per pair on whole sets.

Groups of more than ``SMALL_GROUP`` members (one passage, one family of near copies) are not expanded
into all pairs. First every member is paired with one such group's member of like length that has the
fewest shingles rarer than the group's; once verified links have been joined to components, only members
of *different* components are compared, in blocks of ``GROUP_BLOCK``, and only pairs that pass all filters
leave the task: first the most promising ones that would join all components that such pairs join (fewer
pairs than members), then, after joining again, all that are still open. Members of a group's largest component are not compared with one another, so a family
that has become one component costs nothing more. No link between different components is lost:
two members either are in one component already or are compared. Shingles whose slot is far above
the mean go to these groups without passing through a bucket, which bounds what a bucket holds.

Defined cases: null, empty and white-space texts have no shingle, link with nothing and are their
own component; repeated rows and equal sets are one node; an empty table gives no rows. Rows are told
apart by id and text, so texts that share an id, or have none, link and stay each by its own set. A
very long text is hashed in chunks cut at white space, so memory follows its words. Extra columns
of any name pass through ``keep_one_per_component`` untouched.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import SPACES, byte_slices, fresh_name, materialize, mix64, relieve, table
from .components import connected_components

WIDTH, PERCENT = 5, 80
#: Counters of the frequency sketch, and those that travel as one row.
SLOT_BITS, SLICE_BITS = 25, 17
#: Largest group that is expanded into all its pairs at once; members of a block of a larger one; entries of a bucket.
SMALL_GROUP, GROUP_BLOCK, BUCKET_ENTRIES = 6, 1024, 250_000
#: A slot this many times above the mean (and above that count) bypasses the buckets.
HOT_TIMES, HOT_LEAST = 8, 4096
#: Nodes whose texts are found by a broadcast semi-join; more are found by a bitmap of fixed size.
BROADCAST_NODES, FILTER_BITS = 200_000, 27
#: Rows of numbers that are broadcast to the sets that they need; more are joined by a shuffle.
BROADCAST_PAIRS = 500_000
#: Shingles of all partners of one node that meet in one verifying task; text bytes hashed at once.
VERIFY_SHINGLES, CHUNK = 1_000_000, 1 << 20
#: Bits of the classes of a set's histogram, where that is not less than a fourth of its members.
CLASS_BITS = 11

_BASE = 0x9E3779B97F4A7C15 | 1
_IS_SPACE = np.zeros(256, dtype=bool)
_IS_SPACE[list(SPACES)] = True
_BYTE = np.random.default_rng(5).integers(1, 1 << 63, 256, dtype=np.uint64)
_BYTE[65:91] = _BYTE[97:123]  # A-Z read as a-z
_BYTE[_IS_SPACE] = 0
_LANE = np.random.default_rng(6).integers(1, 1 << 63, WIDTH, dtype=np.uint64) | np.uint64(1)
_CODEC = pa.Codec("zstd", 1)


def _powers(n: int) -> np.ndarray:
    return np.concatenate([[np.uint64(1)], np.cumprod(np.full(n - 1, np.uint64(_BASE), dtype=np.uint64))])


_POWERS = _powers(4096)


def _hashed(data: np.ndarray, cuts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes and places of the white-space separated words, none of which runs across a cut."""
    word = ~_IS_SPACE[data]
    first = word.copy()
    first[1:] &= ~word[:-1]
    first[cuts[cuts < len(data)]] = True
    starts = np.flatnonzero(first & word)
    if not len(starts):
        return np.zeros(0, dtype=np.uint64), starts
    body = data[starts[0] :]
    place = np.arange(len(body)) - np.repeat(starts - starts[0], np.diff(np.r_[starts, len(data)]))
    most = int(place.max()) + 1
    power = _POWERS if most <= len(_POWERS) else _powers(most)
    return mix64(np.add.reduceat(_BYTE[body] * power[place], starts - starts[0])), starts


def _words(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Word hashes of several texts that lie one after another, and where those of each begin."""
    if len(data) <= CHUNK or len(offsets) > 2:
        hashes, starts = _hashed(data, offsets[:-1])
        return hashes, np.searchsorted(starts, offsets)
    parts, at = [], 0
    while at < len(data):  # one long text, cut after white space
        end = min(at + CHUNK, len(data))
        space = np.flatnonzero(_IS_SPACE[data[at:end]])
        if end < len(data):
            if len(space):
                end = at + int(space[-1]) + 1
            else:
                rest = np.flatnonzero(_IS_SPACE[data[end:]])
                end = end + int(rest[0]) + 1 if len(rest) else len(data)
        parts.append(_hashed(data[at:end], np.zeros(0, dtype=np.int64))[0])
        at = end
    hashes = np.concatenate(parts)
    return hashes, np.array([0, len(hashes)])


def shingle_sets(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of a column of UTF-8 bytes, and where those of each row begin.

    A text of fewer words than a shingle has is one shingle; one without words has none.
    """
    if not pa.types.is_binary(column.type):
        column = column.cast(pa.binary())
    at = np.frombuffer(column.buffers()[1], np.int32, len(column) + 1, 4 * column.offset).astype(np.int64) if len(column) else np.zeros(1, dtype=np.int64)
    store = column.buffers()[2] if len(column) else None
    data = np.frombuffer(store, np.uint8)[at[0] : at[-1]] if store is not None and at[-1] > at[0] else np.zeros(0, dtype=np.uint8)
    words, begin = _words(data, at - at[0])
    count = np.diff(begin)
    made = np.where(count >= WIDTH, count - WIDTH + 1, np.minimum(count, 1))
    ends = np.cumsum(made)
    flat = np.zeros(int(ends[-1]) if len(ends) else 0, dtype=np.uint64)
    if len(words) >= WIDTH:
        whole = np.full(len(words) - WIDTH + 1, np.uint64(WIDTH))
        for i in range(WIDTH):
            whole += words[i : len(whole) + i] * _LANE[i]
        flat = whole[np.minimum(np.repeat(begin[:-1] - (ends - made), made) + np.arange(len(flat)), len(whole) - 1)]
    for row in np.flatnonzero((count > 0) & (count < WIDTH)):
        n = count[row]
        flat[ends[row] - 1] = np.uint64(n) + (words[begin[row] : begin[row] + n] * _LANE[:n]).sum(dtype=np.uint64)
    flat = mix64(flat)
    for a, b in zip((ends - made).tolist(), ends.tolist()):
        flat[a:b].sort()
    keep = np.ones(len(flat), dtype=bool)
    keep[1:] = flat[1:] != flat[:-1]
    keep[(ends - made)[made > 0]] = True
    kept = np.r_[0, np.cumsum(keep)]
    return flat[keep], np.r_[0, kept[ends]] if len(ends) else np.zeros(1, dtype=np.int64)


def shingle_set(text: str | None) -> np.ndarray:
    """Sorted distinct shingle hashes of one text."""
    return shingle_sets(pa.array([(text or "").encode("utf-8", "surrogatepass")], pa.binary()))[0]


def set_keys(flat: np.ndarray, begin: np.ndarray) -> np.ndarray:
    """One 64-bit key of each whole set; zero for sets without members."""
    size = np.diff(begin)
    keys = np.zeros(len(size), dtype=np.uint64)
    some = size > 0
    if some.any():
        keys[some] = mix64(np.add.reduceat(mix64(flat ^ np.uint64(0xA5A5A5A5A5A5A5A5)), begin[:-1][some]) + size[some].astype(np.uint64))
    return keys.view(np.int64)


def class_counts(s: np.ndarray) -> bytes:
    """Members of the set by the first bits of their hash, two to four classes to a member (of sets beyond a thousand
    fewer, at least one to four); 255 stands for that many or more."""
    size = len(s).bit_length()
    bits = max(3, min(size + 1, max(CLASS_BITS, size - 2)))
    return np.minimum(np.bincount((s >> np.uint64(64 - bits)).astype(np.int64), minlength=1 << bits), 255).astype(np.uint8).tobytes()


def most_common(a: bytes, b: bytes, na: int, nb: int) -> int:
    """Upper bound on the members that two sets share, from their class counts."""
    x, y = np.frombuffer(a, np.uint8), np.frombuffer(b, np.uint8)
    if x.max(initial=0) == 255 or y.max(initial=0) == 255:
        return min(na, nb)
    x, y = (x, y) if len(x) <= len(y) else (y, x)
    y = y.reshape(len(x), -1).sum(axis=1, dtype=np.int64)
    return int(np.minimum(x, y).sum())


def prefix_length(n):
    return n - (PERCENT * n + 99) // 100 + 1


def _pack(*columns: np.ndarray) -> bytes:
    """Columns of one length, byte plane by byte plane: hashes stay, small numbers shrink."""
    raw = b"".join(np.ascontiguousarray(np.ascontiguousarray(c).view(np.uint8).reshape(len(c), -1).T).tobytes() for c in columns)
    return len(raw).to_bytes(8, "little") + _CODEC.compress(raw, asbytes=True)


def _unpack(raw: bytes, kinds: str) -> list[np.ndarray]:
    data = np.frombuffer(_CODEC.decompress(raw[8:], int.from_bytes(raw[:8], "little"), asbytes=True), np.uint8)
    widths = [np.dtype(k).itemsize for k in kinds.split()]
    n, at, out = len(data) // sum(widths), 0, []
    for kind, width in zip(kinds.split(), widths):
        out.append(np.ascontiguousarray(data[at : at + n * width].reshape(width, n).T).view(kind).ravel())
        at += n * width
    return out


_CELLS = "<u4 <u8"
#: Of a shingle travel 40 bits besides its bucket: shingles that meet by chance make a pair to verify, no more.
_ENTRY = "<u4 u1 <i8 <i4 <i4"


def _cells(slots: np.ndarray, counts: np.ndarray) -> bytes:
    return _pack(np.diff(slots, prepend=slots.dtype.type(0)).astype("<u4"), counts.astype("<u8"))


def summarised(docs: DataFrame) -> DataFrame:
    """Per document (doc_id, row, n, node); besides, rows (slice, salt, cells) that count shingles by slot."""

    def kernel(rows: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        salt = TaskContext.get().partitionId() >> 8
        seen: set[int] = set()
        held: list[np.ndarray] = []
        size = 0
        kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.int32(), pa.binary())

        def pack(*columns) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c, k) for c, k in zip(columns, kinds)], names=["doc_id", "row", "n", "node", "slice", "salt", "cells"])

        def counted() -> pa.RecordBatch:
            slots, counts = np.unique(np.concatenate(held), return_counts=True)
            part = slots >> SLICE_BITS
            cut = np.r_[0, np.flatnonzero(np.diff(part)) + 1, len(part)]
            blobs = [_cells(slots[a:b] & np.uint32((1 << SLICE_BITS) - 1), counts[a:b]) for a, b in zip(cut[:-1], cut[1:])]
            none = [None] * len(blobs)
            return pack(none, none, [0] * len(blobs), none, part[cut[:-1]].tolist(), [salt] * len(blobs), blobs)

        relieve()
        for batch in byte_slices(rows, 1, CHUNK):
            flat, begin = shingle_sets(batch.column(1))
            nodes, n = set_keys(flat, begin), np.diff(begin)
            new = np.array([k > 0 and x not in seen and not seen.add(x) for x, k in zip(nodes.tolist(), n.tolist())], dtype=bool)
            slots = (flat >> np.uint64(64 - SLOT_BITS)).astype(np.uint32)
            held.append(slots if new.all() else slots[np.repeat(new, n)])
            size += len(held[-1])
            none = pa.nulls(len(n), pa.int32())
            yield pack(batch.column(0), batch.column(2), n, pa.array(nodes, mask=n == 0), none, none, pa.nulls(len(n), pa.binary()))
            if size > 3_000_000:
                yield counted()
                held, size = [], 0
            if len(seen) > 500_000:
                seen.clear()
        if size:
            yield counted()

    return docs.select("doc_id", F.col("text").cast("binary").alias("text"), "row").mapInArrow(kernel, "doc_id long, row long, n int, node long, slice int, salt int, cells binary")


def frequency_classes(summary: DataFrame) -> tuple[np.ndarray, int]:
    """The class of every slot (0: none, 1: one set, then eight classes to a doubling), and the class from which on a
    slot is hot. The table has a fixed size, whatever the corpus; rows of one slice are added up as a stream."""

    def added(last: bool):
        def kernel(rows: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            current, total = None, np.zeros(1 << SLICE_BITS, dtype=np.uint64)

            def made() -> pa.RecordBatch:
                some = np.flatnonzero(total)
                if not last:
                    blob = _cells(some.astype(np.uint32), total[some])
                else:
                    classes = np.zeros(len(total), dtype=np.uint8)
                    classes[some] = np.minimum(1 + np.floor(8 * np.log2(total[some].astype(float))), 255).astype(np.uint8)
                    blob = _pack(classes)
                return pa.RecordBatch.from_arrays([pa.array([current], pa.int32()), pa.array([blob], pa.binary()), pa.array([int(total.sum())], pa.int64())], names=["slice", "cells", "members"])

            for batch in rows:
                for part, raw in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                    if part != current:
                        if current is not None:
                            yield made()
                        current = part
                        total[:] = 0
                    gaps, counts = _unpack(raw, _CELLS)
                    total[np.cumsum(gaps.astype(np.int64))] += counts
            if current is not None:
                yield made()

        return kernel

    kind = "slice int, cells binary, members long"
    once = summary.where("cells is not null").select("slice", "cells", "salt").repartition("slice", "salt").sortWithinPartitions("salt", "slice").select("slice", "cells").mapInArrow(added(False), kind)
    slices = once.select("slice", "cells").repartition("slice").sortWithinPartitions("slice").mapInArrow(added(True), kind).collect()
    classes = np.zeros(1 << SLOT_BITS, dtype=np.uint8)
    for r in slices:
        classes[r["slice"] << SLICE_BITS : (r["slice"] + 1) << SLICE_BITS] = _unpack(bytes(r["cells"]), "u1")[0]
    hot = max(HOT_LEAST, HOT_TIMES * sum(r["members"] for r in slices) / len(classes))
    return classes, int(1 + np.floor(8 * np.log2(hot)))


def prefixes(docs: DataFrame, order, hot: int, buckets: int) -> DataFrame:
    """(bucket, entries): the prefix shingles of the distinct sets of each task by shingle bucket.

    A shingle's place in the order is its class and 56 bits of its hash. Entries of hot shingles leave in
    buckets of their own below zero, one for each piece.
    """

    def kernel(rows: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        relieve()
        classes, task, flushed = order.value, TaskContext.get().partitionId(), 0
        seen: set[int] = set()
        held: list[tuple] = []
        size = 0

        def flush() -> pa.RecordBatch:
            key, node, n, at = (np.concatenate([h[i] for h in held]) for i in range(4))
            gram = mix64(key)
            bucket = np.where(key >> np.uint64(56) >= hot, -1 - (np.int64(task) << 24) - flushed, (gram % np.uint64(buckets)).astype(np.int64))
            by = np.argsort(bucket, kind="stable")
            bucket = bucket[by]
            cut = np.r_[0, np.flatnonzero(np.diff(bucket)) + 1, len(by)]
            low, high = (gram >> np.uint64(8)).astype("<u4"), (gram >> np.uint64(56)).astype("u1")
            blobs = [_pack(low[w], high[w], node[w], n[w], at[w]) for w in (by[a:b] for a, b in zip(cut[:-1], cut[1:]))]
            return pa.RecordBatch.from_arrays([pa.array(bucket[cut[:-1]]), pa.array(blobs, pa.binary())], names=["bucket", "entries"])

        for batch in byte_slices(rows, 0, CHUNK):
            flat, begin = shingle_sets(batch.column(0))
            nodes = set_keys(flat, begin)
            key = classes[(flat >> np.uint64(64 - SLOT_BITS)).astype(np.int64)].astype(np.uint64) << np.uint64(56) | flat >> np.uint64(8)
            for node, a, b in zip(nodes.tolist(), begin[:-1].tolist(), begin[1:].tolist()):
                if a == b or node in seen:
                    continue
                seen.add(node)
                p = prefix_length(b - a)
                first = np.sort(np.partition(key[a:b], p - 1)[:p])
                held.append((first, np.full(p, node), np.full(p, b - a, dtype=np.int32), np.arange(p, dtype=np.int32)))
                size += p
            if size > 300_000:
                yield flush()
                held, size, flushed = [], 0, flushed + 1
            if len(seen) > 500_000:
                seen.clear()
        if held:
            yield flush()

    return docs.select(F.col("text").cast("binary").alias("text")).mapInArrow(kernel, "bucket long, entries binary")


def _passes(n1, a1, n2, a2):
    """Length and positional filter, for a shingle that is the first the two sets share."""
    low, high = np.minimum(n1, n2), np.maximum(n1, n2)
    need = -(-PERCENT * (n1 + n2) // (100 + PERCENT))
    return (100 * low >= PERCENT * high) & (1 + np.minimum(n1 - a1 - 1, n2 - a2 - 1) >= need)


def first_candidates(packed: DataFrame) -> DataFrame:
    """(a, b, entries): the pairs of small groups, and the entries of larger ones."""

    def kernel(group: pa.Table) -> pa.Table:
        if group.column("bucket")[0].as_py() < 0:
            none = pa.nulls(group.num_rows, pa.int64())
            return pa.table({"a": none, "b": none, "entries": group.column("entries")})
        parts = [_unpack(x, _ENTRY) for x in group.column("entries").to_pylist()]
        low, high, node, n, at = (np.concatenate([p[i] for p in parts]) for i in range(5))
        del parts
        gram = high.astype(np.int64) << 32 | low
        by = np.lexsort((at, node, gram))
        gram, node, n, at = gram[by], node[by], n[by].astype(np.int64), at[by].astype(np.int64)
        new = np.r_[True, (gram[1:] != gram[:-1]) | (node[1:] != node[:-1])]  # sets that several tasks have sent
        gram, node, n, at = gram[new], node[new], n[new], at[new]
        starts = np.flatnonzero(np.r_[True, gram[1:] != gram[:-1]])
        sizes = np.diff(np.r_[starts, len(gram)])
        pairs = [np.zeros((0, 2), dtype=np.int64)]
        for gap in range(1, SMALL_GROUP):  # all pairs of small groups, distance by distance
            wide = (sizes > gap) & (sizes <= SMALL_GROUP)
            left = np.concatenate([starts[wide & (sizes > k)] + k - gap for k in range(gap, SMALL_GROUP)])
            ok = _passes(n[left], at[left], n[left + gap], at[left + gap])
            pairs.append(np.stack([node[left[ok]], node[left[ok] + gap]], axis=1))
        found = np.concatenate(pairs)
        by = np.lexsort((found[:, 1], found[:, 0]))
        found = found[by]
        found = found[np.r_[True, (found[1:] != found[:-1]).any(axis=1)]] if len(found) else found
        late = np.repeat(sizes > SMALL_GROUP, sizes)
        blobs = [_pack(gram[late].astype("<u4"), (gram[late] >> 32).astype("u1"), node[late], n[late].astype("<i4"), at[late].astype("<i4"))] if late.any() else []
        a, b = (pa.concat_arrays([pa.array(found[:, i]), pa.nulls(len(blobs), pa.int64())]) for i in (0, 1))
        return pa.table({"a": a, "b": b, "entries": pa.concat_arrays([pa.nulls(len(found), pa.binary()), pa.array(blobs, pa.binary())])})

    return packed.groupBy("bucket").applyInArrow(kernel, "a long, b long, entries binary")


def _unpacked(entries: DataFrame) -> DataFrame:
    """(gram, node, n, at) of packed entries."""

    def spread(rows: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in rows:
            for raw in batch.column(0).to_pylist():
                low, high, *rest = _unpack(raw, _ENTRY)
                yield pa.RecordBatch.from_arrays([pa.array(high.astype(np.int64) << 32 | low), *map(pa.array, rest)], names=["gram", "node", "n", "at"])

    flat = entries.select("entries").mapInArrow(spread, "gram long, node long, n int, at int")
    return flat.groupBy("gram", "node").agg(F.min("n").alias("n"), F.min("at").alias("at"))


def stars(large: DataFrame) -> DataFrame:
    """(a, b): each member of a large group with one of like length; one pair a member.

    That one is the member with fewest shingles rarer than the group's. Of a family of near copies, whose edits
    make rare shingles, it is the one with fewest edits, which most others link with.
    """
    need = F.expr(f"({PERCENT} * (n + c.n) + {99 + PERCENT}) div {100 + PERCENT}")
    passes = (F.least("n", "c.n") * 100 >= F.greatest(F.col("n"), F.col("c.n")) * PERCENT) & (F.least(F.col("n") - F.col("at"), F.col("c.n") - F.col("c.at")) >= need)
    banded = large.withColumn("band", F.floor(F.log("n") / float(np.log(100 / PERCENT))).cast("int"))
    centre = banded.groupBy("gram", "band").agg(F.min(F.struct("at", "node", "n")).alias("c"))
    return banded.join(centre, ["gram", "band"]).where("node <> c.node").where(passes).groupBy(F.col("node").alias("b")).agg(F.min(F.struct("c.at", "c.node")).alias("c")).select(F.col("c.node").alias("a"), "b")


def _folded(counts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Class counts in 8 and in 64 classes (zero where a set is too small for those), and sets without a bound."""
    few, many, open_ = np.zeros((len(counts), 8), dtype=np.int32), np.zeros((len(counts), 64), dtype=np.int32), np.zeros(len(counts), dtype=bool)
    for i, raw in enumerate(counts):
        c = np.frombuffer(raw, np.uint8)
        open_[i] = c.max(initial=0) == 255
        few[i] = c.reshape(8, -1).sum(axis=1)
        if len(c) >= 64:
            many[i] = c.reshape(64, -1).sum(axis=1)
    return few, many, open_


def _fine(counts: list[bytes]) -> tuple[np.ndarray, dict[int, np.ndarray]]:
    """Number of classes of each row, and for every such number the counts of the rows that have as many or more, folded to it."""
    length = np.array([len(raw) for raw in counts], dtype=np.int64)
    held = {}
    for size in np.unique(length).tolist():
        fold = held[size] = np.zeros((len(counts), size), dtype=np.uint16)
        for i in np.flatnonzero(length >= size):
            fold[i] = np.frombuffer(counts[i], np.uint8).reshape(size, -1).sum(axis=1, dtype=np.uint16)
    return length, held


def _block_pairs(t: dict[str, np.ndarray]) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(rows, rows, bound) of one block that pass every filter, are in different components and not tried.

    Rows of the block's minor side (``side`` 0) meet its other rows (1) and, once, one another.
    """
    every = np.arange(len(t["node"]))
    for i in np.flatnonzero(t["side"] == 0):
        js = every[(t["side"] == 1) | ((every > i) if t["alone"] else False)]
        js = js[(t["root"][js] != t["root"][i]) & (t["skip"][js] != t["node"][i]) & (t["node"][js] != t["skip"][i])]
        js = js[_passes(t["n"][i], t["at"][i], t["n"][js], t["at"][js])]
        share = np.ones(len(js))
        for name in ("few", "many"):
            sized = t[name][js].any(axis=1) & t[name][i].any() & ~t["open"][js] & ~t["open"][i]
            bound = np.minimum(t[name][i], t[name][js]).sum(axis=1) / (t["n"][i] + t["n"][js])
            share = np.where(sized, np.minimum(share, bound), share)
            ok = (100 + PERCENT) * share >= PERCENT - 1e-9
            js, share = js[ok], share[ok]
        size = np.minimum(t["length"][i], t["length"][js])
        for k in np.unique(size).tolist():  # what is left, by all classes
            w = np.flatnonzero((size == k) & ~t["open"][js] & ~t["open"][i])
            share[w] = np.minimum(share[w], np.minimum(t["fine"][k][i], t["fine"][k][js[w]]).sum(axis=1) / (t["n"][i] + t["n"][js[w]]))
        ok = (100 + PERCENT) * share >= PERCENT - 1e-9
        js, share = js[ok], share[ok]
        if len(js):
            yield np.full(len(js), i), js, share


def _forest(x: np.ndarray, y: np.ndarray, share: np.ndarray, root: np.ndarray) -> np.ndarray:
    """Which of the pairs join all components that the pairs join, those of greatest bound first; fewer than the components."""
    parent = {r: r for r in np.unique(np.r_[root[x], root[y]]).tolist()}

    def top(r: int) -> int:
        while parent[r] != r:
            parent[r] = r = parent[parent[r]]
        return r

    kept, most = [], len(parent) - 1
    for k in np.lexsort((y, x, -share)).tolist():
        a, b = top(int(root[x[k]])), top(int(root[y[k]]))
        if a != b:
            parent[a] = b
            kept.append(k)
            if len(kept) == most:
                break
    return np.array(kept, dtype=np.int64)


def late_candidates(large: DataFrame, roots: DataFrame, held: DataFrame, tried: DataFrame, best: bool) -> DataFrame:
    """(a, b): pairs of large groups whose members are still in different components and that were not tried.

    A group whose members are all in one component is done. Of others, members outside the largest
    component (minor) are dealt to blocks, and each such block meets every block of the group. With
    ``best`` only a forest over the components of each pair of blocks is made, of greatest bounds
    first: where its pairs link, the others need no look. ``tried`` has one pair (a, b) a member ``b``.
    """
    rooted = large.join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    sized = rooted.groupBy("gram", "root").agg(F.count("*").alias("m"))
    groups = sized.groupBy("gram").agg(F.max(F.struct("m", "root")).alias("top"), F.sum("m").alias("all")).where("top.m < all")
    groups = groups.select("gram", F.col("top.root").alias("major"), F.ceil(F.col("top.m") / GROUP_BLOCK).cast("int").alias("majors"), F.ceil((F.col("all") - F.col("top.m")) / GROUP_BLOCK).cast("int").alias("minors"))
    members = rooted.join(groups, "gram").join(held.select("node", "classes"), "node").join(tried.select(F.col("b").alias("node"), F.col("a").alias("skip")), "node", "left").withColumn("skip", F.coalesce("skip", "node"))
    # blocks are numbered minors first; block pair (i, j) has i minor and i <= j
    minor = F.col("root") != F.col("major")
    mine = F.when(minor, F.pmod(F.xxhash64("node"), F.col("minors"))).otherwise(F.col("minors") + F.pmod(F.xxhash64("node"), F.col("majors"))).cast("int")
    last = F.when(minor, F.col("minors") + F.col("majors")).otherwise(F.col("minors"))
    met = members.withColumn("mine", mine).withColumn("other", F.explode(F.sequence(F.lit(0), (last - 1).cast("int"))))
    dealt = met.select("gram", F.least("mine", "other").alias("i"), F.greatest("mine", "other").alias("j"), "mine", "node", "n", "at", "root", "skip", "classes")

    def kernel(group: pa.Table) -> pa.Table:
        t = {c: np.asarray(group.column(c)).astype(np.int64) for c in ("i", "j", "mine", "node", "n", "at", "root", "skip")}
        counts = group.column("classes").to_pylist()
        t["few"], t["many"], t["open"] = _folded(counts)
        t["length"], t["fine"] = _fine(counts)
        t["side"], t["alone"] = (t["mine"] != t["i"]).astype(np.int8), len(t["i"]) > 0 and t["i"][0] == t["j"][0]
        found = list(_block_pairs(t))
        x, y, share = (np.concatenate([f[k] for f in found]) if found else np.zeros(0, dtype=np.int64) for k in range(3))
        if best:
            first = _forest(x, y, share, t["root"])
            x, y = x[first], y[first]
        return pa.table({"x": pa.array(t["node"][x]), "y": pa.array(t["node"][y])})

    # a number of partitions of its own: comparing takes time by pairs, and bytes say nothing about those
    dealt = dealt.repartition(int(large.sparkSession.conf.get("spark.sql.shuffle.partitions", "200")), "gram", "i", "j")
    pairs = dealt.groupBy("gram", "i", "j").applyInArrow(kernel, "x long, y long")
    return pairs.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()


def sets_of(wanted: DataFrame, docs: DataFrame) -> DataFrame:
    """(node, n, classes, shingles) of the wanted nodes (node, row), from one pass over the texts.

    Few wanted rows are broadcast; many are found by a bitmap of fixed size over row keys, which lets some
    others through and never drops a wanted one; the join that follows takes those out.
    """
    texts = docs.select("row", F.col("text").cast("binary").alias("text"))
    if wanted.count() <= BROADCAST_NODES:
        texts, bitmap = texts.join(F.broadcast(wanted.select("row")), "row", "left_semi"), None
    else:
        place = F.pmod("row", F.lit(1 << FILTER_BITS))
        bits = wanted.select(place.alias("h")).groupBy(F.floor(F.col("h") / 32768).cast("long").alias("k")).agg(F.bitmap_construct_agg((F.col("h") % 32768).cast("int")).alias("bits")).collect()
        marks = np.zeros(1 << (FILTER_BITS - 3), dtype=np.uint8)
        for r in bits:
            marks[r["k"] * 4096 : (r["k"] + 1) * 4096] = np.frombuffer(bytes(r["bits"]), dtype=np.uint8)
        bitmap = docs.sparkSession.sparkContext.broadcast(marks)

    def kernel(rows: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        relieve()
        given: set[int] = set()  # equal sets leave a task once
        for batch in byte_slices(rows, 1, CHUNK):
            if bitmap is not None:
                h = np.asarray(batch.column(0)) % (1 << FILTER_BITS)
                batch = batch.filter(pa.array((bitmap.value[h >> 3] >> (h & 7).astype(np.uint8)) & 1 == 1))
            flat, begin = shingle_sets(batch.column(1))
            out: list[list] = [[], [], [], []]
            for node, a, b in zip(set_keys(flat, begin).tolist(), begin[:-1].tolist(), begin[1:].tolist()):
                if b > a and node not in given:
                    given.add(node)
                    for column, value in zip(out, (node, b - a, class_counts(flat[a:b]), flat[a:b].tobytes())):
                        column.append(value)
            if len(given) > 500_000:
                given.clear()
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, (pa.int64(), pa.int32(), pa.binary(), pa.binary()))], names=["node", "n", "classes", "shingles"])

    made = texts.mapInArrow(kernel, "node long, n int, classes binary, shingles binary")
    if bitmap is not None:
        made = made.join(wanted.select("node"), "node", "left_semi")
    made = materialize(made, "jaccard-sets")
    # sets are wide: only where rows are repeated across tasks are they put in order once more
    return made if made.count() == wanted.count() else materialize(made.dropDuplicates(["node"]), "jaccard-sets")


def verified(pairs: DataFrame, held: DataFrame) -> DataFrame:
    """The pairs (a, b) whose sets overlap enough.

    A node with many partners has them dealt to several tasks by the size of their sets; its own set goes
    once to each of those.
    """
    side = held.select("node", "n", "classes")
    both = pairs.join(side.select(F.col("node").alias("a"), F.col("n").alias("na"), F.col("classes").alias("ca")), "a").join(side.select(F.col("node").alias("b"), F.col("n").alias("nb"), F.col("classes").alias("cb")), "b")

    def suffix(rows: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in rows:
            a, b, na, nb, ca, cb = (batch.column(batch.schema.get_field_index(c)) for c in ("a", "b", "na", "nb", "ca", "cb"))
            sides = zip(ca.to_pylist(), cb.to_pylist(), na.to_pylist(), nb.to_pylist())
            ok = pa.array([(100 + PERCENT) * most_common(x, y, n, m) >= PERCENT * (n + m) for x, y, n, m in sides], pa.bool_())
            yield pa.RecordBatch.from_arrays([a.filter(ok), b.filter(ok), nb.filter(ok)], names=["a", "b", "nb"])

    left = materialize(both.mapInArrow(suffix, "a long, b long, nb int"), "jaccard-pairs")
    tasks = left.groupBy("a").agg(F.ceil(F.sum(F.col("nb").cast("long")) / VERIFY_SHINGLES).cast("int").alias("tasks"))
    dealt = left.join(tasks, "a").select("a", F.pmod(F.xxhash64("b"), "tasks").cast("int").alias("salt"), F.col("b").alias("node"))
    needed = materialize(dealt.unionByName(dealt.select("a", "salt", F.col("a").alias("node")).distinct()), "jaccard-needed")
    if needed.count() <= BROADCAST_PAIRS:  # three numbers a row; the sets then stay where they are until dealt
        needed = F.broadcast(needed)
    rows = held.select("node", "shingles").join(needed, "node")

    def check(group: pa.Table) -> pa.Table:
        nodes, sets = group.column("node").to_pylist(), group.column("shingles")
        a = group.column("a")[0].as_py()
        centre = np.frombuffer(sets[nodes.index(a)].as_py(), np.uint64)
        linked = []
        for i, b in enumerate(nodes):
            if b != a:
                other = np.frombuffer(sets[i].as_py(), np.uint64)
                at = np.minimum(np.searchsorted(centre, other), len(centre) - 1)
                common = int((centre[at] == other).sum())
                if 100 * common >= PERCENT * (len(centre) + len(other) - common):
                    linked.append(b)
        return pa.table({"a": pa.array([a] * len(linked), pa.int64()), "b": pa.array(linked, pa.int64())})

    return rows.groupBy("a", "salt").applyInArrow(check, "a long, b long")


def row_key(id_col: str, text_col: str) -> Column:
    """What tells rows apart: a hash of id and text."""
    return F.xxhash64(F.col(id_col).cast("long"), F.col(text_col).cast("string"))


def linked_rows(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, row, n_shingles, component_id, chosen) of every document; ``chosen`` is the key of the row
    that stands for the component, null where a text has no shingle."""
    spark = docs.sparkSession
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"), row_key(id_col, text_col).alias("row"))
    summary = materialize(summarised(docs), "jaccard-summary")
    documents = summary.where("cells is null").select("doc_id", "row", "n", "node")
    nodes = documents.where("node is not null").groupBy("node").agg(F.min("n").alias("n"), F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row")).alias("first"))
    nodes = materialize(nodes.withColumn("row", F.col("first.row")), "jaccard-nodes")
    classes, hot = frequency_classes(summary)
    order = spark.sparkContext.broadcast(classes)
    entries = nodes.agg(F.sum(F.col("n") - F.floor((PERCENT * F.col("n") + 99) / 100) + 1)).first()[0] or 0
    buckets = max(int(spark.conf.get("spark.sql.shuffle.partitions", "200")), -(-int(entries) // BUCKET_ENTRIES))
    found = materialize(first_candidates(prefixes(docs, order, hot, buckets)), "jaccard-candidates")
    order.unpersist()
    large = materialize(_unpacked(found.where("entries is not null")), "jaccard-large")
    star = materialize(stars(large), "jaccard-stars")
    first = materialize(found.where("a is not null").select("a", "b").unionByName(star).distinct(), "jaccard-first")
    wanted = first.select(F.col("a").alias("node")).unionByName(first.select(F.col("b").alias("node"))).unionByName(large.select("node")).distinct()
    held = sets_of(materialize(wanted.join(nodes.select("node", "row"), "node"), "jaccard-wanted"), docs)
    links = materialize(verified(first, held), "jaccard-links")
    roots = connected_components(links)
    tried = first
    for best in (True, False):
        late = materialize(late_candidates(large, roots, held, star, best).join(tried, ["a", "b"], "left_anti"), "jaccard-late")
        if not late.limit(1).count():
            continue  # what was best may all have been tried in small groups
        tried = tried.unionByName(late)
        links = links.unionByName(materialize(verified(late, held), "jaccard-links"))
        roots = connected_components(links)
    placed = nodes.select("node", "first").join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    least = placed.groupBy("root").agg(F.min("first").alias("first"))
    component = placed.select("node", "root").join(least, "root").select("node", F.col("first.doc_id").alias("component_id"), F.col("first.row").alias("chosen"))
    out = documents.select("doc_id", "row", F.col("n").cast("long").alias("n_shingles"), "node").join(component, "node", "left")
    return out.select("doc_id", "row", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"), "chosen")


def link_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_shingles, component_id) of every document."""
    return linked_rows(docs, id_col, text_col).select("doc_id", "n_shingles", "component_id")


def keep_one_per_component(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` without those that another row stands for: one row of each component stays, that of
    the least id, and every row whose text links with nothing; ids do not matter otherwise."""
    linked = materialize(linked_rows(docs, id_col, text_col).where("chosen is not null").select("row", "chosen"), "jaccard-components")
    row, one = fresh_name(docs, "row"), fresh_name(docs, "one")
    keyed = docs.withColumn(row, row_key(id_col, text_col))
    kept = keyed.join(linked.where("row <> chosen").select(F.col("row").alias(row)).distinct(), row, "left_anti")
    repeated = materialize(linked.where("row = chosen").groupBy("row").count().where("count > 1").select(F.col("row").alias(row)), "jaccard-repeated")
    names = [F.col(f"`{c}`") for c in docs.columns]
    if not repeated.limit(1).count():
        return kept.select(*names)
    alike = kept.join(repeated, row, "left_semi").groupBy(row).agg(F.min_by(F.struct(*names), F.xxhash64(*names)).alias(one))
    return kept.join(repeated, row, "left_anti").select(*names).unionByName(alike.select(f"{one}.*"))


def op10_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shingle count and component of every document."""
    return link_documents(table(spark, sf_dir, "documents"))
