"""Removal of repeated byte strings by prefix-free parsing of the corpus.

Every byte that lies in a ``LENGTH``-byte string which also starts earlier (a lesser id, or earlier
in the same document) is removed; strings never cross documents and are judged on the input.

*Triggers.* A rolling hash over ``TRIGGER`` bytes is taken at every position. A position is a
trigger when it holds the least hash of some ``LENGTH``-byte window (the leftmost one on ties), so
every window contains a trigger and equal windows have theirs at the same place.
*Phrases.* All windows that share a trigger form one phrase, the text from the first such window to
the end of the last. Phrases overlap by more than a trigger, none is a proper prefix of another at
its trigger, and every window lies in exactly one.
*Dictionary and parse.* A document is the sequence of its phrases, the parse; equal phrases are one
dictionary entry (inside a block by their bytes, between blocks by 112 bits of fingerprint). As every
window lies in one phrase, the suffix array of the parse is needed to the depth of one phrase only:
the places of each phrase in order of the corpus. All but the earliest are repeats as a whole.
What is left are suffixes of *different* phrases, and equal windows have equal triggers. Phrases
whose trigger has several go to one place with their bytes; there the suffix array of the dictionary is
built by doubling of ranks from 8 to 64 and on to ``LENGTH`` bytes, in byte order, with equal suffixes
in order of the corpus. Its common prefixes of ``LENGTH`` bytes are the repeats; bytes decide.

The corpus is held in blocks of ``BLOCK_BYTES`` of text. Within a block equal phrases collapse before
anything is shuffled, so a phrase that fills a third of the corpus costs one entry per block. A trigger
with more than ``HOT`` phrases (a passage after which thousands of texts part ways) would gather in one
task: its windows are spread one by one, by fingerprints of 96 bits, and only there bytes are
not compared again. Blocks send packed columns to buckets and get back flags.

Defined cases: null and empty texts have no bytes, nothing removed and the digest of no bytes;
texts under ``LENGTH`` bytes keep all; of rows that share an id the order of the blocks decides
which is earlier; repeated rows keep the first copy; an empty table gives no rows; extra columns of any
name play no part. A very long text is one block, whose columns take some 70 bytes for each of its own.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import materialize, mix64, pieces, table

LENGTH, TRIGGER = 100, 32
#: Text of one block, text handled at a time inside it (so that columns stay in cache), entries of a bucket.
BLOCK_BYTES, CHUNK_BYTES, BUCKET_ENTRIES = 4_000_000, 60_000, 1_000_000
#: Phrases of one trigger that are compared in one place, bytes of phrases sorted at a time, text per partition.
HOT, SORT_BYTES, PART_BYTES = 4096, 2_000_000, 64_000_000

_SPAN = LENGTH - TRIGGER + 1
_BYTE = np.random.default_rng(21).integers(1, 1 << 63, 256, dtype=np.uint64)
_OTHER = np.random.default_rng(23).integers(1, 1 << 63, 256, dtype=np.uint64)
_STEP = np.random.default_rng(22).integers(1, 1 << 63, 16, dtype=np.uint64) | np.uint64(1)
_CODEC = pa.Codec("zstd", 1)
NONE, REPEAT, COMPARE, SPREAD = 0, 1, 2, 3
_ONE = np.uint64(1 << 63)  # marks the fingerprint of a trigger's only phrase; without it the number is a count


def _squeeze(raw: bytes) -> bytes:
    return len(raw).to_bytes(8, "little") + _CODEC.compress(raw, asbytes=True)


def _expand(raw: bytes) -> bytes:
    return _CODEC.decompress(raw[8:], int.from_bytes(raw[:8], "little"), asbytes=True)


def _columns(*arrays: np.ndarray) -> bytes:
    return _squeeze(b"".join(np.ascontiguousarray(a).tobytes() for a in arrays))


def into_blocks(docs: DataFrame, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """(block, n_docs, n_bytes, body): documents in order of id inside blocks, whole texts compressed."""

    def kernel(rows: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        task, made = TaskContext.get().partitionId(), 0
        held: list[tuple[int, bytes]] = []
        size = 0

        def flush() -> pa.RecordBatch:
            held.sort(key=lambda d: d[0])
            ids = np.array([d[0] for d in held], dtype=np.int64)
            ends = np.cumsum([len(d[1]) for d in held], dtype=np.int64)
            body = _squeeze(len(held).to_bytes(8, "little") + ids.tobytes() + ends.tobytes() + b"".join(d[1] for d in held))
            return pa.RecordBatch.from_arrays([pa.array([(task << 24) + made], pa.int64()), pa.array([len(held)], pa.int64()), pa.array([size], pa.int64()), pa.array([body], pa.binary())], names=["block", "n_docs", "n_bytes", "body"])

        for batch in pieces(rows):
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                raw = (text or "").encode("utf-8", "surrogatepass")
                held.append((doc_id, raw))
                size += len(raw)
                if size >= block_bytes:
                    yield flush()
                    held, size, made = [], 0, made + 1
        if held:
            yield flush()

    return docs.mapInArrow(kernel, "block long, n_docs long, n_bytes long, body binary")


def open_block(body: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Ids, ends and the bytes of a block."""
    raw = _expand(body)
    n = int.from_bytes(raw[:8], "little")
    ids = np.frombuffer(raw, np.int64, n, 8)
    ends = np.frombuffer(raw, np.int64, n, 8 + 8 * n)
    return ids, ends, np.frombuffer(raw, np.uint8, offset=8 + 16 * n)


def _rolled(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Fingerprints of the TRIGGER- and the LENGTH-byte string at every position, by doubling."""
    at = {1: _BYTE[data]}
    for level, n in enumerate((2, 4, 8, 16, 32, 64)):
        half = at[n // 2]
        full = half * _STEP[level]
        full[: -(n // 2)] += half[n // 2 :]
        at[n] = full
    windows = at[64][: len(data) - LENGTH + 1] * _STEP[8] + at[32][64 : len(data) - LENGTH + 65] * _STEP[9] + at[4][96 : len(data) - LENGTH + 97] * _STEP[10]
    return mix64(at[TRIGGER]), mix64(windows)


def _least_places(hashes: np.ndarray, n: int) -> np.ndarray:
    """Place of the leftmost least hash among the _SPAN positions from each of the first ``n``."""
    bits = np.uint64(30)  # the same for every text, or equal windows could choose different triggers
    low = (hashes >> bits << bits) | np.arange(len(hashes), dtype=np.uint64)
    width = 1
    while 2 * width <= _SPAN:
        low = np.minimum(low[:-width], low[width:])
        width *= 2
    rest = _SPAN - width
    low = np.minimum(low[: len(low) - rest], low[rest:]) if rest else low
    return (low[:n] & ((np.uint64(1) << bits) - np.uint64(1))).astype(np.int64)


def _runs(begin: np.ndarray, size: np.ndarray) -> np.ndarray:
    """begin[0], begin[0] + 1, ... size[0] of them, then those from begin[1], and so on."""
    return np.repeat(begin - (np.cumsum(size) - size), size) + np.arange(int(size.sum()), dtype=np.int64)


def _dense(key: np.ndarray) -> np.ndarray:
    """Ranks of keys from 0, equal ones alike."""
    order = np.argsort(key)
    ranked = key[order]
    out = np.empty(len(key), dtype=np.uint64)
    out[order] = np.cumsum(np.r_[False, ranked[1:] != ranked[:-1]]).astype(np.uint64)
    return out


def suffix_array(text: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The suffixes of ``text`` at the places ``at`` in order of their first ``LENGTH`` bytes.

    Returns their order (ties as in ``at``) and whether each has all ``LENGTH`` bytes in common with
    the one before it. Every suffix asked for has that many bytes.
    """
    n = len(text)
    rank = np.zeros(n + 64, dtype=np.uint64)
    rank[:n] = text
    for half in (1, 2, 4):  # the first eight bytes as a number
        rank[: -half] = (rank[: -half] << np.uint64(8 * half)) | rank[half:]
    rank = _dense(rank)
    for half in (8, 16, 32):
        rank = _dense((rank[: -half] << np.uint64(32)) | rank[half:])
    key = (rank[at] << np.uint64(32)) | rank[at + LENGTH - 64]
    order = np.argsort(key, kind="stable")
    ranked = key[order]
    return order, np.r_[False, ranked[1:] == ranked[:-1]] if len(at) else np.zeros(0, dtype=bool)


class Parse:
    """Phrases of a block: trigger and phrase fingerprints, document, first window and windows of each.

    ``window`` holds the fingerprints of all windows of the block, ``start`` their byte places.
    """

    def __init__(self, ids: np.ndarray, ends: np.ndarray, data: np.ndarray):
        self.ids, self.ends, self.data = ids, ends, data
        begins = np.r_[0, ends[:-1]]
        long_docs = np.flatnonzero(ends - begins >= LENGTH)
        parts: list[tuple] = []
        windows: list[np.ndarray] = []
        starts: list[np.ndarray] = []
        done, i = 0, 0
        while i < len(long_docs):
            j, size = i, 0
            while j < len(long_docs) and (j == i or size + ends[long_docs[j]] - begins[long_docs[j]] <= CHUNK_BYTES):
                size += ends[long_docs[j]] - begins[long_docs[j]]
                j += 1
            docs = long_docs[i:j]
            i = j
            a, b = int(begins[docs[0]]), int(ends[docs[-1]])
            # short documents between long ones are passed over: their windows are masked out
            h, w = _rolled(data[a:b])
            place = _least_places(h, len(w))
            inside = np.zeros(len(w) + 1, dtype=np.int32)
            np.add.at(inside, begins[docs] - a, 1)
            np.add.at(inside, ends[docs] - LENGTH + 1 - a, -1)
            ok = np.flatnonzero(np.cumsum(inside[:-1]) > 0)
            place, w = place[ok], w[ok]
            new = np.flatnonzero(np.r_[True, (np.diff(place) != 0) | (np.diff(ok) != 1)])
            count = np.diff(np.r_[new, len(ok)])
            trigger = h[place[new]]
            phrase = mix64(w[new] * _STEP[11] + w[new + count - 1] * _STEP[12] + count.astype(np.uint64) * _STEP[13])
            doc = docs[np.searchsorted(ends[docs], ok[new] + a, side="right")]
            parts.append((trigger, phrase, doc, new + done, count))
            windows.append(w)
            starts.append(ok + a)
            done += len(ok)
        join = lambda k, kind: np.concatenate([p[k] for p in parts]) if parts else np.zeros(0, dtype=kind)
        self.trigger, self.phrase = join(0, np.uint64) & np.uint64(0xFFFFFFFFFFFF), join(1, np.uint64)
        self.doc, self.first, self.count = join(2, np.int64), join(3, np.int64), join(4, np.int64)
        self.window = np.concatenate(windows) if windows else np.zeros(0, dtype=np.uint64)
        self.start = np.concatenate(starts) if starts else np.zeros(0, dtype=np.int64)

    def begin(self, chosen: np.ndarray) -> np.ndarray:
        """Byte places of phrases, each of its windows and ``LENGTH`` - 1 bytes long."""
        return self.start[self.first[chosen]]

    def _equal(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Whether pairs of phrases have the same bytes."""
        same = self.count[left] == self.count[right]
        at = np.flatnonzero(same)
        for some in np.array_split(at, len(at) // 20_000 + 1):
            size = self.count[left[some]] + LENGTH - 1
            differ = self.data[_runs(self.begin(left[some]), size)] != self.data[_runs(self.begin(right[some]), size)]
            if len(some):
                same[some] = ~np.logical_or.reduceat(differ, np.cumsum(size) - size)
        return same

    def dictionary(self) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """State of every phrase inside this block, the entries to send and each phrase's entry.

        The state is REPEAT for later copies of a dictionary entry, COMPARE for entries whose trigger
        has several here, else NONE. Of each trigger one entry is sent: its first phrase, with its fingerprint,
        or their number where there are several. Blocks are in order of id, so first means earlier.
        """
        state = np.zeros(len(self.trigger), dtype=np.int8)
        if not len(state):
            none = np.zeros(0, dtype=np.int64)
            return state, none, none.astype(np.uint64), none
        order = np.lexsort((np.arange(len(state)), self.phrase, self.trigger))
        t, p = self.trigger[order], self.phrase[order]
        same_t = np.r_[False, t[1:] == t[:-1]]
        same = same_t & np.r_[False, p[1:] == p[:-1]]
        likely = np.flatnonzero(same)
        same[likely] = self._equal(order[likely - 1], order[likely])
        state[order[same]] = REPEAT
        group = np.cumsum(~same_t) - 1
        entries = np.bincount(group[~same], minlength=group[-1] + 1)
        several = entries > 1
        state[order[~same & several[group]]] = COMPARE
        heads = np.flatnonzero(~same_t)
        # the earliest phrase of every trigger stands for it
        lead = np.minimum.reduceat(order, heads)
        sent = np.where(several, entries.astype(np.uint64), p[heads] | _ONE)
        by_place = np.argsort(lead)
        entry = np.empty(len(state), dtype=np.int64)
        entry[order] = np.argsort(by_place)[group]
        return state, lead[by_place], sent[by_place], entry

    def suffixes(self, state: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Windows of the phrases to SPREAD: which repeat inside the block, the first of each kind, and its document."""
        chosen = np.flatnonzero(state == SPREAD)
        counts = self.count[chosen]
        at = _runs(self.first[chosen], counts)
        order = np.argsort(self.window[at], kind="stable")
        ranked = self.window[at][order]
        again = np.r_[False, ranked[1:] == ranked[:-1]] if len(at) else np.zeros(0, dtype=bool)
        firsts = np.sort(at[order[~again]])
        return at[order[again]], firsts, np.repeat(self.doc[chosen], counts)[np.searchsorted(at, firsts)] if len(at) else np.zeros(0, dtype=np.int64)


def _send(block: int, buckets: int, key: np.ndarray, extra: np.ndarray, doc: np.ndarray, ids: np.ndarray) -> tuple[list, list, list]:
    """Entries of a block by bucket of their key, packed in order of place."""
    bucket = (key % np.uint64(buckets)).astype(np.int64)
    order = np.argsort(bucket, kind="stable")
    cut = np.r_[0, np.flatnonzero(np.diff(bucket[order])) + 1, len(order)] if len(order) else np.zeros(1, dtype=np.int64)
    numbers, blobs = [], []
    for a, b in zip(cut[:-1], cut[1:]):
        part = order[a:b]
        present, local = np.unique(doc[part], return_inverse=True)
        head = np.array([len(part), len(present), extra.dtype.itemsize], dtype=np.int64)
        six = key[part].astype("<u8").view(np.uint8).reshape(-1, 8)[:, :6] if extra.dtype.itemsize == 8 else key[part]
        blobs.append(_columns(head, ids[present], local.astype("<u4").view(np.uint8).reshape(-1, 4).T, six, extra[part]))
        numbers.append(int(bucket[order[a]]))
    return [block] * len(numbers), numbers, blobs


def _receive(raw: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Keys, extras and document ids of one packed column set."""
    data = _expand(raw)
    n, m, width = np.frombuffer(data, np.int64, 3).tolist()
    at = 24
    ids = np.frombuffer(data, np.int64, m, at)
    at += 8 * m
    local = np.ascontiguousarray(np.frombuffer(data, np.uint8, 4 * n, at).reshape(4, n).T).view("<u4").ravel()
    at += 4 * n
    if width == 8:
        key = np.zeros((n, 8), dtype=np.uint8)
        key[:, :6] = np.frombuffer(data, np.uint8, 6 * n, at).reshape(n, 6)
        key, at = key.view("<u8").ravel(), at + 6 * n
    else:
        key, at = np.frombuffer(data, np.uint64, n, at), at + 8 * n
    return key, np.frombuffer(data, np.dtype(f"<u{width}"), n, at), ids[local]


def _send_phrases(block: int, buckets: int, parse: Parse, chosen: np.ndarray) -> tuple[list, list, list]:
    """Phrases with their bytes by bucket of their trigger, in order of place."""
    bucket = (parse.trigger[chosen] % np.uint64(buckets)).astype(np.int64)
    order = np.argsort(bucket, kind="stable")
    cut = np.r_[0, np.flatnonzero(np.diff(bucket[order])) + 1, len(order)] if len(order) else np.zeros(1, dtype=np.int64)
    numbers, blobs = [], []
    for a, b in zip(cut[:-1], cut[1:]):
        part = chosen[order[a:b]]
        present, local = np.unique(parse.doc[part], return_inverse=True)
        count = parse.count[part]
        text = parse.data[_runs(parse.begin(part), count + LENGTH - 1)]
        some = (parse.trigger[part] // np.uint64(buckets) % np.uint64(256)).astype(np.uint8)
        blobs.append(_columns(np.array([len(part), len(present)], dtype=np.int64), parse.ids[present], local.astype("<u4"), some, count.astype(np.uint8), text))
        numbers.append(2 * int(bucket[order[a]]))
    return [block] * len(numbers), numbers, blobs


def _receive_phrases(raw: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Document ids, part of the bucket, number of windows and the bytes of phrases."""
    data = _expand(raw)
    n, m = np.frombuffer(data, np.int64, 2).tolist()
    ids = np.frombuffer(data, np.int64, m, 16)
    at = 16 + 8 * m
    local, some = np.frombuffer(data, "<u4", n, at), np.frombuffer(data, np.uint8, n, at + 4 * n)
    count = np.frombuffer(data, np.uint8, n, at + 5 * n).astype(np.int64)
    return ids[local], some, count, np.frombuffer(data, np.uint8, offset=at + 6 * n)


def _order_dictionary(group: pa.Table) -> pa.Table:
    """Suffix array of a bucket's phrases, a part of its triggers at a time: one flag per window."""
    blocks, buckets = group.column("block").to_pylist(), group.column("bucket").to_pylist()
    parts = [_receive_phrases(x) for x in group.column("entries").to_pylist()]
    doc, some, count, text = (np.concatenate([p[i] for p in parts]) for i in range(4))
    size = count + LENGTH - 1
    begin, window = np.cumsum(size) - size, np.cumsum(count) - count
    phrases = [len(p[0]) for p in parts]
    # in order of the corpus inside each part, so that the first of equal suffixes is the earliest
    order = np.lexsort((np.repeat(np.array(blocks, dtype=np.int64), phrases), doc, some))
    ends = np.r_[np.flatnonzero(np.diff(some[order])) + 1, len(order)]
    bytes_to = np.cumsum(size[order])
    gone = np.zeros(int(count.sum()), dtype=bool)
    a = 0
    for i, b in enumerate(ends):
        if i + 1 < len(ends) and bytes_to[ends[i + 1] - 1] - (bytes_to[a - 1] if a else 0) <= SORT_BYTES:
            continue
        chosen = order[a:b]
        starts = np.cumsum(size[chosen]) - size[chosen]
        ranked, same = suffix_array(text[_runs(begin[chosen], size[chosen])], _runs(starts, count[chosen]))
        gone[_runs(window[chosen], count[chosen])[ranked[same]]] = True
        a = int(b)
    stops = np.cumsum([int(p[2].sum()) for p in parts])
    made = [gone[e - int(p[2].sum()) : e] for e, p in zip(stops, parts)]
    keep = [i for i, m in enumerate(made) if m.any()]
    return pa.table({"block": pa.array([blocks[i] for i in keep], pa.int64()), "bucket": pa.array([buckets[i] for i in keep], pa.int64()), "flags": pa.array([_squeeze(np.packbits(made[i]).tobytes()) for i in keep], pa.binary())})


_PACKED = "block long, bucket long, entries binary"
_FLAGS = "block long, bucket long, flags binary"


def _batch(block: list, bucket: list, blobs: list, last: str) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(block, pa.int64()), pa.array(bucket, pa.int64()), pa.array(blobs, pa.binary())], names=["block", "bucket", last])


def _judge(hot: int | None):
    """Kernel of a bucket of triggers (``hot``: phrases that one place may compare) or of windows (None): one flag per entry.

    Entries are in order of (key, id, block). A trigger with one phrase has REPEAT for all but its earliest
    entry, one with several has COMPARE throughout, or SPREAD if they are too many. Of windows, equal key
    and extra is one string and all but the earliest are REPEAT.
    """

    def kernel(group: pa.Table) -> pa.Table:
        blocks, buckets = group.column("block").to_pylist(), group.column("bucket").to_pylist()
        parts = [_receive(x) for x in group.column("entries").to_pylist()]
        key, extra, doc = (np.concatenate([p[i] for p in parts]) for i in range(3))
        size = [len(p[0]) for p in parts]
        block = np.repeat(np.array(blocks, dtype=np.int64), size)
        order = np.lexsort((block, doc, extra, key) if hot is None else (block, doc, key))
        k, x = key[order], extra[order]
        new = np.r_[True, (k[1:] != k[:-1]) | (x[1:] != x[:-1])] if hot is None else np.r_[True, k[1:] != k[:-1]]
        flags = np.zeros(len(k), dtype=np.uint8)
        flags[order[~new]] = REPEAT
        if hot is not None:
            heads = np.flatnonzero(new)
            least, alone = np.minimum.reduceat(x, heads), np.diff(np.r_[heads, len(k)]) == 1
            mixed = ((least != np.maximum.reduceat(x, heads)) | (least < _ONE)) & ~alone
            many = np.add.reduceat(np.where(x < _ONE, x, np.uint64(1)), heads) > np.uint64(hot)
            answer = np.where(many & (mixed | (least < _ONE)), SPREAD, np.where(mixed, COMPARE, NONE)).astype(np.uint8)[np.cumsum(new) - 1]
            flags[order] = np.where(answer > NONE, answer, flags[order])
        ends = np.cumsum(size)
        made = [_squeeze(flags[e - n : e].tobytes()) if flags[e - n : e].any() else None for e, n in zip(ends, size)]
        keep = [i for i, m in enumerate(made) if m is not None]
        return pa.table({"block": pa.array([blocks[i] for i in keep], pa.int64()), "bucket": pa.array([buckets[i] for i in keep], pa.int64()), "flags": pa.array([made[i] for i in keep], pa.binary())})

    return kernel


def _compare(group: pa.Table) -> pa.Table:
    """Kernel of the second shuffle: phrases with their bytes in even buckets, single windows in odd ones."""
    return _judge(None)(group) if group.column("bucket")[0].as_py() % 2 else _order_dictionary(group)


def _spread_flags(key: np.ndarray, buckets: int, flags: dict[int, bytes]) -> np.ndarray:
    """Flags of a block's entries in order of place, from those of its buckets."""
    out = np.zeros(len(key), dtype=np.uint8)
    bucket = (key % np.uint64(buckets)).astype(np.int64)
    order = np.argsort(bucket, kind="stable")
    ranked = bucket[order]
    for b, raw in flags.items():
        a, e = np.searchsorted(ranked, [b, b + 1])
        out[order[a:e]] = np.frombuffer(_expand(raw), np.uint8)
    return out


def _resolved(parse: Parse, buckets: int, flags: dict[int, bytes]) -> np.ndarray:
    """State of every phrase once the buckets have answered for its trigger."""
    state, lead, _, entry = parse.dictionary()
    answer = _spread_flags(parse.trigger[lead], buckets, flags)[entry].astype(np.int8)
    return np.where(state == REPEAT, state, np.maximum(state, answer))


def _repeated_windows(parse: Parse, buckets: int, chosen: np.ndarray, flags: dict[int, bytes]) -> np.ndarray:
    """Windows of the phrases sent whole that the suffix arrays found to be repeats."""
    bucket = (parse.trigger[chosen] % np.uint64(buckets)).astype(np.int64)
    order = np.argsort(bucket, kind="stable")
    ranked, out = bucket[order], [np.zeros(0, dtype=np.int64)]
    for b, raw in flags.items():
        part = chosen[order[slice(*np.searchsorted(ranked, [b, b + 1]))]]
        at = _runs(parse.first[part], parse.count[part])
        out.append(at[np.unpackbits(np.frombuffer(_expand(raw), np.uint8), count=len(at)).view(bool)])
    return np.concatenate(out)


def _suffix_keys(parse: Parse, firsts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two fingerprints of whole windows, of 64 and of 32 bits, from different tables."""
    begin = parse.start[firsts]
    second = np.zeros(len(firsts), dtype=np.uint64)
    for i in range(LENGTH):
        second = second * _STEP[14] + _OTHER[parse.data[begin + i]]
    return parse.window[firsts], (mix64(second) >> np.uint64(32)).astype("<u4")


def _flags_of(table_: pa.Table) -> dict[int, bytes]:
    return dict(zip(table_.column("bucket").to_pylist(), table_.column("flags").to_pylist()))


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", with_spans: bool = False, hot: int = HOT) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256) of every document (and removed [start, end) pairs)."""
    spark = docs.sparkSession
    blocks = materialize(into_blocks(docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))), "dedup-blocks")
    total = blocks.agg(F.coalesce(F.sum("n_bytes"), F.lit(0))).first()[0]
    least = int(spark.conf.get("spark.sql.shuffle.partitions", "200"))
    buckets = max(least, -(-total // 35 // BUCKET_ENTRIES))
    parts = max(least, -(-total // PART_BYTES))
    dealt = lambda df, key: df.repartition(parts, key).groupBy(key)

    def parsed(rows: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in rows:
            for block, body in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                parse = Parse(*open_block(body))
                _, lead, sent, _ = parse.dictionary()
                yield _batch(*_send(block, buckets, parse.trigger[lead], sent, parse.doc[lead], parse.ids), "entries")

    entries = blocks.select("block", "body").mapInArrow(parsed, _PACKED)
    first = materialize(dealt(entries, "bucket").applyInArrow(_judge(hot), _FLAGS), "dedup-triggers")

    def compared(left: pa.Table, right: pa.Table) -> pa.Table:
        out: list[pa.RecordBatch] = []
        for block, body in zip(left.column("block").to_pylist(), left.column("body").to_pylist()):
            parse = Parse(*open_block(body))
            state = _resolved(parse, buckets, _flags_of(right))
            out.append(_batch(*_send_phrases(block, buckets, parse, np.flatnonzero(state == COMPARE)), "entries"))
            _, firsts, doc = parse.suffixes(state)
            key, extra = _suffix_keys(parse, firsts)
            same_block, numbers, blobs = _send(block, buckets, key, extra, doc, parse.ids)
            out.append(_batch(same_block, [2 * b + 1 for b in numbers], blobs, "entries"))
        return pa.Table.from_batches(out, schema=_batch([], [], [], "entries").schema)

    suffixes = dealt(blocks.select("block", "body"), "block").cogroup(dealt(first, "block")).applyInArrow(compared, _PACKED)
    second = materialize(dealt(suffixes, "bucket").applyInArrow(_compare, _FLAGS), "dedup-suffixes")
    # answers for triggers have negative numbers beside those for suffixes
    answers = first.withColumn("bucket", -1 - F.col("bucket")).unionByName(second)

    def finish(left: pa.Table, right: pa.Table) -> pa.Table:
        flags = _flags_of(right)
        rows: list[list] = [[], [], [], [], [], []]
        for body in left.column("body").to_pylist():
            parse = Parse(*open_block(body))
            state = _resolved(parse, buckets, {-1 - b: x for b, x in flags.items() if b < 0})
            inner, firsts, _ = parse.suffixes(state)
            answer = _spread_flags(parse.window[firsts], buckets, {b // 2: x for b, x in flags.items() if b >= 0 and b % 2})
            gone = np.zeros(len(parse.window), dtype=bool)
            gone[_repeated_windows(parse, buckets, np.flatnonzero(state == COMPARE), {b // 2: x for b, x in flags.items() if b >= 0 and b % 2 == 0})] = True
            gone[inner] = gone[firsts[answer == REPEAT]] = True
            copied = np.flatnonzero(state == REPEAT)
            edge = np.zeros(len(parse.window) + 1, dtype=np.int32)
            np.add.at(edge, parse.first[copied], 1)
            np.add.at(edge, parse.first[copied] + parse.count[copied], -1)
            gone |= np.cumsum(edge[:-1]) > 0
            cover = np.zeros(len(parse.data) + 1, dtype=np.int32)
            hit = parse.start[gone]
            np.add.at(cover, hit, 1)
            np.add.at(cover, hit + LENGTH, -1)
            removed = np.cumsum(cover[:-1]) > 0
            for doc_id, a, b in zip(parse.ids.tolist(), np.r_[0, parse.ends[:-1]].tolist(), parse.ends.tolist()):
                cut = removed[a:b]
                rows[0].append(doc_id), rows[1].append(b - a)
                if cut.any():
                    step = np.diff(cut.astype(np.int8), prepend=0, append=0)
                    rows[2].append(int(cut.sum())), rows[3].append(int((step == 1).sum()))
                    rows[4].append(hashlib.sha256(parse.data[a:b][~cut].tobytes()).hexdigest())
                    rows[5].append(np.stack([np.flatnonzero(step == 1), np.flatnonzero(step == -1)], axis=1).ravel().tolist())
                else:
                    rows[2].append(0), rows[3].append(0)
                    rows[4].append(hashlib.sha256(parse.data[a:b].tobytes()).hexdigest()), rows[5].append([])
        columns = {n: pa.array(rows[i], pa.int64()) for i, n in enumerate(("doc_id", "n_bytes", "n_removed", "n_spans"))} | {"kept_sha256": pa.array(rows[4], pa.string())}
        return pa.table(columns | ({"spans": pa.array(rows[5], pa.list_(pa.int64()))} if with_spans else {}))

    schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + (", spans array<long>" if with_spans else "")
    return dealt(blocks.select("block", "body"), "block").cogroup(dealt(answers, "block")).applyInArrow(finish, schema)


def op5_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bytes of every document that repeat earlier strings of 100 bytes."""
    return remove_repeats(table(spark, sf_dir, "documents"))
