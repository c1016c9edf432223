"""Bitset search inside one task: generators, closures and closed sets of a bounded set of rows.

Rows are columns of a packed bit matrix, one line of 64-bit words per item. Weights are sliced into
binary digits, so a weighted count is a few population counts.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np


#: Rows whose bits are set one a byte before they are packed.
_PACKED_AT_ONCE = 8192


def _pack(flags: np.ndarray) -> np.ndarray:
    return np.packbits(flags, axis=1, bitorder="little").view(np.uint64)


def _digits(weights: np.ndarray, width: int) -> np.ndarray:
    weights = np.asarray(weights, dtype=np.int64)
    digits = max(1, int(weights.max()).bit_length()) if len(weights) else 1
    flags = np.zeros((digits, width * 64), dtype=np.uint8)
    for b in range(digits):
        flags[b, : len(weights)] = (weights >> b) & 1
    return _pack(flags)


class BitRows:
    """Condensed rows as bitmaps by item."""

    def __init__(self, words: np.ndarray, pos: np.ndarray, neg: np.ndarray, n_rows: int):
        self.words, self.pos, self.neg = words, pos, neg
        self.n_items, self.width = words.shape
        every = np.zeros((1, self.width * 64), dtype=np.uint8)
        every[0, :n_rows] = 1
        self.every, self.n_rows = _pack(every)[0], n_rows

    @classmethod
    def of(cls, flat: np.ndarray, sizes: np.ndarray, w_pos: np.ndarray, w_neg: np.ndarray, n_items: int) -> BitRows:
        """From the items of all rows, one row after another."""
        n = len(sizes)
        width = max(1, -(-n // 64))
        words = np.zeros((n_items, width), dtype=np.uint64)
        ends = np.cumsum(sizes)
        for start in range(0, n, _PACKED_AT_ONCE):
            stop = min(start + _PACKED_AT_ONCE, n)
            a = ends[start - 1] if start else 0
            flags = np.zeros((n_items, _PACKED_AT_ONCE), dtype=np.uint8)
            flags[flat[a : ends[stop - 1]], np.repeat(np.arange(stop - start), sizes[start:stop])] = 1
            packed = _pack(flags)
            words[:, start // 64 : start // 64 + _PACKED_AT_ONCE // 64] = packed[:, : width - start // 64]
        return cls(words, _digits(w_pos, width), _digits(w_neg, width), n)

    def parts(self) -> tuple:
        """What a broadcast carries; ``BitRows(*parts)`` is the same again."""
        return self.words, self.pos, self.neg, self.n_rows

    @property
    def nbytes(self) -> int:
        return self.words.nbytes + self.pos.nbytes + self.neg.nbytes

    def counts(self, covers: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Positive and negative weight under each cover [k, width]."""
        out = []
        for digits in (self.pos, self.neg):
            total = np.zeros(len(covers), dtype=np.int64)
            for b, mask in enumerate(digits):
                total += np.bitwise_count(covers & mask).sum(axis=1).astype(np.int64) << b
            out.append(total)
        return out[0], out[1]

    def cover(self, items: Iterable[int]) -> np.ndarray:
        c = self.every.copy()
        for i in items:
            c &= self.words[i]
        return c

    def positives(self) -> np.ndarray:
        """The rows that have positive weight."""
        return np.bitwise_or.reduce(self.pos, axis=0)

    def closure(self, cover: np.ndarray) -> np.ndarray:
        """Items that are in every row under the cover."""
        return np.flatnonzero(((self.words & cover) == cover).all(axis=1))


def generators(rows: BitRows, base: np.ndarray, extensions: list[int], ms: int, max_len: int | None = None, least_pos: int | None = None) -> Iterator[tuple[tuple[int, ...], int, int, np.ndarray]]:
    """Generators of the rows under ``base`` over ``extensions``: (items, positives, negatives, cover).

    With ``least_pos`` sets are told apart by their positives, of which they need that many.

    A set is one when every subset short of one item has strictly more support. Those subsets are
    one level down, so levels are walked in turn and a set above a non-generator is never counted.
    """
    told = (lambda p, q: p) if least_pos is not None else (lambda p, q: p + q)
    enough = lambda p, q: (p + q >= ms) & (p >= (least_pos or 0))
    p, q = rows.counts(base[None])
    yield (), int(p[0]), int(q[0]), base
    level: dict[tuple[int, ...], int] = {(): int(told(p, q)[0])}
    covers: list[np.ndarray] = []
    keys: list[tuple[int, ...]] = []
    ext = np.array(extensions, dtype=np.int64)
    if len(ext) and (max_len is None or max_len > 0):
        found = rows.words[ext] & base
        p, q = rows.counts(found)
        ok = np.flatnonzero(enough(p, q) & (told(p, q) < level[()]))
        keys, covers = [(int(ext[i]),) for i in ok], [found[i] for i in ok]
        for i, k in zip(ok, keys):
            yield k, int(p[i]), int(q[i]), found[i]
        level = {k: int(told(p, q)[i]) for i, k in zip(ok, keys)}
    size = 1
    while keys and (max_len is None or size < max_len):
        size += 1
        grown, grown_covers, supports = [], [], {}
        start = 0
        while start < len(keys):  # runs of one prefix: the keys are in order
            end = start + 1
            while end < len(keys) and keys[end][:-1] == keys[start][:-1]:
                end += 1
            block = np.array(covers[start:end])
            for i in range(start, end - 1):
                found = covers[i] & block[i - start + 1 :]
                p, q = rows.counts(found)
                s = told(p, q)
                for j in np.flatnonzero(enough(p, q) & (s < level[keys[i]])):
                    k = keys[i] + keys[i + 1 + j][-1:]
                    least = min(level.get(k[:x] + k[x + 1 :], -1) for x in range(size))
                    if s[j] < least:
                        grown.append(k)
                        grown_covers.append(found[j])
                        supports[k] = int(s[j])
                        yield k, int(p[j]), int(q[j]), found[j]
            start = end
        keys, covers, level = grown, grown_covers, supports


def closed_sets(rows: BitRows, prefix: list[int], base: np.ndarray, ms: int, alone: bool = False) -> Iterator[tuple[np.ndarray, int, int]]:
    """Closed sets whose least items are those of ``prefix``, each once: (items, positives, negatives).

    Every extension is closed at once and kept only if that adds no item before the extending one. With
    ``alone`` only the closure of the prefix itself is given.
    """
    p, q = rows.counts(base[None])
    if p[0] + q[0] < ms:
        return
    root = rows.closure(base)
    if len(root) < len(prefix) or root[: len(prefix)].tolist() != list(prefix):
        return
    stack = [(root, base, prefix[-1], int(p[0]), int(q[0]))]
    while stack:
        closed, cover, core, sp, sn = stack.pop()
        yield closed, sp, sn
        if alone:
            return
        outside = np.setdiff1d(np.arange(core + 1, rows.n_items), closed, assume_unique=True)
        if not len(outside):
            continue
        found = rows.words[outside] & cover
        p, q = rows.counts(found)
        for j in np.flatnonzero(p + q >= ms):
            item = int(outside[j])
            grown = rows.closure(found[j])
            if np.array_equal(grown[grown < item], closed[closed < item]):
                stack.append((grown, found[j], item, int(p[j]), int(q[j])))


def closed_child(rows: BitRows, first: int, second: int, ms: int) -> Iterator[tuple[np.ndarray, int, int]]:
    """Closed sets below the closure of ``first`` that the extension by ``second`` opens."""
    root = rows.closure(rows.words[first])
    if not len(root) or root[0] != first or second in root:
        return
    cover = rows.words[first] & rows.words[second]
    p, q = rows.counts(cover[None])
    grown = rows.closure(cover)
    if p[0] + q[0] < ms or not np.array_equal(grown[grown < second], root[root < second]):
        return
    yield from closed_sets(rows, [*grown[grown < second].tolist(), second], cover, ms)


def projected_sets(rows: BitRows, prefix: list[int], base: np.ndarray, ms: int, alone: bool = False) -> Iterator[tuple[tuple[int, ...], int, int]]:
    """Candidates for closed sets, most frequent item first, merging items that lose no support.

    A result may still lack an item that comes before its first one or between those of ``prefix``;
    supersets with equal support are weeded out by the caller.
    """
    p, q = rows.counts(base[None])
    if p[0] + q[0] < ms:
        return
    stack = [(tuple(prefix), base, prefix[-1], int(p[0]), int(q[0]))]
    while stack:
        prefix, cover, last, sp, sn = stack.pop()
        rest = np.arange(last - 1, -1, -1)  # falling support
        rest = rest[~np.isin(rest, prefix)]
        found = rows.words[rest] & cover
        p, q = rows.counts(found)
        same = p + q == sp + sn
        prefix = prefix + tuple(int(i) for i in rest[same])
        yield prefix, sp, sn
        if alone:
            return
        for j in np.flatnonzero(~same & (p + q >= ms)):
            stack.append((prefix + (int(rest[j]),), found[j], int(rest[j]), int(p[j]), int(q[j])))
