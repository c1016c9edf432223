"""Packing along a space-filling curve.

Documents are tokenised once; hashed token counts are projected to three dimensions, whose Hilbert
key orders the corpus so that similar documents are neighbours. The ordered token stream is cut at
every multiple of the sequence length, so only the very last sequence is padded. Where a document
falls is plain arithmetic: tokens in earlier parts of the curve, plus tokens before it in its part.

The curve is cut into parts by the histogram of tokens over its cells (a fixed number of cells,
whatever the corpus); a cell that alone exceeds a part, such as thousands of equal documents, is
dealt to several parts by a hash of the id.

Defined cases: null and empty texts are one closing token; repeated rows are separate documents;
an empty table gives no pieces.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import CACHES, SPACES, byte_slices, materialize, mix64, pieces, relieve, table

SEQUENCE, END = 2048, 1
VOCABULARY = "word_bpe_49k.json"
DIMS, BITS, HASHED, CELL_BITS = 3, 10, 64, 16
#: Tokens of one part of the curve: what one task holds and packs.
PART_TOKENS = 6_000_000
#: Parts that a worker's table keeps (some 20 bytes each); longer parts rarely return and are not kept, and
#: those of more than so many bytes are merged by the tokenizer.
_KEPT_PARTS, _KEPT_BYTES, _MERGED_BYTES = 800_000, 24, 48
#: Bytes of text encoded at once.
CHUNK = 1 << 20

_SPACE, _LETTER, _MARK, _DIGIT, _OTHER = range(5)
_CLASS = np.full(256, _OTHER, dtype=np.uint8)
_CLASS[list(SPACES)] = _SPACE
_CLASS[33:127] = _MARK
_CLASS[48:58] = _DIGIT
_CLASS[65:91] = _CLASS[97:123] = _LETTER
_CLASS[list(b"'<|>")] = _OTHER  # contractions and special tokens
_BYTE = np.random.default_rng(31).integers(1, 1 << 63, 256, dtype=np.uint64)
_BYTE[list(SPACES)] = 0
_POWERS = np.cumprod(np.full(1 << 16, np.uint64(0x9E3779B97F4A7C15), dtype=np.uint64))


def _shown_bytes() -> list[str]:
    """The usual rule of byte-level vocabularies: printable bytes show as themselves, others from 256 on."""
    printable = {*range(33, 127), *range(161, 173), *range(174, 256)}
    hidden = [b for b in range(256) if b not in printable]
    shown = {b: 256 + i for i, b in enumerate(hidden)}
    return [chr(shown.get(b, b)) for b in range(256)]


class Merges:
    """The merge table of a byte-level vocabulary with word ends, applied to many parts at once."""

    def __init__(self, model: dict):
        vocabulary, end = model["vocab"], model["end_of_word_suffix"]
        shown = _shown_bytes()
        self.inner = np.array([vocabulary[c] for c in shown], dtype=np.int64)
        self.last = np.array([vocabulary[c + end] for c in shown], dtype=np.int64)
        pairs = [m if isinstance(m, list) else m.split(" ") for m in model["merges"]]
        keys = np.array([vocabulary[x] << 32 | vocabulary[y] for x, y in pairs], dtype=np.int64)
        order = np.argsort(keys)
        self.keys, self.rank = keys[order], order
        self.made = np.array([vocabulary[x + y] for x, y in pairs], dtype=np.int64)

    def ranks(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        pair = left << 32 | right
        at = np.minimum(np.searchsorted(self.keys, pair), len(self.keys) - 1)
        return np.where(self.keys[at] == pair, self.rank[at], len(self.keys))

    def apply(self, data: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of the parts of ``data``, one after another, and how many each has.

        Each round merges the leftmost least pair of every part that still has one.
        """
        none = len(self.keys)
        begin = np.r_[0, np.cumsum(sizes)]
        at = np.repeat(starts - begin[:-1], sizes) + np.arange(begin[-1])
        ids = self.inner[data[at]]
        ids[begin[1:] - 1] = self.last[data[at[begin[1:] - 1]]]
        out, counts, live = np.zeros(begin[-1], dtype=np.int64), np.zeros(len(sizes), dtype=np.int64), np.arange(len(sizes))
        place = begin[:-1].copy()  # where the ids of each part go
        rank = np.full(len(ids), none)
        rank[:-1] = self.ranks(ids[:-1], ids[1:])
        rank[begin[1:] - 1] = none
        while len(live):
            best = np.minimum.reduceat(rank << 32 | np.arange(len(rank)), begin[:-1])
            more = best >> 32 < none
            if not more.all():  # parts without a pair are done
                size = np.diff(begin)
                done = ~more
                which = np.repeat(done, size)
                out[np.repeat(place[live[done]] - np.r_[0, np.cumsum(size[done])[:-1]], size[done]) + np.arange(size[done].sum())] = ids[which]
                counts[live[done]] = size[done]
                if not more.any():
                    break
                moved = np.cumsum(~which) - 1
                best, live, ids, rank = moved[best[more] & 0xFFFFFFFF], live[more], ids[~which], rank[~which]
                begin = np.r_[0, np.cumsum(size[more])]
            else:
                best = best & 0xFFFFFFFF
            ids[best] = self.made[rank[best]]
            keep = np.ones(len(ids), dtype=bool)
            keep[best + 1] = False
            ids, rank = ids[keep], rank[keep]
            best = best - np.arange(len(best))  # every part has lost one id
            begin = begin - np.arange(len(begin))
            ends = np.zeros(len(ids), dtype=bool)
            ends[begin[1:] - 1] = True
            for x in (best, best[best > 0] - 1):
                y = np.minimum(x + 1, len(ids) - 1)
                rank[x] = np.where(ends[x], none, self.ranks(ids[x], ids[y]))
        begin = np.r_[0, np.cumsum(counts)]
        return out[np.repeat(place - begin[:-1], counts) + np.arange(begin[-1])], counts


class Encoder:
    """Token ids of whole texts, part by part.

    The tokenizer drops white space and never merges across it; of the rest, each run of letters, each
    digit and each run of marks is a part that is merged on its own. Parts of ASCII and Latin-1 letters,
    ASCII digits and marks are found, folded and merged here, many at once; a word with anything else
    in it (other scripts, apostrophes, what may be a special token) takes the whole tokenizer. Ids of
    parts are kept in a sorted table of 64-bit hashes. Other vocabularies take the whole tokenizer for
    every word.
    """

    _live: dict[str, Encoder] = {}

    def __init__(self, path: str):
        import json

        from tokenizers import Tokenizer

        self.whole = Tokenizer.from_file(path)
        self.dtype = np.dtype("<u2" if self.whole.get_vocab_size() <= 1 << 16 else "<u4")
        with open(path, encoding="utf-8") as f:
            model = json.load(f)["model"]
        self.merges = Merges(model) if VOCABULARY in path else None
        self._forget()

    def _forget(self) -> None:
        self.keys, self.place, self.size = np.zeros(0, dtype=np.uint64), np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64)
        self.pool = np.zeros(0, dtype=self.dtype)

    @classmethod
    def of(cls, name: str) -> Encoder:
        """One encoder per worker process; the vocabulary comes with the installed package."""
        if name not in cls._live:
            from contrast_lattice import _tokenizer_assets

            cls._live[name] = cls(_tokenizer_assets.path(name))
        return cls._live[name]

    def _whole(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of words from the whole tokenizer, and how many each has."""
        ids, counts = [np.zeros(0, dtype=np.int64)], [np.zeros(0, dtype=np.int64)]
        for i in range(0, len(words), 1000):
            made = self.whole.encode(words[i : i + 1000], is_pretokenized=True, add_special_tokens=False)
            ids.append(np.array(made.ids, dtype=np.int64))
            counts.append(np.bincount(np.array(made.word_ids, dtype=np.int64), minlength=len(words[i : i + 1000])))
        return np.concatenate(ids), np.concatenate(counts)

    def _parts(self, data: np.ndarray, cuts: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Folded bytes, starts of the parts, and which of them are words for the whole tokenizer; no part crosses a cut."""
        kind = _CLASS[data]
        low = np.where((data >= 65) & (data <= 90), data + np.uint8(32), data)
        latin = np.flatnonzero(data[:-1] == 0xC3)
        if len(latin):
            after = data[latin + 1]
            latin = latin[(after & 0xC0 == 0x80) & (after != 0x97) & (after != 0xB7)]
            after = data[latin + 1]
            kind[latin] = kind[latin + 1] = _LETTER
            low[latin + 1] = np.where(after < 0x9F, after + np.uint8(32), after)
        if self.merges is None:
            kind[kind != _SPACE] = _OTHER
        before = np.r_[np.uint8(_SPACE), kind[:-1]]
        before[cuts[cuts < len(data)]] = _SPACE
        solid = kind != _SPACE
        starts = np.flatnonzero(solid & ((kind != before) | (kind == _DIGIT)))
        odd = np.flatnonzero(kind == _OTHER)
        slow = np.zeros(len(starts), dtype=bool)
        if len(odd):  # words with other characters stay whole and unfolded
            words = np.flatnonzero(solid & (before == _SPACE))
            strange = np.zeros(len(words), dtype=bool)
            strange[np.searchsorted(words, odd, side="right") - 1] = True
            word = np.searchsorted(words, starts, side="right") - 1
            keep = ~strange[word] | (starts == words[word])
            starts, slow = starts[keep], strange[word[keep]]
            unfolded = np.repeat(strange, np.diff(np.r_[words, len(data)]))
            low[words[0] :] = np.where(unfolded, data[words[0] :], low[words[0] :])
        return low, starts, slow

    def _keep(self, keys: np.ndarray, ids: np.ndarray, counts: np.ndarray) -> None:
        """Adds parts to the table; a full table starts afresh."""
        if len(self.keys) + len(keys) > _KEPT_PARTS:
            self._forget()
        ends = np.cumsum(counts)
        at = np.searchsorted(self.keys, keys)  # both are in order
        self.keys, self.place, self.size = np.insert(self.keys, at, keys), np.insert(self.place, at, len(self.pool) + ends - counts), np.insert(self.size, at, counts)
        self.pool = np.r_[self.pool, ids.astype(self.dtype)]

    def _encoded(self, data: np.ndarray, cuts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of the texts that begin at the cuts, one after another, and where those of each begin."""
        if not len(data):
            return np.zeros(0, dtype=self.dtype), np.zeros(len(cuts) + 1, dtype=np.int64)
        low, starts, slow = self._parts(data, cuts)
        if not len(starts):
            return np.zeros(0, dtype=self.dtype), np.zeros(len(cuts) + 1, dtype=np.int64)
        body = low[starts[0] :]
        at = np.arange(len(body)) - np.repeat(starts - starts[0], np.diff(np.r_[starts, len(data)]))
        # very long parts hash by the first and last powers of a cycle; whole words have a hash of their own kind
        hashes = mix64(np.add.reduceat(_BYTE[body] * _POWERS[at & 0xFFFF] ^ (at >> 16).astype(np.uint64), starts - starts[0]) + slow.astype(np.uint64))
        keys, first, part = np.unique(hashes, return_index=True, return_inverse=True)
        found = np.minimum(np.searchsorted(self.keys, keys), max(len(self.keys) - 1, 0))
        new = np.flatnonzero(self.keys[found] != keys) if len(self.keys) else np.arange(len(keys))
        fresh, begin, count = self._learnt(data, low, starts, slow, first[new])
        known = np.ones(len(keys), dtype=bool)
        known[new] = False
        place, size = np.zeros(len(keys), dtype=np.int64), np.zeros(len(keys), dtype=np.int64)
        if known.any():
            place[known], size[known] = self.place[found[known]], self.size[found[known]]
        place[new], size[new] = len(self.pool) + begin, count
        every = np.r_[self.pool, fresh] if len(new) else self.pool
        size, ends = size[part], np.cumsum(size[part])
        ids = every[np.repeat(place[part] - (ends - size), size) + np.arange(ends[-1])]
        short = np.diff(np.r_[starts, len(data)])[first[new]] <= _KEPT_BYTES
        if short.any():
            self._keep(keys[new][short], fresh[np.repeat(begin[short] - (np.cumsum(count[short]) - count[short]), count[short]) + np.arange(count[short].sum())], count[short])
        return ids, np.r_[0, ends][np.searchsorted(starts, np.r_[cuts, len(data)])]

    def _learnt(self, data: np.ndarray, low: np.ndarray, starts: np.ndarray, slow: np.ndarray, new: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Ids of new parts (places in ``starts``) in some order, with where those of each part begin and how many it has."""
        blank = np.flatnonzero(_CLASS[data] == _SPACE)
        stop = np.r_[blank, len(data)][np.searchsorted(blank, starts[new])]
        stop = np.minimum(stop, np.r_[starts, len(data)][new + 1])
        sizes = stop - starts[new]
        odd = slow[new] | (sizes > _MERGED_BYTES)
        begin, count = np.zeros(len(new), dtype=np.int64), np.zeros(len(new), dtype=np.int64)
        made = []
        if (~odd).any():
            ids, count[~odd] = self.merges.apply(low, starts[new][~odd], sizes[~odd])
            made.append(ids)
        if odd.any():
            ids, count[odd] = self._whole([low[a:b].tobytes().decode("utf-8", "replace") for a, b in zip(starts[new][odd].tolist(), stop[odd].tolist())])
            made.append(ids)
        order = np.r_[np.flatnonzero(~odd), np.flatnonzero(odd)]
        begin[order] = np.cumsum(count[order]) - count[order]
        return (np.concatenate(made) if made else np.zeros(0)).astype(self.dtype), begin, count

    def column(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of a column of UTF-8 bytes without nulls, one text after another, and where those of each begin."""
        if not pa.types.is_binary(texts.type):
            texts = texts.cast(pa.binary())
        if not len(texts):
            return np.zeros(0, dtype=self.dtype), np.zeros(1, dtype=np.int64)
        at = np.frombuffer(texts.buffers()[1], np.int32, len(texts) + 1, 4 * texts.offset).astype(np.int64)
        data = np.frombuffer(texts.buffers()[2], np.uint8)[at[0] : at[-1]] if at[-1] > at[0] else np.zeros(0, dtype=np.uint8)
        if len(texts) > 1 or len(data) <= CHUNK:
            return self._encoded(data, at[:-1] - at[0])
        made, start = [], 0
        while start < len(data):  # one long text, cut before white space
            stop = start + CHUNK
            blank = np.flatnonzero(_CLASS[data[stop:]] == _SPACE) if stop < len(data) and not (_CLASS[data[start + 1 : stop]] == _SPACE).any() else None
            if stop >= len(data):
                stop = len(data)
            elif blank is None:
                stop = start + 1 + int(np.flatnonzero(_CLASS[data[start + 1 : stop]] == _SPACE)[-1])
            else:
                stop = stop + int(blank[0]) if len(blank) else len(data)
            made.append(self._encoded(data[start:stop], np.zeros(1, dtype=np.int64))[0])
            start = stop
        ids = np.concatenate(made)
        return ids, np.array([0, len(ids)])

    def encode(self, texts: list[str | None]) -> list[bytes]:
        """Ids of each text, as bytes."""
        ids, begin = self.column(pa.array([(t or "").encode("utf-8", "replace") for t in texts], pa.binary()))
        return [ids[a:b].tobytes() for a, b in zip(begin[:-1], begin[1:])]


CACHES["packing"] = Encoder._live.clear


def hilbert_key(cells: np.ndarray, bits: int = BITS) -> np.ndarray:
    """Position along the Hilbert curve of integer cells [rows, dims] with ``bits`` bits a side."""
    x = cells.astype(np.int64).T.copy()
    dims = len(x)
    q = 1 << (bits - 1)
    while q > 1:
        low = q - 1
        for i in range(dims):
            high = (x[i] & q) > 0
            swap = np.where(high, 0, (x[0] ^ x[i]) & low)
            x[0] = np.where(high, x[0] ^ low, x[0] ^ swap)
            x[i] ^= swap
        q >>= 1
    for i in range(1, dims):
        x[i] ^= x[i - 1]
    turn = np.zeros_like(x[0])
    q = 1 << (bits - 1)
    while q > 1:
        turn = np.where((x[dims - 1] & q) > 0, turn ^ (q - 1), turn)
        q >>= 1
    x ^= turn
    key = np.zeros_like(x[0])
    for b in range(bits - 1, -1, -1):
        for i in range(dims):
            key = (key << 1) | ((x[i] >> b) & 1)
    return key


def curve_keys(ids: np.ndarray, begin: np.ndarray) -> np.ndarray:
    """Hilbert keys of token sequences that lie one after another: hashed counts, damped, projected and squashed to the cube."""
    direction = np.random.default_rng(11).standard_normal((HASHED, DIMS))
    rows = len(begin) - 1
    slots = (mix64(ids.astype(np.uint64)) % np.uint64(2 * HASHED)).astype(np.int64)
    both = np.bincount(np.repeat(np.arange(rows), np.diff(begin)) * (2 * HASHED) + slots, minlength=rows * 2 * HASHED).reshape(rows, 2 * HASHED)
    counts = (both[:, :HASHED] - both[:, HASHED:]).astype(float)
    damped = np.sign(counts) * np.sqrt(np.abs(counts))
    norm = np.linalg.norm(damped, axis=1, keepdims=True)
    place = 1 / (1 + np.exp(-3 * (damped / np.maximum(norm, 1e-9)) @ direction))
    return hilbert_key(np.minimum((place * (1 << BITS)).astype(np.int64), (1 << BITS) - 1))


def tokenised(docs: DataFrame, vocabulary: str = VOCABULARY, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, curve_key, n_tokens with the closing one, ids as bytes without it) of every row."""
    id_type = docs.schema[id_col].dataType.simpleString()

    def kernel(rows: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        relieve("packing")
        encoder = Encoder.of(vocabulary)
        for part in byte_slices(rows, 1, CHUNK):
            ids, begin = encoder.column(part.column(1))
            size = np.diff(begin)
            held = pa.Array.from_buffers(pa.binary(), len(size), [None, pa.py_buffer((begin * encoder.dtype.itemsize).astype(np.int32).tobytes()), pa.py_buffer(ids.tobytes())])
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(curve_keys(ids, begin), pa.int64()), pa.array(size + 1, pa.int64()), held], names=[id_col, "curve_key", "n_tokens", "ids"])

    return docs.select(id_col, F.coalesce(F.col(text_col).cast("string"), F.lit("")).cast("binary").alias("_text")).mapInArrow(kernel, f"`{id_col}` {id_type}, curve_key long, n_tokens long, ids binary")


def curve_parts(found: DataFrame, part_tokens: int = PART_TOKENS) -> tuple[list[tuple[int, int, int]], int]:
    """(cell, first part, parts) along the curve, and the number of parts."""
    shift = DIMS * BITS - CELL_BITS
    cells = found.groupBy(F.shiftright("curve_key", shift).alias("cell")).agg(F.sum("n_tokens").alias("n")).collect()
    out, part, load = [], 0, 0
    for cell, n in sorted((r["cell"], r["n"]) for r in cells):
        if load and load + n > part_tokens:
            part, load = part + 1, 0
        pieces = -(-n // part_tokens)
        out.append((cell, part, pieces))
        part, load = (part + pieces, 0) if pieces > 1 else (part, load + n)
    return out, part + 1


def pack(docs: DataFrame, vocabulary: str = VOCABULARY, sequence: int = SEQUENCE, id_col: str = "doc_id", text_col: str = "text", part_tokens: int = PART_TOKENS, with_ids: bool = False) -> DataFrame:
    """One row per piece: id, start, length, ids_crc32, doc_tokens, sequence_id, offset (and the ids)."""
    spark = docs.sparkSession
    found = materialize(tokenised(docs, vocabulary, id_col, text_col), "packing-tokens")
    cells, parts = curve_parts(found, part_tokens)
    # at most 2^CELL_BITS rows: a fixed size
    where = F.broadcast(spark.createDataFrame(cells, "_cell long, _first long, _pieces long"))
    dealt = found.withColumn("_cell", F.shiftright("curve_key", DIMS * BITS - CELL_BITS)).join(where, "_cell")
    dealt = dealt.withColumn("_part", F.col("_first") + F.pmod(F.xxhash64(id_col), F.col("_pieces"))).drop("_cell", "_first", "_pieces")
    totals = {r["_part"]: r["n"] for r in dealt.groupBy("_part").agg(F.sum("n_tokens").alias("n")).collect()}
    base, at = {}, 0
    for p in sorted(totals):
        base[p] = at
        at += totals[p]
    names = [id_col, "curve_key", "n_tokens", "ids", "_part"]
    id_type = docs.schema[id_col].dataType.simpleString()
    extra = ", ids binary" if with_ids else ""

    def kernel(rows: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        current, cursor = None, 0
        for batch in pieces(rows, 1000, "packing"):
            columns = [batch.column(batch.schema.get_field_index(c)) for c in names]
            out: list[list] = [[] for _ in range(8)]
            counts = columns[2].to_pylist()
            for row, (ids, part) in enumerate(zip(columns[3].to_pylist(), columns[4].to_pylist())):
                if part != current:
                    current, cursor = part, base[part]
                kind = "<u4" if counts[row] > 1 and len(ids) // (counts[row] - 1) == 4 else "<u2"
                tokens = np.append(np.frombuffer(ids, dtype=kind), END).astype("<u4")
                n, start = len(tokens), 0
                while start < n:
                    offset = (cursor + start) % sequence
                    length = min(n - start, sequence - offset)
                    piece = tokens[start : start + length].tobytes()
                    for column, value in zip(out, (row, start, length, zlib.crc32(piece), n, (cursor + start) // sequence, offset, piece)):
                        column.append(value)
                    start += length
                cursor += n
            made = [columns[0].take(pa.array(out[0], pa.int32())), *(pa.array(x, pa.int64()) for x in out[1:7])]
            yield pa.RecordBatch.from_arrays(made + ([pa.array(out[7], pa.binary())] if with_ids else []), names=[id_col, "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", *(["ids"] if with_ids else [])])

    ordered = dealt.select(*names).repartition(parts, "_part").sortWithinPartitions("_part", "curve_key", id_col)
    return ordered.mapInArrow(kernel, f"`{id_col}` {id_type}, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long{extra}")


def op7_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents packed into sequences of 2048 tokens."""
    return pack(table(spark, sf_dir, "documents"))
