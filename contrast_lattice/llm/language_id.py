"""Language identification by interpolated Kneser-Ney character models in sorted hash arrays.

Each language has a model over letters and word gaps: continuation counts at the lower orders,
absolute discounting, interpolation down to the uniform. The models of all languages lie in one
sorted array of 64-bit n-gram hashes per order, with one column of log probabilities and one of
back-off weights for each language, so a letter costs one binary search for all languages.
The language with the least cross-entropy per letter wins. A text is rejected when even that is
implausible: entropies on calibration rows give a centre and a spread for each language, widened
for short texts.

Defined cases: null texts and texts without a letter get ``und``, score 0, and are rejected; with
no labelled row at all, every text gets ``und``; ties go to the language that sorts first.
"""

from __future__ import annotations

import sys
import unicodedata
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import bounded_sample, byte_slices, held_out, mix64, pieces, relieve, table

UNKNOWN = "und"
#: Longest n-gram; labelled rows read per language, of which every third calibrates.
ORDER, ROWS_PER_LANGUAGE = 4, 450
_GAP = 1
_FOLD: np.ndarray | None = None


def fold_table() -> np.ndarray:
    """Code point -> code point of its lower-case letter, or 0 where it is no letter."""
    global _FOLD
    if _FOLD is None:
        out = np.zeros(sys.maxunicode + 1, dtype=np.uint32)
        for c in range(sys.maxunicode + 1):
            x = chr(c)
            if x.isalpha():
                low = x.lower()
                out[c] = ord(low) if len(low) == 1 else c
        _FOLD = out
    return _FOLD


def letters(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """All texts as one stream of folded letters and single gaps.

    Returns the stream, the number of the text of each position, and the letters of each text.
    Every text starts with a gap, so that n-grams at its start are padded.
    """
    points = [np.frombuffer(("\n" + unicodedata.normalize("NFC", t or "") + "\n").encode("utf-32-le", "surrogatepass"), dtype=np.uint32) for t in texts]
    owner = np.repeat(np.arange(len(texts), dtype=np.int32), [len(p) for p in points])
    stream = fold_table()[np.concatenate(points)] if points else np.zeros(0, dtype=np.uint32)
    is_letter = stream > 0
    keep = is_letter.copy()
    keep[1:] |= is_letter[:-1]  # the first non-letter after a letter stands for the gap
    if len(keep):
        keep[0] = True
        keep[1:] |= owner[1:] != owner[:-1]
    stream, owner = stream[keep], owner[keep]
    counts = np.bincount(owner[stream > 0], minlength=len(texts)) if len(texts) else np.zeros(0, dtype=np.int64)
    stream = np.where(stream == 0, np.uint32(_GAP), stream)
    return stream, owner, counts


def gram_hashes(stream: np.ndarray, order: int) -> list[np.ndarray]:
    """Hashes of the 1..order-grams that end at each position (those that reach before the start are padded by wrap-free gaps)."""
    x = stream.astype(np.uint64)
    out, h = [], np.zeros(len(x), dtype=np.uint64)
    power = 1
    for n in range(order):
        shifted = np.full(len(x), np.uint64(_GAP))
        shifted[n:] = x[: len(x) - n] if n else x
        h = h + (shifted + np.uint64(0x9E3779B9)) * np.uint64(power)
        power = power * 0x100000001B3 % (1 << 64)
        out.append(mix64(h + np.uint64(n + 1)))
    return out


@dataclass
class Model:
    """For each order n: sorted hashes, log2 probability and log2 back-off weight [grams, languages]."""

    languages: list[str]
    keys: list[np.ndarray]
    log_p: list[np.ndarray]
    back: list[np.ndarray]
    floor: float
    center: np.ndarray
    spread: np.ndarray
    limit: float = 6.0

    def entropy(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        """Bits per letter of every text under every language, and the letters of every text."""
        stream, owner, counts = letters(texts)
        n_lang = len(self.languages)
        bits = np.zeros((len(texts), n_lang))
        if not len(stream) or not n_lang:
            return bits, counts
        total = np.zeros((len(stream), n_lang), dtype=np.float32)
        todo = np.arange(len(stream))
        hashes = gram_hashes(stream, ORDER)
        first = np.flatnonzero(np.r_[True, owner[1:] != owner[:-1]])
        place = todo - np.repeat(first, np.diff(np.r_[first, len(stream)]))  # in the own text: nothing reaches across its start
        for n in range(ORDER, 0, -1):
            # the longest known n-gram gives the probability; unknown ones pay the context's back-off
            h = hashes[n - 1][todo]
            keys = self.keys[n - 1]
            at = np.minimum(np.searchsorted(keys, h), max(len(keys) - 1, 0))
            hit = keys[at] == h if len(keys) else np.zeros(len(h), dtype=bool)
            total[todo[hit]] += self.log_p[n - 1][at[hit]]
            todo = todo[~hit]
            if n > 1 and len(todo):
                within = todo[place[todo] >= n - 1]
                context = hashes[n - 2][within - 1]
                keys = self.keys[n - 2]
                at = np.minimum(np.searchsorted(keys, context), len(keys) - 1)
                known = keys[at] == context
                total[within[known]] += self.back[n - 2][at[known]]
        if len(todo):
            total[todo] += np.float32(self.floor)
        sums = np.add.reduceat(total.astype(np.float64), first, axis=0)
        lengths = np.diff(np.r_[first, len(stream)])
        bits[owner[first]] = -sums / lengths[:, None]
        return bits, counts

    def classify(self, texts: list[str | None]) -> tuple[list[str], np.ndarray, np.ndarray, np.ndarray]:
        """Language, score, bits per letter and rejection of every text."""
        bits, counts = self.entropy(texts)
        if not self.languages:
            return [UNKNOWN] * len(texts), np.zeros(len(texts)), np.zeros(len(texts)), np.ones(len(texts), dtype=bool)
        best = bits.argmin(axis=1)
        least = bits[np.arange(len(texts)), best] if len(texts) else np.zeros(0)
        odds = np.exp2(-(bits - least[:, None]) * np.minimum(counts, 50)[:, None])
        score = np.where(counts > 0, 1 / np.maximum(odds.sum(axis=1), 1), 0.0)
        z = (least - self.center[best]) / (self.spread[best] * np.sqrt(1 + 200 / np.maximum(counts, 1)))
        known = counts > 0
        return [self.languages[b] if k else UNKNOWN for b, k in zip(best, known)], score, least, ~known | (z > self.limit)


def train(rows: list[tuple[str, str]]) -> Model:
    """Model of (language, text) rows; every third row of a language calibrates its rejection."""
    languages = sorted({lang for lang, _ in rows})
    fit = {lang: [t for i, t in enumerate(t for l, t in rows if l == lang) if i % 3 != 2] for lang in languages}
    check = {lang: [t for i, t in enumerate(t for l, t in rows if l == lang) if i % 3 == 2] for lang in languages}
    grams: list[list[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]] = []  # per order, per language: hash, context hash, lower hash, counts
    for n in range(1, ORDER + 1):
        per = []
        for lang in languages:
            stream, owner, _ = letters(fit[lang])
            h = gram_hashes(stream, ORDER)
            inside = np.ones(len(stream), dtype=bool)
            for back in range(1, n):
                inside[back:] &= owner[back:] == owner[: len(owner) - back]
                inside[:back] = False
            at = np.flatnonzero(inside)
            keys, first, counts = np.unique(h[n - 1][at], return_index=True, return_counts=True)
            where = at[first]
            context = h[n - 2][where - 1] if n > 1 else np.zeros(len(keys), dtype=np.uint64)
            lower = h[n - 2][where] if n > 1 else np.zeros(len(keys), dtype=np.uint64)
            per.append((keys, context, lower, counts.astype(float)))
        grams.append(per)
    all_keys = [np.unique(np.concatenate([p[0] for p in per])) if per else np.zeros(0, dtype=np.uint64) for per in grams]
    size = max(len(all_keys[0]) + 1, 2) if all_keys else 2
    log_p = [np.zeros((len(k), len(languages))) for k in all_keys]
    back = [np.zeros((len(k), len(languages))) for k in all_keys]
    for j in range(len(languages)):
        # highest order keeps counts, lower orders count the distinct letters seen before
        counts = [None] * ORDER
        counts[ORDER - 1] = grams[ORDER - 1][j][3]
        for n in range(ORDER - 1, 0, -1):
            keys = grams[n - 1][j][0]
            found = np.searchsorted(keys, grams[n][j][2])
            cont = np.bincount(np.minimum(found, max(len(keys) - 1, 0)), minlength=len(keys)).astype(float)
            counts[n - 1] = np.where(cont > 0, cont, 1.0)
        lower_p = np.full(len(all_keys[0]), 1.0 / size)
        for n in range(1, ORDER + 1):
            keys, context, lower, _ = grams[n - 1][j]
            c = counts[n - 1]
            ones, twos = float((c == 1).sum()), float((c == 2).sum())
            discount = ones / (ones + 2 * twos) if ones + twos else 0.5
            discount = min(max(discount, 0.1), 0.9)
            row = np.searchsorted(all_keys[n - 1], keys)
            raw = np.zeros(len(all_keys[n - 1]))
            if n == 1:
                total = c.sum() or 1.0
                raw[row] = np.maximum(c - discount, 0) / total
                p = raw + max(discount * len(c) / total, 1e-3) * lower_p
            else:
                groups, inverse = np.unique(context, return_inverse=True)
                total = np.bincount(inverse, weights=c, minlength=len(groups))
                kinds = np.bincount(inverse, minlength=len(groups))
                weight = np.ones(len(all_keys[n - 2]))
                known = np.searchsorted(all_keys[n - 2], groups)
                ok = (known < len(weight)) & (all_keys[n - 2][np.minimum(known, len(weight) - 1)] == groups)
                weight[known[ok]] = (discount * kinds / total)[ok]
                back[n - 2][:, j] = np.log2(weight)
                raw[row] = np.maximum(c - discount, 0) / total[inverse]
                # context and lower n-gram of every key of the union, also of those new to this language
                p = raw + weight[_where(all_keys[n - 2], contexts_of(grams, n, all_keys)[0])] * lower_p[_where(all_keys[n - 2], contexts_of(grams, n, all_keys)[1])]
            log_p[n - 1][:, j] = np.log2(p)
            lower_p = p
    model = Model(languages, all_keys, [x.astype(np.float32) for x in log_p], [x.astype(np.float32) for x in back], float(-np.log2(size * 1000)), np.zeros(len(languages)), np.ones(len(languages)))
    for j, lang in enumerate(languages):
        texts = check[lang] or fit[lang]
        bits, n = model.entropy(texts)
        own = bits[n > 0, j]
        if len(own):
            model.center[j] = float(np.median(own))
            model.spread[j] = max(float(np.quantile(np.abs(own - model.center[j]), 0.99)) / 2, 0.05)
    return model


def _where(keys: np.ndarray, wanted: np.ndarray) -> np.ndarray:
    return np.minimum(np.searchsorted(keys, wanted), max(len(keys) - 1, 0))


def contexts_of(grams: list, n: int, all_keys: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the context and of the lower n-gram of every key of order n in the union."""
    context, lower = np.zeros(len(all_keys[n - 1]), dtype=np.uint64), np.zeros(len(all_keys[n - 1]), dtype=np.uint64)
    for keys, c, low, _ in grams[n - 1]:
        row = np.searchsorted(all_keys[n - 1], keys)
        context[row], lower[row] = c, low
    return context, lower


def fit_language_model(docs: DataFrame, training: object = None, rows_per_language: int = ROWS_PER_LANGUAGE, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> Model:
    """Model of a bounded sample of labelled rows; ``training`` is a condition that rows must meet."""
    known = docs.where(F.col(lang_col).isNotNull() & F.col(text_col).isNotNull() & F.col(id_col).isNotNull())
    if training is not None:
        known = known.where(training)
    # ids are sampled on narrow columns; only the chosen texts are read
    chosen = bounded_sample(known.select(id_col, lang_col), rows_per_language, id_col, per=lang_col)
    picked = [r[0] for r in chosen.select(id_col).distinct().collect()]
    if not picked:
        return train([])
    rows = known.where(F.col(id_col).isin(picked)).select(id_col, lang_col, text_col).collect()
    model = train(sorted((r[lang_col], r[text_col]) for r in rows))
    relieve()  # the driver's memory, too, is needed by what follows
    return model


def identify(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text", keep: list[str] | None = None) -> DataFrame:
    """``keep`` columns (the id alone by default) with lang_pred, score, bits and rejected."""
    keep = keep or [id_col]
    part = docs.select(*keep, F.col(text_col).cast("string").alias("_text"))
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def kernel(rows: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for batch in pieces(rows):
            texts = batch.column(len(keep)).to_pylist()
            made: list[list] = [[], [], [], []]
            start = 0
            while start < len(texts):  # a block of about 200,000 characters at a time
                end, size = start, 0
                while end < len(texts) and (size < 200_000 or end == start):
                    size += len(texts[end] or "")
                    end += 1
                for out, part in zip(made, m.classify(texts[start:end])):
                    out.extend(part)
                start = end
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(keep)], pa.array(made[0], pa.string()), pa.array(made[1], pa.float64()), pa.array(made[2], pa.float64()), pa.array(made[3], pa.bool_())], names=[*keep, "lang_pred", "score", "bits", "rejected"])

    schema = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in keep)
    return part.mapInArrow(kernel, f"{schema}, lang_pred string, score double, bits double, rejected boolean")


def with_language(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """The rows of ``docs`` that are not rejected, an unknown language filled in; other columns, whatever their names, stay."""
    names, shared = docs.columns, docs.sparkSession.sparkContext.broadcast(model)
    text, lang = names.index(text_col), names.index(lang_col)

    def kernel(rows: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        relieve()
        for batch in byte_slices(rows, text, 200_000):
            found, _, _, rejected = shared.value.classify(batch.column(text).to_pylist())
            filled = pc.coalesce(batch.column(lang), pa.array(found, batch.column(lang).type))
            columns = [filled if i == lang else c for i, c in enumerate(batch.columns)]
            yield pa.RecordBatch.from_arrays(columns, names=names).filter(pa.array(~rejected))

    return docs.mapInArrow(kernel, docs.schema)


def op2_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Predicted language of every document, learnt outside the held-out fold."""
    docs = table(spark, sf_dir, "documents")
    model = fit_language_model(docs, ~held_out())
    return identify(docs, model).select("doc_id", held_out().alias("held_out"), "lang_pred", "score", "rejected")
