"""Counts and ratios of whole texts that the quality operators share.

Words are the maximal runs of bytes other than ASCII white space. A null text counts as empty.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import SPACES, pieces

SYMBOLS = b"#*$%&|<>"
_NOT_CHARS = SPACES + bytes(range(0x80, 0xC0))
_UPPER = bytes(range(65, 91))
_LETTERS = bytes(range(65, 91)) + bytes(range(97, 123)) + bytes(range(0xC3, 0x100))
_DIGITS = b"0123456789"
_POINTS = b"!?.,;:"

#: Names of the ratios, in the order of the ``features`` array.
FEATURES = ("log_words", "word_length", "symbol_rate", "dup_line_rate", "repeat_rate", "upper_rate", "distinct_rate", "digit_rate", "shout_rate", "bar_rate", "point_rate", "line_rate")


def repeated_words(words: list, width: int = 3) -> int:
    """Words that lie in a window of ``width`` words that occurs twice or more."""
    if len(words) <= width:
        return 0
    windows = list(zip(*(words[i:] for i in range(width))))
    if len(set(windows)) == len(windows):
        return 0
    often = Counter(windows)
    starts = np.fromiter((often[w] > 1 for w in windows), dtype=bool, count=len(windows))
    covered = np.zeros(len(words), dtype=bool)
    for i in range(width):
        covered[i : i + len(starts)] |= starts
    return int(covered.sum())


def stats_of(text: str | None) -> tuple[int, int, int, int, int, list[float]]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words and the ratios of one text."""
    raw = (text or "").encode("utf-8", "surrogatepass")
    words = raw.split()
    n_words = len(words)
    without = lambda drop: len(raw) - len(raw.translate(None, drop))
    word_chars = len(raw.translate(None, _NOT_CHARS))
    n_symbols = without(SYMBOLS)
    lines = [x for x in raw.split(b"\n") if x and not x.isspace()]
    n_dup = len(lines) - len(set(lines))
    n_repeat = repeated_words(words)
    n, c = max(n_words, 1), max(word_chars, 1)
    letters = max(without(_LETTERS), 1)
    features = [
        float(np.log1p(n_words)), word_chars / n, n_symbols / c, n_dup / max(len(lines), 1), n_repeat / n, without(_UPPER) / letters,
        len(set(words)) / n, without(_DIGITS) / c, without(b"!") / n, without(b"|") / n, without(_POINTS) / n, len(lines) / n,
    ]
    return n_words, word_chars, n_symbols, n_dup, n_repeat, features


def with_stats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, features) of every row."""
    id_type = docs.schema[id_col].dataType.simpleString()
    names = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]

    def kernel(rows: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(rows):
            ids = batch.column(0)
            found = [stats_of(t) for t in batch.column(1).to_pylist()]
            columns = [pa.array([x[i] for x in found], type=pa.int64()) for i in range(5)]
            columns.append(pa.array([x[5] for x in found], type=pa.list_(pa.float64())))
            yield pa.RecordBatch.from_arrays([ids, *columns], names=[id_col, *names, "features"])

    return docs.select(id_col, F.col(text_col).cast("string").alias(text_col)).mapInArrow(kernel, f"`{id_col}` {id_type}, {', '.join(f'{x} long' for x in names)}, features array<double>")


def transformed(features: np.ndarray) -> np.ndarray:
    """Variance-stabilised features: square roots of the ratios, the log count as it is."""
    out = np.sqrt(np.clip(features, 0, None))
    out[:, 0] = features[:, 0]
    return out


__all__ = ["FEATURES", "SYMBOLS", "repeated_words", "stats_of", "transformed", "with_stats"]
