"""Personal data by weak supervision: labelers vote, EM weighs them, a span classifier decides.

Base kinds (email, ip, card, phone) are exact patterns and always stay. Further candidates (long
mixed tokens, long digit groups, spelled-out mail addresses) get votes from regex, gazetteer and
context labelers. Votes and coarse shapes take few values, so the *counts of vote patterns over
all documents* are a small table: expectation-maximisation runs on it to estimate how reliable
each labeler is, and a logistic span classifier is trained on its posteriors. Candidates that the
classifier accepts, and that no base span overlaps, are added.

Defined cases: null texts count as empty and have no spans; offsets are code points, ends
exclusive; without candidates the classifier accepts nothing; repeated rows get equal spans.
"""

from __future__ import annotations

import re
from bisect import bisect_left
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field
from itertools import accumulate

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import materialize, pieces, table

BASE_KINDS = ("email", "ip", "card", "phone")
EXTRA_KINDS = ("account", "contact", "secret")

_DIGIT = re.compile(r"[0-9]")
_DOMAIN = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)+")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
# possessive digits and the look-behind change no match: a leftmost match starts at the start of its digits
_IP = re.compile(r"(?<![0-9])[0-9]++(\.[0-9]++)(\.[0-9]++)(\.[0-9]++)")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])++")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_TOKEN = re.compile(r"(?<![A-Za-z0-9_])[A-Za-z0-9_][A-Za-z0-9_/+=.-]{14,}[A-Za-z0-9_=]")
_SPELLED = re.compile(r"[A-Za-z0-9._-]{1,64} ?[\[(]at[\])] ?[A-Za-z0-9-]{1,64}(?: ?[\[(]dot[\])] ?[A-Za-z0-9-]{1,64})+", re.I)
# fixed values: cue words of the gazetteer
CUES = frozenset("token secret password passwd pwd key apikey api_key auth bearer credential credentials ssn iban bic account konto cuenta compte phone tel telefon telefono telephone mobile fax call passport id passwort kennwort clave contraseña mot email mail e-mail contact".split())
_HEX = re.compile(r"[0-9a-fA-F]+\Z")
_IBAN = re.compile(r"[A-Z]{2}[0-9]{2}[A-Z0-9]{11,30}\Z")
_CUE_WORD = re.compile(r"[^\W\d]+(?:[-_][^\W\d]+)*")


def luhn(digits: str) -> bool:
    total = 0
    for i, d in enumerate(reversed(digits)):
        x = ord(d) - 48
        if i % 2:
            x = 2 * x - 9 * (x > 4)
        total += x
    return total % 10 == 0


def emails(text: str) -> list[tuple[int, int]]:
    """Leftmost matches, found from the at signs outwards: time stays linear in the text."""
    out, last = [], 0
    at = text.find("@")
    while at >= 0:
        start = at
        while start > last and text[start - 1] in _LOCAL:
            start -= 1
        m = _DOMAIN.match(text, at + 1) if start < at else None
        if m:
            out.append((start, m.end()))
            last = m.end()
        at = text.find("@", max(at + 1, last))
    return out


def base_spans(text: str) -> dict[str, list[tuple[int, int]]]:
    found: dict[str, list[tuple[int, int]]] = {k: [] for k in BASE_KINDS}
    if "@" in text:
        found["email"] = emails(text)
    if _DIGIT.search(text):
        found["ip"] = [m.span() for m in _IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p[-9:]) <= 255 for p in m[0].split("."))]
        for m in _CARD.finditer(text):
            digits = m[0].replace(" ", "").replace("-", "")
            if 13 <= len(digits) <= 19 and luhn(digits):
                found["card"].append(m.span())
        if "+" in text:
            found["phone"] = [m.span() for m in _PHONE.finditer(text) if 9 <= sum("0" <= c <= "9" for c in m[0]) <= 15]
    return found


#: Labelers: 2 votes for personal data, 1 against, 0 abstains.
def _votes(kind: int, text: str, start: int, end: int) -> tuple[int, ...]:
    span = text[start:end]
    before = text[max(0, start - 32) : start]
    words = _CUE_WORD.findall(before.lower())[-3:]
    digits = sum("0" <= c <= "9" for c in span)
    share = digits / len(span)
    strict = 2 if (len(span) in (32, 40, 64) and _HEX.match(span)) or _IBAN.match(span) or kind == 1 else 0
    cue = 2 if any(w in CUES for w in words) else 1 if words else 0
    opening = before.rstrip(" ")[-1:]
    assigned = 2 if opening in ("=", ":", '"', "'") and opening else 1 if opening.isalpha() else 0
    mixed = 2 if 0.2 < share < 0.9 and kind == 2 else 1 if share == 0 or (kind == 2 and share > 0.9) else 0
    glued = 1 if (start and text[start - 1].isalnum()) or text[end : end + 1].isalnum() else 0
    plain = 1 if kind == 2 and len(set(span)) * 4 < len(span) else 2 if kind == 2 and len(set(span.lower())) >= 10 and share > 0.1 else 0
    return strict, cue, assigned, mixed, glued, plain


LABELERS, LENGTHS, SHARES = 6, (24, 36, 72), (0.05, 0.5, 0.95)


def candidates(text: str, taken: list[tuple[int, int]]) -> list[tuple[int, int, int, int]]:
    """(kind, start, end, pattern code) of spans that may be personal data and overlap no base span."""
    spans: list[tuple[int, int, int]] = []
    if _DIGIT.search(text):
        spans += [(2, *m.span()) for m in _TOKEN.finditer(text) if _DIGIT.search(m[0])]
        spans += [(0, *m.span()) for m in _CARD.finditer(text) if sum("0" <= c <= "9" for c in m[0]) >= 7]
    if "[at]" in text.lower() or "(at)" in text.lower():
        spans += [(1, *m.span()) for m in _SPELLED.finditer(text)]
    out, busy, last = [], sorted(taken), 0
    starts, reach = [a for a, _ in busy], list(accumulate((b for _, b in busy), max))
    for kind, start, end in sorted(spans, key=lambda s: (s[1], -s[2])):
        # base spans that begin before the end reach into it, or a span taken before does
        before = bisect_left(starts, end)
        if start < last or (before and reach[before - 1] > start):
            continue
        last = end
        votes = _votes(kind, text, start, end)
        share = sum("0" <= c <= "9" for c in text[start:end]) / (end - start)
        code = kind
        for v in votes:
            code = code * 3 + v
        code = (code * 4 + sum(end - start > x for x in LENGTHS)) * 4 + sum(share > x for x in SHARES)
        out.append((kind, start, end, code))
    return out


def decode(code: int) -> tuple[int, tuple[int, ...], int, int]:
    """Kind, votes, length class and digit class of a pattern code."""
    code, share = divmod(code, 4)
    code, length = divmod(code, 4)
    votes = []
    for _ in range(LABELERS):
        code, v = divmod(code, 3)
        votes.append(v)
    return code, tuple(reversed(votes)), length, share


@dataclass
class SpanModel:
    #: P(vote | class) of each labeler as EM found it, [labeler, class, vote].
    reliability: np.ndarray
    prior: float
    #: Weights of the span classifier and the cut on its probability.
    weights: np.ndarray
    cut: float = 0.5
    known: dict[int, bool] = field(default_factory=dict)

    def accepts(self, code: int) -> bool:
        if code not in self.known:
            self.known[code] = bool(1 / (1 + np.exp(-(_encode(code) @ self.weights))) >= self.cut) and bool(self.weights.any())
        return self.known[code]


def _encode(code: int) -> np.ndarray:
    kind, votes, length, share = decode(code)
    x = np.zeros(1 + 3 + 3 * LABELERS + 8)
    x[0] = 1
    x[1 + kind] = 1
    for i, v in enumerate(votes):
        x[4 + 3 * i + v] = 1
    x[4 + 3 * LABELERS + length] = x[8 + 3 * LABELERS + share] = 1
    return x


def fit_span_model(counts: dict[int, int], rounds: int = 60, ridge: float = 1.0) -> SpanModel:
    """EM over the counts of vote patterns, then a logistic classifier on its posteriors."""
    start = np.tile(np.array([[0.4, 0.45, 0.15], [0.4, 0.15, 0.45]]), (LABELERS, 1, 1))
    size = 1 + 3 + 3 * LABELERS + 8
    if not counts:
        return SpanModel(start, 0.5, np.zeros(size))
    codes = sorted(counts)
    n = np.array([counts[c] for c in codes], dtype=float)
    votes = np.array([decode(c)[1] for c in codes])
    reliability, prior = start, 0.5
    for _ in range(rounds):
        logs = np.log([[1 - prior, prior]]) + sum(np.log(reliability[i][:, votes[:, i]].T) for i in range(LABELERS))
        post = 1 / (1 + np.exp(np.clip(logs[:, 0] - logs[:, 1], -500, 500)))
        weight = np.stack([n * (1 - post), n * post])
        prior = float(np.clip((weight[1].sum() + 1) / (n.sum() + 2), 0.01, 0.99))
        # pseudo-counts keep each labeler on its side of chance
        reliability = np.array([[[(weight[k] * (votes[:, i] == v)).sum() + 5 * start[i, k, v] for v in range(3)] for k in (0, 1)] for i in range(LABELERS)])
        reliability /= reliability.sum(axis=2, keepdims=True)
    x = np.array([_encode(c) for c in codes])
    w = np.zeros(size)
    for _ in range(25):  # Newton steps on the weighted, ridged log loss with soft targets
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        grad = x.T @ (n * (p - post)) + ridge * w
        hess = (x * (n * p * (1 - p) + 1e-9)[:, None]).T @ x + ridge * np.eye(size)
        w = w - np.linalg.solve(hess, grad)
    return SpanModel(reliability, prior, w)


def join_spans(spans: Iterable[tuple[str, int, int]]) -> str:
    order = {k: i for i, k in enumerate(BASE_KINDS + EXTRA_KINDS)}
    return ",".join(f"{k}:{a}:{b}" for k, a, b in sorted(spans, key=lambda s: (order[s[0]], s[1])))


def scan(text: str | None) -> tuple[list[int], list[tuple[str, int, int]], list[tuple[int, int, int, int]]]:
    """Numbers of base spans by kind, the base spans, and the further candidates of one text."""
    text = text or ""
    found = base_spans(text)
    spans = [(k, a, b) for k in BASE_KINDS for a, b in found[k]]
    return [len(found[k]) for k in BASE_KINDS], spans, candidates(text, [s[1:] for s in spans])


def scanned(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One narrow row per document: id, base counts, base spans as text, candidates as flat integers."""
    id_type = docs.schema[id_col].dataType.simpleString()

    def kernel(rows: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(rows):
            found = [scan(t) for t in batch.column(1).to_pylist()]
            columns = [pa.array([x[0][i] for x in found], pa.int64()) for i in range(4)]
            columns += [pa.array([join_spans(x[1]) for x in found], pa.string()), pa.array([[v for c in x[2] for v in c] for x in found], pa.list_(pa.int32()))]
            yield pa.RecordBatch.from_arrays([batch.column(0), *columns], names=[id_col, *(f"n_{k}" for k in BASE_KINDS), "base", "extra"])

    return docs.select(id_col, F.col(text_col).cast("string").alias(text_col)).mapInArrow(kernel, f"`{id_col}` {id_type}, {', '.join(f'n_{k} long' for k in BASE_KINDS)}, base string, extra array<int>")


def pattern_counts(found: DataFrame) -> dict[int, int]:
    """Candidates by pattern code: at most 3 * 3^6 * 16 rows, whatever the input."""
    every_fourth = F.expr("transform(sequence(1, size(extra) div 4), i -> element_at(extra, cast(i * 4 as int)))")
    codes = found.where(F.size("extra") > 0).select(F.explode(every_fourth).alias("code"))
    return {r["code"]: r["n"] for r in codes.groupBy("code").agg(F.count("*").alias("n")).collect()}


def find_pii(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Base counts, base spans and all spans of every document, as text."""
    found = materialize(scanned(docs, id_col, text_col), "pii-scan")
    model = fit_span_model(pattern_counts(found))

    def kernel(rows: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(rows):
            spans = []
            for base, extra in zip(batch.column(5).to_pylist(), batch.column(6).to_pylist()):
                added = [(EXTRA_KINDS[extra[i]], extra[i + 1], extra[i + 2]) for i in range(0, len(extra), 4) if model.accepts(extra[i + 3])]
                more = join_spans(added)
                spans.append(f"{base},{more}" if base and more else base or more)
            yield pa.RecordBatch.from_arrays([*batch.columns[:6], pa.array(spans, pa.string())], names=[*batch.schema.names[:6], "spans"])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in found.schema if f.name != "extra")
    return found.mapInArrow(kernel, f"{schema}, spans string")


def redact(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The same rows and columns with every span replaced by its kind in brackets."""
    model = fit_span_model(pattern_counts(scanned(docs, id_col, text_col)))
    names = docs.columns

    def kernel(rows: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(rows):
            at, texts = names.index(text_col), []
            for text in batch.column(names.index(text_col)).to_pylist():
                _, spans, extra = scan(text)
                spans = spans + [(EXTRA_KINDS[k], a, b) for k, a, b, code in extra if model.accepts(code)]
                out, end = [], 0
                for kind, a, b in sorted(spans, key=lambda s: (s[1], -s[2])):
                    if b <= end:
                        continue
                    out += [text[end:a], f"[{kind.upper()}]"] if a >= end else []
                    end = b
                texts.append(text if not spans else "".join([*out, text[end:]]))
            columns = [pa.array(texts, pa.string()) if i == at else c for i, c in enumerate(batch.columns)]
            yield pa.RecordBatch.from_arrays(columns, names=names)

    return docs.mapInArrow(kernel, docs.schema)


def op6_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Personal data in every document."""
    found = find_pii(table(spark, sf_dir, "documents"))
    return found.select("doc_id", *(f"n_{k}" for k in BASE_KINDS), F.sha2(F.col("base").cast("binary"), 256).alias("base_sha256"), "spans")


__all__ = ["BASE_KINDS", "EXTRA_KINDS", "base_spans", "candidates", "emails", "find_pii", "fit_span_model", "luhn", "pattern_counts", "redact", "scan"]
