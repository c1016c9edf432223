"""Quality rules backed by an isolation forest over rule statistics.

Base rules fail short and repetitive texts outright. The forest is grown on rows that pass them (half of
the labelled good ones where there are enough): random splits isolate unusual rows early, so a short mean
path marks an anomaly. Every tree draws its own ``SUBSAMPLE`` rows out of all of them, as the method has it.
The cut on the anomaly score is calibrated on every labelled row that the trees could not draw: it rejects as many
bad ones as it can while at most ``max_false`` of the good ones go. Without usable labels the cut is the
0.995 quantile of the scores of all rows to grow on. Scores are counted in ``CELLS`` steps, so quantiles are
exact over all rows, whose number does not matter to the driver.

Defined cases: null and empty texts have zero counts and fail the base rules; with fewer than two
rows to grow on, every row that passes the base rules is kept; repeated rows are judged alike, and drawn as one.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import materialize, mix64, table
from .textstats import FEATURES, transformed, with_stats

#: Rows each tree is grown on, trees, steps of the score, and labelled good rows that suffice to grow on.
SUBSAMPLE, TREES, CELLS, LEAST_GOOD = 256, 100, 1 << 16, 64
#: Ratios the forest splits on: length itself is no sign of low quality.
USED = tuple(i for i, name in enumerate(FEATURES) if name not in ("log_words", "line_rate"))


def _mean_path(n: np.ndarray | float) -> np.ndarray:
    """Mean depth of an unsuccessful search among n rows of a random binary tree."""
    n = np.asarray(n, dtype=float)
    with np.errstate(divide="ignore", invalid="ignore"):
        return np.where(n > 2, 2 * (np.log(np.maximum(n - 1, 1)) + 0.5772156649015329) - 2 * (n - 1) / np.maximum(n, 1), np.where(n == 2, 1.0, 0.0))


@dataclass
class IsolationForest:
    """Trees as flat arrays: feature (-1 for a leaf), cut, left child (right is left + 1), leaf path."""

    feature: list[np.ndarray]
    cut: list[np.ndarray]
    left: list[np.ndarray]
    path: list[np.ndarray]
    norm: float

    @classmethod
    def grow(cls, rows: np.ndarray, trees: int = TREES, subsample: int = SUBSAMPLE, margin: float = 0.5, seed: int = 7) -> IsolationForest:
        """Trees on draws of ``subsample`` of the rows."""
        rng = np.random.default_rng(seed)
        subsample = min(subsample, len(rows))
        return cls.of_draws([rows[rng.choice(len(rows), subsample, replace=False)] for _ in range(trees)], margin, seed)

    @classmethod
    def of_draws(cls, draws: list[np.ndarray], margin: float = 0.5, seed: int = 7) -> IsolationForest:
        """One tree on each draw of rows."""
        rng = np.random.default_rng(seed)
        subsample = max(map(len, draws))
        limit = 2 * max(1, int(np.ceil(np.log2(max(subsample, 2)))))
        forest = cls([], [], [], [], float(_mean_path(subsample)) or 1.0)
        for rows in draws:
            feature, cut, left, path = [-1], [0.0], [0], [0.0]
            todo = [(0, np.arange(len(rows)), 0)]
            while todo:
                node, members, depth = todo.pop()
                span = rows[members]
                low, high = span.min(axis=0), span.max(axis=0)
                if len(members) <= 1 or depth >= limit:
                    path[node] = depth + float(_mean_path(len(members)))
                    continue
                f = int(rng.integers(rows.shape[1]))
                # the range is widened, so that values outside of what was seen split off, also
                # where all rows seen agree (clean texts have no symbols at all)
                c = float(rng.uniform(low[f] - margin, high[f] + margin))
                feature[node], cut[node], left[node] = f, c, len(feature)
                go = span[:, f] < c
                for side, part in ((0, members[go]), (1, members[~go])):
                    feature.append(-1), cut.append(0.0), left.append(0), path.append(0.0)
                    if len(part):
                        todo.append((left[node] + side, part, depth + 1))
                    else:
                        path[left[node] + side] = depth + 1.0
            forest.feature.append(np.array(feature)), forest.cut.append(np.array(cut)), forest.left.append(np.array(left)), forest.path.append(np.array(path))
        return forest

    def score(self, rows: np.ndarray) -> np.ndarray:
        """Anomaly score in (0, 1): 2 to the power of -(mean path / expected path)."""
        total = np.zeros(len(rows))
        every = np.arange(len(rows))
        for feature, cut, left, path in zip(self.feature, self.cut, self.left, self.path):
            node = np.zeros(len(rows), dtype=np.int64)
            while True:
                f = feature[node]
                inner = f >= 0
                if not inner.any():
                    break
                right = rows[every, np.maximum(f, 0)] >= cut[node]
                node = np.where(inner, left[node] + right, node)
            total += path[node]
        return np.exp2(-total / max(len(self.path), 1) / self.norm)


def _quantile(values: np.ndarray, counts: np.ndarray, q: float, method: str = "linear") -> float:
    """``np.quantile`` of ascending values that occur ``counts`` times."""
    ends = np.cumsum(counts)
    at = q * (ends[-1] - 1)
    low, high = (float(values[np.searchsorted(ends, k, side="right")]) for k in (int(np.floor(at)), int(np.ceil(at))))
    return high if method == "higher" else low + (high - low) * (at - np.floor(at))


def calibrate(values: np.ndarray, good: np.ndarray, bad: np.ndarray, max_false: float = 0.002) -> float | None:
    """Cut that rejects at most ``max_false`` of the good scores; None without labels of both kinds. Of ascending
    scores it takes how many good and bad rows have them.

    Where nearly all bad scores lie above that quantile of the good ones, half the gap is given to
    the good side.
    """
    if not good.sum() or not bad.sum():
        return None
    low, high = _quantile(values, good, 1 - max_false, "higher"), _quantile(values, bad, 0.02)
    return max(low + 1e-9, (low + high) / 2)


def tree_draws(rows: DataFrame, n: int, id_col: str, trees: int = TREES, subsample: int = SUBSAMPLE) -> list[np.ndarray]:
    """For every tree the ``subsample`` rows (transformed features) of least hash, out of all ``n`` different rows.

    A row's hash is another one for every tree. Rows whose hash is too large to be among the least are left in
    their tasks: on the mean half as many again as are drawn reach the driver, whatever ``n``.
    """
    bound = np.uint64(2**64 - 1 if 2 * n <= 3 * subsample else 3 * subsample * 2**63 // n)
    seeds = mix64(np.arange(1, trees + 1, dtype=np.uint64))

    def kernel(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            key = np.asarray(batch.column(0)).view(np.uint64)
            flat = np.ascontiguousarray(np.asarray(batch.column(1).flatten(), dtype=float).reshape(-1, len(FEATURES)))
            for tree, seed in enumerate(seeds):
                place = mix64(key ^ seed)
                at = np.flatnonzero(place <= bound)
                if len(at):
                    yield pa.RecordBatch.from_arrays([pa.array([tree] * len(at), pa.int32()), pa.array(place[at].view(np.int64)), pa.array([flat[i].tobytes() for i in at], pa.binary())], names=["tree", "place", "features"])

    keyed = rows.select(F.xxhash64(F.col(id_col), F.col("features")).alias("key"), "features")
    found = keyed.mapInArrow(kernel, "tree int, place long, features binary").collect()
    draws: list[list[tuple[int, bytes]]] = [[] for _ in range(trees)]
    for tree, place, raw in found:
        draws[tree].append((place % (1 << 64), bytes(raw)))
    least = [[raw for _, raw in sorted(d)[:subsample]] for d in draws]
    return [transformed(np.frombuffer(b"".join(d), dtype=float).reshape(-1, len(FEATURES)))[:, USED] for d in least if d]


def judge(docs: DataFrame, labels: DataFrame | None, id_col: str = "doc_id", text_col: str = "text", max_false: float = 0.002) -> DataFrame:
    """Statistics, base verdict, anomaly score and final verdict of every document."""
    stats = with_stats(docs, id_col, text_col).withColumn("base_failed", (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words")))
    stats = materialize(stats, "quality-stats")

    def marked(rows: DataFrame) -> DataFrame:
        """Rows that pass the base rules, with their label; every second good one is for growing."""
        rows = rows.where(~F.col("base_failed"))
        if labels is None:
            return rows.withColumn("quality", F.lit(None).cast("int")).withColumn("grows", F.lit(False))
        marks = labels.where(F.col("quality").isNotNull() & F.col(id_col).isNotNull()).groupBy(id_col).agg(F.min("quality").cast("int").alias("quality"))
        return rows.join(marks, id_col, "left").withColumn("grows", F.coalesce((F.col("quality") == 1) & (F.pmod(F.xxhash64(F.col(id_col), F.lit("grows")), F.lit(2)) == 0), F.lit(False)))

    different = materialize(marked(stats).select(id_col, "features", "grows").distinct(), "quality-rows")
    known, n = different.agg(F.count_if("grows"), F.count(F.lit(1))).first()
    of_good = known >= LEAST_GOOD
    if (known if of_good else n) < 2:
        return stats.withColumn("anomaly", F.lit(0.0)).withColumn("kept", ~F.col("base_failed"))
    forest = IsolationForest.of_draws(tree_draws(different.where("grows") if of_good else different, known if of_good else n, id_col))

    def kernel(rows: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in rows:
            flat = np.asarray(batch.column(batch.schema.get_field_index("features")).flatten(), dtype=float).reshape(-1, len(FEATURES))
            score = np.rint(forest.score(transformed(flat)[:, USED]) * CELLS) / CELLS
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(score)], names=[*batch.schema.names, "anomaly"])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in stats.schema)
    scored = materialize(stats.mapInArrow(kernel, f"{schema}, anomaly double"), "quality-scores")
    grows = F.col("grows") if of_good else F.lit(True)
    good = (F.col("quality") == 1) & (~grows if of_good else F.lit(True))
    cells = marked(scored.select(id_col, "anomaly", "base_failed")).groupBy("anomaly").agg(F.count_if(good), F.count_if(F.col("quality") == 0), F.count_if(grows)).collect()
    values, *counts = (np.array(c) for c in zip(*sorted(map(tuple, cells))))
    cut = calibrate(values, counts[0], counts[1], max_false)
    if cut is None:
        cut = _quantile(values, counts[2], 0.995) + 1e-9
    return scored.withColumn("kept", ~F.col("base_failed") & (F.col("anomaly") < cut))


def op4_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rule statistics and verdicts of all documents."""
    found = judge(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
    return found.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "anomaly")
