"""Approximate nearest neighbours by multiprobe p-stable hashing.

Unit vectors are hashed by K Gaussian projections cut into slots of equal width, in several
tables. A query visits its own slot combination and perturbed ones (each coordinate one slot up or
down), in the order of the squared distances to the slot borders, which is the order of estimated
success. Functions, tables, slot width and probes are fitted: a bounded sample of queries is compared with
every row, in one scan, and of all settings that reach the wanted share of those true neighbours the one
with the least work at this number of rows is taken. As a table grows, its neighbours come nearer and
finer buckets pay, so the share of rows visited falls where the vectors have any structure. Every row is
indexed. Candidates of all tables are merged and ranked by the exact cosine of the original vectors,
in double precision.

Equal vectors are indexed once, with the few least ids that a top-k list can hold, so a vector that
fills a third of the table costs one entry. Buckets above ``BLOCK`` vectors are split by a hash of
the vector and their queries are sent to every part; no bucket is capped. Queries left with fewer
than k candidates are compared with all vectors, in blocks of queries.

Defined cases: null and zero vectors, vectors of another length than most and vectors with null or
non-finite components take no part, as queries or as candidates; ties go to the lesser id; a
repeated id counts once, by its nearest vector; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass
from functools import cache
from itertools import product

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import bounded_sample, materialize, mix64, table

#: Settings tried, slot widths in spreads of a projection, rows and queries that the fit looks at.
FUNCTIONS, TABLES = (4, 6, 8), 3
WIDTHS = (0.25, 0.5, 0.75, 1.0, 1.5, 2.0, 3.0, 5.0, 9.0)
SAMPLE, SAMPLE_QUERIES, WANTED = 1024, 128, 0.95
#: Comparisons that one probe costs (it is shuffled with its vector), vectors of a bucket part, queries of a block.
PROBE_COST, BLOCK, QUERY_BLOCK = 50, 20_000, 4096


@cache
def steps(functions: int) -> np.ndarray:
    """All ways to move every slot by at most one, fewest moves first."""
    return np.array(sorted(product((0, -1, 1), repeat=functions), key=lambda s: sum(map(abs, s))), dtype=np.int64)


@dataclass
class Index:
    planes: np.ndarray  # [tables, functions, dims]
    shifts: np.ndarray  # [tables, functions]
    width: float
    probes: int

    def slots(self, unit: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Slot numbers and places inside the slots, [tables, rows, functions]."""
        y = (np.einsum("rd,tfd->trf", unit, self.planes) + self.shifts[:, None, :]) / self.width
        low = np.floor(y)
        return low.astype(np.int64), y - low

    @staticmethod
    def keys(slots: np.ndarray) -> np.ndarray:
        """Bucket keys of slot combinations [tables, ..., functions]."""
        odd = np.random.default_rng(3).integers(1, 1 << 62, slots.shape[-1]) | 1
        h = (slots * odd).sum(axis=-1).astype(np.uint64)
        h += (np.arange(len(slots), dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)).reshape(-1, *[1] * (slots.ndim - 2))
        return mix64(h).view(np.int64)

    def costs(self, inside: np.ndarray) -> np.ndarray:
        """Squared way to every perturbed slot combination, [rows, steps], from places [rows, functions]."""
        way = np.stack([np.zeros_like(inside), 1 - inside, inside], axis=-1) ** 2  # by step 0, +1, -1
        moves = steps(inside.shape[-1])
        return sum(way[:, f, moves[:, f]] for f in range(moves.shape[1]))

    def probe_keys(self, unit: np.ndarray) -> np.ndarray:
        """Keys of the first ``probes`` buckets of every query, [tables, rows, probes]."""
        slots, inside = self.slots(unit)
        out = []
        for t in range(len(slots)):
            order = np.argsort(self.costs(inside[t]), axis=1, kind="stable")[:, : self.probes]
            out.append(slots[t][:, None, :] + steps(slots.shape[-1])[order])
        return self.keys(np.array(out))


def unit_rows(x: np.ndarray) -> np.ndarray:
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def _probe_ranks(index: Index, table: int, queries: np.ndarray, others: np.ndarray) -> np.ndarray:
    """At which probe of a table each query [q, dims] visits each of its others [q, n, dims], or all of them [n, dims]; infinite if at none."""
    slots, inside = index.slots(queries)
    costs = index.costs(inside[table])
    rank = np.empty(costs.shape)
    np.put_along_axis(rank, np.argsort(costs, axis=1, kind="stable"), np.arange(costs.shape[1], dtype=float)[None, :], axis=1)
    step = np.floor((others @ index.planes[table].T + index.shifts[table]) / index.width).astype(np.int64) - slots[table][:, None, :]
    functions = step.shape[-1]
    scale = 3 ** np.arange(functions)
    place = np.empty(3**functions, dtype=np.int64)
    place[((steps(functions) + 1) * scale).sum(axis=1)] = np.arange(3**functions)
    near = np.abs(step).max(axis=-1) <= 1
    code = ((np.clip(step, -1, 1) + 1) * scale).sum(axis=-1)
    return np.where(near, np.take_along_axis(rank, place[code], axis=1), np.inf)


def fit_index(sample: np.ndarray, queries: np.ndarray, neighbours: np.ndarray, rows: int, wanted: float = WANTED, seed: int = 17) -> Index:
    """The setting with least work that visits ``wanted`` of the queries' true neighbours [q, k, dims] among ``rows``.

    The share of rows that a setting visits is estimated on ``sample``. Without neighbours (under two
    rows) nothing needs to be reached.
    """
    rng = np.random.default_rng(seed)
    unit, asked = unit_rows(sample), unit_rows(queries)
    near = neighbours / np.linalg.norm(neighbours, axis=2, keepdims=True)
    best, least, spread, functions = None, np.inf, 1.0, FUNCTIONS[0]
    for functions in FUNCTIONS if near.size else ():
        planes = rng.standard_normal((TABLES, functions, unit.shape[1]))
        spread = float((unit @ planes.reshape(-1, unit.shape[1]).T).std()) or 1.0
        for scale in WIDTHS:
            index = Index(planes, rng.uniform(0, scale * spread, (TABLES, functions)), scale * spread, 1)
            reach, visits = np.full(near.shape[:2], np.inf), []
            for t in range(TABLES):
                reach = np.minimum(reach, _probe_ranks(index, t, asked, near))
                order = np.sort(reach.ravel())
                at = order[max(int(np.ceil(wanted * len(order))), 1) - 1] if len(order) else 0.0
                if not np.isfinite(at):
                    continue
                probes = int(at) + 1
                if PROBE_COST * probes * (t + 1) >= least:
                    continue
                visits += [np.sort(_probe_ranks(index, u, asked, unit).ravel()) for u in range(len(visits), t + 1)]
                share = sum(np.searchsorted(v, at, side="right") for v in visits) / len(visits[0])
                work = share * rows + PROBE_COST * probes * (t + 1)
                if work < least:
                    best, least = Index(planes[: t + 1], index.shifts[: t + 1], index.width, probes), work
    # slots so wide that nearly every row shares one, should nothing else do
    return best or Index(rng.standard_normal((1, functions, unit.shape[1])), np.zeros((1, functions)), 1e6 * spread, len(steps(functions)))


def _floats(column, dims: int) -> np.ndarray:
    return np.asarray(column.flatten(), dtype=np.float64).reshape(-1, dims)


def _best(query_ids: list, queries: np.ndarray, ids: list[list[int]], vectors: np.ndarray, k: int) -> tuple[list, list, list]:
    """For each query row the k + 1 best (id, cosine) of the vectors, each vector standing for its ids."""
    out: tuple[list, list, list] = ([], [], [])
    if not len(queries) or not len(vectors):
        return out
    qn, vn = np.sqrt((queries * queries).sum(axis=1)), np.sqrt((vectors * vectors).sum(axis=1))
    for start in range(0, len(queries), 512):
        q = queries[start : start + 512]
        rough = (q / qn[start : start + 512, None]) @ (vectors / vn[:, None]).T
        take = min(2 * k + 6, len(vectors))
        top = np.argpartition(-rough, take - 1, axis=1)[:, :take]
        for row, near in enumerate(top):
            edge = rough[row, near].min()
            if take < len(vectors):  # equals at the edge all come along
                near = np.flatnonzero(rough[row] >= edge - 1e-12)
            exact = (vectors[near] * q[row]).sum(axis=1) / (vn[near] * qn[start + row])
            flat = sorted((-s, i) for s, n in zip(exact.tolist(), near.tolist()) for i in ids[n])[: k + 1]
            out[0].extend([query_ids[start + row]] * len(flat)), out[1].extend(i for _, i in flat), out[2].extend(-s for s, _ in flat)
    return out


def _true_neighbours(distinct: DataFrame, queries: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Queries that have k other vectors, and the k nearest of each [q, k, dims], by one scan of all of them."""
    shared = distinct.sparkSession.sparkContext.broadcast(queries)
    dims = queries.shape[1]

    def scan(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            made = _best(list(range(len(shared.value))), shared.value, [[i] for i in range(batch.num_rows)], _floats(batch.column(0), dims), k)
            yield pa.RecordBatch.from_arrays([pa.array(made[0], pa.int64()), batch.column(0).take(pa.array(made[1], pa.int64())), pa.array(made[2], pa.float64())], names=["q", "v", "score"])

    best = Window.partitionBy("q").orderBy(F.desc("score"), "v")
    found = distinct.select("v").mapInArrow(scan, "q long, v array<double>, score double").withColumn("place", F.row_number().over(best)).where(F.col("place") <= k + 1)
    lists: dict[int, list] = {}
    for r in found.orderBy("q", "place").collect():
        if r["v"] != queries[r["q"]].tolist():  # the vector itself stands among them once
            lists.setdefault(r["q"], []).append(r["v"])
    kept = min(k, max(map(len, lists.values()), default=0))
    whole = sorted(q for q, near in lists.items() if len(near) >= kept)
    return queries[whole], np.array([lists[q][:kept] for q in whole], dtype=np.float64).reshape(len(whole), kept, dims)


def search(embeddings: DataFrame, is_query: Column, k: int = 5, id_col: str = "vec_id", vec_col: str = "embedding", wanted: float = WANTED) -> DataFrame:
    """(query_id, rank, vec_id, score): each query's k nearest rows other than itself."""
    spark = embeddings.sparkSession
    empty = spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    vec = F.col(vec_col)
    sound = embeddings.where(F.col(id_col).isNotNull() & vec.isNotNull() & F.forall(vec, lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf"))) & F.exists(vec, lambda v: v != 0))
    sound = sound.select(F.col(id_col).cast("long").alias("id"), F.transform(vec, lambda v: v.cast("double")).alias("v"), F.coalesce(is_query, F.lit(False)).alias("q"))
    common = sound.groupBy(F.size("v").alias("d")).agg(F.count("*").alias("n")).orderBy(F.desc("n"), "d").first()
    if common is None:
        return empty
    dims = common["d"]
    sound = sound.where(F.size("v") == dims)
    # equal vectors become one row with the ids that a list of k can need; repeated rows share a place
    place = F.dense_rank().over(Window.partitionBy("v").orderBy("id"))
    distinct = sound.select("v", "id").withColumn("place", place).where(F.col("place") <= k + 1).groupBy("v").agg(F.array_sort(F.collect_set("id")).alias("ids")).withColumn("vid", F.xxhash64("v"))
    distinct = materialize(distinct, "ann-vectors")
    asked = materialize(sound.where("q").select("v", "id").distinct(), "ann-queries")
    qvecs = asked.groupBy("v").agg(F.min("id").alias("qid"))
    rows = distinct.count()
    sample = np.array([r["v"] for r in bounded_sample(distinct, SAMPLE, "vid").select("v").collect()], dtype=np.float64)
    index = fit_index(sample, *_true_neighbours(distinct, sample[:SAMPLE_QUERIES], k), rows, wanted)
    tables = len(index.planes)

    def place_rows(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys = index.keys(index.slots(unit_rows(_floats(batch.column(0), dims)))[0])
            for t in range(tables):
                yield pa.RecordBatch.from_arrays([pa.array(keys[t]), batch.column(0), batch.column(1), batch.column(2)], names=["bucket", "v", "ids", "vid"])

    def place_queries(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for start in range(0, batch.num_rows, 64):
                part = batch.slice(start, 64)
                keys = index.probe_keys(unit_rows(_floats(part.column(0), dims)))
                rows = np.repeat(np.arange(part.num_rows), keys.shape[2])
                for t in range(tables):
                    taken = part.take(pa.array(rows))
                    yield pa.RecordBatch.from_arrays([pa.array(keys[t].ravel()), taken.column(0), taken.column(1)], names=["bucket", "v", "qid"])

    indexed = distinct.select("v", "ids", "vid").mapInArrow(place_rows, "bucket long, v array<double>, ids array<long>, vid long")
    probes = qvecs.select("v", "qid").mapInArrow(place_queries, "bucket long, v array<double>, qid long")
    sizes = indexed.groupBy("bucket").agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("parts"))
    sizes = materialize(sizes, "ann-buckets")
    indexed = indexed.join(sizes, "bucket").withColumn("part", F.pmod("vid", "parts").cast("int")).drop("parts", "vid")
    probes = probes.join(sizes, "bucket").withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).drop("parts")

    def rank(left: pa.Table, right: pa.Table) -> pa.Table:
        left, right = left.combine_chunks(), right.combine_chunks()
        made: tuple = ([], [], [])
        if left.num_rows and right.num_rows:
            vectors = _floats(left.column("v").combine_chunks(), dims)
            made = _best(right.column("qid").to_pylist(), _floats(right.column("v").combine_chunks(), dims), left.column("ids").to_pylist(), vectors, k)
        return pa.table({"qid": pa.array(made[0], pa.int64()), "vec_id": pa.array(made[1], pa.int64()), "score": pa.array(made[2], pa.float64())})

    found = indexed.groupBy("bucket", "part").cogroup(probes.groupBy("bucket", "part")).applyInArrow(rank, "qid long, vec_id long, score double")
    merged = materialize(found.groupBy("qid", "vec_id").agg(F.max("score").alias("score")), "ann-found")
    best = Window.partitionBy("qid").orderBy(F.desc("score"), "vec_id")
    merged = merged.withColumn("place", F.row_number().over(best)).where(F.col("place") <= k + 1).drop("place")
    # queries share the list of their vector, less themselves
    every = asked.withColumnRenamed("id", "query_id").join(qvecs, "v").select("query_id", "qid")
    ids = sound.select("id").distinct().count()
    enough = min(k, ids - 1)
    short = merged.join(every, "qid").where("query_id <> vec_id").groupBy("query_id").agg(F.count("*").alias("n")).where(F.col("n") >= enough)
    missing = every.join(short, "query_id", "left_anti").select("qid").distinct()
    # queries left short are compared with all vectors, a block of queries at a time
    waiting = materialize(qvecs.join(missing, "qid"), "ann-short") if enough > 0 else None
    n_short = waiting.count() if waiting is not None else 0
    for block in range(-(-n_short // QUERY_BLOCK)):
        part = waiting.where(F.pmod(F.xxhash64("qid"), F.lit(-(-n_short // QUERY_BLOCK))) == block).collect()
        shared = spark.sparkContext.broadcast(([r["qid"] for r in part], np.array([r["v"] for r in part], dtype=np.float64).reshape(-1, dims)))

        def scan(batches: Iterable[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                made = _best(*shared.value, batch.column(1).to_pylist(), _floats(batch.column(0), dims), k)
                yield pa.RecordBatch.from_arrays([pa.array(made[0], pa.int64()), pa.array(made[1], pa.int64()), pa.array(made[2], pa.float64())], names=["qid", "vec_id", "score"])

        more = distinct.select("v", "ids").mapInArrow(scan, "qid long, vec_id long, score double")
        merged = merged.unionByName(more).groupBy("qid", "vec_id").agg(F.max("score").alias("score"))
    final = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    lists = every.join(merged, "qid").where("query_id <> vec_id").withColumn("rank", F.row_number().over(final)).where(F.col("rank") <= k)
    return lists.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def op3_nearest_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The five nearest rows of every row whose id is divisible by 50."""
    return search(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0)
