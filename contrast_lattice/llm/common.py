"""What the text operators share: table access, shared scratch tables and Arrow batches."""

from __future__ import annotations

import ctypes
import tempfile
import uuid
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: ASCII white space, the separators of words in every contract of this subpackage.
SPACES = b" \t\n\x0b\x0c\r"


#: Bytes of one Arrow batch between an executor and its Python workers. Both sides hold several at
#: once, and the session's default (64 MB) would by itself take most of a small executor's memory.
ARROW_BATCH = 4 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One parquet table; also bounds the Arrow batches of this session, which may be set at run time."""
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    if spark.conf.get(key) != f"{ARROW_BATCH}b":
        spark.conf.set(key, f"{ARROW_BATCH}b")
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; a local one only where the session names none."""
    where = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not where and not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    if not where:
        where = tempfile.mkdtemp(prefix="scratch-")
        spark.conf.set("spark.checkpoint.dir", where)
    return where.rstrip("/")


def materialize(df: DataFrame, what: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts lineage and survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{what}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def empty_or(df: DataFrame, column: str) -> DataFrame:
    """``column`` with nulls read as the empty text."""
    return df.withColumn(column, F.coalesce(F.col(column), F.lit("")))


#: What kernels keep in a worker process between tasks: name -> function that lets go of it.
CACHES: dict[str, Callable[[], None]] = {}


def relieve(owner: str | None = None) -> None:
    """Let go of other kernels' caches and hand freed memory back to the system.

    Worker processes serve one kernel after another, and an executor's memory counts all of them.
    """
    for name, forget in CACHES.items():
        if name != owner:
            forget()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def pieces(rows: Iterable[pa.RecordBatch], size: int = 200, owner: str | None = None) -> Iterator[pa.RecordBatch]:
    """The same rows in batches of at most ``size``, so that few texts are Python strings at a time."""
    relieve(owner)
    for batch in rows:
        for start in range(0, batch.num_rows, size):
            yield batch.slice(start, size)
    relieve(owner)


def byte_slices(rows: Iterable[pa.RecordBatch], column: int, most: int) -> Iterator[pa.RecordBatch]:
    """The same rows in batches whose ``column`` (UTF-8 bytes) holds at most ``most`` bytes, or one row that has more."""
    for batch in rows:
        sizes = np.asarray(pc.fill_null(pc.binary_length(batch.column(column)), 0))
        ends, start = np.cumsum(sizes, dtype=np.int64), 0
        while start < batch.num_rows:
            before = ends[start - 1] if start else 0
            stop = max(start + 1, int(np.searchsorted(ends, before + most, side="right")))
            yield batch.slice(start, stop - start)
            start = stop


def fresh_name(df: DataFrame, what: str) -> str:
    """A column name that ``df`` does not have, whatever its case."""
    taken, name = {c.lower() for c in df.columns}, f"_{what}"
    while name in taken:
        name = f"_{name}"
    return name


def mix64(x: np.ndarray) -> np.ndarray:
    """Bijective scrambling of 64-bit words (finaliser of a multiply-xorshift hash)."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(33)
    x *= np.uint64(0xFF51AFD7ED558CCD)
    x ^= x >> np.uint64(33)
    x *= np.uint64(0xC4CEB9FE1A85EC53)
    x ^= x >> np.uint64(33)
    return x


def held_out(doc_id: str = "doc_id"):
    """The fold that no model may learn labels from: crc32 of the id as text, modulo 3, is 1."""
    return F.coalesce(F.pmod(F.crc32(F.col(doc_id).cast("string").cast("binary")), F.lit(3)) == 1, F.lit(False))


#: Parts that the rows of one value are dealt to before its least hashes are sought.
SALTS = 64


def bounded_sample(df: DataFrame, rows: int, key: str, per: str | None = None) -> DataFrame:
    """At most ``rows`` rows (of each value of ``per``), the same ones on every run: least hash of ``key``.

    Without ``per`` the rows are first thinned by their hash, so that no more than about twice the
    bound ever meets in one place, whatever the number of partitions.
    """
    if per is None:
        thin = df.count() // rows
        if thin > 1:
            df = df.where(F.pmod(F.xxhash64(key, F.lit("sample")), F.lit(thin)) == 0)
        return df.orderBy(F.xxhash64(key), key).limit(rows)
    from pyspark.sql import Window

    # a value's rows are first cut in salted parts, so that of a hot value only the survivors of each meet in one place
    part = df.withColumn("_part", F.pmod(F.xxhash64(key, F.lit("part")), F.lit(SALTS)))
    salted = Window.partitionBy(per, "_part").orderBy(F.xxhash64(key), key)
    df = part.withColumn("_rank", F.row_number().over(salted)).where(F.col("_rank") <= rows).drop("_rank", "_part")
    w = Window.partitionBy(per).orderBy(F.xxhash64(key), key)
    return df.withColumn("_rank", F.row_number().over(w)).where(F.col("_rank") <= rows).drop("_rank")
