"""Sessions, timing without a sink, and shared scratch tables."""

from __future__ import annotations

import tempfile
import time
import uuid

from pyspark.sql import DataFrame, SparkSession


def build_session(app: str = "contrast_lattice", **conf: str) -> SparkSession:
    """A session with adaptive execution, ANSI semantics and UTC; keyword names use ``__`` for dots."""
    builder = SparkSession.builder.appName(app).config("spark.sql.adaptive.enabled", "true").config("spark.sql.ansi.enabled", "true").config("spark.sql.session.timeZone", "UTC")
    for key, value in conf.items():
        builder = builder.config(key.replace("__", "."), value)
    return builder.getOrCreate()


def scratch_dir(spark: SparkSession) -> str:
    """The folder shared by driver and executors; a local one only where the session names none."""
    where = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not where and not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    if not where:
        where = tempfile.mkdtemp(prefix="scratch-")
        spark.conf.set("spark.checkpoint.dir", where)
    return where.rstrip("/")


def checkpoint(df: DataFrame, what: str = "phase", path: str | None = None) -> DataFrame:
    """Write a phase's result and read it back, which cuts lineage; ``path`` allows a later restart."""
    path = path or f"{scratch_dir(df.sparkSession)}/{what}-{uuid.uuid4().hex}"
    df.write.mode("errorifexists").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def run_noop(df: DataFrame) -> None:
    """Run the whole plan and throw the rows away."""
    df.write.format("noop").mode("overwrite").save()


def timed(make, repeats: int = 1) -> float:
    """Median seconds of building and running ``make()``."""
    seconds = []
    for _ in range(repeats):
        began = time.perf_counter()
        run_noop(make())
        seconds.append(time.perf_counter() - began)
    return sorted(seconds)[len(seconds) // 2]
