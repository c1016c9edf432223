"""Windowed 2x2 counts, session transactions and re-mining on streams; all of it also runs on batches."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from ..session import checkpoint


def stream_item_contingency(df: DataFrame, item: Column, label: Column, length: str, slide: str | None = None, ts: str = "ts", lateness: str = "1 hour") -> DataFrame:
    """(start, item, s_pos, s_neg) of each tumbling (or, with ``slide``, sliding) window."""
    window = F.window(ts, length, slide) if slide else F.window(ts, length)
    counted = df.withWatermark(ts, lateness).groupBy(window.alias("w"), item.alias("item")).agg(F.count_if(label).alias("s_pos"), F.count_if(~label).alias("s_neg"))
    return counted.select(F.col("w.start").alias("start"), "item", "s_pos", "s_neg")


def session_contingency(df: DataFrame, key: str, label: Column, gap: str, ts: str = "ts", lateness: str = "1 hour") -> DataFrame:
    """(key, start, end, s_pos, s_neg) of each session of a key."""
    counted = df.withWatermark(ts, lateness).groupBy(F.session_window(ts, gap).alias("w"), key).agg(F.count_if(label).alias("s_pos"), F.count_if(~label).alias("s_neg"))
    return counted.select(key, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "s_pos", "s_neg")


def stream_pattern_contingency(tx: DataFrame, patterns: DataFrame) -> DataFrame:
    """(pattern, s_pos, s_neg) of a fixed, small pattern set over a stream of transactions.

    The patterns are a static side; the stream meets them on the pattern's first item, and every transaction
    meets the empty pattern.
    """
    keyed = patterns.select(F.array_sort("pattern").alias("pattern")).withColumn("_k", F.coalesce(F.try_element_at("pattern", F.lit(1)), F.lit("")))
    rows = tx.withColumn("_k", F.explode(F.array_append(F.coalesce("items", F.array().cast("array<string>")), F.lit(""))))
    met = rows.join(keyed, "_k").where(F.size(F.array_except("pattern", "items")) == 0)
    return met.groupBy("pattern").agg(F.count_if("y").alias("s_pos"), F.count_if(~F.col("y")).alias("s_neg"))


def late_count(df: DataFrame, ts: str, watermark: Column) -> DataFrame:
    """Rows and, of them, those behind a watermark: what a windowed count would drop."""
    return df.agg(F.count("*").alias("n"), F.count_if(F.col(ts) < watermark).alias("late"))


def observe_times(df: DataFrame, name: str, ts: str = "ts") -> DataFrame:
    """The same rows, with their number and least and greatest time observed under ``name`` in every batch or micro-batch."""
    return df.observe(name, F.count(F.lit(1)).alias("rows"), F.min(ts).alias("first"), F.max(ts).alias("last"))


def dropped_late(query) -> int:
    """Rows that a finished or running stream has dropped because they came behind its watermark."""
    return sum(op.get("numRowsDroppedByWatermark", 0) for p in query.recentProgress for op in p["stateOperators"])


def closed_windows(df: DataFrame, length: str, ts: str = "ts", lateness: str = "1 hour") -> DataFrame:
    """(start, items, w_pos, w_neg): condensed transactions of each window of a stream (ts, y, items), sent out once the
    watermark has passed its end."""
    rows = df.withColumn("items", F.array_sort(F.array_distinct(F.coalesce("items", F.array().cast("array<string>")))))
    counted = rows.withWatermark(ts, lateness).groupBy(F.window(ts, length).alias("w"), "items").agg(F.count_if("y").alias("w_pos"), F.count_if(~F.col("y")).alias("w_neg"))
    return counted.select(F.col("w.start").alias("start"), "items", "w_pos", "w_neg")


def remine_windows(mine: Callable[[DataFrame], DataFrame], sink: Callable[[DataFrame, int], None]) -> Callable[[DataFrame, int], None]:
    """A ``foreachBatch`` function over ``closed_windows``: mines every window that has closed, and hands its classes on
    with the window's start. ``mine`` takes condensed rows (items, w_pos, w_neg)."""

    def run(batch: DataFrame, epoch: int) -> None:
        batch = checkpoint(batch, "closed-windows")
        for r in batch.select("start").distinct().orderBy("start").collect():  # the windows that closed in one batch
            sink(mine(batch.where(F.col("start") == F.lit(r["start"])).drop("start")).withColumn("start", F.lit(r["start"])), epoch)

    return run


def session_transactions(df: DataFrame, key: str, gap_seconds: int, positive: str, ts: str = "ts", kind: str = "event_type", lateness: str = "1 hour") -> DataFrame:
    """Transactions (tid, y, items) from sessions of a key, sent out when event time passes the gap.

    State is the kinds seen and the last time; a session ends with a timeout in event time.
    """

    def step(k: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            kinds, start, _ = state.get
            state.remove()
            yield pd.DataFrame({"tid": [f"{k[0]}/{start}"], "y": [positive in kinds], "items": [sorted(x for x in kinds if x != positive)]})
            return
        rows = pd.concat(list(batches)).sort_values(ts)
        kinds, start, last = state.get if state.exists else ([], None, None)
        out = []
        for t, x in zip(rows[ts].astype("int64") // 10**9 if str(rows[ts].dtype).endswith("[ns]") or str(rows[ts].dtype).endswith("[ns, UTC]") else rows[ts].map(lambda v: int(v.timestamp())), rows[kind]):
            if last is not None and t - last > gap_seconds:
                out.append((f"{k[0]}/{start}", positive in kinds, sorted(y for y in kinds if y != positive)))
                kinds, start = [], None
            start = t if start is None else start
            last = t if last is None else max(last, t)
            kinds = sorted({*kinds, x})
        state.update((kinds, start, last))
        state.setTimeoutTimestamp(max((last + gap_seconds) * 1000, state.getCurrentWatermarkMs() + 1))
        if out:
            yield pd.DataFrame(out, columns=["tid", "y", "items"])

    return (
        df.withWatermark(ts, lateness)
        .groupBy(key)
        .applyInPandasWithState(step, "tid string, y boolean, items array<string>", "kinds array<string>, start bigint, last bigint", "append", GroupStateTimeout.EventTimeTimeout)
    )


def remine(mine: Callable[[DataFrame], DataFrame], sink: Callable[[DataFrame, int], None]) -> Callable[[DataFrame, int], None]:
    """A ``foreachBatch`` function that mines each micro-batch of transactions and hands the classes on."""

    def run(batch: DataFrame, epoch: int) -> None:
        if batch.limit(1).count():
            sink(mine(batch), epoch)

    return run


def asof_join(left: DataFrame, right: DataFrame, key: str, ts: str, carry: list[str]) -> DataFrame:
    """Each left row with the ``carry`` columns of the last right row of its key strictly before it (null without one).

    Both sides are one sorted stream per key; equal times count right rows as not before.
    """
    from pyspark.sql import Window

    a = left.withColumns({"_side": F.lit(0)} | {f"last_{c}": F.lit(None).cast(right.schema[c].dataType) for c in carry})
    b = right.select(key, ts, *[F.col(c).alias(f"last_{c}") for c in carry]).withColumn("_side", F.lit(1))
    both = a.unionByName(b, allowMissingColumns=True)
    w = Window.partitionBy(key).orderBy(ts, "_side").rowsBetween(Window.unboundedPreceding, -1)
    filled = both.withColumns({f"last_{c}": F.last(f"last_{c}", ignorenulls=True).over(w) for c in carry})
    return filled.where("_side = 0").drop("_side")


def exposure_join(outcomes: DataFrame, exposures: DataFrame, key: str, ts: str, window: str, step_seconds: int) -> DataFrame:
    """Pairs of an outcome and each exposure of its key within ``window`` before it.

    Time is cut into steps as long as the window, so an interval join becomes an equi-join on
    (key, step) with one neighbour step.
    """
    cut = F.floor(F.unix_timestamp(ts) / step_seconds)
    o = outcomes.select(key, F.col(ts).alias("o_ts"), *[F.col(c).alias(f"o_{c}") for c in outcomes.columns if c not in (key, ts)], F.explode(F.array(cut, cut - 1)).alias("_step"))
    e = exposures.select(key, F.col(ts).alias("e_ts"), *[F.col(c).alias(f"e_{c}") for c in exposures.columns if c not in (key, ts)], cut.alias("_step"))
    near = (F.col("e_ts") <= F.col("o_ts")) & (F.col("e_ts") > F.col("o_ts") - F.expr(f"INTERVAL {window}"))
    return o.join(e, [key, "_step"]).where(near).drop("_step")
