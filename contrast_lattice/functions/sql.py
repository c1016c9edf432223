"""SQL surface: measures as SQL functions, kernels as table and aggregate functions, result views."""

from __future__ import annotations


import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, IntegerType

from ..operators.plateaus import BetweenBounds
from .measures import p_value

_ARGS = "ed BIGINT, en BIGINT, ud BIGINT, un BIGINT"
_A, _B = "CAST(ed AS DOUBLE) * un", "CAST(en AS DOUBLE) * ud"
_DEFINITIONS = {
    "odds_ratio": f"CASE WHEN {_B} <> 0 THEN {_A} / ({_B}) WHEN {_A} > 0 THEN double('Infinity') END",
    "relative_risk": "CASE WHEN ed + en = 0 OR ud + un = 0 THEN NULL WHEN ud <> 0 THEN CAST(ed AS DOUBLE) * (ud + un) / (CAST(ud AS DOUBLE) * (ed + en)) WHEN ed > 0 THEN double('Infinity') END",
    "chi_square": f"CASE WHEN CAST(ed + en AS DOUBLE) * (ud + un) * (ed + ud) * (en + un) <> 0 THEN power({_A} - {_B}, 2D) * (ed + en + ud + un) / (CAST(ed + en AS DOUBLE) * (ud + un) * (ed + ud) * (en + un)) END",
    "yule_q": f"CASE WHEN {_A} + {_B} <> 0 THEN ({_A} - {_B}) / ({_A} + {_B}) END",
    "yule_y": f"CASE WHEN {_A} + {_B} <> 0 THEN (sqrt({_A}) - sqrt({_B})) / (sqrt({_A}) + sqrt({_B})) END",
}


def register(spark: SparkSession) -> None:
    """Makes the measures, ``p_value`` and ``between_bounds`` callable from SQL in this session."""
    for name, body in _DEFINITIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({_ARGS}) RETURNS DOUBLE RETURN {body}")
    spark.udf.register("p_value", p_value)
    spark.udtf.register("between_bounds", BetweenBounds)


def publish(**frames: DataFrame) -> None:
    """Temporary views such as tx, classes, contrast and border."""
    for name, df in frames.items():
        df.createOrReplaceTempView(name)


@F.pandas_udf(ArrayType(IntegerType()))
def closure_agg(items: pd.Series) -> list:
    """Intersection of the arrays of a group."""
    out: set | None = None
    for x in items:
        out = set(x) if out is None else out & set(x)
    return sorted(out or ())


def mine_segments(tx: DataFrame, by: str, ms: float) -> DataFrame:
    """(segment, closed, generators, s_pos, s_neg) of every value of ``by``, one miner per small segment."""
    import numpy as np

    from ..operators.encode import absolute
    from ..operators.kernel import BitRows, generators

    seg_type = tx.schema[by].dataType.simpleString()

    def kernel(group: pa.Table) -> pa.Table:
        rows = [(y, sorted(set(i or []))) for y, i in zip(group.column("y").to_pylist(), group.column("items").to_pylist()) if y is not None]
        least = absolute(ms, len(rows))
        support: dict[str, int] = {}
        for _, items in rows:
            for i in items:
                support[i] = support.get(i, 0) + 1
        tokens = sorted((t for t, s in support.items() if s >= least), key=lambda t: (support[t], t))
        place = {t: k for k, t in enumerate(tokens)}
        y = np.array([r[0] for r in rows], dtype=np.int64)
        held = [sorted(place[i] for i in r[1] if i in place) for r in rows]
        bits = BitRows.of(np.array([i for h in held for i in h], dtype=np.int64), np.array([len(h) for h in held], dtype=np.int64), y, 1 - y, len(tokens))
        by_closed: dict[tuple, list] = {}
        if len(rows) >= least:
            for g, sp, sn, cover in generators(bits, bits.every, list(range(len(tokens))), least):
                closed = tuple(sorted(tokens[i] for i in bits.closure(cover)))
                by_closed.setdefault(closed, [[], sp, sn])[0].append(sorted(tokens[i] for i in g))
        seg = group.column(by)[0].as_py()
        return pa.table({
            "segment": pa.array([seg] * len(by_closed), group.schema.field(by).type), "closed": pa.array([list(c) for c in by_closed], pa.list_(pa.string())), "generators": pa.array([sorted(v[0]) for v in by_closed.values()], pa.list_(pa.list_(pa.string()))),
            "s_pos": pa.array([v[1] for v in by_closed.values()], pa.int64()), "s_neg": pa.array([v[2] for v in by_closed.values()], pa.int64()),
        })

    return tx.select(by, "y", "items").groupBy(by).applyInArrow(kernel, f"segment {seg_type}, closed array<string>, generators array<array<string>>, s_pos bigint, s_neg bigint")


def recursive_candidates(spark: SparkSession, view: str, max_len: int) -> DataFrame:
    """Itemsets up to a length over the items of a view (tid, y, items), listed by recursive SQL and counted outside."""
    return spark.sql(f"""
        WITH RECURSIVE item AS (SELECT DISTINCT explode(items) AS i FROM {view}),
        cand(p, k, last) AS (SELECT array(i), 1, i FROM item UNION ALL SELECT array_append(p, i), k + 1, i FROM cand JOIN item ON i > last WHERE k < {int(max_len)})
        SELECT c.p AS pattern, count_if(t.y) AS s_pos, count_if(NOT t.y) AS s_neg FROM cand c JOIN {view} t ON size(array_except(c.p, t.items)) = 0 GROUP BY c.p""")


__all__ = ["closure_agg", "mine_segments", "publish", "recursive_candidates", "register"]
