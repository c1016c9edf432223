"""From tables to transactions ``(tid, y, items ARRAY<STRING>)``.

Items are ``name=value`` texts. A null attribute gives no item, a null label drops the row, and a
row without any item stays: empty transactions count.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def _items(parts: list[Column]) -> Column:
    return F.array_sort(F.array_distinct(F.array_compact(F.array(*parts)))) if parts else F.array().cast("array<string>")


def itemize_columns(df: DataFrame, tid, label: Column, cols: dict[str, Column] | list[str], complement: bool = False) -> DataFrame:
    """Attribute=value items of columns; ``complement`` adds ``name=`` followed by ``absent`` for nulls."""
    cols = {c: F.col(c) for c in cols} if isinstance(cols, list) else cols
    parts = []
    for name, c in cols.items():
        item = F.concat(F.lit(f"{name}="), c.cast("string"))
        parts.append(F.coalesce(item, F.lit(f"{name}=absent")) if complement else item)
    return df.select(F.col(tid).alias("tid") if isinstance(tid, str) else tid.alias("tid"), label.alias("y"), _items(parts).alias("items")).where("y is not null")


def transactions(wide: DataFrame) -> DataFrame:
    """From the wide form (tid, y, a1..ap), whose attributes are ready items."""
    parts = [F.col(c) for c in wide.columns if c not in ("tid", "y")]
    return wide.select("tid", "y", _items(parts).alias("items")).where("y is not null")


def itemize_arrays(df: DataFrame, tid: str, label: Column, col: str, prefix: str = "") -> DataFrame:
    """One item for each distinct element of an array column."""
    items = F.transform(F.array_compact(F.coalesce(F.col(col), F.array().cast(df.schema[col].dataType))), lambda x: F.concat(F.lit(prefix), x.cast("string")))
    return df.select(F.col(tid).alias("tid"), label.alias("y"), F.array_sort(F.array_distinct(items)).alias("items")).where("y is not null")


def itemize_groups(df: DataFrame, key: str | list[str], items: list[Column], label: Column) -> DataFrame:
    """Rows of one key become a transaction; ``label`` is an aggregate over them."""
    keys = [key] if isinstance(key, str) else key
    sets = [F.collect_set(c) for c in items]
    grouped = df.groupBy(*keys).agg(label.alias("y"), F.array_sort(F.array_distinct(F.concat(*sets))).alias("items"))
    tid = F.col(keys[0]) if len(keys) == 1 else F.concat_ws("/", *[F.col(k).cast("string") for k in keys])
    return grouped.select(tid.alias("tid"), "y", "items").where("y is not null")


def itemize_text(df: DataFrame, tid: str, label: Column, col: str, top: int | None, min_len: int = 4, extra: list[Column] | None = None) -> DataFrame:
    """Distinct lower-case words that are among the ``top`` most frequent ones by documents (ties by word); all without ``top``."""
    words = F.array_distinct(F.regexp_extract_all(F.lower(F.coalesce(F.col(col), F.lit(""))), F.lit(f"[a-z]{{{min_len},}}"), 0))
    base = df.select(F.col(tid).alias("tid"), label.alias("y"), words.alias("w"), *[c.alias(f"_e{i}") for i, c in enumerate(extra or [])]).where("y is not null")
    if top is None:
        kept = F.col("w")
    else:
        freq = base.select(F.explode("w").alias("word")).groupBy("word").count().orderBy(F.desc("count"), "word").limit(top)
        kept = F.array_intersect("w", F.array(*[F.lit(r["word"]) for r in freq.collect()])) if top else F.array().cast("array<string>")
    more = F.array_compact(F.array(*[F.col(f"_e{i}") for i in range(len(extra or []))])) if extra else F.array().cast("array<string>")
    return base.select("tid", "y", F.array_sort(F.concat(kept, more)).alias("items"))


def itemize_json(df: DataFrame, tid: str, label: Column, col: str, paths: dict[str, str]) -> DataFrame:
    """``name=value`` items of JSON paths."""
    return itemize_columns(df, tid, label, {n: F.get_json_object(col, p) for n, p in paths.items()})


def itemize_vector(df: DataFrame, tid: str, label: Column, col: str, dims: int, width: float | None = None) -> DataFrame:
    """Signs (or bins of ``width``) of the first ``dims`` components."""
    parts = {}
    for j in range(1, dims + 1):
        x = F.element_at(col, j)
        parts[f"d{j:02d}"] = F.when(x > 0, "p").otherwise("n") if width is None else F.floor(x / width).cast("int")
    return itemize_columns(df, tid, label, parts)


def itemize_page(df: DataFrame) -> DataFrame:
    """Language, host suffix and address flags of web pages; the label is a ``ref=`` parameter."""
    flag = lambda test, name: F.when(test, F.lit(name))
    host = F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1)
    lang = F.regexp_extract("html", "<html[^>]*lang=\"?([a-zA-Z-]+)", 1)
    parts = [
        F.when(lang != "", F.concat(F.lit("lang="), lang)), F.concat(F.lit("tld="), F.regexp_extract(host, "\\.([a-z]+)$", 1)), flag(F.contains("url", F.lit("#")), "fragment"),
        flag(F.contains("url", F.lit("page=")), "page"), F.concat(F.lit("scheme="), F.regexp_extract("url", "^([a-z]+):", 1)),
    ]
    return df.select(F.col("page_id").alias("tid"), F.contains("url", F.lit("ref=")).alias("y"), _items(parts).alias("items")).where("y is not null")


def itemize_conversation(df: DataFrame) -> DataFrame:
    """Roles, number of turns and longest turn of conversations; the label is a system turn."""
    grouped = df.groupBy("conv_id").agg(F.bool_or(F.col("role") == "system").alias("y"), F.collect_set(F.when(F.col("role") != "system", F.col("role"))).alias("roles"), F.count("*").alias("n"), F.max(F.length("text")).alias("longest"))
    turns = F.when(F.col("n") <= 2, "turns=s").when(F.col("n") <= 6, "turns=m").otherwise("turns=l")
    longest = F.when(F.col("longest") < 200, "longest=s").when(F.col("longest") < 800, "longest=m").otherwise("longest=l")
    items = F.array_sort(F.concat(F.transform("roles", lambda r: F.concat(F.lit("role="), r)), F.array(turns, longest)))
    return grouped.select(F.col("conv_id").alias("tid"), "y", items.alias("items"))


def bin_width(c: Column, width: float, start: float = 0.0) -> Column:
    return F.floor((c - start) / width).cast("int")


def bin_cuts(c: Column, cuts: list[float]) -> Column:
    """Number of cuts at or below the value."""
    return F.when(c.isNotNull(), sum((F.when(c >= x, 1).otherwise(0) for x in cuts), F.lit(0)))


def bin_quantile(df: DataFrame, col: str, parts: int, accuracy: int = 10_000) -> Column:
    """Bins between quantiles of the whole column, found by a sketch."""
    at = [i / parts for i in range(1, parts)]
    cuts = df.agg(F.percentile_approx(col, at, accuracy)).first()[0] or []
    return bin_cuts(F.col(col), cuts)


def bin_date(c: Column, part: str) -> Column:
    return {"year": F.year, "month": F.month, "dayofweek": F.dayofweek, "quarter": F.quarter}[part](c)


def with_label(df: DataFrame, test: Column) -> DataFrame:
    return df.withColumn("y", test)


def pair_of_groups(df: DataFrame, col: str, positive, negative) -> DataFrame:
    """Only the rows of two groups, the first labelled positive."""
    return df.where(F.col(col).isin(positive, negative)).withColumn("y", F.col(col) == F.lit(positive))


def case_control(tx: DataFrame, controls_per_case: int, match_on: Column | None = None) -> DataFrame:
    """All positives and, in each stratum, that many negatives per positive, in the order of the md5 of their id.

    Of each stratum the hash buckets that lie wholly within the quota are taken by counts alone; only the bucket
    that the quota ends in is put in order, so no stratum meets in one task.
    """
    with_stratum = tx.withColumn("_s", F.coalesce((match_on if match_on is not None else F.lit("all")).cast("string"), F.lit("\u0000")))
    quota = with_stratum.where("y").groupBy("_s").agg((F.count("*") * controls_per_case).alias("_quota"))
    hashed = with_stratum.where("not y").withColumn("_h", F.md5(F.coalesce(F.col("tid").cast("string"), F.lit("")).cast("binary"))).withColumn("_b", F.substring("_h", 1, 3))
    counts = hashed.groupBy("_s", "_b").agg(F.count("*").alias("_n"))  # at most 4096 rows a stratum
    counts = counts.withColumn("_to", F.sum("_n").over(Window.partitionBy("_s").orderBy("_b"))).join(quota, "_s").where(F.col("_to") - F.col("_n") < F.col("_quota"))
    dealt = hashed.join(counts.select("_s", "_b", (F.col("_to") <= F.col("_quota")).alias("_whole"), (F.col("_quota") - F.col("_to") + F.col("_n")).alias("_left")), ["_s", "_b"])
    place = F.row_number().over(Window.partitionBy("_s", "_b").orderBy("_h", "tid"))
    last = dealt.where("not _whole").withColumn("_p", place).where("_p <= _left")
    names = [F.col(f"`{c}`") for c in tx.columns]
    return tx.where("y").unionByName(dealt.where("_whole").select(*names)).unionByName(last.select(*names))
