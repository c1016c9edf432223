"""Sources and sinks: tables, item-list text, attribute files, streams and pattern files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType


def read_table(spark: SparkSession, sf_dir: str, name: str, cols: list[str] | None = None) -> DataFrame:
    """One parquet table; naming columns keeps the scan to them."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def read_item_lines(spark: SparkSession, path: str, label_token: str) -> DataFrame:
    """Transactions of a text file, one a line, items apart by white space; the label is one of the tokens."""
    lines = spark.read.text(path).select(F.monotonically_increasing_id().alias("tid"), F.array_distinct(F.filter(F.split("value", "\\s+"), lambda t: t != "")).alias("t"))
    return lines.select("tid", F.array_contains("t", label_token).alias("y"), F.array_remove("t", label_token).alias("items"))


def write_item_lines(tx: DataFrame, path: str, label_token: str) -> None:
    """The reverse of ``read_item_lines``; items must not hold white space."""
    tokens = F.when(F.col("y"), F.concat(F.col("items"), F.array(F.lit(label_token)))).otherwise(F.col("items"))
    tx.select(F.array_join(tokens, " ").alias("value")).write.text(path)


def read_attributes(spark: SparkSession, path: str, fmt: str, schema: StructType | str, **options: str) -> DataFrame:
    """CSV or JSON lines of attributes, with the schema stated rather than inferred."""
    return spark.read.format(fmt).schema(schema).options(**options).load(path)


def stream_table(spark: SparkSession, path: str, schema: StructType | str, max_files: int = 1) -> DataFrame:
    """A stream over the parquet files of a folder."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", max_files).parquet(path)


def write_patterns(df: DataFrame, path: str, support: str = "s_pos") -> None:
    """Pattern rows as parquet, partitioned by the order of magnitude of the positive support."""
    bucket = F.when(F.col(support) > 0, F.floor(F.log2(F.col(support).cast("double"))).cast("int")).otherwise(-1)
    df.withColumn("n_bucket", bucket).write.partitionBy("n_bucket").parquet(path)


def write_json(df: DataFrame, path: str) -> None:
    """JSON lines; infinite doubles become the text 'inf' or '-inf'."""
    out = df
    for f in df.schema:
        if f.dataType.simpleString() == "double":
            c = F.col(f.name)
            out = out.withColumn(f.name, F.when(c == float("inf"), "inf").when(c == float("-inf"), "-inf").otherwise(c.cast("string")))
    out.write.json(path)
