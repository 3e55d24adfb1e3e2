"""Strings from files, and sinks for factors and arrays."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def _numbered(df: DataFrame) -> DataFrame:
    return df.withColumn("str_id", F.xxhash64("path"))


def text_files(spark: SparkSession, path: str) -> DataFrame:
    """Every file is one string; str_id is a hash of its path."""
    return _numbered(spark.read.text(path, wholetext=True).select(F.input_file_name().alias("path"), F.col("value").alias("s")))


def binary_files(spark: SparkSession, path: str) -> DataFrame:
    """Every byte is one symbol (a character below 256)."""
    return _numbered(spark.read.format("binaryFile").load(path).select("path", F.decode("content", F.lit("ISO-8859-1")).alias("s")))


def fasta(spark: SparkSession, path: str) -> DataFrame:
    """Records of a header line and sequence lines."""
    records = spark.read.text(path, lineSep=">").where(F.length(F.trim("value")) > 0)
    head = F.substring_index("value", "\n", 1)
    return records.select(F.xxhash64("value").alias("str_id"), F.trim(head).alias("path"), F.regexp_replace(F.expr("substring(value, length(substring_index(value, '\n', 1)) + 2)"), r"\s", "").alias("s"))


def any_format(spark: SparkSession, fmt: str, path: str, id_col: str, text_col: str, **options) -> DataFrame:
    return spark.read.format(fmt).options(**options).load(path).select(F.col(id_col).cast("long").alias("str_id"), F.col(text_col).cast("string").alias("s"))


def write(df: DataFrame, path: str, partition_by: list[str] | None = None) -> None:
    writer = df.write.mode("overwrite")
    (writer.partitionBy(*partition_by) if partition_by else writer).parquet(path)


def write_bucketed(df: DataFrame, name: str, buckets: int) -> None:
    """A table bucketed by string, so that later joins on str_id need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, "str_id").sortBy("str_id").saveAsTable(name)
