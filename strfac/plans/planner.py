"""Which method for which string, and how strings are dealt out."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from strfac.operators import local

#: Strings up to this many symbols go through the arrays; longer ones take the index of the direct method, which holds less.
ARRAY_SYMBOLS = 1 << 24
#: Peak bytes a symbol, as measured: the arrays, and the index of the direct method.
ARRAY_BYTES, DIRECT_BYTES = 120, 26
SIZE_CLASSES = (64, 1024, 16_384, 262_144, 4_194_304)


def size_class(df: DataFrame, edges: tuple[int, ...] = SIZE_CLASSES) -> DataFrame:
    c = F.lit(len(edges))
    for k in range(len(edges) - 1, -1, -1):
        c = F.when(F.length("s") <= edges[k], k).otherwise(c)
    return df.withColumn("size_class", c)


def route(df: DataFrame, partitions: int) -> DataFrame:
    """Long strings spread evenly over tasks: each size class is dealt out by itself."""
    return size_class(df).repartition(partitions, "size_class", F.pmod(F.xxhash64("str_id"), F.lit(partitions)))


def choice(task_bytes: int, length: str = "length(s)") -> Column:
    """The method for a string, by the memory that a task may take: "arrays", "direct", or "giant" where no task holds it; null for null strings."""
    fits = lambda each: F.expr(f"cast({length} as long) * {each} <= {task_bytes}")
    return F.when(F.expr(length).isNull(), F.lit(None)).when(fits(ARRAY_BYTES), "arrays").when(fits(DIRECT_BYTES), "direct").otherwise("giant")


def factorize(df: DataFrame, strategy: str = "auto", array_symbols: int = ARRAY_SYMBOLS) -> DataFrame:
    """Disjoint factors. "auto": arrays with repaired links up to ``array_symbols``, the direct method beyond; null strings give nothing."""
    if strategy == "arrays":
        return local.factors(df)
    if strategy == "direct":
        return local.direct(df, range_backend="blocks")
    return local.factors(df.where(F.length("s") <= array_symbols)).unionByName(local.direct(df.where(F.length("s") > array_symbols), range_backend="blocks"))


def factorize_distinct(df: DataFrame, strategy: str = "auto") -> DataFrame:
    """Equal strings are factorized once: by a hash, confirmed by the string itself."""
    keyed = df.where("s IS NOT NULL").withColumn("h", F.xxhash64("s"))
    first = keyed.groupBy("h", "s").agg(F.min("str_id").alias("first_id"))
    found = factorize(first.select(F.col("first_id").alias("str_id"), "s"), strategy).withColumnRenamed("str_id", "first_id")
    owners = keyed.join(first, ["h", "s"]).select("str_id", "first_id")
    return owners.join(found, "first_id").drop("first_id")
