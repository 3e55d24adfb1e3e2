"""Relational operators around factors: (str_id, k, pos, len, src, literal, is_fresh), a row per factor.

Windows are always cut by string. Nothing here collects the rows of a group.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

#: Width of the blocks by which range joins become equi-joins.
COVER_BLOCK = 64


def symbol_at(s: str, i: str) -> Column:
    return F.expr(f"substring({s}, {i} + 1, 1)")


def runs_into_itself(length: str = "overlap_len", src: str = "src") -> Column:
    """Whether a position's earlier copy reaches the position; false without a copy."""
    return F.coalesce(F.col(src) + F.col(length) > F.col("i"), F.lit(False))


def starts(factors: DataFrame) -> DataFrame:
    """Start of each factor from the lengths before it."""
    before = W.partitionBy("str_id").orderBy("k").rowsBetween(W.unboundedPreceding, -1)
    return factors.select("str_id", "k", F.coalesce(F.sum("len").over(before), F.lit(0)).cast("long").alias("start"))


def cover(positions: DataFrame, factors: DataFrame, block: int = COVER_BLOCK) -> DataFrame:
    """(str_id, i, k): the factor over each position. A factor is listed under every block that it touches, so the join is an equi-join."""
    spans = factors.select(F.col("str_id").alias("f_str"), "k", "pos", (F.col("pos") + F.col("len")).alias("stop"))
    spans = spans.withColumn("f_block", F.explode(F.sequence(F.floor(F.col("pos") / block), F.floor((F.col("stop") - 1) / block))))
    asked = positions.select("str_id", "i", F.floor(F.col("i") / block).alias("block"))
    on = (F.col("str_id") == F.col("f_str")) & (F.col("block") == F.col("f_block")) & (F.col("i") >= F.col("pos")) & (F.col("i") < F.col("stop"))
    return asked.join(spans, on).select("str_id", "i", "k")


def _texts(factors: DataFrame, strings: DataFrame) -> DataFrame:
    return factors.join(strings.select("str_id", "s"), "str_id").withColumn("factor", F.expr("substring(s, pos + 1, len)")).drop("s")


def dictionary(factors: DataFrame, strings: DataFrame) -> DataFrame:
    """Distinct factor texts and how often each is used."""
    return _texts(factors, strings).groupBy("factor").agg(F.count("*").alias("n_uses"))


def shared_factors(factors: DataFrame, strings: DataFrame, min_len: int) -> DataFrame:
    """Copied texts of at least ``min_len`` symbols that several strings use, with the number of strings and the least of them."""
    own = _texts(factors.where(~F.col("is_fresh") & (F.col("len") >= min_len)), strings).select("str_id", "factor").distinct()
    return own.groupBy("factor").agg(F.count("*").alias("n_strings"), F.min("str_id").alias("first_id")).where("n_strings > 1")


def having_copy(strings: DataFrame, factors: DataFrame, min_len: int, lacking: bool = False) -> DataFrame:
    """Strings with (or without) a copied factor of at least ``min_len`` symbols."""
    return strings.join(factors.where(~F.col("is_fresh") & (F.col("len") >= min_len)).select("str_id"), "str_id", "left_anti" if lacking else "left_semi")


def length_histogram(factors: DataFrame) -> DataFrame:
    """Factors by copied length; 0 for fresh symbols."""
    return factors.groupBy(F.when(F.col("is_fresh"), 0).otherwise(F.col("len")).alias("copied")).agg(F.count("*").alias("n_factors"))


def gap_histogram(factors: DataFrame) -> DataFrame:
    """Copies by the power of two below their distance from the source."""
    gap = F.col("pos") - F.col("src")
    return factors.where("src IS NOT NULL").groupBy(F.floor(F.log2(gap)).cast("int").alias("log2_gap")).agg(F.count("*").alias("n_factors"), F.max(gap).alias("widest"))


def density(factors: DataFrame, by: list[str], kind: str = "rollup") -> DataFrame:
    """Factors and fresh symbols with subtotals: "rollup", "cube", or "sets" (each column by itself)."""
    grouped = {"rollup": lambda: factors.rollup(*by), "cube": lambda: factors.cube(*by), "sets": lambda: factors.groupingSets([[F.col(c)] for c in by], *by)}[kind]()
    return grouped.agg(F.count("*").alias("n_factors"), F.count_if("is_fresh").alias("n_fresh"), F.grouping_id().cast("int").alias("level"))


def moving_density(factors: DataFrame, width: int) -> DataFrame:
    """Factors that start in the ``width`` symbols up to each factor's start."""
    w = W.partitionBy("str_id").orderBy("pos").rangeBetween(-width + 1, 0)
    return factors.select("str_id", "k", "pos", F.count("*").over(w).alias("n_near"))


def quartiles(stats: DataFrame, by: str) -> DataFrame:
    """Strings with the quartile of their density within ``by``."""
    w = W.partitionBy(by).orderBy(F.col("n_factors") / F.col("n_symbols"), "str_id")
    return stats.withColumn("quartile", F.ntile(4).over(w)).withColumn("share_below", F.percent_rank().over(w))


def topk_per_string(factors: DataFrame, k: int) -> DataFrame:
    w = W.partitionBy("str_id").orderBy(F.desc("len"), "pos")
    return factors.where("NOT is_fresh").withColumn("place", F.row_number().over(w)).where(F.col("place") <= k).select("str_id", "place", "pos", "len")


def topk_global(factors: DataFrame, k: int) -> DataFrame:
    return factors.where("NOT is_fresh").orderBy(F.desc("len"), "str_id", "pos").limit(k).select("str_id", "pos", "len")


def common(a: DataFrame, b: DataFrame) -> DataFrame:
    """Factors (start and length) of both parses."""
    cut = lambda x: x.select("str_id", "pos", "len")
    return cut(a).intersect(cut(b))


def only(a: DataFrame, b: DataFrame) -> DataFrame:
    """Factors of the first parse that the second hasn't."""
    return a.select("str_id", "pos", "len").exceptAll(b.select("str_id", "pos", "len"))


def arm_pivot(measures: DataFrame, arms: list[str]) -> DataFrame:
    """Seconds by stage, arms as columns; ``measures`` has a column ``arm``."""
    return measures.groupBy("stage").pivot("arm", arms).agg(F.sum("seconds"))


def stage_share(measures: DataFrame, stage: str = "suffix_sort") -> DataFrame:
    """Seconds without ``stage`` and its share of all, by arm."""
    own = F.sum(F.when(F.col("stage") == stage, F.col("seconds")).otherwise(0.0))
    return measures.groupBy("arm").agg((F.sum("seconds") - own).alias("seconds"), (own / F.sum("seconds")).alias("share"), F.max(F.col("peak_bytes") / F.col("n")).alias("bytes_per_symbol"))
