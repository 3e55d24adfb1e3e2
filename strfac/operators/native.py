"""Definitions and rules as plain DataFrame expressions: truth for short strings, and the long-form column rules.

Long form: (str_id, i, overlap_len, src, disjoint_len, disjoint_src), a row per position.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W


def positions(df: DataFrame) -> DataFrame:
    return df.where(F.length("s") > 0).select("str_id", "s", F.explode(F.sequence(F.lit(0), F.length("s") - 1)).alias("i"))


def _longest(past: str) -> str:
    """Greatest l such that the l symbols from i on occur in the expression ``past`` of l."""
    return f"coalesce(array_max(filter(sequence(1, length(s) - i), l -> contains({past}, substring(s, i + 1, l)))), 0)"


def brute_arrays(df: DataFrame) -> DataFrame:
    """Both lengths by definition, long form."""
    return positions(df).select("str_id", "i", F.expr(_longest("substring(s, 1, i + l - 1)")).alias("overlap_len"), F.expr(_longest("substring(s, 1, i)")).alias("disjoint_len"))


def to_long(arrays: DataFrame) -> DataFrame:
    rows = arrays.select("str_id", F.posexplode(F.arrays_zip("overlap_len", "src", "disjoint_len", "disjoint_src")).alias("i", "x"))
    return rows.select("str_id", "i", "x.*")


def to_arrays(long: DataFrame) -> DataFrame:
    names = [c for c in long.columns if c not in ("str_id", "i")]
    packed = long.groupBy("str_id").agg(F.array_sort(F.collect_list(F.struct("i", *names))).alias("x"))
    return packed.select("str_id", *(F.col(f"x.{c}").alias(c) for c in names))


def follow(long: DataFrame, take: list[str]) -> DataFrame:
    """Each position with the columns ``take`` of the position that its link names (prefix t_)."""
    target = long.select(F.col("str_id").alias("t_str"), F.col("i").alias("t_i"), *(F.col(c).alias(f"t_{c}") for c in take))
    return long.join(target, (F.col("str_id") == F.col("t_str")) & (F.col("src") == F.col("t_i")), "left").drop("t_str", "t_i")


def shrink_columns(long: DataFrame) -> DataFrame:
    """Disjoint lengths and sources from leftmost links: one join with the link's target, no iteration."""
    i, n, j = F.col("i"), F.col("overlap_len"), F.col("src")
    longer = F.col("t_overlap_len") > i - j
    found = follow(long.select("str_id", "i", "overlap_len", "src"), ["overlap_len", "src"])
    return found.select(
        "str_id",
        "i",
        F.when(n == 0, n).when(j + n <= i, n).when(longer, F.least(n, "t_overlap_len")).otherwise(i - j).cast(long.schema["overlap_len"].dataType).alias("disjoint_len"),
        F.when(n == 0, None).when(j + n <= i, j).when(longer, F.col("t_src")).otherwise(j).cast(long.schema["src"].dataType).alias("disjoint_src"),
    )


def fold_factors(arrays: DataFrame, lengths: str = "disjoint_len") -> DataFrame:
    """Greedy factors by a fold over the array of lengths: (str_id, k, pos, len)."""
    fold = f"""aggregate({lengths}, named_struct('i', 0, 'next', 0, 'out', cast(array() as array<struct<pos:int,len:int>>)),
      (a, l) -> if(a.i = a.next,
        named_struct('i', a.i + 1, 'next', a.i + greatest(1, l), 'out', concat(a.out, array(named_struct('pos', a.i, 'len', greatest(1, l))))),
        named_struct('i', a.i + 1, 'next', a.next, 'out', a.out)), a -> a.out)"""
    return arrays.select("str_id", F.posexplode(F.expr(fold)).alias("k", "f")).select("str_id", "k", "f.*")


def recursive_factors(df: DataFrame) -> DataFrame:
    """Disjoint factors of short strings by a recursive query over (s).

    A session ends recursion at 100 steps and a million rows by default. Both limits are lifted in the session of
    ``df``, and stay so, as the query runs when its result is read; each step moves on in a string, so it always ends.
    """
    for limit in ("Level", "Row"):
        df.sparkSession.conf.set(f"spark.sql.cteRecursion{limit}Limit", "-1")
    df.createOrReplaceTempView("strfac_recursive_input")
    step = "greatest(1, coalesce(array_max(filter(sequence(1, length(s) - pos), l -> contains(substring(s, 1, pos), substring(s, pos + 1, l)))), 0))"
    return df.sparkSession.sql(f"""
      WITH RECURSIVE f(str_id, s, k, pos, len) AS (
        SELECT str_id, s, 0, 0, 1 FROM strfac_recursive_input WHERE length(s) > 0
        UNION ALL
        SELECT str_id, s, k, pos, {step} FROM (SELECT str_id, s, k + 1 AS k, pos + len AS pos FROM f WHERE pos + len < length(s)))
      SELECT str_id, k, pos, len FROM f""")


def min_period(df: DataFrame) -> DataFrame:
    """The least p such that every symbol equals the one p places on."""
    return df.where(F.length("s") > 0).select("str_id", F.expr("array_min(filter(sequence(1, length(s)), p -> substring(s, p + 1) = left(s, length(s) - p)))").alias("min_period"))


def is_period(s: str, p: str) -> Column:
    """Whether every symbol of a non-empty string equals the one p places on (0 < p <= length)."""
    return F.expr(f"{p} > 0 AND {p} <= length({s}) AND substring({s}, {p} + 1) = left({s}, length({s}) - {p})")


def gcd(a: str, b: str) -> Column:
    """Greatest common divisor of positive columns, by a fold over Euclid's steps (at most 1.45 log2 of the lesser)."""
    return F.expr(f"aggregate(sequence(1, 92), named_struct('a', cast({a} as bigint), 'b', cast({b} as bigint)), (x, i) -> if(x.b = 0, x, named_struct('a', x.b, 'b', x.a % x.b)), x -> x.a)")


def common_periods(df: DataFrame) -> DataFrame:
    """(str_id, p, q, g): pairs of periods p < q with p + q - gcd <= length, and their divisor, which is a period again. For short strings."""
    rows = df.where(F.length("s") > 0).select("str_id", "s", F.expr("filter(sequence(1, length(s)), p -> substring(s, p + 1) = left(s, length(s) - p))").alias("ps"))
    pairs = rows.select("str_id", "s", F.explode("ps").alias("p"), "ps").select("str_id", "s", "p", F.explode(F.filter("ps", lambda q: q > F.col("p"))).alias("q"))
    return pairs.withColumn("g", gcd("p", "q").cast("int")).where(F.col("p") + F.col("q") - F.col("g") <= F.length("s")).select("str_id", "p", "q", "g", is_period("s", "g").alias("holds"))


def alphabet(df: DataFrame) -> DataFrame:
    """Distinct symbols of each string and the most frequent count among them."""
    symbols = df.select("str_id", F.explode(F.filter(F.split("s", ""), lambda c: c != "")).alias("sym"))
    return symbols.groupBy("str_id", "sym").agg(F.count("*").alias("n")).groupBy("str_id").agg(F.count("*").alias("n_symbols"), F.max("n").alias("most"))


def suffix_order(df: DataFrame) -> DataFrame:
    """Ranks of suffixes by a window over the suffixes themselves, for short strings."""
    suffix = positions(df).select("str_id", "i", F.expr("substring(s, i + 1)").alias("suffix"), F.expr("if(i > 0, substring(s, i, 1), NULL)").alias("bwt"))
    return suffix.select("str_id", (F.row_number().over(W.partitionBy("str_id").orderBy("suffix")) - 1).alias("rank"), F.col("i").alias("pos"), "bwt")


def classified(factors: DataFrame) -> DataFrame:
    return factors.withColumn("kind", F.when(F.col("is_fresh"), "fresh").otherwise("copy")).withColumn("gap", F.col("pos") - F.col("src"))


def containing_factor(factors: DataFrame) -> DataFrame:
    """For each copy the factor in which its source starts: the latest one that starts no later (as-of, by one window)."""
    starts = factors.select("str_id", F.col("pos").alias("at"), F.lit(0).alias("ask"), F.col("k").alias("k_start"), F.lit(None).cast("int").alias("k"))
    asks = factors.where("src IS NOT NULL").select("str_id", F.col("src").alias("at"), F.lit(1).alias("ask"), F.lit(None).cast("int").alias("k_start"), "k")
    w = W.partitionBy("str_id").orderBy("at", "ask").rowsBetween(W.unboundedPreceding, 0)
    return starts.unionByName(asks).withColumn("src_k", F.last("k_start", ignorenulls=True).over(w)).where("ask = 1").select("str_id", "k", "src_k")


def stats(factors: DataFrame) -> DataFrame:
    """Measures of a parse per string."""
    return factors.groupBy("str_id").agg(F.count("*").alias("n_factors"), F.sum("len").alias("n_symbols"), F.max("len").alias("max_len"), F.count_if("is_fresh").alias("n_fresh"))


def agree(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows that two arms don't share, with the side they are on."""
    return a.exceptAll(b).withColumn("side", F.lit("left")).unionByName(b.exceptAll(a).withColumn("side", F.lit("right")))
