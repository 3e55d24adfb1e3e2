"""Windows, joins and arrangements over positions (str_id, i, ...), ranks (str_id, rank, pos) and factors.

Windows are always cut by string. Range joins list the shorter side under each block that it touches, so that they are
equi-joins and a key with many rows is split by its blocks.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W


def occurs_before(s: str, i: str, length: int, overlap: bool) -> Column:
    """Whether the piece of ``length`` at i occurs earlier; it may reach past i only with ``overlap``. False where it passes the end."""
    past = f"substring({s}, 1, {i} + {length - 1})" if overlap else f"substring({s}, 1, {i})"
    return F.expr(f"{i} + {length} <= length({s}) AND contains({past}, substring({s}, {i} + 1, {length}))")


def follow(long: DataFrame, take: str, link: str = "src", salts: int = 8) -> DataFrame:
    """(str_id, i, link, ``take`` of the linked position), links that are null left out. A position that many others link to is asked for once by each of ``salts`` shares of them, so no task gets all."""
    asked = long.where(F.col(link).isNotNull()).select("str_id", "i", link, F.pmod(F.col("i"), F.lit(salts)).cast("int").alias("salt"))
    wanted = asked.select("str_id", F.col(link).alias("at"), "salt").distinct()
    held = long.select("str_id", F.col("i").alias("at"), F.col(take).alias(f"{link}_{take}"))
    return asked.join(wanted.join(held, ["str_id", "at"]).withColumnRenamed("at", link), ["str_id", link, "salt"]).select("str_id", "i", link, f"{link}_{take}")


def differences(a: DataFrame, b: DataFrame, column: str) -> DataFrame:
    """Positions of each string and how many of them differ in ``column``, none and none being equal; positions of one side only differ."""
    x, y = (df.select("str_id", "i", F.struct(column).alias(name)) for df, name in ((a, "x"), (b, "y")))
    return x.join(y, ["str_id", "i"], "full").groupBy("str_id").agg(F.count("*").alias("n_positions"), F.count_if(~F.col("x").eqNullSafe(F.col("y"))).alias("n_differ"))


def class_extremes(long: DataFrame, column: str) -> DataFrame:
    """First and last position of each value of ``column`` in each string."""
    return long.groupBy("str_id", column).agg(F.min("i").alias("first_i"), F.max("i").alias("last_i"), F.count("*").alias("n_positions"))


def source_order(long: DataFrame, link: str = "src") -> DataFrame:
    """Positions in the order of their links, those without any last."""
    return long.select("str_id", "i", F.row_number().over(W.partitionBy("str_id").orderBy(F.asc_nulls_last(link), "i")).alias("place"))


def rank_neighbours(ranks: DataFrame) -> DataFrame:
    """The starts beside each suffix in rank order; null at the ends."""
    w = W.partitionBy("str_id").orderBy("rank")
    return ranks.select("str_id", "rank", "pos", F.lag("pos").over(w).alias("before"), F.lead("pos").over(w).alias("after"))


def range_extremes(ranks: DataFrame, column: str, back: int, ahead: int) -> DataFrame:
    """Least and greatest ``column`` from ``back`` ranks before to ``ahead`` after."""
    w = W.partitionBy("str_id").orderBy("rank").rowsBetween(-back, ahead)
    return ranks.select("str_id", "rank", F.min(column).over(w).alias("least"), F.max(column).over(w).alias("greatest"))


def earlier_neighbours(ranks: DataFrame) -> DataFrame:
    """For each suffix the nearest smaller starts before and after it in rank order; null without any. For strings of some thousand symbols: each suffix looks through its string's ranks."""
    rows = ranks.groupBy("str_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("rank", "pos"))), lambda x: x["pos"]).alias("a"))
    a = F.col("a")
    less = lambda x, begin, length: F.filter(F.slice(a, begin, length), lambda y: y < x)
    found = F.transform(a, lambda x, r: F.struct(r.alias("rank"), x.alias("pos"), F.try_element_at(less(x, F.lit(1), r), F.lit(-1)).alias("before"), F.try_element_at(less(x, r + 2, F.size(a)), F.lit(1)).alias("after")))
    return rows.select("str_id", F.inline(found))


def number_factors(factors: DataFrame) -> DataFrame:
    """Factors numbered from 0 by where they start."""
    return factors.select("str_id", (F.row_number().over(W.partitionBy("str_id").orderBy("pos")) - 1).alias("k"), "pos", "len")


def edge_factors(factors: DataFrame) -> DataFrame:
    """Lengths of the first, second and last factor of each string; null without a second."""
    whole = W.partitionBy("str_id").orderBy("pos").rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    columns = (F.first_value("len").over(whole).alias("first_len"), F.nth_value("len", 2).over(whole).alias("second_len"), F.last_value("len").over(whole).alias("last_len"))
    return factors.select("str_id", "pos", *columns).where("pos = 0").drop("pos")


def distinct_factors(factors: DataFrame, strings: DataFrame) -> DataFrame:
    """How many factors a string has, and how many different texts these have."""
    text = F.expr("substring(s, pos + 1, len)")
    once = factors.join(strings.select("str_id", "s"), "str_id").groupBy("str_id", F.xxhash64(text).alias("h"), text.alias("t")).agg(F.count("*").alias("n"))
    return once.groupBy("str_id").agg(F.sum("n").alias("n_factors"), F.count("*").alias("n_distinct"))


def page(factors: DataFrame, number: int, rows: int) -> DataFrame:
    """A page of the factors in the order of string and place."""
    return factors.orderBy("str_id", "pos").offset(number * rows).limit(rows).select("str_id", "pos", "len")


def as_json(factors: DataFrame) -> DataFrame:
    """Each factor as a JSON object of its start and length."""
    return factors.select("str_id", "k", F.to_json(F.struct("pos", "len")).alias("factor"))


def from_json(rows: DataFrame) -> DataFrame:
    return rows.select("str_id", "k", F.from_json("factor", "pos int, len int").alias("f")).select("str_id", "k", "f.pos", "f.len")


def length_map(factors: DataFrame) -> DataFrame:
    """For each string a map from factor length to number of factors, an entry per length."""
    each = factors.groupBy("str_id", "len").agg(F.count("*").alias("n"))
    return each.groupBy("str_id").agg(F.map_from_entries(F.collect_list(F.struct("len", "n"))).alias("lengths"))


def sessions(events: DataFrame, key: str, time: str, gap: str) -> DataFrame:
    """(key, from, to, n_events): events of a key no further apart than ``gap``."""
    found = events.groupBy(key, F.session_window(time, gap).alias("w")).agg(F.count("*").alias("n_events"))
    return found.select(key, F.col("w.start").alias("from"), F.col("w.end").alias("to"), "n_events")


def in_session(events: DataFrame, found: DataFrame, key: str, time: str, block_seconds: int = 86_400) -> DataFrame:
    """Events with the session that they lie in; a session is listed under every block of time that it touches."""
    block = lambda c: F.floor(F.unix_timestamp(c) / block_seconds)
    listed = found.withColumn("block", F.explode(F.sequence(block(F.col("from")), block(F.col("to")))))
    asked = events.withColumn("block", block(F.col(time)))
    return asked.join(listed, [key, "block"]).where((F.col(time) >= F.col("from")) & (F.col(time) < F.col("to"))).drop("block")
