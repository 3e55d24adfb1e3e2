"""Tables, and strings made of them: every source gives (str_id, s)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Symbols of the separator family; each run of letters is followed by its own one.
SEPARATORS = "0123456789BCDEFGHIJKLMNOPQRSTUVWXYZbcdefghijklmnopqrstuvwxyz#$%&"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def clip(df: DataFrame, cap: int | None = None, skip: int = 0) -> DataFrame:
    """Drops ``skip`` symbols of s, then keeps ``cap``."""
    if cap is None and not skip:
        return df
    return df.withColumn("s", F.substring("s", skip + 1, cap if cap is not None else 2**31 - 1))


def column_strings(df: DataFrame, id_col: str, text_col: str, cap: int | None = None, skip: int = 0) -> DataFrame:
    return clip(df.select(F.col(id_col).cast("long").alias("str_id"), F.col(text_col).alias("s")), cap, skip)


def symbol_strings(df: DataFrame, key: str, order: list[str], symbol: Column, separator: str = "") -> DataFrame:
    """One string per key: the rows' symbols in order."""
    rows = df.select(F.col(key).cast("long").alias("str_id"), F.struct(*(F.col(c).alias(f"o{i}") for i, c in enumerate(order)), symbol.alias("sym")).alias("x"))
    return rows.groupBy("str_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list("x")), lambda x: x["sym"]), separator).alias("s"))


LINE_ORDER = ["l_orderkey", "l_linenumber", "l_partkey", "l_shipdate", "l_extendedprice", "l_quantity"]


def documents(spark, sf_dir, cap=None, skip=0) -> DataFrame:
    return column_strings(table(spark, sf_dir, "documents"), "doc_id", "text", cap, skip)


def english(spark, sf_dir, cap=None, skip=0) -> DataFrame:
    return column_strings(table(spark, sf_dir, "documents").where("lang = 'en'"), "doc_id", "text", cap, skip)


def pages(spark, sf_dir, cap=None, skip=0) -> DataFrame:
    return column_strings(table(spark, sf_dir, "pages"), "page_id", "html", cap, skip)


def nucleotides(spark, sf_dir, cap=None, skip=0) -> DataFrame:
    """Four letters per supplier, from the quantities of its order lines."""
    symbol = F.element_at(F.array(*(F.lit(c) for c in "ACGT")), (F.col("l_quantity").cast("int") % 4) + 1)
    return clip(symbol_strings(table(spark, sf_dir, "lineitem"), "l_suppkey", LINE_ORDER, symbol), cap, skip)


def residues(spark, sf_dir, cap=None, skip=0) -> DataFrame:
    """Twenty letters per supplier, from the parts of its order lines."""
    symbol = F.element_at(F.array(*(F.lit(c) for c in "ACDEFGHIKLMNPQRSTVWY")), (F.col("l_partkey") % 20).cast("int") + 1)
    return clip(symbol_strings(table(spark, sf_dir, "lineitem"), "l_suppkey", LINE_ORDER, symbol), cap, skip)


def user_events(spark, sf_dir, cap=None, skip=0) -> DataFrame:
    return clip(symbol_strings(table(spark, sf_dir, "events"), "user_id", ["ts", "event_id"], F.substring("event_type", 1, 1)), cap, skip)


def order_status(spark, sf_dir, cap=None, skip=0) -> DataFrame:
    return clip(symbol_strings(table(spark, sf_dir, "orders"), "o_custkey", ["o_orderdate", "o_orderkey"], F.col("o_orderstatus")), cap, skip)


def conversations(spark, sf_dir, cap=None, skip=0) -> DataFrame:
    return clip(symbol_strings(table(spark, sf_dir, "conversations"), "conv_id", ["turn"], F.coalesce("text", F.lit("")), "\n"), cap, skip)


def family(rows: DataFrame, kind: str) -> DataFrame:
    """Strings of (str_id, n). "run": a^n; "run_b": a^n b; "separators": runs of 1..n letters, each with a separator of its own."""
    if kind == "run":
        return rows.select("str_id", F.expr("repeat('a', cast(n as int))").alias("s"))
    if kind == "run_b":
        return rows.select("str_id", F.expr("concat(repeat('a', cast(n as int)), 'b')").alias("s"))
    if kind == "separators":
        mark = F.lit(SEPARATORS)
        return rows.select("str_id", F.array_join(F.transform(F.sequence(F.lit(1), F.col("n").cast("int")), lambda k: F.concat(F.call_function("repeat", F.lit("a"), k), F.call_function("substring", mark, k, F.lit(1)))), "").alias("s"))
    raise ValueError(kind)


def generated(spark: SparkSession, kind: str, sizes: list[int]) -> DataFrame:
    """A family's strings of the given sizes; str_id is the size."""
    return family(spark.createDataFrame([(int(n), int(n)) for n in sizes], "str_id long, n long"), kind)


def event_families(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    """A family's string for each user: as many letters as the user has events, or 1 + that number mod 64 runs with separators (there are 64)."""
    n = F.count("*") if kind != "separators" else 1 + F.count("*") % len(SEPARATORS)
    counts = table(spark, sf_dir, "events").groupBy(F.col("user_id").cast("long").alias("str_id")).agg(n.alias("n"))
    # the counts are few bytes, which would all go to one task
    return family(counts.repartition(max(8, int(spark.conf.get("spark.sql.shuffle.partitions"))), "str_id"), kind)
