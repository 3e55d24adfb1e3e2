"""One string too long for a task, from symbols to disjoint factors, a row per position.

Input: (i, code), positions from 0 without gaps. No step holds more than a block of ranks in a task. What reaches the
driver or a closure is bounded: one sum per range partition, and at most MINIMA block minima. Every round is written to
the folder of spark.checkpoint.dir. An empty input gives empty results.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from strfac.functions.shared import reliable
from strfac.operators import native
from strfac.operators.sharded import leftmost_lifting

#: Ranks of a block at least, and block minima at most (8 MB).
BLOCK = 1 << 16
MINIMA = 1 << 20


def running(df: DataFrame, order: list[str], value: str, out: str) -> DataFrame:
    """Sum of ``value`` over all rows before, in ``order``: sums within range partitions, then one offset per partition."""
    width = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    parts = reliable(df.repartitionByRange(width, *order).withColumn("_part", F.spark_partition_id()))
    offset, offsets = 0, []
    for row in parts.groupBy("_part").agg(F.sum(value).alias("v")).orderBy("_part").collect():
        offsets.append((row["_part"], offset))
        offset += row["v"]
    table = df.sparkSession.createDataFrame(offsets, "_part int, _offset long")
    before = W.partitionBy("_part").orderBy(*order).rowsBetween(W.unboundedPreceding, -1)
    summed = parts.withColumn(out, F.coalesce(F.sum(value).over(before), F.lit(0)))
    return summed.join(F.broadcast(table), "_part").withColumn(out, F.col(out) + F.col("_offset")).drop("_part", "_offset")


def from_documents(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(i, code) of all texts one after another in the order of their ids, each followed by a sentinel of its own. Null and empty texts are left out; ids must differ."""
    texts = docs.where(F.length(text_col) > 0).select(F.col(id_col).cast("long").alias("doc"), F.col(text_col).alias("s"), (F.length(text_col) + 1).cast("long").alias("n"))
    placed = running(texts, ["doc"], "n", "first")
    symbols = placed.select("first", "doc", F.posexplode(F.concat(F.split("s", ""), F.array(F.lit(None).cast("string")))).alias("at", "sym"))
    code = F.when(F.col("sym").isNull(), -1 - F.col("doc")).otherwise(F.conv(F.hex(F.encode("sym", "UTF-32")), 16, 10).cast("long"))
    return symbols.select((F.col("first") + F.col("at")).alias("i"), code.alias("code"))


def from_rows(rows: DataFrame, order: list[str], code: str) -> DataFrame:
    """(i, code) of one symbol per row in a total order."""
    return running(rows.withColumn("_one", F.lit(1).cast("long")), order, "_one", "i").select("i", F.col(code).cast("long").alias("code"))


def _ranked(pairs: DataFrame) -> DataFrame:
    """(i, cls): a class is the number of rows with a smaller (c1, c2). Equal pairs are counted before anything is sorted, so a frequent pair is one row."""
    counts = running(pairs.groupBy("c1", "c2").agg(F.count("*").alias("n")), ["c1", "c2"], "n", "g")
    first = counts.groupBy("c1").agg(F.min("g").alias("g0"))
    named = counts.join(first, "c1").select("c1", "c2", (F.col("g") - F.col("g0")).alias("inner"), "n")
    return pairs.join(named, ["c1", "c2"])


def suffix_levels(symbols: DataFrame) -> list[DataFrame]:
    """Classes (i, cls) of the first 1, 2, 4, ... symbols; in the last table cls is the rank. Only positions that share a class are sorted again."""
    start = _ranked(symbols.select("i", F.lit(0).cast("long").alias("c1"), F.col("code").alias("c2")))
    level = reliable(start.select("i", F.col("inner").alias("cls"), (F.col("n") > 1).alias("open")))
    levels, step = [level.select("i", "cls")], 1
    while not level.where("open").isEmpty():
        ahead = level.select((F.col("i") - step).alias("i"), F.col("cls").alias("c2"))
        pairs = level.where("open").select("i", F.col("cls").alias("c1")).join(ahead, "i", "left").select("i", "c1", F.coalesce("c2", F.lit(-1)).alias("c2"))
        finer = _ranked(reliable(pairs)).select("i", (F.col("c1") + F.col("inner")).alias("cls"), (F.col("n") > 1).alias("open"))
        level = reliable(level.where("NOT open").unionByName(finer))
        levels.append(level.select("i", "cls"))
        step *= 2
    return levels


def smaller_neighbours(ranks: DataFrame, block: int | None = None) -> DataFrame:
    """(i, before, after) from (i, cls): the nearest ranks on both sides whose suffixes start earlier.

    Blocks of ranks settle what they can; the rest is pointed to the nearest block that holds an earlier start, and
    answered by that block's records (the rows that found nothing on their other side).
    """
    n = ranks.count()
    block = block or max(BLOCK, -(-n // MINIMA))
    rows = ranks.select("i", F.col("cls").alias("rank"), F.floor(F.col("cls") / block).alias("block"))
    least = np.full(-(-n // block), np.iinfo(np.int64).max)
    for r in rows.groupBy("block").agg(F.min("i").alias("m")).collect():
        least[r["block"]] = r["m"]

    def nearest(values: np.ndarray) -> np.ndarray:
        out, stack = np.full(len(values), -1), []
        for k, v in enumerate(values.tolist()):
            while stack and values[stack[-1]] >= v:
                stack.pop()
            if stack:
                out[k] = stack[-1]
            stack.append(k)
        return out

    def settle(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("rank")
        i, own = pdf["i"].to_numpy(), int(pdf["block"].iloc[0])
        out = {"i": i, "block": pdf["block"].to_numpy()}
        for name, turn, others in (("before", 1, least[:own][::-1]), ("after", -1, least[own + 1 :])):
            near = nearest(i[::turn])
            found = np.where(near >= 0, i[::turn][near], -1)[::turn]
            reach = np.minimum.accumulate(others)  # falls, so its negative can be searched
            away = np.searchsorted(-reach, -i, "right")
            target = np.where(away < len(others), own + (-1 - away if turn == 1 else 1 + away), -1)
            out[name], out[f"{name}_block"] = found, np.where(found >= 0, -1, target)
        return pd.DataFrame(out)

    settled = reliable(rows.groupBy("block").applyInPandas(settle, "i long, block long, before long, before_block long, after long, after_block long"))
    out = settled
    for name, other in (("before", "after"), ("after", "before")):
        # from the far side records fall towards the asker, so the nearest earlier start is the greatest one below
        records = settled.where(f"{other} < 0").groupBy(F.col("block").alias(f"{name}_block")).agg(F.collect_list("i").alias("r"))
        out = out.join(records, f"{name}_block", "left").withColumn(name, F.when((F.col(name) < 0) & (F.col(f"{name}_block") >= 0), F.expr("array_max(filter(r, x -> x < i))")).otherwise(F.col(name))).drop("r")
    return out.select("i", *(F.when(F.col(c) >= 0, F.col(c)).alias(c) for c in ("before", "after")))


def common(pairs: DataFrame, levels: list[DataFrame]) -> DataFrame:
    """``pairs`` (i, j, side) with the common prefix of the suffixes at i and j, from the longest level down."""
    state = pairs.withColumn("lcp", F.lit(0).cast("long"))
    for r in range(len(levels) - 1, -1, -1):
        left, right = (levels[r].select(F.col("i").alias(a), F.col("cls").alias(f"{a}_cls")) for a in ("a", "b"))
        here = state.withColumn("a", F.col("i") + F.col("lcp")).withColumn("b", F.col("j") + F.col("lcp"))
        met = here.join(left, "a", "left").join(right, "b", "left")
        state = reliable(met.select("i", "j", "side", F.when(F.col("a_cls") == F.col("b_cls"), F.col("lcp") + (1 << r)).otherwise(F.col("lcp")).alias("lcp")))
    return state


def arrays(symbols: DataFrame, block: int | None = None) -> DataFrame:
    """(str_id, i, overlap_len, src, disjoint_len, disjoint_src) with leftmost links; str_id is 0."""
    symbols = reliable(symbols)
    levels = suffix_levels(symbols)
    near = reliable(smaller_neighbours(levels[-1], block))
    pairs = reduce(DataFrame.unionByName, (near.where(f"{c} IS NOT NULL").select("i", F.col(c).alias("j"), F.lit(c).alias("side")) for c in ("before", "after")))
    best = common(pairs, levels).groupBy("i").agg(F.max("lcp").alias("overlap_len"), F.max_by("j", F.struct("lcp", -F.col("j"))).alias("j"))
    long = symbols.select("i").join(best, "i", "left").select(F.lit(0).cast("long").alias("str_id"), "i", F.coalesce("overlap_len", F.lit(0)).alias("overlap_len"), F.when(F.col("overlap_len") > 0, F.col("j")).alias("src"))
    long = reliable(long)
    repaired = reliable(long.drop("src").join(leftmost_lifting(long), ["str_id", "i"]))
    return repaired.join(native.shrink_columns(repaired), ["str_id", "i"])


def walk(lengths: DataFrame, column: str = "disjoint_len") -> DataFrame:
    """(pos, len) of the greedy factors from (i, length): positions reached from 0 by jumps, which double up and are taken longest first."""
    jump = reliable(lengths.select("i", (F.col("i") + F.greatest(F.lit(1), F.col(column))).cast("long").alias("to")))
    first, jumps = jump, [jump]
    while True:
        onward = jump.select(F.col("i").alias("to"), F.col("to").alias("far"))
        jump = reliable(jump.join(onward, "to").select("i", F.col("far").alias("to")))
        if jump.isEmpty():
            break
        jumps.append(jump)
    reached = lengths.where("i = 0").select("i")
    for jump in reversed(jumps):
        reached = reliable(reached.unionByName(reached.join(jump, "i").select(F.col("to").alias("i"))))
    return reached.join(first, "i").select(F.col("i").alias("pos"), (F.col("to") - F.col("i")).alias("len"))


def factors(symbols: DataFrame, which: str = "disjoint", block: int | None = None) -> DataFrame:
    """(pos, len, src) of the giant string's parse; src is null for fresh symbols."""
    table = reliable(arrays(symbols, block))
    src = "src" if which == "overlap" else "disjoint_src"
    return walk(table, f"{which}_len").join(table.select(F.col("i").alias("pos"), F.col(src).cast("long").alias("src")), "pos")
