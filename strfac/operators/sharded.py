"""Link repair and shrinking on the long form by joins, for strings whose arrays don't fit a task.

Input: (str_id, i, overlap_len, src), a row per position, src null where the length is 0. Every round is one equi-join on
(str_id, position); what it leaves is written to the folder of spark.checkpoint.dir, so lineage stays short and a popular
target is dealt out by the adaptive skew join.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from strfac.functions.shared import reliable
from strfac.operators import native


def _at(df: DataFrame, column: str, target: DataFrame, take: list[str]) -> DataFrame:
    """``df`` with the target's columns at the position in ``column`` (prefix t_)."""
    side = target.select(F.col("str_id").alias("t_str"), F.col("i").alias("t_i"), *(F.col(c).alias(f"t_{c}") for c in take))
    return df.join(side, (F.col("str_id") == F.col("t_str")) & (F.col(column) == F.col("t_i")), "left").drop("t_str", "t_i")


def leftmost_lifting(long: DataFrame) -> DataFrame:
    """(str_id, i, src) with leftmost sources: the nearest ancestor in the forest of links that has a smaller length, by doubling; log n rounds up and down."""
    first = long.select("str_id", "i", "overlap_len", F.coalesce("src", "i").alias("up"))
    level = reliable(_at(first, "up", first, ["overlap_len"]).select("str_id", "i", "up", F.col("t_overlap_len").alias("least")))
    levels = [level]
    while True:
        joined = _at(level, "up", level, ["up", "least"])
        if joined.where("t_up <> up").isEmpty():
            break
        level = reliable(joined.select("str_id", "i", F.col("t_up").alias("up"), F.least("least", "t_least").alias("least")))
        levels.append(level)
    place = long.where("overlap_len > 0").select("str_id", F.col("i").alias("own"), "overlap_len", F.col("i").alias("cur"))
    for table in reversed(levels):
        place = reliable(_at(place, "cur", table, ["up", "least"]).select("str_id", "own", "overlap_len", F.when(F.col("t_least") >= F.col("overlap_len"), F.col("t_up")).otherwise(F.col("cur")).alias("cur")))
    found = _at(place, "cur", levels[0], ["up"]).select(F.col("str_id").alias("f_str"), F.col("own"), F.col("t_up").alias("left"))
    return long.select("str_id", "i").join(found, (F.col("str_id") == F.col("f_str")) & (F.col("i") == F.col("own")), "left").select("str_id", "i", F.col("left").alias("src"))


def shrink_iterative(long: DataFrame, max_hops: int = 8) -> DataFrame:
    """(str_id, i, disjoint_len, disjoint_src) with any links: positions that run into themselves hop together, one join a hop. What still hops after ``max_hops`` goes by leftmost links, which need one join."""
    base = reliable(long.select("str_id", "i", "overlap_len", "src"))
    clear = (F.col("overlap_len") == 0) | (F.col("src") + F.col("overlap_len") <= F.col("i"))
    done = [base.where(clear).select("str_id", "i", F.col("overlap_len").alias("disjoint_len"), F.col("src").alias("disjoint_src"))]
    front = base.where(~clear).select("str_id", "i", "overlap_len", F.col("src").alias("j"), (F.col("i") - F.col("src")).alias("best"))
    for _ in range(max_hops):
        hop = reliable(_at(front, "j", base, ["overlap_len", "src"]))
        more = F.col("t_overlap_len") > F.col("best")
        offer = F.least("overlap_len", "t_overlap_len")
        free = F.col("t_src") + offer <= F.col("i")
        done.append(hop.where(~more).select("str_id", "i", F.col("best").alias("disjoint_len"), F.col("j").alias("disjoint_src")))
        done.append(hop.where(more & free).select("str_id", "i", offer.alias("disjoint_len"), F.col("t_src").alias("disjoint_src")))
        front = reliable(hop.where(more & ~free).select("str_id", "i", "overlap_len", F.col("t_src").alias("j"), (F.col("i") - F.col("t_src")).alias("best")))
        if front.isEmpty():
            break
    else:
        left = base.drop("src").join(leftmost_lifting(base), ["str_id", "i"])
        done.append(native.shrink_columns(left).join(front.select("str_id", "i"), ["str_id", "i"], "left_semi"))
    out = done[0]
    for part in done[1:]:
        out = out.unionByName(part)
    return out
