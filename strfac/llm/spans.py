"""Spans of pattern matches, in code points, from built-in functions only.

``split`` and ``regexp_extract_all`` walk a text by the same search, so the pieces between matches and the matches
interleave, and running sums of their lengths are the positions. Quantified groups in the patterns are possessive:
these run in a loop, where greedy ones recurse and overflow the stack on long matches.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: One span: kind, start, end (exclusive), what matched, how it ranks among kinds.
SPAN = "struct<rank:int,kind:string,start:bigint,end:bigint,text:string>"


def none() -> Column:
    return F.from_json(F.lit("[]"), f"array<{SPAN}>")


def _sql(pattern: str) -> str:
    return "'" + pattern.replace("\\", "\\\\").replace("'", "\\'") + "'"


#: Matches whose positions are summed up together; a fold copies what it has gathered with every step.
RUN = 64


def let(value: Column, use) -> Column:
    """``use`` of a value that is worked out once, and not again for every element of a lambda function that mentions it."""
    return F.transform(F.array(value), use)[0]


def _summed(steps: Column) -> Column:
    """From (gap, step): where each gap ends, when every element moves on by its step; and how far all of them go."""
    state = F.struct(F.lit(0).cast("bigint").alias("at"), F.array().cast("array<bigint>").alias("starts"))
    return F.aggregate(steps, state, lambda s, p: F.struct((s["at"] + p["step"]).alias("at"), F.concat(s["starts"], F.array(s["at"] + p["gap"])).alias("starts")))


def _starts(gaps: Column, matches: Column) -> Column:
    """Where matches begin: running sums over runs of RUN matches, then over the runs, so that the work is not the square of their number."""
    # how far the text has come with each gap and its match; the gap after the last match has none
    both = F.zip_with(gaps, matches, lambda g, m: F.struct(g.alias("gap"), (g + F.coalesce(F.length(m), F.lit(0))).alias("step")))

    def joined(all_: Column) -> Column:
        count = F.size(all_) - 1
        runs = F.transform(F.sequence(F.lit(0), F.floor((count - 1) / RUN).cast("int")), lambda r: F.slice(all_, r * RUN + 1, F.least(F.lit(RUN), count - r * RUN)))
        placed = lambda parts: F.zip_with(parts, _summed(F.transform(parts, lambda p: F.struct(F.lit(0).cast("bigint").alias("gap"), p["at"].alias("step"))))["starts"], lambda p, o: F.transform(p["starts"], lambda x: x + o))
        return F.when(count == 0, F.array().cast("array<bigint>")).otherwise(F.flatten(let(F.transform(runs, _summed), placed)))

    return let(both, joined)


def find(text: str, pattern: str, kind: str, rank: int, guard: Column | None = None, keep=None) -> Column:
    """Spans of ``pattern`` in the column named ``text``; ``keep`` (span -> condition) drops failing ones. ``guard``: a cheap condition that every text with a match meets."""
    source = F.col(text)
    gaps = F.transform(F.split(source, pattern, -1), lambda g: F.length(g).cast("bigint"))
    matches = F.expr(f"regexp_extract_all(`{text}`, {_sql(pattern)}, 0)")
    spans = let(matches, lambda m: F.zip_with(_starts(gaps, m), m, lambda a, x: F.struct(F.lit(rank).alias("rank"), F.lit(kind).alias("kind"), a.alias("start"), (a + F.length(x)).alias("end"), x.alias("text"))))
    if keep is not None:
        spans = F.filter(spans, keep)
    found = source.rlike(pattern) if guard is None else guard & source.rlike(pattern)
    return F.when(found, spans.cast(f"array<{SPAN}>")).otherwise(none())


def written(spans: Column) -> Column:
    """kind:start:end, joined by commas, in the order given."""
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def by_start(spans: Column) -> Column:
    order = F.array_sort(F.transform(spans, lambda s: F.struct(s["start"], s["rank"], s["end"], s["kind"], s["text"])))
    return order


def by_kind(spans: Column) -> Column:
    return F.array_sort(F.transform(spans, lambda s: F.struct(s["rank"], s["start"], s["end"], s["kind"], s["text"])))


def apart(spans: Column, others: Column) -> Column:
    """Those of ``spans`` that overlap none of ``others``."""
    return let(others, lambda those: F.filter(spans, lambda s: ~F.exists(those, lambda o: (o["start"] < s["end"]) & (s["start"] < o["end"]))))
