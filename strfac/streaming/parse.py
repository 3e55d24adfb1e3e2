"""Incremental disjoint parse of symbol streams.

The greedy parse looks left only, so every factor but the last is final once the text has grown past it. State is the
key's text so far and where the open factor starts; closed factors go out in append mode. Events are parsed in the
order of (time, id) within a micro-batch.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

FACTORS = "key long, pos long, len int, src long"
#: Symbols forgotten, the text since, and where the open factor starts in it.
STATE = "base long, text string, pos int"


def close_factors(text: str, pos: int) -> tuple[list[tuple[int, int, int | None]], int]:
    """Factors from ``pos`` on that more text can't change, and where the open one starts."""
    out = []
    while pos < len(text):
        past, n = text[:pos], 0
        src = -1
        while pos + n < len(text) and (k := past.find(text[pos : pos + n + 1])) >= 0:
            n, src = n + 1, k
        if pos + n == len(text):  # may still grow
            break
        out.append((pos, max(1, n), src if n else None))
        pos += max(1, n)
    return out, pos


def parse(events: DataFrame, key: str, time: str, tie: str, symbol: str, window_symbols: int | None = None) -> DataFrame:
    """A stream of (key, pos, len, src). ``window_symbols`` bounds the state: older symbols are forgotten, and the parse is no longer exact. Places count from the key's first symbol; null symbols and keys without any are left out."""
    rows = events.select(F.col(key).cast("long").alias("key"), F.col(time).alias("at"), F.col(tie).alias("tie"), F.col(symbol).alias("sym")).where("sym IS NOT NULL")

    def step(keys, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        base, text, pos = state.get if state.exists else (0, "", 0)
        pdf = pd.concat(list(frames)).sort_values(["at", "tie"])
        text += "".join(pdf["sym"])
        found, pos = close_factors(text, pos)
        out = pd.DataFrame({"key": keys[0], "pos": [base + f[0] for f in found], "len": [f[1] for f in found], "src": pd.array([None if f[2] is None else base + f[2] for f in found], dtype="Int64")})
        if window_symbols is not None and pos > window_symbols:
            base, text, pos = base + pos - window_symbols, text[pos - window_symbols :], window_symbols
        state.update((base, text, pos))
        yield out

    return rows.groupBy("key").applyInPandasWithState(step, FACTORS, STATE, "append", "NoTimeout")


def windowed(events: DataFrame, key: str, time: str, tie: str, symbol: str, kind: str = "tumbling", size: str = "1 day", slide: str | None = None, gap: str = "30 minutes", delay: str | None = None) -> DataFrame:
    """One string per key and window (tumbling, sliding or session), late rows within ``delay`` put in order."""
    rows = events.withWatermark(time, delay) if delay else events
    window = F.session_window(time, gap) if kind == "session" else F.window(time, size, slide if kind == "sliding" else None)
    return rows.groupBy(F.col(key).alias("key"), window.alias("w")).agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct(F.col(time).alias("t"), F.col(tie).alias("i"), F.col(symbol).alias("sym")))), lambda x: x["sym"]), "").alias("s"))


def dedupe(events: DataFrame, id_col: str, time: str, delay: str) -> DataFrame:
    return events.withWatermark(time, delay).dropDuplicatesWithinWatermark([id_col])
