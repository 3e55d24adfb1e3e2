"""Parsing in event-time order, joins of parsed streams, and running a stream to a sink."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.query import StreamingQuery

from strfac.streaming.parse import FACTORS, close_factors

#: Text so far, where the open factor starts, and the rows that wait for the watermark.
WAITING = "text string, pos int, at array<timestamp>, ties array<long>, symbols array<string>"


def parse_in_order(events: DataFrame, key: str, time: str, tie: str, symbol: str, delay: str) -> DataFrame:
    """(key, pos, len, src) of symbols in the order of (time, tie) whatever micro-batch brings them.

    A row waits until the watermark has passed it; rows behind the watermark are dropped, as Spark's own operators do
    (``dropped`` counts them). Null symbols, times and keys are left out. The rows that wait for a last watermark stay in the state.
    """
    rows = events.select(F.col(key).cast("long").alias("key"), F.col(time).cast("timestamp").alias("at"), F.col(tie).cast("long").alias("tie"), F.col(symbol).alias("sym")).where("key IS NOT NULL AND at IS NOT NULL AND sym IS NOT NULL").withWatermark("at", delay)

    def step(keys, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        text, pos, at, ties, symbols = state.get if state.exists else ("", 0, [], [], [])
        waiting = pd.DataFrame({"at": pd.to_datetime(pd.Series(list(at), dtype="datetime64[ns]")), "tie": pd.Series(list(ties), dtype="int64"), "sym": pd.Series(list(symbols), dtype=object)})
        passed = pd.Timestamp(state.getCurrentWatermarkMs(), unit="ms")
        if not state.hasTimedOut:
            new = pd.concat(list(frames))[["at", "tie", "sym"]]
            waiting = pd.concat([waiting, new[new["at"] > passed]] if len(waiting) else [new[new["at"] > passed]])
        waiting = waiting.sort_values(["at", "tie"])
        ripe = waiting["at"] <= passed
        text += "".join(waiting.loc[ripe, "sym"])
        waiting = waiting[~ripe]
        found, pos = close_factors(text, pos)
        state.update((text, pos, [x.to_pydatetime() for x in waiting["at"]], waiting["tie"].tolist(), waiting["sym"].tolist()))
        if len(waiting):
            state.setTimeoutTimestamp(int(waiting["at"].min().timestamp() * 1000) + 1)
        yield pd.DataFrame({"key": keys[0], "pos": [f[0] for f in found], "len": [f[1] for f in found], "src": pd.array([f[2] for f in found], dtype="Int64")})

    return rows.groupBy("key").applyInPandasWithState(step, FACTORS, WAITING, "append", "EventTimeTimeout")


def dropped(query: StreamingQuery) -> int:
    """Rows that came behind the watermark, over the progress reports that the query still holds."""
    return sum(int(s.get("numRowsDroppedByWatermark", 0)) for p in query.recentProgress for s in p["stateOperators"])


def join_static(factors: DataFrame, dimension: DataFrame, key: str) -> DataFrame:
    """Factors of a stream with the columns of a table; factors without a row of it keep nulls."""
    return factors.join(dimension.withColumnRenamed(key, "key"), "key", "left")


def join_streams(left: DataFrame, right: DataFrame, key: str, left_time: str, right_time: str, before: str, after: str, delay: str) -> DataFrame:
    """Rows of two streams of a key whose times lie from ``before`` before to ``after`` after the left one's; the watermarks bound what both sides keep. The right key and time come as right_key and right_time."""
    a = left.withWatermark(left_time, delay)
    b = right.withColumnsRenamed({key: "right_key", right_time: "right_time"}).withWatermark("right_time", delay)
    near = F.col("right_time").between(F.col(left_time) - F.expr(f"INTERVAL {before}"), F.col(left_time) + F.expr(f"INTERVAL {after}"))
    return a.join(b, (F.col(key) == F.col("right_key")) & near)


def run(df: DataFrame, fmt: str, target: str, checkpoint: str, mode: str = "append") -> StreamingQuery:
    """Takes all that is there, and stops; started again with the same ``checkpoint`` it goes on where it was. ``fmt`` "memory" makes a table named ``target``, others write files there."""
    writer = df.writeStream.format(fmt).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True)
    return writer.queryName(target).start() if fmt == "memory" else writer.start(target)
