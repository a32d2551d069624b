"""Arcs that arrive as a stream."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout


def with_event_time(events: DataFrame, column: str = "ts", late: str = "1 hour") -> DataFrame:
    """events with a watermark; the given tables carry times without a zone, which are cast first."""
    return events.withColumn(column, F.col(column).cast("timestamp")).withWatermark(column, late)


def stream_succession(events: DataFrame, groups: int = 1) -> DataFrame:
    """(src, dst, ts): arcs from an event's user to the next different user, with the last event of
    each of some groups of events as state. With one group, replaying a table in order of time gives
    the batch builder's arcs; with more, succession is within a group and scales with groups."""

    def step(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        last = state.get[0] if state.exists else None
        rows = pd.concat(list(parts)).sort_values(["ts", "event_id"])
        users = rows["user_id"].tolist()
        before = [last, *users[:-1]]
        state.update((users[-1],))
        out = pd.DataFrame({"src": pd.array(before, "Int64"), "dst": pd.array(users, "Int64"), "ts": rows["ts"].tolist()})
        yield out[out["src"].notna() & (out["src"] != out["dst"])]

    keyed = events.filter("user_id is not null").withColumn("g", F.pmod(F.xxhash64("event_type"), F.lit(groups)).cast("int") if groups > 1 else F.lit(0))
    return keyed.select("g", "event_id", F.col("ts").cast("timestamp").alias("ts"), F.col("user_id").cast("long").alias("user_id")).groupBy("g").applyInPandasWithState(step, "src long, dst long, ts timestamp", "last long", "append", GroupStateTimeout.NoTimeout)


def windowed_arcs(arcs: DataFrame, size: str, slide: str | None = None, column: str = "ts") -> DataFrame:
    """(start, stop, src, dst, n): tumbling or sliding snapshots; columns src, dst and a time."""
    w = F.window(column, size, slide or size)
    return arcs.groupBy(w.alias("w"), "src", "dst").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("stop"), "src", "dst", "n")


def session_arcs(arcs: DataFrame, gap: str, column: str = "ts") -> DataFrame:
    """(start, stop, src, n): bursts of a source's arcs, apart by at least gap."""
    w = F.session_window(column, gap)
    return arcs.groupBy(w.alias("w"), "src").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("stop"), "src", "n")


def dedup_arcs(arcs: DataFrame) -> DataFrame:
    """Arcs once each within the watermark."""
    return arcs.dropDuplicatesWithinWatermark(["src", "dst"])


def counted(arcs: DataFrame, name: str = "arcs") -> DataFrame:
    """arcs with row and latest-time metrics in the query's progress."""
    return arcs.observe(name, F.count("*").alias("rows"), F.max("ts").alias("latest"))


def hot_queries(arcs: DataFrame, queries: DataFrame, within: str = "10 minutes") -> DataFrame:
    """(query, src, ts, asked): arcs that reach a node within some time before it is asked for; both
    streams carry watermarks, so state is bounded."""
    q = queries.select("query", F.col("ts").alias("asked"))
    near = F.expr(f"dst = query AND ts <= asked AND ts >= asked - INTERVAL {within}")
    return arcs.join(q, near).select("query", "src", "ts", "asked")
