"""Edge streams: windows, distinct edges, patterns with a streamed edge, trails, incremental closure.

Answers only grow as edges are appended, so incremental answers are exact.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout
from pyspark.sql.utils import AnalysisException

from pathgraph.functions.iterate import cut
from pathgraph.model import EdgeTable


def edges(df: DataFrame, src: str, dst: str, labels=(), time: str = "ts", late: str = "10 minutes") -> DataFrame:
    """An append-only stream of edges with event time and watermark."""
    return df.select(F.col(src).alias("src"), F.col(dst).alias("dst"), *labels, F.col(time).cast("timestamp").alias("ts")).withWatermark("ts", late)


def distinct_edges(stream: DataFrame, labels=()) -> DataFrame:
    """Each edge once per watermark horizon: state is bounded."""
    return stream.dropDuplicatesWithinWatermark(["src", "dst", *labels])


def windowed(stream: DataFrame, labels=(), size: str = "1 hour", slide: str | None = None) -> DataFrame:
    """Edges counted per window; the window's start is one more label, so a bound variable keeps a closure within it."""
    at = F.window("ts", size, slide) if slide else F.window("ts", size)
    return stream.groupBy(at.alias("w"), "src", "dst", *labels).count().select("src", "dst", *labels, F.col("w.start").alias("start"), "count")


def sessions(stream: DataFrame, key: str, gap: str = "30 minutes") -> DataFrame:
    """Sessions of a key with their number of edges."""
    return stream.groupBy(F.session_window("ts", gap).alias("w"), key).count().select(key, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "count")


def match_static(stream: DataFrame, g: EdgeTable) -> DataFrame:
    """Two-hop paths whose first edge streams and whose second is in a static graph; nodes differ."""
    ahead = g.df.select(F.col("src").alias("dst"), F.col("dst").alias("end"), *(F.col(c).alias(f"{c}2") for c in g.names))
    return stream.join(ahead, "dst").where("src <> dst AND dst <> end AND src <> end")


def match_stream(first: DataFrame, second: DataFrame, within: str = "10 minutes") -> DataFrame:
    """Two-hop paths of two streamed edges, the second within a time after the first; state is bounded by it."""
    a = first.select(F.col("src"), F.col("dst").alias("mid"), F.col("ts").alias("t1"))
    b = second.select(F.col("src").alias("mid2"), F.col("dst").alias("end"), F.col("ts").alias("t2"))
    return a.join(b, F.expr(f"mid = mid2 AND t2 > t1 AND t2 <= t1 + INTERVAL {within} AND src <> mid AND mid <> end AND src <> end")).select("src", "mid", "end", "t1", "t2")


def trail(events: DataFrame, late: str = "10 minutes", idle_ms: int | None = None) -> DataFrame:
    """Edges between consecutive events (user_id, ts, event_id, event_type) of a user; state is the last event.

    A gap of more than ``idle_ms`` ends a trail: no edge spans it, and a user's state goes when the watermark has passed
    it, so state is bounded by the users of that time. None keeps the last event of every user.
    """

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        rows = pd.concat(list(frames)).sort_values(["ms", "event_id"])
        last, at = state.get if state.exists else (None, None)
        out = []
        for kind, now in zip(rows["event_type"], rows["ms"].tolist(), strict=True):
            if at is not None and (idle_ms is None or now - at <= idle_ms):
                out.append((last, kind, key[0]))
            last, at = kind, now
        state.update((last, at))
        if idle_ms is not None:
            state.setTimeoutTimestamp(max(at + idle_ms, state.getCurrentWatermarkMs()) + 1)
        if out:
            yield pd.DataFrame(out, columns=["src", "dst", "usr"])

    timed = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late).withColumn("ms", F.unix_millis("ts"))
    timeout = GroupStateTimeout.NoTimeout if idle_ms is None else GroupStateTimeout.EventTimeTimeout
    return timed.groupBy("user_id").applyInPandasWithState(step, "src string, dst string, usr bigint", "last string, at bigint", "append", timeout)


class IncrementalClosure:
    """Pairs (s, t) of the closure of all edges seen so far; use ``update`` with foreachBatch.

    A batch's new edges extend old pairs on both sides in semi-naive rounds. The pairs lie at ``path``, one folder per
    batch, and nowhere else: a repeated batch overwrites its own and ignores those after it, and a new instance on the
    same path goes on where a lost one stopped.
    """

    def __init__(self, path: str):
        self.path = path

    def pairs(self, spark) -> DataFrame | None:
        """All pairs; None before the first batch."""
        try:
            return spark.read.parquet(self.path).drop("batch")
        except AnalysisException as e:
            if "PATH_NOT_FOUND" not in str(e):
                raise
            return None

    def update(self, batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        new = batch.where("src <> dst").select(F.col("src").alias("s"), F.col("dst").alias("t")).distinct()
        old = None
        if self.pairs(spark) is not None:
            kinds = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in new.schema.fields)
            old = spark.read.schema(f"{kinds}, batch bigint").parquet(self.path).where(F.col("batch") < batch_id).select("s", "t")
        front = cut(new.join(old, ["s", "t"], "left_anti") if old is not None else new)
        found = front
        while not front.isEmpty():
            every = found if old is None else found.unionByName(old)
            left = every.select("s", F.col("t").alias("m")).join(front.select(F.col("s").alias("m"), "t"), "m").select("s", "t")
            right = front.select("s", F.col("t").alias("m")).join(every.select(F.col("s").alias("m"), "t"), "m").select("s", "t")
            front = cut(left.unionByName(right).where("s <> t").distinct().join(every, ["s", "t"], "left_anti"))
            found = found.unionByName(front)
        found.write.mode("overwrite").parquet(f"{self.path}/batch={batch_id}")
