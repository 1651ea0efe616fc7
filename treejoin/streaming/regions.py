"""Structural joins over streams of region rows, and windowed counts of events.

The descendant-ordered stack emits a pair as soon as its descendant arrives, so it streams: a document's state is the chain of
its open ancestors, at most as long as the tree is deep. For stream_pairs rows of a document must arrive in position order
from batch to batch; inside a batch they are sorted. stream_pairs_reordered holds rows back until the watermark passes them.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..storage import shared_path

OUT = "doc bigint, a_s bigint, a_e bigint, a_level int, d_s bigint, d_e bigint, d_level int"
STATE = "s array<bigint>, e array<bigint>, level array<int>"
WAITING = "ws array<bigint>, we array<bigint>, wlevel array<int>, wrole array<int>, wms array<bigint>"


def advance(open_: list[tuple[int, int, int]], rows: list[tuple[int, int, int, int]], axis: str) -> list[tuple]:
    """Pairs that rows (s, e, level, role) of one document make, in order of s, with the chain of open nodes, which it changes."""
    out = []
    for s, e, level, role in sorted(rows, key=lambda r: (r[0], r[3])):
        while open_ and open_[-1][1] < s:
            open_.pop()
        if role == 1:
            open_.append((s, e, level))
        else:
            out += [(*a, s, e, level) for a in open_ if e < a[1] and (axis != "child" or a[2] + 1 == level)]
    return out


def _numbers(frames) -> list[tuple]:
    df = pd.concat(list(frames))
    return list(zip(*(df[c].tolist() for c in ("s", "e", "level", "role")), df["_ms"].tolist() if "_ms" in df else [0] * len(df), strict=True))


def _columns(rows: list[tuple], width: int) -> tuple[list, ...]:
    return tuple([r[k] for r in rows] for k in range(width))


def _frame(doc: int, pairs: list[tuple]) -> pd.DataFrame:
    return pd.DataFrame([(doc, *p) for p in pairs], columns=["doc", "a_s", "a_e", "a_level", "d_s", "d_e", "d_level"])


def stream_pairs(rows: DataFrame, axis: str = "descendant") -> DataFrame:
    """Pairs of a stream (doc, s, e, level, role), role 1 for ancestors and 0 for descendants."""

    def step(key, frames, state):
        open_ = list(zip(*state.get, strict=True)) if state.exists else []
        pairs = advance(open_, [r[:4] for r in _numbers(frames)], axis)
        state.update(_columns(open_, 3))
        yield _frame(key[0], pairs)

    return rows.groupBy("doc").applyInPandasWithState(step, OUT, STATE, "append", "NoTimeout")


def stream_pairs_reordered(rows: DataFrame, time: str, lateness: str, axis: str = "descendant") -> DataFrame:
    """stream_pairs for rows that come in any order within `lateness`; positions of a document must ascend with `time`.

    Rows wait in the state until the watermark passes their time and are then joined in position order. Rows that come
    behind the watermark are left out and counted (`late_rows`), as the nodes that they belong with may have gone out. The
    last rows of a stream wait for later ones.
    """

    def step(key, frames, state):
        open_, waiting = [], []
        if state.exists:
            held = state.get
            open_, waiting = list(zip(*held[:3], strict=True)), list(zip(*held[3:], strict=True))
        if not state.hasTimedOut:
            waiting += _numbers(frames)
        passed = state.getCurrentWatermarkMs()
        pairs = advance(open_, [r[:4] for r in waiting if r[4] <= passed], axis)
        waiting = [r for r in waiting if r[4] > passed]
        state.update((*_columns(open_, 3), *_columns(waiting, 5)))
        if waiting:
            state.setTimeoutTimestamp(min(r[4] for r in waiting))
        yield _frame(key[0], pairs)

    timed = rows.withWatermark(time, lateness).withColumn("_ms", F.unix_millis(time))
    return timed.groupBy("doc").applyInPandasWithState(step, OUT, f"{STATE}, {WAITING}", "append", "EventTimeTimeout")


def late_rows(query: StreamingQuery) -> int:
    """Rows that came behind the watermark, over the batches that the query still reports."""
    return sum(x["numRowsDroppedByWatermark"] for p in query.recentProgress for x in p["stateOperators"])


def run_once(stream: DataFrame, name: str) -> DataFrame:
    """Drain what a stream has now into a table of the shared folder, and read it."""
    spark = stream.sparkSession
    path = shared_path(spark, name)
    stream.writeStream.format("parquet").option("path", f"{path}/data").option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{path}/data")


def stream_table(spark: SparkSession, folder: str, name: str, per_trigger: int = 1) -> DataFrame:
    """A folder's table as a file stream."""
    schema = spark.read.parquet(f"{folder}/{name}.parquet").schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).option("pathGlobFilter", f"{name}*.parquet").option("recursiveFileLookup", "true").parquet(folder)


def windowed_counts(events: DataFrame, size: str = "1 day", slide: str | None = None, lateness: str = "10 minutes") -> DataFrame:
    """Events and their value by type in tumbling or sliding windows; rows later than the watermark are dropped."""
    timed = events.withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", lateness)
    return timed.groupBy(F.window("at", size, slide), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total"))


def session_counts(events: DataFrame, gap: str = "1 hour", lateness: str = "10 minutes") -> DataFrame:
    timed = events.withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", lateness)
    return timed.groupBy("user_id", F.session_window("at", gap)).agg(F.count(F.lit(1)).alias("n"))
