"""Streams of probes: points that arrive over time are located in a static mesh, micro-batch by micro-batch."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from meshspark.operators.search import point_query
from meshspark.operators.store import MeshStore


def locate_stream(store: MeshStore, probes: DataFrame, sink: Callable[[DataFrame, int], None], checkpoint: str, watermark: str = "1 hour", once: bool = True) -> StreamingQuery:
    """Locate a stream of (qid, ts, px, py, pz): repeats of a qid within the watermark are dropped, and each batch goes to
    sink as (qid, ts, elem_id). The checkpoint folder makes a restart go on where the last batch ended."""

    def batch(df: DataFrame, number: int) -> None:
        if not df.isEmpty():
            found = point_query(store, df.select("qid", "px", "py", "pz"))
            sink(df.select("qid", "ts").join(found, "qid"), number)

    distinct = probes.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["qid"])
    writer = distinct.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint)
    return (writer.trigger(availableNow=True) if once else writer).start()


def hourly_load(located: DataFrame, window: str = "1 hour", slide: str | None = None, watermark: str = "1 hour") -> DataFrame:
    """Events and elements by window of a stream (or table) of (ts, elem_id); late rows beyond the watermark are dropped."""
    return located.withWatermark("ts", watermark).groupBy(F.window("ts", window, slide)).agg(F.count("*").alias("events"), F.approx_count_distinct("elem_id").alias("elements"))


def sessions(located: DataFrame, gap: str = "10 minutes", watermark: str = "1 hour") -> DataFrame:
    """Sessions of probes in an element: runs without a pause of `gap`."""
    return located.withWatermark("ts", watermark).groupBy(F.session_window("ts", gap), "elem_id").agg(F.count("*").alias("events"))


def visits(located: DataFrame, gap: str = "1 hour") -> DataFrame:
    """(probe, elem_id, entered, left_at, seen) of a stream of (probe, ts, elem_id): a row whenever a probe leaves an element.

    The state of a probe is the element it is in, since when, and how often it was seen there; a probe that is silent for `gap` of event time has
    left at its last sight. Rows of a batch are taken in order of their time, and rows older than the state's last sight are left out.
    """
    schema = "probe long, elem_id long, entered timestamp, left_at timestamp, seen long"
    pause = pd.Timedelta(gap)

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        out = []
        if state.hasTimedOut:
            elem, entered, last, seen = state.get
            out.append((key[0], elem, entered, last, seen))
            state.remove()
        else:
            now = state.get if state.exists else None
            for ts, elem in sorted((t, e) for f in frames for t, e in zip(f["ts"], f["elem_id"])):
                if now and ts < now[2]:
                    continue
                if now and now[0] == elem and ts - now[2] <= pause:
                    now = (elem, now[1], ts, now[3] + 1)
                    continue
                if now:
                    out.append((key[0], now[0], now[1], now[2], now[3]))
                now = (elem, ts, ts, 1)
            if now:
                state.update((int(now[0]), now[1], now[2], int(now[3])))
                after = int((now[2] + pause).timestamp() * 1000)
                if after > state.getCurrentWatermarkMs():
                    state.setTimeoutTimestamp(after)
        yield pd.DataFrame(out, columns=["probe", "elem_id", "entered", "left_at", "seen"])

    return located.withWatermark("ts", gap).groupBy("probe").applyInPandasWithState(step, schema, "elem_id long, entered timestamp, last timestamp, seen long", "append", GroupStateTimeout.EventTimeTimeout)


def with_values(located: DataFrame, values: DataFrame, within: str = "10 minutes", watermark: str = "1 hour") -> DataFrame:
    """(qid, ts, elem_id, at, value): a stream of located probes joined with a stream of (elem_id, at, value) that came up to `within` before."""
    a = located.withWatermark("ts", watermark).select("qid", "ts", "elem_id")
    b = values.withWatermark("at", watermark).select(F.col("elem_id").alias("of"), "at", "value")
    return a.join(b, F.expr(f"elem_id = of AND at <= ts AND at >= ts - INTERVAL {within}")).drop("of")
