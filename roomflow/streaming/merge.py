"""Streaming ingestion: sightings to augmented spans.

State per object is its open record and the end of the last closed one, so a closed span carries
its predecessor without a join. Sightings later than the watermark are dropped by Spark.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import DataStreamWriter
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.tracking import MAX_GAP
from ..plans.queries import snapshot_top_k
from ..sources.space import Space
from ..sources.store import shared_folder

SPANS = "object_id long, device_id int, t_start long, t_end long, n_readings long, rec_no long, prev_device int, prev_start long, prev_end long, span_lo long, span_hi long"
STATE = "rec_no long, device int, t_start long, t_end long, n long, prev_device int, prev_start long, prev_end long, latest long, times array<long>, devices array<int>"


def _closer(max_gap_ms: int):
    """Orders what has arrived up to the watermark, extends or closes the open record, and keeps
    later rows waiting, so that late arrivals within the watermark still find their place."""

    def close(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        rec_no, device, start, end, n, pd_, ps, pe, latest, times, devices = state.get if state.exists else (0, None, None, None, 0, None, None, None, None, [], [])
        rows = list(zip(times, devices, strict=True))
        for b in batches:
            rows += list(zip(b.t_ms.tolist(), b.device_id.tolist(), strict=True))
        mark = state.getCurrentWatermarkMs()
        rows.sort()
        out = []

        def emit() -> None:
            nonlocal rec_no, pd_, ps, pe, latest
            rec_no += 1
            lo = latest if latest is not None else start - 1
            hi = end if latest is None else max(latest, end)
            out.append((key[0], device, start, end, n, rec_no, pd_, ps, pe, lo, hi))
            pd_, ps, pe, latest = device, start, end, max(end, latest if latest is not None else end)

        ready = [r for r in rows if r[0] <= mark]
        for t, d in ready:
            if device is not None and (d != device or t - end > max_gap_ms):
                emit()
                device = None
            if device is None:
                device, start, end, n = d, t, t, 0
            end, n = t, n + 1
        if device is not None and mark - end > max_gap_ms:
            emit()
            device, n = None, 0
        left = [r for r in rows if r[0] > mark]
        state.update((rec_no, device, start, end, n, pd_, ps, pe, latest, [t for t, _ in left], [d for _, d in left]))
        if left or device is not None:
            state.setTimeoutTimestamp(max(mark + 1, (left[0][0] if left else end + max_gap_ms + 1)))
        if out:
            frame = pd.DataFrame(out, columns=[c.split()[0] for c in SPANS.split(", ")])
            yield frame.astype({"prev_device": "Int32", "prev_start": "Int64", "prev_end": "Int64"})

    return close


def merge_readings(readings: DataFrame, delay: str = "1 minute", max_gap_ms: int = MAX_GAP) -> DataFrame:
    """Closed spans of a stream of sightings (object_id, device_id, t_ms), as operators.tracking
    makes them in batch, less those still open at the stream's end."""
    timed = readings.select("object_id", "device_id", "t_ms", F.timestamp_millis("t_ms").alias("ts")).withWatermark("ts", delay)
    return timed.groupBy("object_id").applyInPandasWithState(_closer(max_gap_ms), SPANS, STATE, "append", GroupStateTimeout.EventTimeTimeout)


def session_records(readings: DataFrame, delay: str = "1 minute", gap: str = "20 seconds") -> DataFrame:
    """Tracking records by session windows: equal to merged runs where an object's readers do not
    take turns within the gap."""
    timed = readings.select("object_id", "device_id", "t_ms", F.timestamp_millis("t_ms").alias("ts")).withWatermark("ts", delay)
    out = timed.groupBy("object_id", "device_id", F.session_window("ts", gap)).agg(F.min("t_ms").alias("t_start"), F.max("t_ms").alias("t_end"), F.count("*").alias("n_readings"))
    return out.drop("session_window")


def sightings_per_window(readings: DataFrame, delay: str = "1 minute", width: str = "5 minutes", slide: str | None = None) -> DataFrame:
    """Objects seen by each reader per tumbling or sliding window (an approximate count)."""
    timed = readings.select("object_id", "device_id", F.timestamp_millis("t_ms").alias("ts")).withWatermark("ts", delay)
    window = F.window("ts", width, slide) if slide else F.window("ts", width)
    return timed.groupBy(window, "device_id").agg(F.approx_count_distinct("object_id").alias("objects")).select(F.col("window.start").alias("begins"), "device_id", "objects")


def current_top_k(readings: DataFrame, space: Space, pois: DataFrame, publish: Callable[[DataFrame, int], None], k: int = 5, lag_ms: int = 60_000, delay: str = "1 minute", max_gap_ms: int = MAX_GAP) -> DataStreamWriter:
    """A writer, to be started, that hands publish(answer, batch_id) the k busiest places of each
    micro-batch: t_ms, rank, poi_id, flow at `lag_ms` before the newest closed span's end.

    An instant needs the spans that contain it, and a span is known when its record closes; the
    lag gives them time, and objects whose span is still open then are not counted. Spans that end
    after the instant are carried to the next batch in a table of the shared folder (a few rows
    an object), named by batch, so that a batch that is run again finds what it found before."""
    folder = f"{shared_folder(space.spark)}/current-{uuid.uuid4().hex}"

    def rank(closed: DataFrame, batch_id: int) -> None:
        spark = closed.sparkSession
        try:
            every = closed.unionByName(spark.read.schema(SPANS).parquet(f"{folder}/{batch_id - 1}"))
        except AnalysisException:  # the first batch
            every = closed
        newest = every.agg(F.max("span_hi")).first()[0]
        t = None if newest is None else newest - lag_ms
        every.where(F.lit(False) if t is None else F.col("span_hi") >= t).write.mode("overwrite").parquet(f"{folder}/{batch_id}")
        if t is not None:
            answer = snapshot_top_k(spark.read.schema(SPANS).parquet(f"{folder}/{batch_id}"), space, pois, t, k)
            publish(answer.select(F.lit(t).alias("t_ms"), "rank", "poi_id", "flow"), batch_id)

    return merge_readings(readings, delay, max_gap_ms).writeStream.outputMode("append").foreachBatch(rank)
