"""Streams: rows routed into a layout as they come, window counts, and the query log that tells when to rebuild."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..distance import bottleneck
from ..domain import Domain
from ..operators.joins import small
from ..plans.tree import Layout
from ..sources import store
from ..workload import Workload


def route_stream(stream: DataFrame, layout: Layout, path: str, checkpoint: str):
    """Append every micro-batch to the layout stored at ``path`` (stored empty if there is none); returns the query, run on what is there and stop.

    A micro-batch that comes again after a failure replaces itself, by its number.
    """

    def put(batch: DataFrame, number: int) -> None:
        if not store.exists(batch.sparkSession, path):
            store.write(batch.limit(0), layout, path)
        store.append(batch, path, f"stream_{number}")

    return stream.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def event_time(df: DataFrame, ts: str = "ts", delay: str = "1 hour") -> DataFrame:
    """The frame with a proper event time and a watermark."""
    return df.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, delay)


def tumbling(df: DataFrame, width: str, ts: str = "ts") -> DataFrame:
    return df.groupBy(F.window(ts, width)).agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "n")


def sliding(df: DataFrame, width: str, step: str, ts: str = "ts") -> DataFrame:
    return df.groupBy(F.window(ts, width, step)).agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "n")


def sessions(df: DataFrame, gap: str, by: str, ts: str = "ts") -> DataFrame:
    return df.groupBy(by, F.session_window(ts, gap).alias("w")).agg(F.count("*").alias("n")).select(by, F.col("w.start").alias("start"), "n")


def deduplicated(df: DataFrame, key: str = "event_id") -> DataFrame:
    """First arrival of each key: within the watermark on a stream, overall on a table."""
    return df.dropDuplicatesWithinWatermark([key]) if df.isStreaming else df.dropDuplicates([key])


def late_split(batch: DataFrame, watermark: str, ts: str = "ts") -> tuple[DataFrame, DataFrame]:
    """(in time, late) rows of a micro-batch against a given watermark."""
    late = F.col(ts) < F.lit(watermark).cast("timestamp")
    return batch.where(~late), batch.where(late)


LOG_STATE = "lo array<array<double>>, hi array<array<double>>"
SIGNAL = "layout string, n long, delta double, rebuild boolean"


def drift_signals(log: DataFrame, domain: Domain, built: float, keep: int = 200) -> DataFrame:
    """A stream of queries (layout, log_ts, lo, hi) -> for each layout its rolling drift estimate and whether to rebuild.

    State: the last ``keep`` queries of each layout, a fixed bound.
    """

    def step(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        lo, hi = ([list(x) for x in s] for s in state.get) if state.exists else ([], [])
        got = pd.concat(list(parts)).sort_values("log_ts")
        lo += [[float(v) for v in x] for x in got["lo"]]
        hi += [[float(v) for v in x] for x in got["hi"]]
        lo, hi = lo[-keep:], hi[-keep:]
        state.update((lo, hi))
        half = len(lo) // 2
        delta = 0.0
        if half:
            w = Workload(domain.dims, np.array(lo[-2 * half:]), np.array(hi[-2 * half:]))
            delta = bottleneck(w.take(np.arange(half)), w.take(np.arange(half, 2 * half)), domain)
        yield pd.DataFrame({"layout": [key[0]], "n": [len(lo)], "delta": [delta], "rebuild": [delta > built]})

    return log.groupBy("layout").applyInPandasWithState(step, SIGNAL, LOG_STATE, "update", GroupStateTimeout.NoTimeout)


def live_scan(log: DataFrame, manifest: DataFrame, total: int) -> DataFrame:
    """Stream-static join of a query log (query_id, lo, hi) with the manifest: share of the rows each query reads."""
    from ..geometry import meets_columns, open_upper

    boxes = small(manifest.where("kind <> 'copy'").select(F.col("lo").alias("p_lo"), F.col("hi").alias("p_hi"), "rows"))
    met = log.join(boxes, meets_columns(F.col("lo"), open_upper(F.col("hi")), F.col("p_lo"), F.col("p_hi")))
    return met.groupBy("query_id").agg((F.sum("rows") / total).alias("scan_ratio"))
