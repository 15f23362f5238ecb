"""Streaming upkeep of the page index, and windowed samplers on streams."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions import geometry

ROW_DDL = (
    "series_id string, n bigint, t_min bigint, t_max bigint, v_min double, v_max double, hull_t array<bigint>, hull_v array<double>, sum_v double"
)
_STATE_DDL = "t array<bigint>, v array<double>"


def _page(name: str, t: np.ndarray, v: np.ndarray) -> dict:
    order = np.lexsort((v, t))
    t, v = t[order], v[order]
    keep = geometry.hull((t - t[0]).astype(float), v)
    return {
        "series_id": name, "n": len(t), "t_min": int(t[0]), "t_max": int(t[-1]), "v_min": float(v.min()), "v_max": float(v.max()),
        "hull_t": t[keep].tolist(), "hull_v": v[keep].tolist(), "sum_v": float(v.sum()),
    }


def cutter(c: int, idle_ms: int):
    """State function: buffer up to c points of a series, emit full pages, flush when idle."""

    def run(key, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        name = key[0]
        t, v = (np.array(x, dtype=k) for x, k in zip(state.get if state.exists else ([], []), (np.int64, float)))
        if state.hasTimedOut:
            state.remove()
            if len(t):
                yield pd.DataFrame([_page(name, t, v)])
            return
        for pdf in batches:
            t, v = np.r_[t, pdf["t"].to_numpy()], np.r_[v, pdf["v"].to_numpy()]
        order = np.lexsort((v, t))
        t, v = t[order], v[order]
        full = len(t) // c * c
        if full:
            yield pd.DataFrame([_page(name, t[i : i + c], v[i : i + c]) for i in range(0, full, c)])
        state.update((t[full:].tolist(), v[full:].tolist()))
        state.setTimeoutDuration(idle_ms)

    return run


def page_stream(stream: DataFrame, c: int = 1024, idle_ms: int = 60_000, late: str = "1 hour") -> DataFrame:
    """Index rows of a stream with columns series_id, ts (timestamp), t, v.

    Repeated points inside the watermark are dropped; points later than it too.
    """
    clean = stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["series_id", "t"])
    return clean.select("series_id", "t", "v").groupBy("series_id").applyInPandasWithState(
        cutter(c, idle_ms), ROW_DDL, _STATE_DDL, "append", GroupStateTimeout.ProcessingTimeTimeout
    )


def windowed_four(df: DataFrame, size: str = "1 hour", slide: str | None = None) -> DataFrame:
    """First, last, least and greatest value by series and (tumbling or sliding) window."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return df.groupBy("series_id", w.alias("w")).agg(
        F.min_by("v", "ts").alias("first_v"), F.max_by("v", "ts").alias("last_v"), F.min("v").alias("min_v"), F.max("v").alias("max_v"), F.count("*").alias("n")
    ).select("series_id", F.col("w.start").alias("start"), "first_v", "last_v", "min_v", "max_v", "n")


def sessions(df: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return df.groupBy("series_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n"), F.max("v").alias("max_v")).select(
        "series_id", F.col("w.start").alias("start"), "n", "max_v"
    )


def described(stream: DataFrame, names: DataFrame) -> DataFrame:
    """A stream of points with what a table says about their series; series without an entry stay."""
    return stream.join(names, "series_id", "left")


def late_rows(query) -> int:
    """Rows that a running or ended query has dropped for coming later than its watermark."""
    return sum(op.numRowsDroppedByWatermark for p in query.recentProgress for op in p.stateOperators)


def appended(path: str):
    """foreachBatch sink that writes each batch under its own number: replays overwrite."""

    def sink(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")

    return sink
