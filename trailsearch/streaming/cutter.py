"""Incremental ingestion: points come as a stream, closed boxes go out; and continuous queries on closed boxes."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.columns import box_gap
from ..operators.cut import CHUNK, MAX_POINTS, PAD
from ..operators.rows import small

OUT = "seq_id string, mbr_no long, start long, n long, lo array<double>, hi array<double>"
STATE = "mbr_no long, start long, n long, lo array<double>, hi array<double>, cost double"


def cut_stream(points: DataFrame, pad: float = PAD, max_points: int = MAX_POINTS, idle_ms: int | None = None, late: str = "fail") -> DataFrame:
    """Boxes as they close. points: a stream of (seq_id, pos, vec), each sequence in order of pos from batch to batch.

    State is one open box per live sequence. A point that is null at `vec` closes its sequence; with idle_ms a sequence
    without news for so long (processing time) is closed too. The cost rule, and the cut of very long sequences into
    chunks, are those of the batch cutter. A point at or before the last one of the open box comes too late to be cut in;
    late='fail' stops the stream and names it, 'drop' leaves it out.
    """
    if late not in ("fail", "drop"):
        raise ValueError("late must be 'fail' or 'drop'")

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        done: list = []
        box = list(state.get) if state.exists else None

        def close() -> None:
            if box:
                done.append((key[0], *box[:3], list(box[3]), list(box[4])))

        def volume(lo: np.ndarray, hi: np.ndarray) -> float:
            out = 1.0
            for side in (hi - lo).tolist():
                out *= side + pad
            return out

        if state.hasTimedOut:
            close()
            state.remove()
        else:
            for pos, vec in sorted(((int(p), v) for f in frames for p, v in zip(f["pos"], f["vec"], strict=True)), key=lambda r: r[0]):
                if vec is None:
                    close()
                    box = None
                    continue
                p, chunk = np.asarray(vec, float), (pos - 1) // CHUNK
                if box is not None and pos < box[1] + box[2]:
                    if late == "fail":
                        raise ValueError(f"point {pos} of sequence {key[0]} comes after point {box[1] + box[2] - 1}")
                    continue
                if box is not None and (box[1] - 1) // CHUNK != chunk:
                    close()
                    box = None
                if box is None:
                    box = [(chunk << 20) + 1, pos, 1, p, p, volume(p, p)]
                    continue
                lo, hi = np.minimum(box[3], p), np.maximum(box[4], p)
                more = volume(lo, hi) / (box[2] + 1)
                if more > box[5] or box[2] >= max_points:
                    close()
                    box = [box[0] + 1, pos, 1, p, p, volume(p, p)]
                else:
                    box = [box[0], box[1], box[2] + 1, lo, hi, more]
            if box is None:
                if state.exists:
                    state.remove()
            else:
                state.update((*box[:3], [float(x) for x in box[3]], [float(x) for x in box[4]], float(box[5])))
                if idle_ms:
                    state.setTimeoutDuration(idle_ms)
        yield pd.DataFrame(done, columns=["seq_id", "mbr_no", "start", "n", "lo", "hi"])

    timeout = GroupStateTimeout.ProcessingTimeTimeout if idle_ms else GroupStateTimeout.NoTimeout
    return points.groupBy("seq_id").applyInPandasWithState(step, OUT, STATE, "append", timeout)


def continuous_query(closed: DataFrame, query_boxes: DataFrame, eps: float) -> DataFrame:
    """Hits (query_id, seq_id, mbr_no, gap) of closed boxes near a fixed, small set of query boxes."""
    q = small(query_boxes.select(F.col("seq_id").alias("query_id"), F.col("lo").alias("qlo"), F.col("hi").alias("qhi")))
    gap = box_gap(F.col("qlo"), F.col("qhi"), F.col("lo"), F.col("hi"))
    return closed.join(q, gap <= eps).select("query_id", "seq_id", "mbr_no", gap.alias("gap"))


def hourly_features(events: DataFrame, lateness: str = "1 hour") -> DataFrame:
    """Mean value per event type and hour, with late rows dropped behind the watermark."""
    rows = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", lateness).dropDuplicatesWithinWatermark(["event_id"])
    return rows.groupBy(F.window("ts", "1 hour"), "event_type").agg(F.avg("value").alias("value"), F.count("*").alias("n"))


def smoothed(events: DataFrame, length: str = "2 hours", step: str = "30 minutes", lateness: str = "1 hour") -> DataFrame:
    """Sliding means per event type."""
    rows = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", lateness)
    return rows.groupBy(F.window("ts", length, step), "event_type").agg(F.avg("value").alias("value"))


def shots(events: DataFrame, gap: str = "12 hours", lateness: str = "1 day") -> DataFrame:
    """Sessions of a user: stretches without a long pause."""
    rows = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", lateness)
    return rows.groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"), F.min("value").alias("lo"), F.max("value").alias("hi"))
