"""Appending a stream of points, and following the workload's heat as a stream."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupStateTimeout

from quillgrid.plans.engine import AdaptiveLayout


def stream(points: DataFrame, layout: AdaptiveLayout, checkpoint: str, name: str, late_policy: str = "route", ts: str = "ts", delay: str = "1 hour", id_col: str = "pid") -> StreamingQuery:
    """Append each micro-batch; its id, of the source's name and its number, is in the manifest, so a replayed batch changes nothing. Each source, and each new checkpoint of a source that has new rows, needs a name of its own. All that is there now, then it ends.

    late_policy: with ``route`` late points go to their leaf like others; with ``drop`` points whose time ``ts`` is over
    ``delay`` behind the latest of the batches before are left out, as is a point whose id came again within the delay.
    """
    if late_policy not in ("route", "drop"):
        raise ValueError(f"late_policy is route or drop, not {late_policy}")
    if late_policy == "drop":
        points = points.withWatermark(ts, delay).dropDuplicatesWithinWatermark([id_col])

    def put(batch: DataFrame, batch_id: int) -> None:
        layout.append(batch, f"{name}-{batch_id}")

    return points.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def heat(log: DataFrame, kind: str = "tumbling", size: str = "1 hour", slide: str = "15 minutes", watermark: str | None = None, ts: str = "ts", key: str = "user_id") -> DataFrame:
    """Queries by window: tumbling (a cycle), sliding (recent heat) or session (bursts by key). Works on streams (with a watermark) and on tables."""
    log = log.withWatermark(ts, watermark) if watermark else log
    if kind == "session":
        return log.groupBy(F.session_window(ts, size).alias("w"), key).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("begin"), F.col("w.end").alias("end"), key, "n")
    window = F.window(ts, size) if kind == "tumbling" else F.window(ts, size, slide)
    return log.groupBy(window.alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("begin"), F.col("w.end").alias("end"), "n")


def faded_cells(log: DataFrame, c: float = 2.0, order: str = "decay_then_add") -> DataFrame:
    """block, cycle, weight of a stream (block long, cycle long): each block's faded number of queries after each micro-batch that it gets some in.

    State for each block: the weight of its last cycle, that of older ones, and the last cycle. With each cycle gone the
    older weight is divided by c, before the last cycle's is added to it or (``add_then_decay``) after. Queries of an
    earlier cycle than the last count in the last. State is kept for each block that ever got a query.
    """
    if order not in ("decay_then_add", "add_then_decay"):
        raise ValueError(f"no such order: {order}")

    def step(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        new, old, last = state.get if state.exists else (0.0, 0.0, None)
        counts = pd.concat([f["cycle"] for f in frames]).value_counts().sort_index()
        for cycle, n in counts.items():
            if last is not None and cycle > last:
                old = old / c + new if order == "decay_then_add" else (old + new) / c
                old, new = old / c ** (cycle - last - 1), 0.0
            last = cycle if last is None else max(last, cycle)
            new += float(n)
        state.update((new, old, int(last)))
        yield pd.DataFrame({"block": [key[0]], "cycle": [int(last)], "weight": [new + old]})

    return log.groupBy("block").applyInPandasWithState(step, "block long, cycle long, weight double", "fresh double, old double, last long", "update", GroupStateTimeout.NoTimeout)
