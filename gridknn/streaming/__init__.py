"""Structured Streaming: probing a prepared set, window features, and best-K state as S arrives."""

from __future__ import annotations

import math
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from gridknn.config import GridConfig
from gridknn.functions.metric import Metric
from gridknn.operators.join import join_prepared, rules_for
from gridknn.ordering import Layout, PreparedSet, prepare
from gridknn.points import points
from gridknn.report import RunReport


def probe(r: DataFrame, prepared: PreparedSet, k: int, config: GridConfig | None = None, exclude_self: bool = False) -> DataFrame:
    """KNN join of any R with a prepared S.  Rotation and grid stay as fitted; R's boxes are its rows' extremes, so rows outside the fitted cube are right too."""
    from dataclasses import replace

    config = config or GridConfig()
    pr, n, _ = points(r)
    if not n:
        return r.sparkSession.createDataFrame([], "r_id bigint, s_id bigint, dist double, rank int")
    lay: Layout = replace(prepared.layout, box="mbr")
    own = prepare(pr, n, lay)
    return join_prepared(own, prepared, k, Metric(2), rules_for("grid", config, lay, exclude_self), config, math.inf, RunReport())


def stream_knn(stream: DataFrame, prepared: PreparedSet, k: int, path: str, checkpoint: str, config: GridConfig | None = None) -> StreamingQuery:
    """Join each micro-batch of R (id, vec) with a prepared S and write its rows below ``path``; a batch that is run again replaces its own folder."""

    def write(batch: DataFrame, number: int) -> None:
        probe(batch, prepared, k, config).write.mode("overwrite").parquet(f"{path}/batch={number}")

    return stream.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def window_features(events: DataFrame, length: str = "1 day", slide: str | None = None, gap: str | None = None, delay: str = "1 hour", types: list[str] | None = None) -> DataFrame:
    """(user_id, start, vec): counts of the event types and the sum of values in cents, per user and tumbling, sliding or session window; late rows are dropped by the watermark."""
    types = types or ["signup", "click", "error", "view", "purchase"]
    when = F.session_window("ts", gap) if gap else F.window("ts", length, slide) if slide else F.window("ts", length)
    src = events.withWatermark("ts", delay) if events.isStreaming else events
    per = src.groupBy("user_id", when.alias("w")).agg(*[F.count(F.when(F.col("event_type") == t, 1)).alias(f"n{i}") for i, t in enumerate(types)], F.sum(F.floor(F.col("value") * 100 + 0.5)).alias("cents"))
    return per.select("user_id", F.col("w.start").alias("start"), F.array(*[F.col(f"n{i}").cast("double") for i in range(len(types))], F.col("cents").cast("double")).alias("vec"))


def distinct_events(events: DataFrame, key: str = "event_id", delay: str = "1 hour") -> DataFrame:
    """Each key once within the watermark."""
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark([key]) if events.isStreaming else events.dropDuplicates([key])


def best_k(candidates: DataFrame, k: int, keep: str | None = None) -> DataFrame:
    """(r_id, s_id, dist) as a stream of candidates arrives: the state of an r_id is its K best so far, sent again whenever it improves; ``keep`` ms of silence end it."""

    def run(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        best = sorted(zip(*state.get, strict=True)) if state.exists else []
        new = set(best)
        for f in frames:
            new |= {*zip(f["dist"].astype(float), f["s_id"].astype(int), strict=True)}
        kept = sorted(new)[:k]
        state.update(([x for x, _ in kept], [y for _, y in kept]))
        if keep:
            state.setTimeoutDuration(keep)
        if kept != best:
            yield pd.DataFrame({"r_id": [key[0]] * len(kept), "s_id": [y for _, y in kept], "dist": [x for x, _ in kept], "rank": range(1, len(kept) + 1)})

    timeout = GroupStateTimeout.ProcessingTimeTimeout if keep else GroupStateTimeout.NoTimeout
    return candidates.groupBy("r_id").applyInPandasWithState(run, "r_id bigint, s_id bigint, dist double, rank int", "dist array<double>, s_id array<bigint>", "update", timeout)
