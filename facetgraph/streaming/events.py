"""Streaming operators over the replayed events: joins of two streams, late rows, state of one's own."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from ..relational import drain, replay
from ..sites import table


def views_before_purchases(spark, sf_dir: str) -> DataFrame:
    """view, purchase: purchases at most an hour after a view of the same user, by a join of two streams."""
    stream, base = replay(spark, sf_dir, "stream_join")
    side = lambda kind, t, e: stream.filter(F.col("event_type") == kind).select("user_id", F.col("ts").alias(t), F.col("event_id").alias(e)).withWatermark(t, "40 days")
    views, buys = side("view", "tv", "view"), side("purchase", "tp", "purchase")
    near = (views["user_id"] == buys["user_id"]) & F.expr("tp between tv and tv + interval 1 hour")
    return drain(views.join(buys, near).select("view", "purchase"), base)


def drop_late(spark, sf_dir: str) -> DataFrame:
    """event_id of the rows kept when copies of all events come in a later file, 60 days older than the watermark allows.

    Rows are judged by the watermark of the batch before the last, so two files come on time."""
    stream, base = replay(spark, sf_dir, "stream_late", parts=2)
    late = table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp") - F.expr("interval 60 days"))
    late.withColumn("event_id", -F.col("event_id") - 1).coalesce(1).write.mode("append").parquet(f"{base}/in")
    return drain(stream.withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["event_id"]).select("event_id"), base)


def count_by_user(spark, sf_dir: str) -> DataFrame:
    """user_id, n: events of each user, counted in state; each batch emits the count so far, the largest is the last."""
    stream, base = replay(spark, sf_dir, "stream_state")

    def step(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        n = (state.get[0] if state.exists else 0) + sum(map(len, frames))
        state.update((n,))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n]})

    schema = "user_id long, n long"
    counted = stream.select("user_id").groupBy("user_id").applyInPandasWithState(step, schema, "n long", "append", GroupStateTimeout.NoTimeout)
    return drain(counted, base).groupBy("user_id").agg(F.max("n").alias("n"))
