"""Streams with state: late data behind a watermark, sessions, interval joins of two streams, edges between successive events."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from .events import appended, drained, event_stream, final_state


def closed_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hours that the watermark has passed, each once: append mode."""
    w = event_stream(spark, sf_dir).withWatermark("ts", "10 minutes").groupBy(F.window("ts", "1 hour").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return drained(w, "append").select(F.unix_seconds("w.start").alias("start_s"), "n")


def sessions(spark: SparkSession, sf_dir: str, gap: str = "30 minutes") -> DataFrame:
    w = event_stream(spark, sf_dir).withWatermark("ts", "10 minutes").groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return final_state(w).select("key.user_id", F.unix_micros("value.session_window.start").alias("start_us"), F.col("value.count").alias("n"))


def clicks_before_purchases(spark: SparkSession, sf_dir: str, width: str = "1 hour") -> DataFrame:
    def side(kind: str, prefix: str) -> DataFrame:
        e = event_stream(spark, sf_dir).filter(F.col("event_type") == kind)
        return e.select(F.col("user_id").alias(f"{prefix}_user"), F.col("event_id").alias(f"{prefix}_id"), F.col("ts").alias(f"{prefix}_ts")).withWatermark(f"{prefix}_ts", "10 minutes")

    near = f"a_user = b_user AND b_ts >= a_ts AND b_ts <= a_ts + INTERVAL {width}"
    return drained(side("click", "a").join(side("purchase", "b"), F.expr(near)), "append").select("a_id", "b_id")


def successive_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(user_id, src, dst): types of successive events of a user; the state holds the last type seen."""

    def link(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        kinds = pd.concat(list(frames)).sort_values(["ts", "event_id"])["event_type"].tolist()
        before = [state.get[0], *kinds[:-1]] if state.exists else kinds[:-1]
        after = kinds if state.exists else kinds[1:]
        state.update((kinds[-1],))
        yield pd.DataFrame({"user_id": [key[0]] * len(after), "src": before, "dst": after})

    events = event_stream(spark, sf_dir).select("user_id", "event_id", "ts", "event_type")
    edges = events.groupBy("user_id").applyInPandasWithState(link, "user_id long, src string, dst string", "last string", "append", GroupStateTimeout.NoTimeout)
    return appended(edges).filter("src is not null")
