"""Ratings as they arrive: windows, late rows, joins of streams, running means, fold-in of touched users."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, path: str, files: int = 1) -> DataFrame:
    """A stream of event files; times become timestamps, which watermarks need."""
    raw = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files).parquet(path)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def as_ratings(events: DataFrame) -> DataFrame:
    return events.select("ts", F.col("user_id").alias("user"), F.get_json_object("props", "$.k").cast("long").alias("item"), F.col("value").alias("rating"))


def tumbling(events: DataFrame, width: str = "1 day", late: str = "2 days") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count("*").alias("n")).select("w.start", "event_type", "n")


def sliding(events: DataFrame, width: str = "2 days", step: str = "1 day", late: str = "2 days") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.window("ts", width, step).alias("w")).agg(F.count("*").alias("n")).select("w.start", "n")


def sessions(events: DataFrame, gap: str = "2 hours", late: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n")).select("user_id", "w.start", "n")


def views_before_purchases(events: DataFrame, within: str = "1 day", late: str = "2 days") -> DataFrame:
    """Purchases with the views of the same user up to ``within`` before."""
    e = events.withWatermark("ts", late)
    v = e.where("event_type = 'view'").select(F.col("user_id").alias("vu"), F.col("ts").alias("vt"), F.col("event_id").alias("view_id"))
    p = e.where("event_type = 'purchase'").select(F.col("user_id").alias("pu"), F.col("ts").alias("pt"), F.col("event_id").alias("purchase_id"))
    return p.join(v, F.expr(f"vu = pu and vt <= pt and vt >= pt - interval {within}")).select("purchase_id", "view_id", F.col("pu").alias("user"))


def once(events: DataFrame, late: str = "2 days") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def running_mean(ratings: DataFrame) -> DataFrame:
    """(item, n, mean) after each batch, from a sum and a count kept per item."""

    def update(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        total, n = state.get if state.exists else (0.0, 0)
        for part in parts:
            total, n = total + float(part["rating"].sum()), n + len(part)
        state.update((total, n))
        yield pd.DataFrame({"item": [key[0]], "n": [n], "mean": [total / n]})

    return ratings.select("item", "rating").groupBy("item").applyInPandasWithState(update, "item long, n long, mean double", "total double, n long", "update", GroupStateTimeout.NoTimeout)


def fold_in_sink(items: DataFrame, lam: float, merge: Callable[[DataFrame, int], None], history: Callable[[SparkSession], DataFrame] | None = None) -> Callable[[DataFrame, int], None]:
    """A foreachBatch function: users of the batch are solved anew from their ratings (all that
    ``history`` has of them, then the batch's), items fixed, and handed to ``merge``."""
    from ..operators.predict import fold_in

    def each(batch: DataFrame, batch_id: int) -> None:
        rows = batch.select("user", "item", "rating")
        if history is not None:
            rows = rows.unionByName(history(batch.sparkSession).join(rows.select("user").distinct(), "user", "left_semi").select("user", "item", "rating"))
        rows = rows.groupBy("user", "item").agg(F.avg("rating").alias("rating"))
        merge(fold_in(rows, items, lam), batch_id)

    return each
