"""Stop rules, best round and curve shape, from a trace of rounds (a few rows)."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def changes(trace: DataFrame, eps: float, mode: str = "abs") -> DataFrame:
    """Adds ``change`` since the round before and ``stop``, whether it is below eps (or that share of it)."""
    before = F.lag("objective").over(Window.orderBy("iter"))
    limit = F.lit(eps) * (F.abs(before) if mode == "rel" else F.lit(1.0))
    return trace.withColumn("change", before - F.col("objective")).withColumn("stop", F.coalesce(F.abs(before - F.col("objective")) < limit, F.lit(False)))


def best(trace: DataFrame) -> DataFrame:
    return trace.agg(F.min_by("iter", "rmse_val").alias("iter"), F.min("rmse_val").alias("rmse_val"))


def shape(trace: DataFrame) -> DataFrame:
    """``monotone``, ``v`` (least inside, end over a thousandth above it) or ``flat``; and test less train error at the end."""
    t = trace.withColumn("before", F.lag("rmse_val").over(Window.orderBy("iter")))
    low, last = F.min_by("iter", "rmse_val"), F.max_by("rmse_val", "iter")
    falls = F.bool_and(F.col("before").isNull() | (F.col("rmse_val") <= F.col("before") + F.lit(1e-6)))
    inside = (low > F.min("iter")) & (low < F.max("iter")) & (last > F.min("rmse_val") * F.lit(1.001))
    return t.agg(F.when(falls, "monotone").when(inside, "v").otherwise("flat").alias("shape"), (last - F.max_by("rmse_train", "iter")).alias("overfit"))
