"""Weighted rendezvous hashing of record keys over shards, in DataFrame expressions only.

Every record scores each shard with its own hash of (key, shard) and goes to the best. A shard
more, or less, moves only the records that it wins, or held.
"""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Rows numbered together in one window: groups of about so many, however large the shard is.
GROUP_ROWS = 65_536
MAX_GROUPS = 1 << 16


def _unit(key: Column, shard: int, seed: int) -> Column:
    """In (0, 1), from the top 52 bits of the hash."""
    return (F.shiftrightunsigned(F.xxhash64(key, F.lit(shard), F.lit(seed)), 12).cast("double") + F.lit(0.5)) / F.lit(float(1 << 52))


def rendezvous(key: Column, weights: Sequence[float], seed: int = 0) -> Column:
    """The shard (from 0) of each key: the least -ln(u)/weight wins, ties to the smaller shard.

    A shard of weight 0 gets nothing. A null key is one key like any other.
    """
    if not weights or any(not w >= 0 or math.isinf(w) for w in weights) or not any(weights):
        raise ValueError("weights must be finite, not negative, and not all 0")
    bids = [F.struct((-F.log(_unit(key, s, seed)) / F.lit(float(w))).alias("cost"), F.lit(s).alias("shard")) for s, w in enumerate(weights) if w > 0]
    return F.array_min(F.array(*bids))["shard"]


def slots(df: DataFrame, shard: str, order: Sequence[str], groups: int) -> DataFrame:
    """Adds ``slot``, gapless from 0 in each shard.

    A shard's rows are numbered in ``groups`` parts by hash, each of which starts after the rows
    of those before it, so that no task sorts a whole shard.
    """
    df = df.withColumn("_part", F.pmod(F.xxhash64(*[F.col(c) for c in order]), F.lit(groups)).cast("int"))
    before = Window.partitionBy(shard).orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    starts = df.groupBy(shard, "_part").agg(F.count("*").alias("_n")).select(shard, "_part", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_start"))
    inside = Window.partitionBy(shard, "_part").orderBy(*order)
    numbered = df.withColumn("_at", F.row_number().over(inside) - 1)
    return numbered.join(starts, [shard, "_part"]).withColumn("slot", F.col("_start") + F.col("_at")).drop("_part", "_at", "_start")


def shard_documents(docs: DataFrame, shards: int = 16, key: str = "doc_id", text: str = "text", seed: int = 0, rows: int | None = None) -> DataFrame:
    """(doc_id, size, text_crc32, law, shard, slot, grown_shard) for every row.

    The law is ``key``: key and shard count alone decide, whatever the text. size is the text's
    UTF-8 bytes plus 1 (null: 1); the checksum of a null text is that of no bytes, 0. Rows with
    the same key share a shard, repeated rows keep slots of their own. An empty table gives none.
    """
    data = F.coalesce(F.encode(F.col(text), "UTF-8"), F.lit(b""))
    slim = docs.select(
        F.col(key).alias("doc_id"),
        (F.octet_length(data) + 1).cast("long").alias("size"),
        F.crc32(data).alias("text_crc32"),
        F.lit("key").alias("law"),
        rendezvous(F.col(key), [1.0] * shards, seed).alias("shard"),
        rendezvous(F.col(key), [1.0] * (shards + 1), seed).alias("grown_shard"),
    )
    n = docs.count() if rows is None else rows
    groups = min(MAX_GROUPS, max(1, -(-n // (shards * GROUP_ROWS))))
    out = slots(slim, "shard", ["doc_id", "text_crc32", "size"], groups)
    return out.select("doc_id", "size", "text_crc32", "law", "shard", "slot", "grown_shard")
