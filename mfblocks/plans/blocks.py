"""Blocks of ids, the ratings' placement, and the links that say which vectors go where."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Blocker:
    """id to block: ``hash``, ``mod``, or ``range`` over ids below ``size``."""

    kind: str
    blocks: int
    size: int | None = None

    def __call__(self, ident: Column | str) -> Column:
        c = F.col(ident) if isinstance(ident, str) else ident
        if self.kind == "mod":
            return F.pmod(c, F.lit(self.blocks)).cast("int")
        if self.kind == "range":
            return F.least(F.lit(self.blocks - 1), F.floor(c * F.lit(self.blocks) / F.lit(self.size))).cast("int")
        return F.pmod(F.xxhash64(c), F.lit(self.blocks)).cast("int")


def by_map(table: DataFrame, ratings: DataFrame, side: str) -> DataFrame:
    """Blocks from an explicit (id, block) table."""
    return ratings.join(table.select(F.col("id").alias(side), F.col("block").alias(f"{side}_block")), side)


def address_table(ratings: DataFrame, side: str, blocker: Blocker) -> DataFrame:
    """(id, block, local): local counts a block's ids from 0 in rising order."""
    ids = ratings.select(F.col(side).alias("id")).distinct().withColumn("block", blocker("id"))
    return ids.withColumn("local", (F.row_number().over(Window.partitionBy("block").orderBy("id")) - 1).cast("int"))


def addressed(ratings: DataFrame, src: DataFrame, dst_side: str, dst: Blocker) -> DataFrame:
    """(dst_block, dst, src, src_block, local, rating): each rating with the address of its source."""
    other = "item" if dst_side == "user" else "user"
    a = src.select(F.col("id").alias(other), F.col("block").alias("src_block"), "local")
    joined = ratings.join(a, other)
    return joined.select(dst(dst_side).alias("dst_block"), F.col(dst_side).alias("dst"), F.col(other).alias("src"), "src_block", "local", "rating")


def out_links(routed: DataFrame) -> DataFrame:
    """(src_block, dst_block, locals): the vectors that a destination block needs, each once, in order."""
    rows = routed.select("src_block", "dst_block", "local").distinct()
    return rows.groupBy("src_block", "dst_block").agg(F.sort_array(F.collect_list("local")).alias("locals"))


def in_links(routed: DataFrame) -> DataFrame:
    """(dst_block, dst, sources): the sub-graph that a destination row is solved from, as addresses."""
    return routed.groupBy("dst_block", "dst").agg(F.sort_array(F.collect_list(F.struct("src_block", "local"))).alias("sources"))


def partition_ratings(ratings: DataFrame, kind: str, users: Blocker, items: Blocker) -> dict[str, DataFrame]:
    """Where ratings are kept: one copy by rows, by columns or by cells of a grid, or one copy for each side."""
    r = ratings.withColumn("user_block", users("user")).withColumn("item_block", items("item"))
    by_user = lambda: r.repartition(users.blocks, "user_block")
    by_item = lambda: r.repartition(items.blocks, "item_block")
    if kind == "1d_user":
        return {"both": by_user()}
    if kind == "1d_item":
        return {"both": by_item()}
    if kind == "2d":
        return {"both": r.repartition(users.blocks * items.blocks, "user_block", "item_block")}
    if kind == "1.5d":
        return {"user": by_user(), "item": by_item()}
    raise ValueError(f"no placement {kind!r}")


def balance(ratings: DataFrame, by: list[str]) -> DataFrame:
    """(blocks, ratings, largest, smallest, spread): how evenly blocks or cells are filled."""
    n = ratings.groupBy(*by).agg(F.count("*").alias("n"))
    return n.agg(F.count("*").alias("blocks"), F.sum("n").alias("ratings"), F.max("n").alias("largest"), F.min("n").alias("smallest"), (F.max("n") / F.avg("n")).alias("spread"))
